"""Repetition over a large host, in chunks and whole."""

import random

from pixelmill.llm import html_text


def test_chunks_of_a_host_agree_with_the_whole(spark):
    rnd = random.Random(9)
    text = lambda n: " ".join(f"w{rnd.randrange(100000)}" for _ in range(n))
    rare = [text(12) for _ in range(20)]
    pages = [[text(30)] for _ in range(60)]
    for i, block in enumerate(rare):  # each on two pages only
        for p in rnd.sample(range(60), 2):
            pages[p].append(block)
    pages += [["short"], []]
    rows = [(i, "http://a.example/x", "".join(f"<div>{b}</div>" for b in p)) for i, p in enumerate(pages)] + [(100, "http://b.example/", f"<div>{rare[0]}</div>"), (101, None, None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    whole = sorted(map(tuple, html_text.extract_text(df).collect()))
    assert sorted(map(tuple, html_text.extract_text(df, chunk_pages=7).collect())) == whole
    assert sum(r[-1] for r in whole) == 40 and dict((r[0], r[2]) for r in whole)[100] == rare[0]

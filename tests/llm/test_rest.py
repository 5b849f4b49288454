"""Vectors, URLs, pages and the pipeline."""

import math

import pytest
from pyspark.sql import functions as F

from pixelmill.llm import common, html_text, topk, url_filter
from pixelmill.llm import registry as llm_registry
from tests.compare import connect, differences
from tests.conftest import SF
from tests.llm import brute


def test_top_k(spark, monkeypatch):
    import random

    rnd = random.Random(4)
    rows = [(i, [rnd.uniform(-0.5, 0.5) for _ in range(6)]) for i in range(400)]
    rows += [(i, list(rows[i][1])) for i in range(0, 100, 25)]  # repeated rows, with the ids they had
    rows += [(400 + i, [0.1] * 6) for i in range(20)] + [(500, None), (550, [0.1, None, 0.2, 0.1, 0.1, 0.1]), (600, [math.nan] * 6), (650, [math.inf] + [0.0] * 5), (None, [0.3] * 6), (700, [0.0] * 6), (750, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    vectors = topk.integer_vectors(df, "embedding", "vec_id")
    key = lambda q: q[:2] + (q[3],)
    for block, few in ((8192, 128), (64, 4), (64, 128)):
        monkeypatch.setattr(topk, "FEW", few)
        monkeypatch.setattr(topk, "LOOK", 4)
        got = [tuple(r) for r in topk.top_k(vectors, F.col("key") % 50 == 0, block_rows=block).collect()]
        assert sorted(got, key=repr) == sorted(brute.top5(rows), key=repr) or sorted(map(key, got)) == sorted(map(key, brute.top5(rows)))
    assert topk.top_k(vectors.where("false"), F.col("key") % 50 == 0).count() == 0


URLS = [None, "", "no host", "http://", "https://Example.COM/en/x?q=/en/", "http://www.EXAMPLE.com/en/1#a", "a://b.net/fr/", "a://net/es/?", "x://com", "x://com/", "http://notexample.com/en/1", "ftp://a.b.example.com/EN/", "x://y://com/en/", "http://com?/", "http://ünï.net/es/é", "http://spam-farm.example.org/en/1", "http://a..com/", "https://shop.besttracker.org/free/casino", "http://m.lotto-bonus.co.uk/x", "http://freedom.farm/win"]


def test_urls(spark):
    rows = [(i, u, i) for i, u in enumerate(URLS)] + [(4, URLS[4], 0), (None, None, 0)]
    df = spark.createDataFrame(rows, "page_id long, url string, rule int")
    lengths, own = sorted({len(p) for _, p, _ in url_filter.RULES}), url_filter.own_rules()
    run = lambda d: url_filter.filter_urls(d, url_filter.rule_table(spark, url_filter.RULES, own), lengths, len(own) + 5)
    out = run(df).collect()
    assert len(out) == len(rows)
    for r in out:
        host, path, rule, verdict = brute.judged(URLS[r["page_id"]] if r["page_id"] is not None else None)
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule)
        assert r["verdict"] == verdict if rule else r["verdict"] in ("allow", "block")
    assert {r["page_id"]: r["own_rule"] for r in out}[15] == "spam-farm.*"
    verdicts = {r["page_id"]: r["verdict"] for r in out}
    assert [verdicts[i] for i in (17, 18, 19)] == ["allow", "block", "allow"]
    assert run(df.where("false")).count() == 0


PAGES = {
    "<html><body><nav>a b c</nav><article><h1>T &amp; U</h1><p>One <b>bo</b>ld<p>two<br>three&nbsp;four</article><footer>f</footer></body></html>": "T & U One bold two three four",
    "<body><header>Site</header><div id='cookie-notice'>We use cookies</div><main><p>Text</p><aside>more</aside><form><p>Send</form></main></body>": "Text",
    "<article><p>a<div class='ad banner'>buy</div><p>b<section class=comments><article class=comment>hi</article></section></article>": "a b",
    "<article><script>var t='</p><p>x';</script><style>p{}</style><p>x &lt; y<!-- no --> z</article>": "x < y z",
    "<article><p>unclosed <i>tags": "unclosed tags",
    "": "",
    None: "",
    "plain words only here": "plain words only here",
    "<article><ul><li>1<li>2</ul><table><tr><td>3<td>4</table></article>": "1 2 3 4",
    "<body><div class=sidebar>s</div><div class='post-content'><p>body text</p></div></body>": "body text",
    "<article><header><h2>Title</h2><span>by me</span></header><p>p</p></article>": "Title p",
    "<article>" + "<p>long text " * 20_000 + "</article>": "long text " * 19_999 + "long text",
    "<" * 5000 + "a href='": None,
}


def test_pages(spark):
    rows = [(i, f"http://h{i}.example.com/", h, "x") for i, h in enumerate(PAGES)] + [(1, None, list(PAGES)[1], "x"), (None, None, None, "x")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    out = html_text.extract_text(df).collect()
    assert len(out) == len(rows)
    for r in out:
        want = list(PAGES.values())[r["page_id"]] if r["page_id"] is not None else ""
        assert r["n_chars"] == len(r["text"])
        assert want is None or r["text"] == want
    assert html_text.extract_text(df.where("false")).count() == 0


def test_repeated_runs_decide_where_markup_says_nothing(spark):
    menu, foot = "<div>Home News Sport Weather Travel Contact</div>", "<div>Copyright of the example company all rights kept</div>"
    rows = [(i, "http://one.example.com/x", f"<body>{menu}<p>Story number {i} tells of thing{i} and of place{i}.</p>{foot}</body>") for i in range(30)]
    rows += [(100, "http://two.example.com/y", f"<body>{menu}<p>Alone on its host.</p></body>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4)
    for chunk in (2000, 10):
        got = {r["page_id"]: r["text"] for r in html_text.extract_text(df, chunk_pages=chunk).collect()}
        assert all(got[i] == f"Story number {i} tells of thing{i} and of place{i}." for i in range(30))
        assert got[100] == "Home News Sport Weather Travel Contact Alone on its host."


def test_suffix_array_against_brute_force():
    import random

    rnd = random.Random(6)
    for trial in range(30):
        pages = [[rnd.choice("abc") for _ in range(rnd.randrange(0, 25))] for _ in range(rnd.randrange(1, 6))]
        run = rnd.randrange(2, 6)
        seen = {}
        for p, t in enumerate(pages):
            for i in range(len(t) - run + 1):
                seen.setdefault(tuple(t[i : i + run]), set()).add(p)
        want = [[any(0 <= s and s + run <= len(t) and len(seen[tuple(t[s : s + run])]) > 1 for s in range(i - run + 1, i + 1)) for i in range(len(t))] for t in pages]
        assert [m.tolist() for m in html_text.repeated_tokens(pages, run)] == want


@pytest.mark.parametrize("name", sorted(llm_registry.oracle_sql()))
def test_sql(spark, name):
    assert differences(llm_registry.queries()[name](spark, SF), connect(SF), llm_registry.oracle_sql()[name]) is None


def test_pipeline(spark):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    before = docs
    for k, (_, stage) in enumerate(cp.STAGES):
        out = stage(spark, before, SF)
        if k < 3:
            assert out.columns == docs.columns
            assert out.count() <= before.count()
        if k == 2:
            left = out.select("doc_id", "text", "n_chars").collect()
            assert len(left) == before.count()
            assert not any(sum(brute.secrets(r["text"])[:3]) for r in left) and all(r["n_chars"] == len(r["text"]) for r in left)
        before = out
    tables = common.tables_written()
    packed = cp.run(spark, SF)
    assert common.tables_written() == tables  # what the stages wrote on their way is gone
    assert packed.select("doc_id").distinct().count() == len(left)


def test_stages_take_empty_tables(spark):
    import corpus_pipeline as cp

    empty = spark.read.parquet(f"{SF}/documents.parquet").where("false")
    for _, stage in cp.STAGES:
        assert stage(spark, empty, SF).count() == 0


def test_stages_take_hard_rows_and_clashing_names(spark):
    """Nulls in any column, empty and very long texts, repeated rows, and columns named like those that operators add."""
    import corpus_pipeline as cp

    words = [f"word{(i * i + 7 * i) % 9973}x{i}" for i in range(20_000)]
    good = "Every line of this short text has other words than the line before it had and so it stays"
    rows = [(1, good, "en", "a", 1), (2, good, None, None, None), (2, good, None, None, None), (None, good, "en", "a", 3), (3, None, "en", "a", 0), (4, "", None, "b", 0), (None, None, None, None, None),
            (5, " ".join(words), "en", "a", 5), (6, " ".join(words[:-300]), "en", "a", 5), (7, "Quite another note with its own dozen of words and then a line: token = abcdef1234567890", "en", "c", 9)]
    names = ["id", "h", "key", "fp", "n", "bits", "root", "a", "b", "rid", "row", "first", "__row", "piece", "length"]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumns({c: F.lit(c) for c in names})
    out = df
    for k, (_, stage) in enumerate(cp.STAGES[:3]):
        out = stage(spark, out, SF)
        assert out.columns == df.columns
        left = [r.asDict() for r in out.collect()]
        assert all(r[c] == c for r in left for c in names)
        if k == 0:
            assert sorted(str(r["doc_id"]) for r in left) == ["1", "2", "2", "5", "6", "7", "None"]
        out = spark.createDataFrame([tuple(r.values()) for r in left], df.schema)
    assert sorted(r["doc_id"] for r in left) == [1, 5, 7]
    assert {r["doc_id"]: r["text"] for r in left}[7].endswith("[SECRET]")
    pieces = cp.STAGES[3][1](spark, out, SF).collect()
    assert {r["doc_id"] for r in pieces} == {1, 5, 7} and sum(r["length"] for r in pieces if r["doc_id"] == 5) > 4096


def test_top_k_with_clashing_names(spark):
    rows = [(i, [i / 100.0, 0.5, -0.25]) for i in range(101)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumns({c: F.lit(1) for c in ("key", "v", "row", "b", "home", "score", "rank", "least")})
    got = [tuple(r) for r in topk.top_k(topk.integer_vectors(df, "embedding", "vec_id"), F.col("key") % 50 == 0, block_rows=16).collect()]
    assert sorted(got) == sorted(brute.top5(rows))


def test_boilerplate_without_marks_is_told_by_repetition(spark):
    """Pages whose markup says nothing, with labels: menus, notices and footers of a host, some worded anew on a part of its pages."""
    import random

    rnd = random.Random(12)
    text = lambda n: " ".join(f"w{rnd.randrange(30_000)}" for _ in range(n))
    rows, truth = [], {}
    for host in range(4):
        frame = [text(rnd.randint(6, 14)) for _ in range(5)]
        for p in range(60):
            own, mine = [text(rnd.randint(5, 60)) for _ in range(rnd.randint(1, 6))], rnd.sample(frame, rnd.randint(3, 5))
            blocks = mine[:2] + own + mine[2:]
            truth[len(rows)] = (own, mine)
            rows.append((len(rows), f"http://h{host}.example/{p}", "".join(f"<div>{b}</div>" for b in blocks)))
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5)
    got = {r["page_id"]: r for r in html_text.extract_text(df).collect()}
    kept = sum(sum(b in got[i]["text"] for b in own) for i, (own, _) in truth.items())
    left = sum(sum(b in got[i]["text"] for b in mine) for i, (_, mine) in truth.items())
    recall, precision = kept / sum(len(o) for o, _ in truth.values()), kept / (kept + left)
    print("unmarked pages: precision", precision, "recall", recall, "dropped", sum(r["n_dropped"] for r in got.values()))
    assert precision >= 0.99 and recall >= 0.99 and sum(r["n_dropped"] for r in got.values()) > 0

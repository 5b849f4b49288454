"""Near-duplicates against all pairs by exact similarity."""

import hashlib
import random

from pyspark.sql import functions as F

from pixelmill.llm import near
from pixelmill.llm.common import cut_lineage
from tests.llm import brute


def words_of(rnd, n=300):
    return [f"w{rnd.randrange(5000)}" for _ in range(n)]


def edited(rnd, words, times):
    out = list(words)
    for at in rnd.sample(range(len(out)), times):
        out[at] = f"w{rnd.randrange(5000)}"
    return out


def kept(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    return sorted(r["doc_id"] for r in near.drop_near_duplicates(df).collect())


def wanted(texts):
    return brute.near_kept(dict(enumerate(texts)))


def test_texts_of_the_same_words_in_another_order_are_compared_too(spark):
    rnd, texts = random.Random(4), []
    md5 = lambda t: hashlib.md5(t.encode()).hexdigest()
    for _ in range(10):
        words = words_of(rnd)
        near = " ".join(edited(rnd, words, 2))
        while True:
            other = " ".join(rnd.sample(words, len(words)))
            if md5(other) < md5(" ".join(words)):
                break
        texts += [" ".join(words), near, other]
    assert kept(spark, texts) == wanted(texts) == [i for i in range(30) if i % 3 != 1]


def test_cut_and_extended_copies_go(spark):
    rnd, texts = random.Random(5), []
    for size in (245, 250, 260, 280):
        for _ in range(8):
            words = words_of(rnd)
            texts += [" ".join(words), " ".join(words[:size]), " ".join(words[300 - size :]), " ".join(words + words_of(rnd, 300 * 300 // size - 300))]
    assert kept(spark, texts) == wanted(texts) == list(range(0, len(texts), 4))


def test_texts_below_the_similarity_stay(spark):
    rnd, texts = random.Random(6), []
    for size in (234, 237, 240):
        for _ in range(10):
            words = words_of(rnd)
            texts += [" ".join(words), " ".join(words[:size])]
    short = ["one two three four", "one two three five", "One  two three four", "", " \t", "\n"]
    assert kept(spark, texts + short) == wanted(texts + short)
    assert wanted(texts + short) == [*range(len(texts)), len(texts), len(texts) + 1, len(texts) + 3]


def test_groups_of_copies_edited_apart(spark):
    """Most pairs of a family are just below or above the similarity, and groups are held together by a few of them."""
    rnd, texts = random.Random(7), []
    for _ in range(8):
        words = words_of(rnd)
        texts += [" ".join(edited(rnd, words, rnd.randint(4, 9))) for _ in range(25)]
    for _ in range(4):  # chains: each is near a few before and after it
        words = words_of(rnd, 700)
        texts += [" ".join(words[i : i + 200]) for i in range(0, 500, 20)]
    order = rnd.sample(texts, len(texts))
    assert kept(spark, order) == wanted(order)


def test_buckets_are_split_without_loss(spark):
    """A hot bucket is compared block by block; every pair of its members that the bounds allow is met once at least."""
    rnd = random.Random(9)
    common = [f"c{i}" for i in range(60)]
    texts = [" ".join(edited(rnd, common + words_of(rnd, 15), 2)) for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    import numpy as np

    found = near.near_features(df, "text", [F.col("doc_id").alias("id")], (np.zeros(0, np.int64), np.zeros(0, np.int64))).withColumn("root", F.col("id"))
    found = cut_lineage(found)
    members = cut_lineage(near.near_members(found, 0.5).withColumn("root", F.col("id")))
    pairs = lambda block: {(r["a"], r["b"]) for r in near.bucket_pairs(members, found, 0.5, block).collect()}
    whole = pairs(4096)
    assert whole and whole == pairs(7) == pairs(1)


def test_parity_bitmaps_bound_the_difference():
    import numpy as np

    rnd = np.random.default_rng(1)
    for size in (1, 60, 300, 5000):
        for other in (size, size + size // 5 + 1):
            common = rnd.integers(-(1 << 62), 1 << 62, rnd.integers(0, size + 1))
            a, b = (np.unique(np.concatenate([common, rnd.integers(-(1 << 62), 1 << 62, n - len(common))])) for n in (size, other))
            apart = len(np.setxor1d(a, b))
            assert near.parity_gap(near.parity_bits(a), near.parity_bits(b)) <= apart
            assert near.parity_gap(near.parity_bits(a, 512), near.parity_bits(b, 512)) <= apart
            assert near.parity_gap(near.parity_bits(a), near.parity_bits(a)) == 0


def test_rows_of_a_dense_family_grow_with_its_members(spark):
    """Members of a family that are just above or below the similarity: few rows name candidates, none is lost, and links decided in place join what all links join."""
    import numpy as np

    rnd = random.Random(11)
    words = words_of(rnd, 150)
    texts = [" ".join(edited(rnd, words, rnd.randint(1, 3))) for _ in range(80)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = cut_lineage(near.near_features(df, "text", [F.col("doc_id").alias("id")], (np.zeros(0, np.int64), np.zeros(0, np.int64))))
    members = cut_lineage(near.near_members(found).withColumn("root", F.col("id")))
    whole = {(r["a"], r["b"]) for r in near.bucket_pairs(members, found, 0.8).collect()}
    rows = near.bucket_pairs(members, found, 0.8, partners=2).collect()
    pairs = {(r["a"], r["b"]) for r in rows if r["b"] is not None}
    dense = {}
    for r in rows:
        if r["b"] is None:
            dense.setdefault(r["k"], set()).add(r["a"])
    assert len(whole) > 80 * 8 and len(rows) <= 2 * members.count()
    assert all((a, b) in pairs or any({a, b} <= ids for ids in dense.values()) for a, b in whole)

    sets = [set(near.shingle_set(t, 5).tolist()) for t in texts]
    linked = lambda a, b: len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]) - 1e-9
    shingles = spark.createDataFrame([(i, near.shingle_set(t, 5).tolist()) for i, t in enumerate(texts)], "id long, shingles array<long>")

    def groups(edges):
        up = list(range(len(texts)))
        for a, b in edges:
            up = [min(up[a], up[b]) if r in (up[a], up[b]) else r for r in up]
        return up

    links, split = ([(r["a"], r["b"]) for r in near.dense_links(members, found, shingles, 0.8, block).collect()] for block in (near.DENSE_BLOCK, 2000))
    assert len(links) < members.count() and all(linked(a, b) for a, b in links + split)
    assert groups(links) == groups(split) == groups((a, b) for a in range(80) for b in range(a + 1, 80) if linked(a, b))


def test_parts_of_a_long_chain_have_one_root(spark):
    """Links that hold a family together by more than two steps leave nothing to compare."""
    ids = spark.createDataFrame([(i,) for i in range(40)], "id long")
    links = near._Links(ids, None, 0.8)
    links.edges = spark.createDataFrame([(i, i + 1) for i in range(39)], "a long, b long")
    assert {r["root"] for r in links.rooted(ids).collect()} == {0}

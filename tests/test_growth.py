"""Queries on made-up tables of the shapes that larger inputs have."""

import pytest
from pyspark.sql import functions as F

from pixelmill import registry
from pixelmill.operators import homography as hg
from tests.compare import connect, differences
from tests.conftest import SF

ORACLES = registry.oracle_sql()


@pytest.fixture
def same(spark):
    """Whether a query agrees with its SQL over a folder."""

    def check(name, folder, sql=None):
        assert differences(registry.queries()[name](spark, str(folder)), connect(str(folder)), sql or ORACLES[name]) is None

    return check


def one_file(df, path):
    """A table of one Parquet file by that name, as the given tables are."""
    df.toPandas().to_parquet(path, index=False, row_group_size=2000, coerce_timestamps="us")


def test_sketches_are_not_kept_for_each_part(spark, same):
    plan = registry.queries()["agg_approx"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    held = [x for x in plan.splitlines() if "keys=[l_partkey" in x or "key=[l_partkey" in x]
    assert held and not any("approx" in x for x in held)
    same("agg_approx", SF)


def test_many_events_of_a_day(spark, same, tmp_path):
    """Products of counts and sums pass 64 bits here; DuckDB's too, so its SQL runs on wide integers."""
    day = spark.range(60_000).select(F.col("id").alias("event_id"), F.lit("2024-01-01 05:00:00").cast("timestamp_ntz").alias("ts"), F.lit("view").alias("event_type"), F.when(F.col("id") % 1000 == 7, 900.0).otherwise(1.0).alias("value"))
    one_file(day, tmp_path / "events.parquet")
    wide = ORACLES["bg_timed_blocks"].replace("count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss", "CAST(count(v) OVER w AS HUGEINT) AS c, sum(v) OVER w AS s, sum(v * v) OVER w AS ss")
    assert wide != ORACLES["bg_timed_blocks"]
    same("bg_timed_blocks", tmp_path, wide)


def test_orders_go_on_over_batches(spark, same, tmp_path):
    """Runs longer than a batch, keys and lines that are null, and no Python call for each of 40,000 orders."""
    import time

    key = F.when(F.col("id") < 25_000, 7).when(F.col("id") < 25_100, None).when(F.col("id") < 37_000, F.col("id") % 3 + 1).otherwise(F.col("id"))
    rows = spark.range(77_000).select(key.cast("long").alias("l_orderkey"), F.when(F.col("id") % 5 > 0, F.col("id") % 6 + 1).cast("int").alias("l_linenumber"))
    rows.coalesce(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    began = time.perf_counter()
    got = registry.queries()["partial_key_route"](spark, str(tmp_path)).collect()
    assert time.perf_counter() - began < 15
    want = rows.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"), F.min("l_linenumber").alias("first_line")).collect()
    assert sorted(map(repr, got)) == sorted(map(repr, want))


def test_events_of_a_user_are_ordered_as_a_whole(spark, same, tmp_path):
    """More events of a user than a chunk holds, and in the file in no order."""
    n = 25_000
    at = (F.col("id") * 7919 % n).cast("long")
    one_file(spark.range(n).select(at.alias("event_id"), F.lit("2024-01-01 05:00:00").cast("timestamp_ntz").alias("ts"), (F.lit(3) + F.when(F.col("id") % 100 == 0, F.col("id") % 3).otherwise(0)).cast("long").alias("user_id"), F.lit("view").alias("event_type"), (at % 97 + F.when(at % 50 == 0, at % 1000).otherwise(0)).cast("double").alias("value"), F.lit("").alias("props")), tmp_path / "events.parquet")
    rows = sorted(spark.read.parquet(f"{tmp_path}/events.parquet").select("user_id", "event_id", "value").collect())
    model = {}
    for u, _, v in rows:
        mean, var, seen, fg = model.get(u, (v, 100.0, 0, 0))
        d = v - mean
        model[u] = mean + d / 16, var + (d * d - var) / 16, seen + 1, fg + (d * d > 6.25 * var)
    got = registry.queries()["st_online_gaussian"](spark, str(tmp_path)).collect()
    assert sorted(tuple(r) for r in got) == sorted((u, m[2], m[3]) for u, m in model.items())


def random_links(spark, seed, n, m):
    import random

    rnd = random.Random(seed)
    pairs = {(a, b) for a, b in ((rnd.randrange(n), rnd.randrange(n)) for _ in range(m)) if a != b} | {(1000 + i, 1001 + i) for i in range(9)}
    return spark.createDataFrame([(a, b, *(float(rnd.randrange(-3, 4)) for _ in range(8)), 1.0) for a, b in sorted(pairs)], "src long, dst long, " + ", ".join(f"{h} double" for h in hg.H))


@pytest.mark.parametrize("both", [True, False])
def test_walks_find_what_joins_find(spark, both, monkeypatch):
    links = random_links(spark, 5, 30, 40)
    targets = spark.createDataFrame([(3,), (7,), (1004,), (5000,)], "vertex long")
    rows = lambda df: sorted(map(repr, df.collect()))
    walked = rows(hg.to_target(links, targets, both))
    pairs = rows(hg.all_pairs(links, both, matrices=False))
    assert pairs == rows(hg.close(links, symmetrise=both, matrices=False)[0])
    assert [(r["src"], r["dst"], r["hops"]) for r in hg.all_pairs(links, both).orderBy("src", "dst").collect()] == [tuple(r) for r in hg.close(links, symmetrise=both, matrices=False)[0].orderBy("src", "dst").collect()]
    monkeypatch.setattr(hg, "TASK_PAIRS", 50)  # several tasks for a component
    assert rows(hg.all_pairs(links, both, matrices=False)) == pairs
    monkeypatch.setattr(hg, "MAX_TASK_LINKS", 12)  # the larger components by joins
    assert rows(hg.to_target(links, targets, both)) == walked
    assert rows(hg.all_pairs(links, both, matrices=False)) == pairs


@pytest.mark.parametrize("frontier", ["sharp", "all"])
def test_ledger_of_bits(spark, frontier, monkeypatch):
    links = random_links(spark, 6, 40, 45)
    want = hg.close(links, frontier=frontier, matrices=False)[1]
    assert hg.ledger(links, frontier=frontier) == want
    monkeypatch.setattr(hg, "MAX_BIT_VERTICES", 12)
    assert hg.ledger(links, frontier=frontier) == want


@pytest.mark.parametrize("name", ["h_closure", "h_closure_hops", "h_error", "h_to_reference", "h_closure_rounds", "h_frontiers"])
def test_pairs_are_not_written(spark, name, monkeypatch):
    """What goes to the shared folder grows with frames and links, not with pairs or hops."""
    rows, before = [], hg.written
    monkeypatch.setattr(hg, "written", lambda df: (out := before(df), rows.append(out.count()))[0])
    registry.queries()[name](spark, SF).count()
    frames = spark.read.parquet(f"{SF}/embeddings.parquet").count()
    most = (16 if name == "h_to_reference" else 2) * frames
    assert max(rows) <= most and len(rows) < 60


def test_samples_are_solved_at_once(monkeypatch):
    import numpy as np

    from pixelmill.operators import register

    calls, svd = [], np.linalg.svd
    monkeypatch.setattr(np.linalg, "svd", lambda *a, **b: calls.append(1) or svd(*a, **b))
    src = np.array([(i % 4 * 7.0 + i, i // 4 * 11.0 + i % 3) for i in range(12)])
    dst = np.stack([src[:, 0] + 5, src[:, 1] - 2], 1)
    dst[3::4] += 40
    dst[11] = np.nan
    h, inside = register.robust_homography(src, dst)
    assert len(calls) == 2 and inside.sum() == 9 and np.allclose(h, [[1, 0, 5], [0, 1, -2], [0, 0, 1]])


def test_similar_images_are_found_in_blocks(spark, monkeypatch):
    """No join lists the images that share a cluster; ties, images without a shared cluster and several blocks as plain loops have them."""
    import random

    from pixelmill.operators import bof

    rnd = random.Random(3)
    rows = [(i, c, float(rnd.choice([0, 1, 1, 2]))) for i in range(120) for c in rnd.sample(range(6), rnd.randrange(1, 4))] + [(500, 99, 1.0), (501, 98, 0.0)]
    weights = spark.createDataFrame(rows, "image_id long, cluster_id int, w double")
    queries = weights.where("image_id % 5 = 0")
    monkeypatch.setattr(bof, "BLOCK_IMAGES", 20)
    out = bof.similar(weights, queries, 3)
    assert not [x for x in out._jdf.queryExecution().executedPlan().toString().splitlines() if "Join" in x and "cluster_id" in x]
    of = {}
    for i, c, w in rows:
        of.setdefault(i, {})[c] = w
    norm = {i: sum(w * w for w in x.values()) ** 0.5 for i, x in of.items()}
    want = []
    for i in (x for x in of if x % 5 == 0 and norm[x]):
        scores = sorted((-round(sum(of[i][c] * w for c, w in of[j].items() if c in of[i]) / norm[i] / norm[j], 6), j) for j in of if j != i and norm[j] and set(of[i]) & set(of[j]))
        want += [(i, r + 1, j, -s) for r, (s, j) in enumerate(scores[:3])]
    got = sorted(map(tuple, out.collect()))
    assert [g[:3] for g in got] == sorted(w[:3] for w in want) and [g[3] for g in got] == pytest.approx([w[3] for w in sorted(want)], abs=2e-6)


def test_hops_are_not_rounds(spark, monkeypatch):
    """A chain of a hundred links: each hop was a round with tables of its own."""
    links = spark.range(100).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), *(F.lit(x).alias(h) for x, h in zip(hg.IDENTITY, hg.H, strict=True)))
    made, before = [], hg.written
    monkeypatch.setattr(hg, "written", lambda df: made.append(1) or before(df))
    out = hg.to_target(links, spark.createDataFrame([(0,)], "vertex long"))
    assert sorted(map(tuple, out.select("src", "hops").collect())) == [(i, i) for i in range(101)]
    assert len(made) < 40

"""Methods against each other, against worked numbers, and on hard input."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from pixelmill import cost, workloads
from pixelmill.operators import background as bg
from pixelmill.operators import bof, classify, features, kmeans, normalize, register, windows
from pixelmill.operators import homography as hg
from pixelmill.plans import keyed, local_combine, two_phase
from pixelmill.sources import formats, tables
from tests.conftest import SF

EXAMPLE = {(0, 0): 1, (1, 0): 0, (2, 0): 1 / 9, (3, 0): 1 / 3, (0, 1): 1, (1, 1): 1 / 6, (2, 1): 0, (3, 1): 1}


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def pixels(spark, values, block_frames=None):
    return spark.createDataFrame([(0, i, 0, v) for i, v in enumerate(values)], "video_id long, frame_no long, pos int, v long")


@pytest.mark.parametrize("strategy", ["window", "agg_join", "two_jobs", "flagged_sort", "buffer", "udtf", "broadcast"])
def test_scaling_example(spark, strategy):
    got = {(r["vec_id"], r["dim"]): r["val"] for r in normalize.worked_example(spark, strategy).collect()}
    assert got == pytest.approx(EXAMPLE)


def test_constant_dimension_and_nulls(spark):
    df = spark.createDataFrame([(0, [1.0, 5.0]), (1, [None, 5.0])], "vec_id long, v array<double>")
    run = lambda z: {(r["vec_id"], r["dim"]): r["val"] for r in normalize.minmax(df, "vec_id", "v", zero_range=z).collect()}
    assert run("null")[0, 1] is None and run("zero")[0, 1] == 0.0 and run("zero")[1, 0] is None
    with pytest.raises(Exception, match="constant"):
        run("error")


def test_all_mask_strategies_agree(spark):
    px = tables.gray_pixels(spark, SF)
    rows = lambda df: {(r["frame_no"], r["pos"]): r["fg"] for r in df.collect()}
    want = rows(bg.block_mask(px, 50))
    assert sum(want.values()) == 310
    for s in ("agg_join", "two_jobs", "flagged_sort", "buffer"):
        assert rows(bg.block_mask(px, 50, strategy=s)) == want
    for tile in (1, 16, 64, 100):
        assert rows(bg.tile_pixels(bg.tile_mask(tables.gray_frames(spark, SF), 50, tile))) == want
    assert rows(bg.overlap_mask(px, 50, 50)) == want
    higher = rows(bg.block_mask(px, 50, (3, 1)))
    assert all(want[k] for k, v in higher.items() if v)
    moved = rows(bg.block_mask(px.withColumn("v", F.col("v") + 40), 50))
    assert moved == want


def test_small_blocks_and_constant_pixels(spark):
    for n, fires in ((1, False), (7, False), (8, True)):
        m = bg.block_mask(pixels(spark, [0] * (n - 1) + [1000]), n).collect()
        assert any(r["fg"] for r in m) == fires
    assert not any(r["fg"] for r in bg.block_mask(pixels(spark, [5] * 50), 50).collect())
    nulls = bg.block_mask(pixels(spark, [1, None, 2]), 3).collect()
    assert [r["fg"] for r in sorted(nulls, key=lambda r: r["frame_no"])] == [False, None, False]
    assert bg.block_mask(pixels(spark, [1]).where("false"), 3).count() == 0


def test_mask_against_numpy_and_wide_numbers(spark):
    rng = np.random.default_rng(0)
    v = rng.integers(0, 256, 200)
    m = {r["frame_no"]: r["fg"] for r in bg.block_mask(pixels(spark, v.tolist()), 40, (3, 2)).collect()}
    for b in range(5):
        x = v[b * 40 : b * 40 + 40].astype(float)
        assert [m[b * 40 + i] for i in range(40)] == (np.abs(x - x.mean()) > 1.5 * x.std()).tolist()
    row = spark.range(1).select(bg.is_foreground(F.lit(255), F.lit(10**7), F.lit(10**8), F.lit(10**10), wide=True).alias("w")).first()
    assert row["w"] == ((10**7 * 255 - 10**8) ** 2 * 4 > 25 * (10**7 * 10**10 - 10**16))


def test_flagship_plan_shuffles_once(spark):
    px = tables.gray_pixels(spark, SF)
    assert plan(bg.block_mask(px, 50)).count("Exchange hashpartitioning") == 1
    assert "partial_sum" in plan(bg.moments(bg.in_blocks(px, 50)))
    assert "Exchange" not in plan(features.map_images(tables.gray_frames(spark, SF).select("frame_no"), lambda p: p, "frame_no long"))
    assert "Exchange hashpartitioning" not in plan(register.to_reference(tables.gray_frames(spark, SF), 0, 8))  # references of all clips are broadcast
    packed = spark.createDataFrame([(1, [[0.0, 1.0]])], "image_id long, features array<array<double>>")
    code = spark.createDataFrame([(0, [0.0, 0.0])], "cluster_id int, center array<double>")
    assert "Exchange" not in plan(bof.histograms(packed, code, "packed"))


def test_online_model_against_a_loop(spark):
    rng = np.random.default_rng(1)
    v = rng.integers(80, 120, 60).tolist() + [250, 90]
    got = {r["frame_no"]: r["fg"] for r in bg.online_mask(pixels(spark, v), 0.125).collect()}
    mean, var = float(v[0]), 100.0
    for i, x in enumerate(v):
        d = x - mean
        assert got[i] == (d * d > 6.25 * var)
        mean, var = mean * 0.875 + x * 0.125, var * 0.875 + d * d * 0.125


def test_kmeans_modes_agree_and_inertia_falls(spark):
    points = tables.gray_frames(spark, SF).select(F.col("frame_no").alias("point_id"), F.col("pixels").alias("point"))
    centres = kmeans.first_centres(points, 10)
    rows = lambda df: {r["cluster_id"]: (r["n"], tuple(round(x, 9) for x in r["center"])) for r in df.collect()}
    want = rows(kmeans.step(points, centres))
    assert sum(n for n, _ in want.values()) == 500
    for combine in ("none", "partial", "joined"):
        assert rows(kmeans.step(points, centres, combine)) == want
    assert rows(kmeans.step_sharded(points, centres, 3)) == want
    assert kmeans.inertia(points, centres).first()["inertia"] == 12_962_565
    _, log = kmeans.fit(points, centres, 5)
    inertia = [x["inertia"] for x in log]
    assert inertia == sorted(inertia, reverse=True)
    assert kmeans.step(points, centres.unionByName(spark.createDataFrame([(99, [1e6] * 64)], centres.schema)), empty="drop").where("cluster_id = 99").count() == 0


def test_kmeans_ties_and_shuffle_volume(spark):
    points = spark.createDataFrame([(0, [0.0]), (1, [2.0])], "point_id long, point array<double>")
    centres = spark.createDataFrame([(5, [1.0]), (3, [1.0])], "cluster_id int, center array<double>")
    assert {r["cluster_id"] for r in kmeans.assign(points, centres).collect()} == {3}
    assert {r["cluster_id"] for r in kmeans.assign_sql(points, centres).collect()} == {3}
    many = spark.range(4000, numPartitions=4).select(F.col("id").alias("point_id"), F.array((F.col("id") % 100).cast("double"), F.lit(1.0)).alias("point"))
    c = kmeans.hashed_centres(many, 5)
    assert kmeans.partials(many, c).count() <= 5 * 4
    none, task = cost.measure(kmeans.step(many, c, "none", empty="drop")), cost.measure(kmeans.step(many, c, "in_task", empty="drop"))
    assert none["shuffle_records"] >= 4000 and task["shuffle_records"] <= 4 * 5 * 2 * 2 + 100
    assert cost.combine_gain(4000, 5, 4) == 200


def test_bags_agree(spark):
    frames = tables.gray_frames(spark, SF)
    code = workloads._codebook(spark, SF)
    rows = lambda df: {(r["image_id"], r["cluster_id"]): r["n"] for r in df.collect()}
    a = rows(bof.histograms(bof.local_features(frames), code))
    assert a == rows(bof.histograms(bof.local_features(frames, layout="packed"), code, "packed"))
    assert sum(a.values()) == 500 * 8
    assert bof.choose_strategy(100, 100, 64) == "packed" and bof.choose_strategy(1e6, 1e4, 128) == "exploded"


def test_suppression_strategies(spark):
    rng = np.random.default_rng(2)
    cells = [(int(y), int(x), int(v)) for y in range(30) for x, v in zip(range(30), rng.integers(1, 12, 30))]
    df = spark.createDataFrame(cells, "y long, x long, confidence long")
    for size in (1, 3, 5):
        r = size // 2
        kept = {(y, x): v for y, x, v in cells if v > 4}
        near = lambda y, x: [(v, (b, a)) for (b, a), v in kept.items() if max(abs(b - y), abs(a - x)) <= r and (b, a) != (y, x)]
        want = {
            "strict": {k for k, v in kept.items() if all(v > w for w, _ in near(*k))},
            "keep": {k for k, v in kept.items() if all(v >= w for w, _ in near(*k))},
            "first": {k for k, v in kept.items() if all((v, (-k[0], -k[1])) > (w, (-p[0], -p[1])) for w, p in near(*k))},
        }
        for ties, expected in want.items():
            for s in ("emit", "join", "separable"):
                got = {(q["y"], q["x"]) for q in windows.suppress(df, size, 4, ties, s).collect()}
                assert got == expected, (size, ties, s)
    with pytest.raises(ValueError):
        windows.suppress(df, 4, 1)
    with pytest.raises(ValueError):
        windows.suppress(df, 3, -1)


def test_homography_algebra(spark):
    rng = np.random.default_rng(3)
    a, b = rng.normal(size=(3, 3)), rng.normal(size=(3, 3))
    lits = lambda m: [F.lit(float(x)) for x in m.ravel()]
    one = spark.range(1)
    got = np.array(one.select(F.array(*hg.compose(lits(a), lits(b))).alias("m")).first()["m"]).reshape(3, 3)
    assert np.allclose(got, a @ b)
    inv = np.array(one.select(F.array(*hg.normalise(hg.inverse(lits(a)))).alias("m")).first()["m"]).reshape(3, 3)
    assert np.allclose(inv, np.linalg.inv(a) / np.linalg.inv(a)[2, 2])
    f = np.array(one.select(F.array(*hg.normalise(lits(-2 * a), "frobenius")).alias("m")).first()["m"])
    assert math.isclose(np.linalg.norm(f), 1) and f[0] > 0
    src = rng.uniform(0, 100, (30, 2))
    h = np.array([[1.1, 0.1, 5], [-0.05, 0.9, 3], [1e-4, 2e-4, 1]])
    dst = np.hstack([src, np.ones((30, 1))]) @ h.T
    dst = dst[:, :2] / dst[:, 2:]
    assert np.allclose(register.estimate_homography(src, dst), h, atol=1e-6)
    dst[:5] += 50
    found, inside = register.robust_homography(src, dst)
    assert np.allclose(found, h, atol=1e-6) and inside.sum() == 25


def test_composition_on_a_chain_with_a_branch(spark):
    links = [(0, 1), (1, 2), (2, 3), (3, 4), (4, 5), (2, 6), (10, 11)]
    rows = [(a, b, 1.0, 0.0, float(b - a), 0.0, 1.0, 0.0, 0.0, 0.0, 1.0) for a, b in links]
    df = spark.createDataFrame(rows, f"src long, dst long, {', '.join(h + ' double' for h in hg.H)}")
    for frontier in ("sharp", "all"):
        closed, ledger = hg.close(df, frontier=frontier)
        got = {(r["src"], r["dst"]): (r["hops"], r["h02"]) for r in closed.collect()}
        assert len(got) == 7 * 7 + 2 * 2
        assert all(abs(h02 - (d - s)) < 1e-9 for (s, d), (_, h02) in got.items())
        assert got[0, 5][0] == 5 and got[6, 5][0] == 4 and got[3, 3][0] == 0
        assert sum(x["new_pairs"] > 0 for x in ledger) == cost.closing_rounds(5)
    comp = {r["vertex"]: r["component"] for r in hg.components(df).collect()}
    assert comp == {**dict.fromkeys(range(7), 0), 10: 10, 11: 10}


def test_secondary_sort_and_bounded_combining(spark):
    df = spark.range(1000).select((F.col("id") % 17).alias("k"), F.col("id").alias("v"))
    want = {r["k"]: r["s"] for r in df.groupBy("k").agg(F.sum("v").alias("s")).collect()}
    for cap in (None, 1, 5):
        assert {r["key"]: r["total"] for r in local_combine.combined_sum(df, "k", "v", cap).collect()} == want
    sizes = keyed.partition_sizes(keyed.route(df, ["k"], 4, "v")).collect()
    assert sum(r["n"] for r in sizes) == 1000
    with pytest.raises(Exception, match="limit"):
        two_phase.buffered(df, ["k"], lambda p: p, df.schema, max_group_rows=10).count()


def test_records_survive_text(spark, tmp_path):
    hard = bytes(range(256)) + b"\t\n\\\0"
    df = spark.createDataFrame([(1, '{"a":"tab\\tnewline\\nslash\\\\"}\t\n\\n\0', 2, 130, bytearray(hard))], formats.LINE)
    for codec in ("base64", "hex"):
        formats.write_lines(df, f"{tmp_path}/{codec}", codec)
        assert formats.read_lines(spark, f"{tmp_path}/{codec}", codec).collect() == df.collect()


def test_learners_part_two_clouds(spark):
    rng = np.random.default_rng(4)
    rows = [(i, (rng.normal(3 * (i % 2), 1, 4)).tolist(), i % 2, [1]) for i in range(300)]
    df = spark.createDataFrame(rows, "image_id long, f array<double>, positive int, models array<int>")
    s = classify.training_samples(df, "image_id", "f", "positive", "models")
    for learner in ("ridge", "hinge_sgd"):
        m = classify.train(s, learner, epochs=3, rate=1e-2).first()
        right = sum(((np.dot(m["weights"], r[1]) + m["bias"]) > 0) == (r[2] == 1) for r in rows)
        assert right >= 0.95 * len(rows) and (m["n_pos"], m["n_neg"]) == (150, 150)
    m = classify.centroid_models(s).first()
    assert sum(((np.dot(m["weights"], r[1]) + m["bias"]) > 0) == (r[2] == 1) for r in rows) >= 0.95 * len(rows)
    svc = classify.mllib_svc(s, 1)
    assert svc.numFeatures == 4


def test_missing_columns_are_named(spark):
    with pytest.raises(ValueError, match="nope"):
        tables.require_columns(spark.range(1), "nope")


def test_meter(spark):
    m = cost.measure(spark.range(1000, numPartitions=4).groupBy((F.col("id") % 10).alias("k")).count())
    assert m["job_s"] > 0 and m["map_tasks"] == 4 and 0 < m["shuffle_records"] <= 40
    assert cost.throughput(82_388, 576, 720, 156)["frames_per_s"] == pytest.approx(528, abs=1)
    assert [cost.closing_rounds(d) for d in (1, 2, 3, 4, 5)] == [0, 1, 2, 2, 3]


def test_sharded_and_pruned_assignment_take_any_ids(spark):
    """Ids with gaps, as after empty clusters have gone: no centre is left out, and ties go to the smaller id."""
    rng = np.random.default_rng(3)
    points = spark.createDataFrame([(i, rng.integers(0, 40, 5).tolist()) for i in range(300)], "point_id long, point array<bigint>").repartition(3)
    centres = spark.createDataFrame([(7 * i + 3, rng.integers(0, 40, 5).astype(float).tolist()) for i in range(23)], "cluster_id int, center array<double>")
    rows = lambda df: sorted((r["point_id"], r["cluster_id"], r["distance"]) for r in df.collect())
    want = rows(kmeans.assign(points, centres))
    assert rows(kmeans.assign_sharded(points, centres, 5)) == want
    for groups in (1, 4, 23):
        assert rows(kmeans.assign_pruned(points, centres, groups)) == want


def test_pruning_compares_fewer_centres(spark):
    """Clusters far apart: a point looks at its own group of centres and few others."""
    rng = np.random.default_rng(5)
    at = [(x * 1000.0, y * 1000.0) for x in range(8) for y in range(8)]
    centres = spark.createDataFrame([(4 * i + j, [x + 3 * j, y - 3 * j]) for i, (x, y) in enumerate(at) for j in range(4)], "cluster_id int, center array<double>")
    points = spark.createDataFrame([(i, [x + float(rng.normal()), y + float(rng.normal())]) for i, (x, y) in enumerate(at * 20)], "point_id long, point array<double>")
    out = kmeans.assign_pruned(points, centres).collect()
    same = {r["point_id"]: r["cluster_id"] for r in kmeans.assign(points, centres).collect()}
    assert all(same[r["point_id"]] == r["cluster_id"] for r in out)
    assert np.mean([r["compared"] for r in out]) < 0.25 * 256


def test_centres_are_counted_before_they_come(spark, monkeypatch):
    centres = spark.range(1000).select(F.col("id").cast("int").alias("cluster_id"), F.array(F.lit(1.0), F.lit(2.0)).alias("center"))
    monkeypatch.setattr(kmeans, "MAX_CENTRE_BYTES", 16 * 999)
    with pytest.raises(ValueError, match="step_sharded"):
        kmeans._matrix(centres)
    monkeypatch.setattr(kmeans, "MAX_CENTRE_BYTES", 16 * 1000)
    assert kmeans._matrix(centres)[1].shape == (1000, 2)


def test_what_is_broadcast_is_bounded(spark):
    from pixelmill.session import bounded

    assert bounded(spark.range(10), 10, "rows").count() == 10
    with pytest.raises(ValueError, match="more than 9 rows"):
        bounded(spark.range(10), 9, "rows")


def test_shifts_against_all_rolls():
    rng = np.random.default_rng(8)
    for h, w in ((1, 1), (3, 5), (8, 8), (7, 12)):
        for top in (2, 255, 60_000):
            ref, x = rng.integers(0, top, (h, w)), rng.integers(0, top, (h, w))
            x = np.roll(ref, (1, 2), (0, 1)) if top == 255 else x
            want = min((int(((np.roll(ref, (dy, dx), (0, 1)) - x) ** 2).sum()), dy + dx, dy, dx) for dy in range(h) for dx in range(w))
            assert register.best_shift(ref, x) == (want[2], want[3], want[0])


def test_clips_have_references_of_their_own(spark, monkeypatch):
    frames = spark.createDataFrame([(c, f, [float((10 * c + i + f) % 6) for i in range(6)]) for c in range(3) for f in range(4)] + [(9, 5, [1.0] * 6)], "video_id long, frame_no long, pixels array<double>")
    whole = sorted(map(tuple, register.to_reference(frames, 0, 3).collect()))
    assert len(whole) == 13 and [r for r in whole if r[0] == 9] == [(9, 5, None, None, None, False, None)]
    monkeypatch.setattr(register, "MAX_REFERENCE_PIXELS", 0)  # joined by clip instead
    assert sorted(map(tuple, register.to_reference(frames, 0, 3).collect())) == whole
    assert register.to_reference(frames, 0, 3, on_failure="drop").count() == 12
    with pytest.raises(ValueError, match="2 frames"):
        register.to_reference(frames.union(frames), 0, 3)


def test_pairs_without_four_matches_are_not_registered(spark):
    rows = [(1, 2, float(i), float(i * i), float(i) + 5, float(i * i) - 3) for i in range(8)] + [(1, 3, float(i), 0.0, 1.0, 1.0) for i in range(3)]
    out = {r["dst"]: r for r in register.pair_homographies(spark.createDataFrame(rows, "src long, dst long, xs double, ys double, xd double, yd double")).collect()}
    assert out[2]["ok"] and (out[2]["h02"], out[2]["h12"]) == pytest.approx((5, -3)) and not out[3]["ok"] and out[3]["h00"] is None


def test_random_graph_lists_what_the_rule_keeps(spark):
    frames = spark.createDataFrame([(c, f) for c, n in ((0, 1), (1, 17), (2, 40)) for f in range(n) if (c, f) != (2, 11)], "video_id long, frame_no long")
    for keep, of in ((2, 10), (3, 7), (5, 5)):
        got = sorted((r["video_id"], r["a"], r["b"]) for r in hg.random_graph(frames, keep, of).collect())
        dense = hg.dense_graph(frames).collect()
        assert got == sorted((r["video_id"], r["a"], r["b"]) for r in dense if (r["a"] * 7919 + r["b"] * 104729) % of < keep)


def test_a_hot_key_stays_whole_below_a_broadcast(spark):
    """Rows dealt by a key after a join by the same key: Spark must not take the join's exchange for the deal."""
    left = spark.range(20_000).select((F.col("id") % 7).alias("k"), "id")
    joined = left.join(spark.range(7).withColumnRenamed("id", "k").groupBy("k").agg(F.count(F.lit(1)).alias("c")), "k")
    dealt = keyed.route(joined, ["k"], int(spark.conf.get("spark.sql.shuffle.partitions")), "id")
    assert "REPARTITION_BY_NUM" in plan(dealt)
    assert dealt.select("k", F.spark_partition_id().alias("p")).groupBy("k").agg(F.count_distinct("p").alias("n")).where("n > 1").isEmpty()


def test_growth_and_memory_forms():
    assert cost.growth([1, 10, 100], [2, 20, 200]) == pytest.approx(1)
    assert cost.accumulator_bytes(100, 1000, "in_task") <= 2.01 * cost.accumulator_bytes(100, 1000, "none")

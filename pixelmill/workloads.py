"""The methods on the given tables: one query for each method, variant, baseline and measure, with its SQL.

Outputs are scalars in long form, so that two engines can be compared value by value.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pixelmill.operators import background as bg
from pixelmill.operators import bof, classify, features, kmeans, normalize, register, windows, wordcount
from pixelmill.operators import homography as hg
from pixelmill.plans import keyed, local_combine, sweep
from pixelmill.session import written
from pixelmill.sources import formats, tables
from pixelmill.sources.tables import SQL, with_sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


# ---- patterns -------------------------------------------------------------------------------------------------

TERMS = "t AS (SELECT unnest(string_split_regex(lower(text), '[^a-z]+')) AS term FROM documents)"
WORDCOUNT = f"WITH {TERMS} SELECT term, count(*) AS n FROM t WHERE term <> '' GROUP BY term"

for _name, _combine in (("wordcount", "partial"), ("wordcount_partial", "partial"), ("wordcount_none", "none"), ("wordcount_in_task", "in_task")):
    query(_name, WORDCOUNT)(lambda spark, sf, c=_combine: wordcount.term_counts(tables.load_table(spark, sf, "documents", "text"), combine=c))


@query("task_hooks", "SELECT l_returnflag AS k, count(*) AS n FROM lineitem GROUP BY 1")
def task_hooks(spark: SparkSession, sf: str) -> DataFrame:
    """Counts gathered over a task and flushed at its end."""

    def each(state, pdf):
        for k, n in pdf["l_returnflag"].value_counts().items():
            state[k] = state.get(k, 0) + int(n)

    def flush(state):
        import pandas as pd

        return pd.DataFrame({"k": list(state), "n": list(state.values())}) if state else None

    return keyed.map_task(tables.load_table(spark, sf, "lineitem", "l_returnflag"), dict, each, flush, "k string, n long").groupBy("k").agg(F.sum("n").alias("n"))


@query("udtf_reduce", "SELECT l_returnflag AS term, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem GROUP BY 1")
def udtf_reduce(spark, sf):
    spark.udtf.register("sum_by_key", keyed.SumByKey)
    rows = tables.load_table(spark, sf, "lineitem", "l_returnflag", "l_linenumber").select(F.col("l_returnflag").alias("term"), F.col("l_linenumber").cast("long").alias("n"))
    return spark.sql("SELECT term, total FROM sum_by_key(TABLE({t}) PARTITION BY term)", t=rows)


@query("partitioner_counts", "SELECT count(*) AS n, count(DISTINCT l_orderkey) AS keys, true AS whole, true AS dealt FROM lineitem")
def partitioner_counts(spark, sf):
    """Rows dealt by order over ten partitions: none is lost, no order is in two, and every partition has some."""
    dealt = keyed.route(tables.load_table(spark, sf, "lineitem", "l_orderkey"), ["l_orderkey"], 10)
    keys = dealt.groupBy("l_orderkey", F.spark_partition_id().alias("partition")).agg(F.count(F.lit(1)).alias("n"))
    out = keys.agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("places"), F.count_distinct("l_orderkey").alias("keys"), F.count_distinct("partition").alias("partitions"))
    return out.select("n", "keys", (F.col("places") == F.col("keys")).alias("whole"), (F.col("partitions") == 10).alias("dealt"))


#: Stands for no line number while runs are folded.
NO_LINE = 2**31


@query("partial_key_route", "SELECT l_orderkey, count(*) AS n, CAST(min(l_linenumber) AS INTEGER) AS first_line FROM lineitem GROUP BY 1")
def partial_key_route(spark, sf):
    """Dealt by the order alone and sorted by order and line: a forward scan finds each order whole, its first line first."""
    li = tables.load_table(spark, sf, "lineitem", "l_orderkey", "l_linenumber")

    def fold(batch, starts):
        import numpy as np
        import pyarrow as pa

        line = batch.column(1).cast(pa.int64()).fill_null(NO_LINE).to_numpy()
        return rows(batch.column(0).take(pa.array(starts)), np.diff(starts, append=batch.num_rows), np.minimum.reduceat(line, starts))

    def rows(keys, n, first):
        import numpy as np
        import pyarrow as pa

        first = np.asarray(first, np.int64)
        return pa.RecordBatch.from_arrays([keys, pa.array(n, pa.int64()), pa.array(np.where(first == NO_LINE, 0, first), mask=first == NO_LINE).cast(pa.int32())], names=["l_orderkey", "n", "first_line"])

    def merge(a, b):
        first = [x for r in (a, b) if (x := r.column(2)[0].as_py()) is not None]
        return rows(a.column(0), [a.column(1)[0].as_py() + b.column(1)[0].as_py()], [min(first, default=NO_LINE)])

    li = li.select(F.col("l_orderkey").cast("long").alias("l_orderkey"), F.col("l_linenumber").cast("int").alias("l_linenumber"))
    return keyed.ordered_runs(li, ["l_orderkey"], ["l_linenumber"], fold, merge, "l_orderkey long, n long, first_line int", 8)


@query("secondary_sort", "SELECT user_id, event_id, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS at FROM events")
def secondary_sort(spark, sf):
    """Events of a user numbered in time order by a forward scan."""
    ev = tables.load_table(spark, sf, "events", "user_id", "ts", "event_id")

    def number(state, pdf):
        start = state or 0
        return start + len(pdf), pdf.assign(at=range(start + 1, start + len(pdf) + 1))[["user_id", "event_id", "at"]]

    return keyed.ordered_scan(ev, ["user_id"], ["ts", "event_id"], number, "user_id long, event_id long, at long", 8)


IMC = "SELECT l_suppkey AS key, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem GROUP BY 1"
for _name, _cap in (("imc_sum", None), ("imc_bounded", 7)):
    query(_name, IMC)(lambda spark, sf, c=_cap: local_combine.combined_sum(tables.load_table(spark, sf, "lineitem", "l_suppkey", "l_linenumber"), "l_suppkey", "l_linenumber", c))


@query("map_only", "SELECT vec_id AS frame_no, CAST(max(x) AS BIGINT) AS brightest FROM (SELECT vec_id, unnest(embedding) AS e, CAST(floor((CAST(e AS DOUBLE) + 1) * 127.5) AS BIGINT) AS x FROM embeddings) GROUP BY 1")
def map_only(spark, sf):
    """A function of one image at a time: no exchange."""
    return features.map_images(tables.gray_frames(spark, sf).select("frame_no", "pixels"), lambda pdf: pdf[["frame_no"]].assign(brightest=pdf["pixels"].map(max)), "frame_no long, brightest long")


ORACLES["map_only"] = f"{with_sql('px')} SELECT frame_no, max(v) AS brightest FROM px GROUP BY 1"

SWEEP = ((0, 2, 1, 50), (1, 5, 2, 50), (2, 5, 2, 100), (3, 3, 1, 100))


def _fg(p: str = "5", q: str = "2") -> str:
    return f"({q} * {q}) * (c * v - s) * (c * v - s) > ({p} * {p}) * (c * ss - s * s)"


def _mask_sql(source: str, block: str, p: str = "5", q: str = "2", extra: str = "", table: str = "px") -> str:
    """Common table expressions up to m: rows of the source with c, s, ss of their block, and fg."""
    w = f"OVER (PARTITION BY video_id, {block}, pos{extra})"
    return f"{with_sql(source)}, b AS (SELECT *, count(v) {w} AS c, CAST(sum(v) {w} AS BIGINT) AS s, CAST(sum(v * v) {w} AS BIGINT) AS ss FROM {table}), m AS (SELECT *, {_fg(p, q)} AS fg FROM b)"


@query("param_sweep", f"""{with_sql('px')}, p AS (SELECT * FROM (VALUES {', '.join(f'({i}, {a}, {b}, {c})' for i, a, b, c in SWEEP)}) AS t(param_id, p, q, block)),
  j AS (SELECT * FROM px, p), b AS (SELECT *, count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM j WINDOW w AS (PARTITION BY param_id, frame_no // block, pos))
  SELECT CAST(param_id AS BIGINT) AS param_id, count(*) FILTER (WHERE {_fg('p', 'q')}) AS n_fg FROM b GROUP BY 1""")
def param_sweep(spark, sf):
    """Thresholds and block lengths as a column of one job."""
    px = tables.gray_pixels(spark, sf)

    def run(df):
        w = Window.partitionBy("param_id", "video_id", F.floor(F.col("frame_no") / F.col("block")), "pos")
        v, c, s, ss = F.col("v"), F.count("v").over(w), F.sum("v").over(w), F.sum(F.col("v") * F.col("v")).over(w)
        d = c * v - s
        return df.withColumn("fg", F.col("q") * F.col("q") * d * d > F.col("p") * F.col("p") * (c * ss - s * s)).groupBy("param_id").agg(F.count_if("fg").alias("n_fg"))

    return sweep.parameter_sweep(px, [{"p": p, "q": q, "block": b} for _, p, q, b in SWEEP], run)


@query("param_sweep_jobs", ORACLES["param_sweep"])
def param_sweep_jobs(spark, sf):
    """The same as jobs side by side."""
    params = [{"p": p, "q": q, "block": b} for _, p, q, b in SWEEP]
    return sweep.parameter_sweep(tables.gray_pixels(spark, sf), params, lambda df, x: bg.block_mask(df, x["block"], (x["p"], x["q"])).agg(F.count_if("fg").alias("n_fg")), "jobs").select("param_id", "n_fg")


@query("external_pipe", "SELECT n_name AS line FROM nation")
def external_pipe(spark, sf):
    """Lines through a command."""
    return keyed.external(tables.load_table(spark, sf, "nation", "n_name"), "cat")


# ---- scaling --------------------------------------------------------------------------------------------------

MINMAX = """WITH l AS (SELECT vec_id, dim, CAST(embedding[dim + 1] AS DOUBLE) AS val FROM (SELECT vec_id, embedding, CAST(unnest(range(64)) AS INTEGER) AS dim FROM embeddings)),
  e AS (SELECT *, min(val) OVER (PARTITION BY dim) AS low, max(val) OVER (PARTITION BY dim) AS high FROM l) SELECT vec_id, dim, (val - low) / (high - low) AS val FROM e"""
for _name, _s in (("minmax_window", "window"), ("minmax_broadcast", "broadcast"), ("minmax_flagged", "flagged_sort"), ("minmax_udtf", "udtf"), ("two_phase_window", "window"), ("two_phase_agg_join", "agg_join"), ("two_phase_two_jobs", "two_jobs"), ("two_phase_flagged", "flagged_sort"), ("two_phase_buffer", "buffer")):
    query(_name, MINMAX)(lambda spark, sf, s=_s: normalize.minmax(tables.load_table(spark, sf, "embeddings", "vec_id", "embedding"), "vec_id", "embedding", s))


@query("minmax_constant_dim", "SELECT CAST(n_nationkey AS BIGINT) AS vec_id, CAST(0 AS INTEGER) AS dim, CAST(n_nationkey AS DOUBLE) / 24 AS val FROM nation UNION ALL SELECT n_nationkey, 1, 0.0 FROM nation")
def minmax_constant_dim(spark, sf):
    """The second dimension is constant and becomes zero."""
    n = tables.load_table(spark, sf, "nation", "n_nationkey").select("n_nationkey", F.array(F.col("n_nationkey").cast("double"), F.lit(1.0)).alias("v"))
    return normalize.minmax(n, "n_nationkey", "v", zero_range="zero")


@query("scaling_example", "SELECT * FROM (VALUES (CAST(0 AS BIGINT), CAST(0 AS INTEGER), CAST(1 AS DOUBLE)), (1, 0, 0), (2, 0, CAST(1 AS DOUBLE) / 9), (3, 0, CAST(3 AS DOUBLE) / 9), (0, 1, 1), (1, 1, CAST(1 AS DOUBLE) / 6), (2, 1, 0), (3, 1, 1)) AS t(vec_id, dim, val)")
def scaling_example(spark, sf):
    return normalize.worked_example(spark)


# ---- background -----------------------------------------------------------------------------------------------

MASK = "SELECT frame_no, CAST(pos AS INTEGER) AS pos, fg FROM m"


def _mask(df: DataFrame) -> DataFrame:
    return df.select("frame_no", F.col("pos").cast("int").alias("pos"), "fg")


for _name, _s in (("bg_window", "window"), ("bg_agg_join", "agg_join"), ("bg_two_jobs", "two_jobs"), ("bg_flagged", "flagged_sort"), ("bg_buffer", "buffer")):
    query(_name, f"{_mask_sql('px', 'frame_no // 50')} {MASK}")(lambda spark, sf, s=_s: _mask(bg.block_mask(tables.gray_pixels(spark, sf), 50, strategy=s)))


@query("bg_tiled", ORACLES["bg_window"])
def bg_tiled(spark, sf):
    """Arrays of pixels in tiles of 16."""
    return _mask(bg.tile_pixels(bg.tile_mask(tables.gray_frames(spark, sf), 50, 16)))


@query("bg_whole", f"{_mask_sql('px', 'CAST(0 AS BIGINT)')} {MASK}")
def bg_whole(spark, sf):
    return _mask(bg.block_mask(tables.gray_pixels(spark, sf), None))


@query("bg_moments", f"{with_sql('px')} SELECT frame_no // 50 AS block, pos, count(v) AS c, CAST(sum(v) AS BIGINT) AS s, CAST(sum(v * v) AS BIGINT) AS ss FROM px GROUP BY 1, 2")
def bg_moments(spark, sf):
    return bg.moments(bg.in_blocks(tables.gray_pixels(spark, sf), 50)).select("block", "pos", "c", "s", "ss")


@query("bg_moments_float", "SELECT event_type AS pos, count(value) AS c, round(avg(value), 6) AS mean, round(var_pop(value), 4) AS variance FROM events GROUP BY 1")
def bg_moments_float(spark, sf):
    ev = tables.load_table(spark, sf, "events", "event_type", "value").select(F.lit(0).alias("video_id"), F.lit(0).alias("block"), F.col("event_type").alias("pos"), F.col("value").alias("v"))
    return bg.float_moments(ev).select("pos", "c", F.round("mean", 6).alias("mean"), F.round("variance", 4).alias("variance"))


@query("bg_z_sweep", " UNION ALL ".join(f"SELECT CAST({p} AS INTEGER) AS p, CAST({q} AS INTEGER) AS q, (SELECT count(*) FROM ({_mask_sql('px', 'frame_no // 50', str(p), str(q))} SELECT fg FROM m) WHERE fg) AS n_fg" for p, q in ((2, 1), (5, 2), (3, 1))))
def bg_z_sweep(spark, sf):
    px = tables.gray_pixels(spark, sf)
    parts = [bg.block_mask(px, 50, z).agg(F.count_if("fg").alias("n_fg")).select(F.lit(z[0]).alias("p"), F.lit(z[1]).alias("q"), "n_fg") for z in ((2, 1), (5, 2), (3, 1))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


BLOCKS = (7, 8, 25, 50, 100, 250)


@query("bg_block_sweep", f"""{with_sql('px')}, p AS (SELECT unnest([{', '.join(map(str, BLOCKS))}]) AS block), j AS (SELECT * FROM px, p),
  b AS (SELECT *, count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM j WINDOW w AS (PARTITION BY block, frame_no // block, pos))
  SELECT CAST(block AS INTEGER) AS block_length, count(DISTINCT frame_no // block) AS blocks, count(*) FILTER (WHERE {_fg()}) AS n_fg FROM b GROUP BY 1""")
def bg_block_sweep(spark, sf):
    """Longer blocks: fewer concurrent jobs and a model that follows less."""
    px = tables.gray_pixels(spark, sf).withColumn("block_length", F.explode(F.array(*map(F.lit, BLOCKS)))).withColumn("block", F.floor(F.col("frame_no") / F.col("block_length")))
    w = Window.partitionBy("block_length", "video_id", "block", "pos")
    v = F.col("v")
    fg = bg.is_foreground(v, F.count(v).over(w), F.sum(v).over(w), F.sum(v * v).over(w))
    return px.withColumn("fg", fg).groupBy("block_length").agg(F.count_distinct("block").alias("blocks"), F.count_if("fg").alias("n_fg"))


@query("bg_small_block", f"SELECT CAST(0 AS BIGINT) AS n_fg_7, (SELECT count(*) FROM ({_mask_sql('px', 'frame_no // 8')} SELECT fg FROM m) WHERE fg) AS n_fg_8")
def bg_small_block(spark, sf):
    """A block of 7 frames can't hold foreground at 2.5 standard deviations."""
    px = tables.gray_pixels(spark, sf)
    count = lambda b: bg.block_mask(px, b).agg(F.count_if("fg").alias(f"n_fg_{b}"))
    return count(7).join(F.broadcast(count(8)))


def _overlap_sql(vote: str) -> str:
    group = {"centre": "first(fg ORDER BY off, j)", "any": "bool_or(fg)", "majority": "count(*) FILTER (WHERE fg) * 2 > count(*)"}[vote]
    return f"""{with_sql('px')}, js AS (SELECT range AS j FROM range((SELECT max(frame_no) // 25 + 1 FROM px))),
      x AS (SELECT px.*, j, abs(2 * frame_no - (50 * j + 49)) AS off FROM px, js WHERE frame_no >= j * 25 AND frame_no < j * 25 + 50),
      b AS (SELECT *, count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM x WINDOW w AS (PARTITION BY j, pos)),
      m AS (SELECT *, {_fg()} AS fg FROM b) SELECT frame_no, pos, {group} AS fg FROM m GROUP BY 1, 2"""


for _vote in ("centre", "any", "majority"):
    query("bg_overlap" if _vote == "centre" else f"bg_overlap_{_vote}", _overlap_sql(_vote))(lambda spark, sf, v=_vote: _mask(bg.overlap_mask(tables.gray_pixels(spark, sf), 50, 25, vote=v)))


@query("bg_moving", f"""{with_sql('px')}, b AS (SELECT *, count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM px
  WINDOW w AS (PARTITION BY pos ORDER BY frame_no ROWS BETWEEN 25 PRECEDING AND 24 FOLLOWING)) SELECT frame_no, pos, {_fg()} AS fg FROM b""")
def bg_moving(spark, sf):
    return _mask(bg.moving_mask(tables.gray_pixels(spark, sf), 25, 24))


@query("bg_online", f"""WITH RECURSIVE {with_sql('px')[5:]}, f AS (
    SELECT frame_no, pos, CAST(v AS DOUBLE) AS mean, 100.0::DOUBLE * 0.9375 AS var, false AS fg FROM px WHERE frame_no = 0
    UNION ALL SELECT px.frame_no, px.pos, f.mean * 0.9375 + px.v * 0.0625, f.var * 0.9375 + (px.v - f.mean) * (px.v - f.mean) * 0.0625, (px.v - f.mean) * (px.v - f.mean) > 6.25 * f.var
    FROM f JOIN px ON px.pos = f.pos AND px.frame_no = f.frame_no + 1) SELECT frame_no, pos, fg FROM f""")
def bg_online(spark, sf):
    """The frame-serial baseline at a rate of 1/16."""
    return _mask(bg.online_mask(tables.gray_pixels(spark, sf), 0.0625))


@query("bg_frame_stats", f"{_mask_sql('px', 'frame_no // 50')} SELECT frame_no, count(*) FILTER (WHERE fg) AS n_fg, count(*) AS n_px, min(pos // 8) FILTER (WHERE fg) AS min_y, max(pos // 8) FILTER (WHERE fg) AS max_y, min(pos % 8) FILTER (WHERE fg) AS min_x, max(pos % 8) FILTER (WHERE fg) AS max_x FROM m GROUP BY 1")
def bg_frame_stats(spark, sf):
    """Foreground of each frame and the box around it: the flagship."""
    out = bg.frame_stats(bg.block_mask(tables.gray_pixels(spark, sf), 50), 8)
    return out.select("frame_no", "n_fg", "n_px", "min_y", "max_y", "min_x", "max_x")


ORACLES["bg_frame_stats"] = ORACLES["bg_frame_stats"].replace("min(pos // 8) FILTER (WHERE fg)", "CAST(min(pos // 8) FILTER (WHERE fg) AS BIGINT)").replace("max(pos // 8) FILTER (WHERE fg)", "CAST(max(pos // 8) FILTER (WHERE fg) AS BIGINT)").replace("min(pos % 8) FILTER (WHERE fg)", "CAST(min(pos % 8) FILTER (WHERE fg) AS BIGINT)").replace("max(pos % 8) FILTER (WHERE fg)", "CAST(max(pos % 8) FILTER (WHERE fg) AS BIGINT)")


@query("bg_weeks", f"{_mask_sql('cells', 'frame_no // 13', table='cells')} SELECT frame_no, pos, fg FROM m")
def bg_weeks(spark, sf):
    """Sparse frames: weeks of suppliers, blocks of 13 weeks."""
    return bg.block_mask(tables.supplier_weeks(spark, sf), 13).select("frame_no", "pos", "fg")


@query("bg_partial_blocks", f"""{with_sql('clip')}, px AS (SELECT c.video_id, c.frame_no, pos, CAST(floor((CAST(e.embedding[pos + 1] AS DOUBLE) + 1) * 127.5) AS BIGINT) AS v FROM clip c JOIN (SELECT vec_id, embedding, unnest(range(64)) AS pos FROM embeddings) e ON c.vec_id = e.vec_id),
  b AS (SELECT *, count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM px WINDOW w AS (PARTITION BY video_id, frame_no // 20, pos))
  SELECT video_id, frame_no // 20 AS block, count(DISTINCT frame_no) AS frames, count(*) FILTER (WHERE {_fg()}) AS n_fg FROM b GROUP BY 1, 2""")
def bg_partial_blocks(spark, sf):
    """Clips of unequal length end in short blocks."""
    m = bg.block_mask(tables.pixel_rows(tables.clip_frames(spark, sf)), 20)
    return m.groupBy("video_id", "block").agg(F.count_distinct("frame_no").alias("frames"), F.count_if("fg").alias("n_fg"))


@query("bg_timed_blocks", """WITH e AS (SELECT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS block, event_type, CAST(round(value * 100) AS BIGINT) AS v FROM events), b AS (SELECT *, count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM e WINDOW w AS (PARTITION BY block // 24, event_type))
  SELECT block // 24 AS day, event_type, count(*) AS n, count(*) FILTER (WHERE 4 * (c * v - s) * (c * v - s) > 25 * (c * ss - s * s)) AS n_fg FROM b GROUP BY 1, 2""")
def bg_timed_blocks(spark, sf):
    """Blocks by time: a day of events, a pixel for each type, values in cents, whose products outgrow 64 bits where a day has some ten thousand events of a type."""
    ev = tables.load_table(spark, sf, "events", "ts", "event_type", "value")
    day = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 86400)
    rows = ev.select(F.lit(0).cast("long").alias("video_id"), day.alias("block"), F.col("event_type").alias("pos"), F.round(F.col("value") * 100).cast("long").alias("v"))
    w = Window.partitionBy("block", "pos")
    v = F.col("v")
    fg = bg.is_foreground(v, F.count(v).over(w), F.sum(v).over(w), F.sum(v * v).over(w), wide=True)
    return rows.withColumn("fg", fg).groupBy(F.col("block").alias("day"), F.col("pos").alias("event_type")).agg(F.count(F.lit(1)).alias("n"), F.count_if("fg").alias("n_fg"))


PLANTED = "(frame_no % 50 = 7 AND pos % 16 = 3)"


@query("bg_planted", f"""{with_sql('px')}, pl AS (SELECT video_id, frame_no, pos, v + CASE WHEN {PLANTED} THEN 200 ELSE 0 END AS v, {PLANTED} AS truth FROM px),
  b AS (SELECT *, count(v) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM pl WINDOW w AS (PARTITION BY frame_no // 50, pos)), m AS (SELECT *, {_fg()} AS fg FROM b)
  SELECT count(*) FILTER (WHERE fg AND truth) AS tp, count(*) FILTER (WHERE fg AND NOT truth) AS fp, count(*) FILTER (WHERE NOT fg AND truth) AS fn FROM m""")
def bg_planted(spark, sf):
    """Foreground put in at known places: found, found elsewhere, missed."""
    truth = F.expr("frame_no % 50 = 7 and pos % 16 = 3")
    px = tables.gray_pixels(spark, sf).withColumn("v", F.col("v") + F.when(truth, 200).otherwise(0))
    m = bg.block_mask(px, 50).withColumn("truth", truth)
    return m.agg(F.count_if(F.expr("fg and truth")).alias("tp"), F.count_if(F.expr("fg and not truth")).alias("fp"), F.count_if(F.expr("not fg and truth")).alias("fn"))


@query("mask_agreement", f"""WITH a AS ({ORACLES['bg_online']}), b AS ({ORACLES['bg_window']}) SELECT count(*) AS n, count(*) FILTER (WHERE a.fg = b.fg) AS same, count(*) FILTER (WHERE a.fg AND b.fg) AS both_fg FROM a JOIN b ON a.frame_no = b.frame_no AND a.pos = b.pos""")
def mask_agreement(spark, sf):
    """Blocks against the frame-serial baseline."""
    px = tables.gray_pixels(spark, sf)
    a, b = bg.online_mask(px, 0.0625).select("frame_no", "pos", F.col("fg").alias("x")), bg.block_mask(px, 50).select("frame_no", "pos", F.col("fg").alias("y"))
    return a.join(b, ["frame_no", "pos"]).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.expr("x = y")).alias("same"), F.count_if(F.expr("x and y")).alias("both_fg"))


# ---- k-means --------------------------------------------------------------------------------------------------

K = 10
CENTRES = f"ce AS (SELECT CAST(frame_no AS INTEGER) AS cluster_id, pos, CAST(v AS DOUBLE) AS v FROM px WHERE frame_no < {K})"
ASSIGN = "a AS (SELECT frame_no AS point_id, cluster_id, d FROM (SELECT px.frame_no, ce.cluster_id, sum((px.v - ce.v) * (px.v - ce.v)) AS d, row_number() OVER (PARTITION BY px.frame_no ORDER BY sum((px.v - ce.v) * (px.v - ce.v)), ce.cluster_id) AS r FROM px JOIN ce ON px.pos = ce.pos GROUP BY 1, 2) WHERE r = 1)"
STEP = f"{with_sql('px')}, {CENTRES}, {ASSIGN} SELECT a.cluster_id, CAST(px.pos AS INTEGER) AS dim, count(*) AS n, round(sum(px.v) / count(*), 6) AS val FROM a JOIN px ON a.point_id = px.frame_no GROUP BY 1, 2"


def _points(spark, sf):
    return tables.gray_frames(spark, sf).select(F.col("frame_no").alias("point_id"), F.col("pixels").alias("point"))


def _centres(spark, sf):
    return kmeans.first_centres(_points(spark, sf), K)


def _step_rows(step: DataFrame) -> DataFrame:
    return step.select("cluster_id", "n", F.posexplode("center").alias("dim", "v")).select("cluster_id", "dim", "n", F.round("v", 6).alias("val"))


ASSIGN_SQL = f"{with_sql('px')}, {CENTRES}, {ASSIGN} SELECT point_id, cluster_id, CAST(d AS DOUBLE) AS distance FROM a"
query("kmeans_assign", ASSIGN_SQL)(lambda spark, sf: kmeans.assign(_points(spark, sf), _centres(spark, sf)))
query("kmeans_assign_sql", ASSIGN_SQL)(lambda spark, sf: kmeans.assign_sql(_points(spark, sf), _centres(spark, sf)))
query("kmeans_assign_sharded", ASSIGN_SQL)(lambda spark, sf: kmeans.assign_sharded(_points(spark, sf), _centres(spark, sf), 4))
for _name, _c in (("kmeans_step_none", "none"), ("kmeans_step_partial", "partial"), ("kmeans_step_imc", "in_task")):
    query(_name, STEP)(lambda spark, sf, c=_c: _step_rows(kmeans.step(_points(spark, sf), _centres(spark, sf), c)))
query("kmeans_sharded", STEP)(lambda spark, sf: _step_rows(kmeans.step_sharded(_points(spark, sf), _centres(spark, sf), 4)))
query("kmeans_inertia", f"{with_sql('px')}, {CENTRES}, {ASSIGN} SELECT CAST(sum(d) AS DOUBLE) AS inertia, count(*) AS n FROM a")(lambda spark, sf: kmeans.inertia(_points(spark, sf), _centres(spark, sf)))


@query("kmeans_empty", f"{STEP} UNION ALL SELECT CAST({K} AS INTEGER), CAST(unnest(range(64)) AS INTEGER), CAST(0 AS BIGINT), CAST(10000 AS DOUBLE)")
def kmeans_empty(spark, sf):
    """A centre that no point is near keeps its place."""
    far = spark.createDataFrame([(K, [10000.0] * 64)], "cluster_id int, center array<double>")
    return _step_rows(kmeans.step(_points(spark, sf), _centres(spark, sf).unionByName(far)))


def _fit_sql(steps: int) -> str:
    sql = f"{with_sql('px')}, {CENTRES.replace('ce AS', 'c0 AS')}"
    for i in range(steps):
        a = ASSIGN.replace("a AS (", f"a{i} AS (", 1).replace("JOIN ce", f"JOIN c{i} ce")
        sql += f", {a}, n{i} AS (SELECT a.cluster_id, px.pos, CAST(sum(px.v) AS DOUBLE) / count(*) AS v FROM a{i} a JOIN px ON a.point_id = px.frame_no GROUP BY 1, 2), c{i + 1} AS (SELECT o.cluster_id, o.pos, coalesce(n.v, o.v) AS v FROM c{i} o LEFT JOIN n{i} n ON o.cluster_id = n.cluster_id AND o.pos = n.pos)"
    return f"{sql} SELECT cluster_id, CAST(pos AS INTEGER) AS dim, round(v, 6) AS val FROM c{steps}"


@query("kmeans_fit_3", _fit_sql(3))
def kmeans_fit_3(spark, sf):
    """Three steps of the driver's loop."""
    centres, _ = kmeans.fit(kmeans.cached(_points(spark, sf)), _centres(spark, sf), 3)
    return kmeans.centre_rows(centres).select("cluster_id", "dim", F.round("val", 6).alias("val"))


@query("kmeans_segment", f"""{with_sql('px')}, ce AS (SELECT * FROM (VALUES (0, 1.5, 1.5, 120.0), (1, 5.5, 5.5, 120.0), (2, 3.5, 3.5, 140.0), (3, 3.5, 3.5, 100.0)) AS t(cluster_id, cy, cx, cv)),
  d AS (SELECT frame_no, pos, cluster_id, (pos // 8 - cy) * (pos // 8 - cy) + (pos % 8 - cx) * (pos % 8 - cx) + (v - cv) * (v - cv) AS d FROM px, ce),
  a AS (SELECT *, row_number() OVER (PARTITION BY frame_no, pos ORDER BY d, cluster_id) AS r FROM d) SELECT frame_no, CAST(cluster_id AS INTEGER) AS cluster_id, count(*) AS n FROM a WHERE r = 1 GROUP BY 1, 2""")
def kmeans_segment(spark, sf):
    """Frames segmented by place and value."""
    c = spark.createDataFrame([(0, [1.5, 1.5, 120.0]), (1, [5.5, 5.5, 120.0]), (2, [3.5, 3.5, 140.0]), (3, [3.5, 3.5, 100.0])], "cluster_id int, center array<double>")
    return kmeans.segment(tables.gray_frames(spark, sf), c, 8).groupBy("frame_no", "cluster_id").agg(F.count(F.lit(1)).alias("n"))


@query("combine_ratio", f"{with_sql('px')}, {CENTRES}, {ASSIGN} SELECT count(*) AS points, count(DISTINCT cluster_id) AS clusters, true AS bounded FROM a")
def combine_ratio(spark, sf):
    """Points, clusters that got some, and whether a task sends a row for each cluster at most: K M rows instead of N."""
    points, centres = _points(spark, sf), _centres(spark, sf)
    parts = kmeans.partials(points, centres).withColumn("task", F.spark_partition_id())
    out = parts.agg(F.sum("n").alias("points"), F.count_distinct("cluster_id").alias("clusters"), F.count(F.lit(1)).alias("combined"), F.count_distinct("task").alias("tasks"))
    return out.select("points", "clusters", (F.col("combined") <= K * F.col("tasks")).alias("bounded"))


query("kmeans_assign_pruned", ASSIGN_SQL)(lambda spark, sf: kmeans.assign_pruned(_points(spark, sf), _centres(spark, sf)).drop("compared"))


@query("kmeans_library", "SELECT count(*) AS n, true AS near FROM embeddings")
def kmeans_library(spark, sf):
    """The library's k-means against this one after as many steps: neither cost is over a tenth above the other."""
    points, start = kmeans.cached(_points(spark, sf)), _centres(spark, sf)
    centres, _ = kmeans.fit(points, start, 10)
    other = kmeans.library_cost(points, start, max_iter=10)
    own = kmeans.inertia(points, centres)
    return own.select("n", ((F.col("inertia") <= 1.1 * other) & (F.lit(other) <= 1.1 * F.col("inertia"))).alias("near"))


# ---- bags of features -----------------------------------------------------------------------------------------

CODEBOOK = f"cb AS (SELECT CAST(frame_no AS INTEGER) AS cluster_id, pos AS i, v FROM px WHERE frame_no < {K} AND pos < 8)"
FEATS = "ft AS (SELECT frame_no AS image_id, pos // 8 AS feature_no, pos % 8 AS i, v FROM px)"
NEAR = "nr AS (SELECT image_id, feature_no, cluster_id FROM (SELECT ft.image_id, ft.feature_no, cb.cluster_id, row_number() OVER (PARTITION BY ft.image_id, ft.feature_no ORDER BY sum((ft.v - cb.v) * (ft.v - cb.v)), cb.cluster_id) AS r FROM ft JOIN cb ON ft.i = cb.i GROUP BY 1, 2, 3) WHERE r = 1)"
BOF = f"{with_sql('px')}, {CODEBOOK}, {FEATS}, {NEAR}, hg AS (SELECT image_id, cluster_id, count(*) AS n FROM nr GROUP BY 1, 2)"


def _codebook(spark, sf):
    """The first row of each of the first frames."""
    rows = bof.local_features(tables.gray_frames(spark, sf)).where(f"feature_no = 0 and image_id < {K}")
    return written(rows.select(F.col("image_id").cast("int").alias("cluster_id"), F.transform("feature", lambda x: x.cast("double")).alias("center")))


def _feats(spark, sf, **how):
    return bof.local_features(tables.gray_frames(spark, sf), **how)


query("bof_exploded", f"{BOF} SELECT * FROM hg")(lambda spark, sf: bof.histograms(_feats(spark, sf), _codebook(spark, sf)))
query("bof_packed", f"{BOF} SELECT * FROM hg")(lambda spark, sf: bof.histograms(_feats(spark, sf, layout="packed"), _codebook(spark, sf), "packed"))
query("bof_features_random", f"{with_sql('px')} SELECT frame_no AS image_id, CAST(pos // 8 AS INTEGER) AS feature_no, CAST(sum(v) AS BIGINT) AS total FROM px WHERE (frame_no * 31 + (pos // 8) * 17) % 10 < 5 GROUP BY 1, 2")(lambda spark, sf: _feats(spark, sf, select="random").select("image_id", "feature_no", F.aggregate("feature", F.lit(0).cast("long"), lambda a, b: a + b).alias("total")))
query("bof_features_detector", f"{with_sql('px')}, {FEATS}, g AS (SELECT a.image_id, a.feature_no, CAST(sum((b.v - a.v) * (b.v - a.v)) AS BIGINT) AS e FROM ft a JOIN ft b ON a.image_id = b.image_id AND a.feature_no = b.feature_no AND b.i = a.i + 1 GROUP BY 1, 2), r AS (SELECT *, row_number() OVER (PARTITION BY image_id ORDER BY e DESC, feature_no) AS r FROM g) SELECT image_id, CAST(feature_no AS INTEGER) AS feature_no, e AS energy FROM r WHERE r <= 3")(lambda spark, sf: _feats(spark, sf, select="detector", n=3).select("image_id", "feature_no", bof.energy().alias("energy")))
query("bof_layouts", f"{with_sql('px')}, {FEATS} SELECT image_id, CAST(feature_no AS INTEGER) AS feature_no, CAST(sum(v) AS BIGINT) AS total FROM ft GROUP BY 1, 2")(lambda spark, sf: bof.unpack(_feats(spark, sf, layout="packed")).select("image_id", "feature_no", F.aggregate("feature", F.lit(0).cast("long"), lambda a, b: a + b).alias("total")))


@query("bof_zero_fill", f"{BOF} SELECT im.image_id, cb.cluster_id, coalesce(hg.n, 0) AS n FROM (SELECT DISTINCT frame_no AS image_id FROM px) im CROSS JOIN (SELECT DISTINCT cluster_id FROM cb) cb LEFT JOIN hg ON hg.image_id = im.image_id AND hg.cluster_id = cb.cluster_id")
def bof_zero_fill(spark, sf):
    cb = _codebook(spark, sf)
    images = tables.gray_frames(spark, sf).select(F.col("frame_no").alias("image_id"))
    return bof.fill_zero(bof.histograms(_feats(spark, sf), cb), images, cb)


@query("bof_normalised", f"{BOF} SELECT image_id, cluster_id, round(n / sum(n) OVER (PARTITION BY image_id), 6) AS share FROM hg")
def bof_normalised(spark, sf):
    return bof.normalised(bof.histograms(_feats(spark, sf), _codebook(spark, sf))).select("image_id", "cluster_id", F.round("share", 6).alias("share"))


TFIDF = f"{BOF}, df AS (SELECT cluster_id, count(*) AS df FROM hg GROUP BY 1), tf AS (SELECT hg.image_id, hg.cluster_id, n * ln((SELECT CAST(count(*) AS DOUBLE) FROM embeddings) / df) AS w FROM hg JOIN df ON hg.cluster_id = df.cluster_id)"


def _tfidf(spark, sf):
    return bof.tf_idf(bof.histograms(_feats(spark, sf), _codebook(spark, sf)), tables.load_table(spark, sf, "embeddings", "vec_id").count())


query("bof_tfidf", f"{TFIDF} SELECT image_id, cluster_id, round(w, 6) AS w FROM tf")(lambda spark, sf: _tfidf(spark, sf).select("image_id", "cluster_id", F.round("w", 6).alias("w")))


@query("bof_topk", f"""{TFIDF}, nm AS (SELECT image_id, sqrt(sum(w * w)) AS norm FROM tf GROUP BY 1), un AS (SELECT tf.image_id, cluster_id, w / norm AS w FROM tf JOIN nm ON tf.image_id = nm.image_id WHERE norm > 0),
  dt AS (SELECT a.image_id, b.image_id AS other_id, round(sum(a.w * b.w), 6) AS cosine FROM un a JOIN un b ON a.cluster_id = b.cluster_id WHERE a.image_id % 20 = 0 AND a.image_id <> b.image_id GROUP BY 1, 2)
  SELECT image_id, CAST(r AS INTEGER) AS rank, other_id, cosine FROM (SELECT *, row_number() OVER (PARTITION BY image_id ORDER BY cosine DESC, other_id) AS r FROM dt) WHERE r <= 3""")
def bof_topk(spark, sf):
    w = written(_tfidf(spark, sf))
    return bof.similar(w, w.where("image_id % 20 = 0"), 3)


def _bof_fit_sql(steps: int) -> str:
    """Features, the codebook after so many steps from the first K features, and histograms over it."""
    near = lambda c: f"SELECT image_id, feature_no, cluster_id FROM (SELECT ft.image_id, ft.feature_no, c.cluster_id, row_number() OVER (PARTITION BY ft.image_id, ft.feature_no ORDER BY sum((ft.v - c.v) * (ft.v - c.v)), c.cluster_id) AS r FROM ft JOIN {c} c ON ft.i = c.i GROUP BY 1, 2, 3) WHERE r = 1"
    sql = f"{with_sql('px')}, {FEATS}, c0 AS (SELECT CAST(dense_rank() OVER (ORDER BY image_id, feature_no) - 1 AS INTEGER) AS cluster_id, i, CAST(v AS DOUBLE) AS v FROM ft QUALIFY dense_rank() OVER (ORDER BY image_id, feature_no) <= {K})"
    for j in range(steps):
        sql += f", n{j} AS ({near(f'c{j}')}), m{j} AS (SELECT cluster_id, i, CAST(sum(v) AS DOUBLE) / count(*) AS v FROM n{j} JOIN ft USING (image_id, feature_no) GROUP BY 1, 2), c{j + 1} AS (SELECT o.cluster_id, o.i, coalesce(m.v, o.v) AS v FROM c{j} o LEFT JOIN m{j} m ON o.cluster_id = m.cluster_id AND o.i = m.i)"
    return f"{sql}, last AS ({near(f'c{steps}')}) SELECT image_id, cluster_id, count(*) AS n FROM last GROUP BY 1, 2"


@query("bof_chosen", f"{BOF} SELECT * FROM hg")
def bof_chosen(spark, sf):
    """Histograms by the way that the images' features and the codebook ask for."""
    cb = _codebook(spark, sf)
    how = bof.choose_strategy(8, K, 8)
    return bof.histograms(_feats(spark, sf, layout=how), cb, how)


@query("bof_pipeline", _bof_fit_sql(3))
def bof_pipeline(spark, sf):
    """Features, codebook and histograms in one go."""
    return bof.pipeline(tables.gray_frames(spark, sf), K)


# ---- classifiers ----------------------------------------------------------------------------------------------

MODELS10 = "mo AS (SELECT CAST(unnest(range(10)) AS INTEGER) AS model_id)"
SAMPLES = f"{MODELS10}, sm AS (SELECT model_id, vec_id AS image_id, CASE WHEN model_id = label THEN 1 ELSE -1 END AS polarity FROM embeddings, mo)"


def _samples(spark, sf, weight=False):
    e = tables.load_table(spark, sf, "embeddings", "vec_id", "embedding", "label").select("vec_id", "label", tables.quantise(F.col("embedding")).alias("pixels"), F.array(*map(F.lit, range(10))).alias("models"), (1 + F.col("vec_id") % 3).alias("weight"))
    return classify.training_samples(e, "vec_id", "pixels", "label", "models", "weight" if weight else None)


query("polarity_samples", f"WITH {SAMPLES} SELECT model_id, CAST(polarity AS INTEGER) AS polarity, count(*) AS n, CAST(sum(image_id) AS BIGINT) AS ids FROM sm GROUP BY 1, 2")(lambda spark, sf: _samples(spark, sf).groupBy("model_id", "polarity").agg(F.count(F.lit(1)).alias("n"), F.sum("image_id").alias("ids")))


def _gap_sql(weight: str) -> str:
    m = lambda p: f"sum(v * {weight}) FILTER (WHERE polarity = {p}) / CAST(sum({weight}) FILTER (WHERE polarity = {p}) AS DOUBLE)"
    return f"{with_sql('px')}, {SAMPLES} SELECT model_id, CAST(pos AS INTEGER) AS dim, round({m(1)} - {m(-1)}, 6) AS w FROM sm JOIN px ON sm.image_id = px.frame_no GROUP BY 1, 2"


query("train_centroid_gap", _gap_sql("1"))(lambda spark, sf: classify.centroid_gap(_samples(spark, sf)).select("model_id", "dim", F.round("w", 6).alias("w")))
query("train_weighted", _gap_sql("(1 + image_id % 3)"))(lambda spark, sf: classify.centroid_gap(_samples(spark, sf, True)).select("model_id", "dim", F.round("w", 6).alias("w")))
query("neg_sampling", f"WITH {SAMPLES} SELECT model_id, CAST(polarity AS INTEGER) AS polarity, count(*) AS n FROM sm WHERE polarity = 1 OR (image_id * 31 + model_id * 17) % 10 < 3 GROUP BY 1, 2")(lambda spark, sf: classify.sampled_negatives(_samples(spark, sf), 3, 10).groupBy("model_id", "polarity").agg(F.count(F.lit(1)).alias("n")))
TRAINED = f"WITH {SAMPLES} SELECT model_id, count(*) FILTER (WHERE polarity = 1) AS n_pos, count(*) FILTER (WHERE polarity = -1) AS n_neg, true AS holds FROM sm GROUP BY 1"


def _trained(spark, sf, models: DataFrame, holds) -> DataFrame:
    """Models with what their training samples say of them: holds is told from the scores of samples under their own model."""
    samples = _samples(spark, sf).select("model_id", "feature", "polarity")
    dot = F.aggregate(F.zip_with("feature", "weights", lambda a, b: a * b), F.lit(0.0), lambda x, y: x + y) + F.col("bias")
    scored = samples.join(F.broadcast(models), "model_id").withColumn("score", dot)
    return scored.groupBy("model_id", "n_pos", "n_neg").agg(holds.alias("holds"))


@query("train_hinge_sgd", TRAINED)
def train_hinge_sgd(spark, sf):
    """Positives score above negatives on average."""
    mean = lambda p: F.avg(F.when(F.col("polarity") == p, F.col("score")))
    return _trained(spark, sf, written(classify.train(_samples(spark, sf), "hinge_sgd")), mean(1) > mean(-1))


@query("train_ridge", TRAINED)
def train_ridge(spark, sf):
    """The normal equation of the bias: errors add up to the bias, as the penalty is 1."""
    rest = F.sum(F.col("polarity") - F.col("score")) - F.max("bias")
    return _trained(spark, sf, written(classify.train(_samples(spark, sf), "ridge")), F.abs(rest) < 1e-6 * F.count(F.lit(1)))


@query("train_library_svc", "SELECT count(*) AS n, count(*) FILTER (WHERE label = 0) AS n_pos, true AS fits FROM embeddings")
def train_library_svc(spark, sf):
    """The library's linear SVM for class 0: right as often as always saying no, or more."""
    samples = _samples(spark, sf).where("model_id = 0")
    model = classify.mllib_svc(samples, 0)
    weights, bias = F.array(*map(F.lit, model.coefficients.toArray().tolist())), F.lit(float(model.intercept))
    dot = F.aggregate(F.zip_with("feature", weights, lambda a, b: a * b), F.lit(0.0), lambda x, y: x + y) + bias
    out = samples.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("polarity") == 1).alias("n_pos"), F.count_if((dot > 0) == (F.col("polarity") == 1)).alias("right"))
    return out.select("n", "n_pos", (F.col("right") >= 0.99 * F.greatest(F.col("n_pos"), F.col("n") - F.col("n_pos"))).alias("fits"))


SCORES = f"""{with_sql('px')}, {SAMPLES}, gp AS (SELECT model_id, pos, avg(v) FILTER (WHERE polarity = 1) - avg(v) FILTER (WHERE polarity = -1) AS w, (avg(v) FILTER (WHERE polarity = 1) + avg(v) FILTER (WHERE polarity = -1)) / 2 AS mid FROM sm JOIN px ON sm.image_id = px.frame_no GROUP BY 1, 2),
  bi AS (SELECT model_id, -sum(w * mid) AS bias FROM gp GROUP BY 1), sc AS (SELECT px.frame_no AS image_id, gp.model_id, round(sum(px.v * gp.w) + any_value(bias), 4) AS score FROM px JOIN gp ON px.pos = gp.pos JOIN bi ON bi.model_id = gp.model_id GROUP BY 1, 2),
  tp AS (SELECT image_id, model_id AS predicted FROM (SELECT *, row_number() OVER (PARTITION BY image_id ORDER BY score DESC, model_id) AS r FROM sc) WHERE r = 1)"""


def _top1(spark, sf):
    models = written(classify.centroid_models(_samples(spark, sf)))
    images = tables.gray_frames(spark, sf).select("frame_no", "pixels")
    return classify.top1(classify.score(images, models, "frame_no", "pixels", 4))


query("score_top1", f"{SCORES} SELECT image_id, predicted FROM tp")(_top1)
CONFUSION = f"{SCORES}, cf AS (SELECT label AS actual, predicted, count(*) AS n FROM tp JOIN embeddings ON image_id = vec_id GROUP BY 1, 2)"


def _confusion(spark, sf):
    return classify.confusion(_top1(spark, sf), tables.load_table(spark, sf, "embeddings", "vec_id", "label"), "vec_id", "label")


query("confusion", f"{CONFUSION} SELECT * FROM cf")(_confusion)
query("precision_recall", f"""{CONFUSION}, p AS (SELECT predicted AS model_id, sum(CASE WHEN actual = predicted THEN n ELSE 0 END) / sum(n) AS precision FROM cf GROUP BY 1), r AS (SELECT actual AS model_id, sum(CASE WHEN actual = predicted THEN n ELSE 0 END) / sum(n) AS recall FROM cf GROUP BY 1)
  SELECT coalesce(p.model_id, r.model_id) AS model_id, round(precision, 6) AS precision, round(recall, 6) AS recall FROM p FULL JOIN r ON p.model_id = r.model_id""")(lambda spark, sf: classify.measures(_confusion(spark, sf)).select("model_id", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall")))

HOG = f"""{with_sql('px')}, g AS (SELECT frame_no, pos // 8 AS y, pos % 8 AS x, coalesce(lead(v) OVER wx, v) - coalesce(lag(v) OVER wx, v) AS gx, coalesce(lead(v) OVER wy, v) - coalesce(lag(v) OVER wy, v) AS gy FROM px WINDOW wx AS (PARTITION BY frame_no, pos // 8 ORDER BY pos % 8), wy AS (PARTITION BY frame_no, pos % 8 ORDER BY pos // 8)),
  a AS (SELECT *, atan2(CAST(gy AS DOUBLE), CAST(gx AS DOUBLE)) / 3.141592653589793 AS ang FROM g WHERE gx <> 0 OR gy <> 0), t AS (SELECT *, round(CASE WHEN ang < 0 THEN ang + 1 ELSE ang END, 9) AS turn FROM a)
  SELECT frame_no, CAST(y // 4 AS INTEGER) AS cell_y, CAST(x // 4 AS INTEGER) AS cell_x, CAST(floor(turn * 9) AS INTEGER) % 9 AS bin, round(sum(sqrt(CAST(gx * gx + gy * gy AS DOUBLE))), 6) AS weight FROM t GROUP BY 1, 2, 3, 4"""
query("hog_cells", HOG)(lambda spark, sf: features.hog_cells(tables.gray_pixels(spark, sf), 8).select("frame_no", "cell_y", "cell_x", "bin", "weight"))


@query("hog_descriptor", f"SELECT * FROM ({HOG}) WHERE weight > 0")
def hog_descriptor(spark, sf):
    """The whole descriptor of each frame, taken apart by cell and bin."""
    return _cells(features.hog(tables.gray_frames(spark, sf), norm=False))


def _cells(described: DataFrame) -> DataFrame:
    each = described.select("frame_no", F.posexplode("feature").alias("at", "weight"))
    cell = F.floor(F.col("at") / 9)
    return each.select("frame_no", F.floor(cell / 2).cast("int").alias("cell_y"), (cell % 2).cast("int").alias("cell_x"), (F.col("at") % 9).cast("int").alias("bin"), F.round("weight", 6).alias("weight")).where("weight > 0")


@query("sql_px_hog", f"SELECT frame_no, CAST(36 AS INTEGER) AS dims, count(*) AS filled, true AS unit FROM ({HOG}) WHERE weight > 0 GROUP BY 1")
def sql_px_hog(spark, sf):
    """The descriptor as a function of SQL: its cells that hold something, and its length, which is 1."""
    from pixelmill.functions import sqlfuncs

    sqlfuncs.register(spark)
    out = spark.sql("SELECT frame_no, px_hog(pixels, height, width) AS f FROM {t}", t=tables.gray_frames(spark, sf))
    return out.select("frame_no", F.size("f").alias("dims"), F.size(F.filter("f", lambda x: x > 0)).cast("long").alias("filled"), (F.abs(F.aggregate("f", F.lit(0.0), lambda a, x: a + x * x) - 1) < 1e-9).alias("unit"))


@query("sql_block_mask", f"{_mask_sql('px', 'frame_no // 50')} SELECT frame_no, CAST(pos AS INTEGER) AS pos, fg FROM m")
def sql_block_mask(spark, sf):
    """The block mask as a table function of SQL."""
    from pixelmill.functions import sqlfuncs

    sqlfuncs.register(spark)
    rows = bg.in_blocks(tables.gray_pixels(spark, sf), 50)
    return spark.sql("SELECT frame_no, pos, fg FROM block_mask(TABLE({t}) PARTITION BY (video_id, block, pos), 5, 2)", t=rows)


query("knn_topk", f"{with_sql('px')}, d AS (SELECT a.frame_no AS query_id, b.frame_no AS id, CAST(sum((a.v - b.v) * (a.v - b.v)) AS BIGINT) AS distance FROM px a JOIN px b ON a.pos = b.pos WHERE a.frame_no % 50 = 0 AND a.frame_no <> b.frame_no GROUP BY 1, 2) SELECT query_id, CAST(r AS INTEGER) AS rank, id, distance FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY distance, id) AS r FROM d) WHERE r <= 5")(lambda spark, sf: classify.knn(_points(spark, sf), _points(spark, sf).where("point_id % 50 = 0"), 5, "point_id", "point"))

# ---- sliding windows ------------------------------------------------------------------------------------------

query("window_grid", "SELECT y, x FROM (SELECT unnest(range(0, 29, 2)) AS y), (SELECT unnest(range(0, 35, 2)) AS x)")(lambda spark, sf: windows.grid(spark, 32, 40, 4, 6, 2))
query("image_windows", "SELECT vec_id AS image_id, y, x FROM embeddings, (SELECT unnest(range(0, 6)) AS y), (SELECT unnest(range(0, 5)) AS x)")(lambda spark, sf: windows.image_grid(tables.gray_frames(spark, sf).select(F.col("frame_no").alias("image_id"), "height", "width"), 3, 4))


def _rasters(spark, sf) -> DataFrame:
    """Each frame a raster of its own: image_id, y, x, v."""
    return tables.gray_pixels(spark, sf).select(F.col("frame_no").alias("image_id"), F.floor(F.col("pos") / 8).alias("y"), (F.col("pos") % 8).cast("long").alias("x"), "v")


IMAGES = f"{with_sql('px')}, im AS (SELECT frame_no AS image_id, CAST(pos // 8 AS BIGINT) AS y, CAST(pos % 8 AS BIGINT) AS x, v FROM px)"
for _name, _fn in (("image_scores", windows.box_scores), ("image_scores_sat", windows.box_scores_table), ("image_scores_tiled", lambda r, h, w, by: windows.box_scores_tiled(r, h, w, 4, by))):
    query(_name, f"{IMAGES} SELECT a.image_id, a.y, a.x, CAST(sum(b.v) AS BIGINT) AS confidence FROM im a JOIN im b ON a.image_id = b.image_id AND b.y BETWEEN a.y AND a.y + 2 AND b.x BETWEEN a.x AND a.x + 3 GROUP BY 1, 2, 3")(lambda spark, sf, f=_fn: f(_rasters(spark, sf), 3, 4, by=("image_id",)))
IMAGE_NMS = f"{IMAGES}, k AS (SELECT * FROM im WHERE v > 130) SELECT image_id, y, x, v AS confidence FROM k a WHERE NOT EXISTS (SELECT 1 FROM k b WHERE b.image_id = a.image_id AND abs(b.y - a.y) <= 1 AND abs(b.x - a.x) <= 1 AND (b.y <> a.y OR b.x <> a.x) AND b.v >= a.v)"
for _s in ("emit", "join", "separable"):
    query(f"image_nms_{_s}", IMAGE_NMS)(lambda spark, sf, s=_s: windows.suppress(_rasters(spark, sf).withColumnRenamed("v", "confidence"), 3, 130, "strict", s, ("image_id",)))
query("image_tiles", f"{IMAGES} SELECT image_id, y // 3 AS tile_y, x // 4 AS tile_x, (y // 3) * 3 AS off_y, (x // 4) * 4 AS off_x, count(*) AS n, CAST(sum(v) AS BIGINT) AS total FROM im GROUP BY 1, 2, 3")(lambda spark, sf: windows.disjoint_tiles(_rasters(spark, sf), 3, 4, ("image_id",)))
query("image_pyramid", f"{IMAGES}, s AS (SELECT unnest([2, 4]) AS scale) SELECT image_id, scale, y // scale AS y, x // scale AS x, CAST(sum(v) AS BIGINT) AS v FROM im, s GROUP BY 1, 2, 3, 4")(lambda spark, sf: windows.pyramid(_rasters(spark, sf), [2, 4], ("image_id",)))
query("tiles_disjoint", f"{with_sql('raster')} SELECT y // 4 AS tile_y, x // 6 AS tile_x, (y // 4) * 4 AS off_y, (x // 6) * 6 AS off_x, count(*) AS n, CAST(sum(v) AS BIGINT) AS total FROM raster GROUP BY 1, 2")(lambda spark, sf: windows.disjoint_tiles(tables.supplier_months(spark, sf), 4, 6))
query("tiles_halo", f"""{with_sql('raster')}, ty AS (SELECT DISTINCT y // 8 AS t FROM raster), tx AS (SELECT DISTINCT x // 8 AS t FROM raster), n AS (SELECT range AS t FROM range(0, 200))
  SELECT a.t AS tile_y, b.t AS tile_x, count(*) AS n, CAST(sum(v) AS BIGINT) AS total FROM raster, n a, n b WHERE y >= a.t * 8 AND y < a.t * 8 + 8 + 3 AND x >= b.t * 8 AND x < b.t * 8 + 8 + 5 GROUP BY 1, 2""")(lambda spark, sf: windows.tiles(tables.supplier_months(spark, sf), 8, 4, 6).groupBy("tile_y", "tile_x").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("total")))
BOX = f"{with_sql('raster')}, ys AS (SELECT DISTINCT y FROM raster), xs AS (SELECT unnest(range((SELECT min(x) FROM raster), (SELECT max(x) + 1 FROM raster))) AS x) SELECT ys.y, xs.x, CAST(coalesce(sum(r.v), 0) AS BIGINT) AS confidence FROM ys CROSS JOIN xs LEFT JOIN raster r ON r.y BETWEEN ys.y AND ys.y + 3 AND r.x BETWEEN xs.x AND xs.x + 5 GROUP BY 1, 2"
query("window_scores", BOX)(lambda spark, sf: windows.box_scores(tables.supplier_months(spark, sf), 4, 6))
query("window_scores_sat", BOX)(lambda spark, sf: windows.box_scores_table(tables.supplier_months(spark, sf), 4, 6))
query("window_scores_tiled", f"SELECT * FROM ({BOX}) WHERE y >= 1")(lambda spark, sf: windows.box_scores_tiled(tables.supplier_months(spark, sf), 4, 6, 8).join(tables.supplier_months(spark, sf).select("y").distinct(), "y", "left_semi").where("x >= (0) and y >= 1").join(F.broadcast(tables.supplier_months(spark, sf).agg(F.max("x").alias("mx"))), F.col("x") <= F.col("mx")).select("y", "x", "confidence"))


def _nms_sql(better: str) -> str:
    return f"{with_sql('raster')}, k AS (SELECT y, x, v AS c FROM raster WHERE v > 300) SELECT y, x, c AS confidence FROM k a WHERE NOT EXISTS (SELECT 1 FROM k b WHERE abs(a.y - b.y) <= 1 AND abs(a.x - b.x) <= 1 AND NOT (a.y = b.y AND a.x = b.x) AND ({better}))"


NMS = {"strict": _nms_sql("b.c >= a.c"), "keep": _nms_sql("b.c > a.c"), "first": _nms_sql("b.c > a.c OR (b.c = a.c AND (b.y < a.y OR (b.y = a.y AND b.x < a.x)))")}


def _nms(spark, sf, ties, strategy):
    return windows.suppress(tables.supplier_months(spark, sf).select("y", "x", F.col("v").alias("confidence")), 3, 300, ties, strategy)


for _ties in NMS:
    for _strategy, _prefix in (("emit", "nms_emit" if _ties == "strict" else f"nms_ties_{_ties}"), ("join", "nms_antijoin" if _ties == "strict" else f"nms_antijoin_{_ties}"), ("separable", "nms_separable" if _ties == "strict" else f"nms_separable_{_ties}")):
        query(_prefix, NMS[_ties])(lambda spark, sf, t=_ties, s=_strategy: _nms(spark, sf, t, s))
query("nms_ties_strict", NMS["strict"])(lambda spark, sf: _nms(spark, sf, "strict", "emit"))
query("nms_overlap_tiles", NMS["strict"])(lambda spark, sf: windows.suppress((lambda c: c.unionByName(c.where("y % 4 = 0")))(tables.supplier_months(spark, sf).select("y", "x", F.col("v").alias("confidence"))), 3, 300))
QUAD = (1.0, 0.25, 3.0, -0.25, 1.0, 5.0, 0.0, 0.0, 1.0)
query("quads_affine", "SELECT y, x, CAST(c AS INTEGER) AS corner, round(-0.25 * (x + dx) + (y + dy) + 5, 6) AS qy, round((x + dx) + 0.25 * (y + dy) + 3, 6) AS qx FROM (SELECT unnest(range(0, 29, 2)) AS y), (SELECT unnest(range(0, 35, 2)) AS x), (VALUES (0, 0.0, 0.0), (1, 0.0, 6.0), (2, 4.0, 6.0), (3, 4.0, 0.0)) AS t(c, dy, dx)")(lambda spark, sf: windows.quads(windows.grid(spark, 32, 40, 4, 6, 2), 4, 6, list(QUAD)))
ORACLES["quads_affine"] = ORACLES["quads_affine"].replace("round(-0.25", "round(CAST(-0.25").replace("+ 5, 6)", "+ 5 AS DOUBLE), 6)").replace("round((x", "round(CAST((x").replace("+ 3, 6)", "+ 3 AS DOUBLE), 6)")
query("window_pyramid", f"{with_sql('raster')} SELECT CAST(scale AS INTEGER) AS scale, y // scale AS y, x // scale AS x, CAST(sum(v) AS BIGINT) AS v FROM raster, (SELECT unnest([1, 2, 4]) AS scale) GROUP BY 1, 2, 3")(lambda spark, sf: windows.pyramid(tables.supplier_months(spark, sf), [1, 2, 4]))
query("tile_redundancy", f"{with_sql('raster')}, n AS (SELECT range AS t FROM range(0, 600)), p AS (SELECT unnest([4, 8, 16]) AS p), j AS (SELECT p, a.t AS ty, b.t AS tx FROM raster, p, n a, n b WHERE a.t BETWEEN greatest(0, (y - 3) // p) AND y // p AND b.t BETWEEN greatest(0, (x - 5) // p) AND x // p AND y >= a.t * p AND y < a.t * p + p + 3 AND x >= b.t * p AND x < b.t * p + p + 5) SELECT CAST(p AS INTEGER) AS per_tile, count(DISTINCT ty * 1000 + tx) AS tiles, count(*) AS stored, (SELECT count(*) FROM raster) AS source FROM j GROUP BY 1")(lambda spark, sf: windows.redundancy(tables.supplier_months(spark, sf), [4, 8, 16], 4, 6))
query("text_windows", "WITH w AS (SELECT doc_id, list_filter(string_split_regex(lower(text), '[^a-z]+'), lambda x: x <> '') AS w FROM documents), s AS (SELECT doc_id, w, unnest(range(0, len(w) - 19, 10)) AS start FROM w WHERE len(w) >= 20) SELECT doc_id, CAST(start AS INTEGER) AS start, CAST(length(array_to_string(w[start + 1:start + 20], '')) AS INTEGER) AS n_chars FROM s")(lambda spark, sf: windows.text_windows(tables.load_table(spark, sf, "documents", "doc_id", "text"), 20, 10))

# ---- homographies ---------------------------------------------------------------------------------------------
# A pose of frame f: a quarter turn f mod 4 times, then a whole-numbered shift; so all maps are whole numbers.

POSE = "po AS (SELECT vec_id AS v, label, [1, 0, -1, 0][vec_id % 4 + 1] AS c, [0, 1, 0, -1][vec_id % 4 + 1] AS s, (37 * vec_id) % 101 - 50 AS tx, (53 * vec_id) % 97 - 48 AS ty FROM embeddings)"
#: H from a to b of two poses, as columns h00, h01, h02, h10, h11, h12.
H_AB = "b.c * a.c + b.s * a.s AS h00, b.c * a.s - b.s * a.c AS h01, b.tx - ((b.c * a.c + b.s * a.s) * a.tx + (b.c * a.s - b.s * a.c) * a.ty) AS h02, b.s * a.c - b.c * a.s AS h10, b.s * a.s + b.c * a.c AS h11, b.ty - ((b.s * a.c - b.c * a.s) * a.tx + (b.s * a.s + b.c * a.c) * a.ty) AS h12"
H6 = ["h00", "h01", "h02", "h10", "h11", "h12"]


def _poses(spark, sf):
    e = tables.load_table(spark, sf, "embeddings", "vec_id", "label")
    t = F.col("vec_id") % 4
    c, s = F.element_at(F.array(*map(F.lit, (1.0, 0.0, -1.0, 0.0))), (t + 1).cast("int")), F.element_at(F.array(*map(F.lit, (0.0, 1.0, 0.0, -1.0))), (t + 1).cast("int"))
    tx, ty = ((37 * F.col("vec_id")) % 101 - 50).cast("double"), ((53 * F.col("vec_id")) % 97 - 48).cast("double")
    return e.select(F.col("vec_id").alias("vertex"), "label", *hg.aliased([c, -s, tx, s, c, ty, F.lit(0.0), F.lit(0.0), F.lit(1.0)]))


def _ranks(spark, sf):
    e = tables.load_table(spark, sf, "embeddings", "vec_id", "label")
    return e.select("vec_id", F.col("label").cast("long").alias("video_id"), (F.row_number().over(Window.partitionBy("label").orderBy("vec_id")) - 1).cast("long").alias("frame_no"))


def _named(pairs: DataFrame, ranks: DataFrame) -> DataFrame:
    """Pairs of frames of a clip as pairs of vertices."""
    one = lambda n, v: ranks.select("video_id", F.col("frame_no").alias(n), F.col("vec_id").alias(v))
    return pairs.join(one("a", "va"), ["video_id", "a"]).join(one("b", "vb"), ["video_id", "b"]).select(F.col("va").alias("a"), F.col("vb").alias("b"))


def _chain(spark, sf):
    r = _ranks(spark, sf)
    return hg.pose_links(_poses(spark, sf), _named(hg.temporal_graph(r, 1), r))


def _broken(spark, sf):
    """Links to the next three frames, of which some have failed."""
    r = _ranks(spark, sf)
    return hg.pose_links(_poses(spark, sf), _named(hg.temporal_graph(r, 3), r).where("(31 * a + 17 * b) % 10 >= 5"))


def _h6(df: DataFrame) -> DataFrame:
    return df.select("src", "dst", *(F.round(h).cast("long").alias(h) for h in H6))


CLOSURE = f"WITH {POSE} SELECT a.v AS src, b.v AS dst, {H_AB} FROM po a JOIN po b ON a.label = b.label"
RANK = "rk AS (SELECT vec_id, label, row_number() OVER (PARTITION BY label ORDER BY vec_id) AS r FROM embeddings)"
query("h_closure", CLOSURE)(lambda spark, sf: _h6(hg.all_pairs(_chain(spark, sf))))
query("h_closure_sharp", CLOSURE)(lambda spark, sf: _h6(hg.close(_chain(spark, sf), frontier="sharp")[0]))
query("h_closure_hops", f"WITH {RANK} SELECT a.vec_id AS src, b.vec_id AS dst, CAST(abs(a.r - b.r) AS INTEGER) AS hops FROM rk a JOIN rk b ON a.label = b.label")(lambda spark, sf: hg.all_pairs(_chain(spark, sf), matrices=False))
query("h_error", f"WITH {RANK} SELECT a.vec_id AS src, b.vec_id AS dst, CAST(abs(a.r - b.r) AS DOUBLE) * 0.5 AS error FROM rk a JOIN rk b ON a.label = b.label")(lambda spark, sf: (lambda links: hg.link_errors(links, hg.all_pairs(links, matrices=False), 0.5))(_chain(spark, sf)))
query("h_self_edges", f"WITH {POSE} SELECT v AS src, v AS dst, CAST(0 AS INTEGER) AS hops FROM po")(lambda spark, sf: hg.seed(_chain(spark, sf)).where("src = dst").select("src", "dst", "hops"))
query("h_inverse", f"WITH {POSE}, {RANK} SELECT b.v AS src, a.v AS dst, {H_AB.replace('a.', 'q.').replace('b.', 'a.').replace('q.', 'b.')} FROM po a JOIN rk ra ON ra.vec_id = a.v JOIN rk rb ON rb.label = ra.label AND rb.r = ra.r + 1 JOIN po b ON b.v = rb.vec_id")(lambda spark, sf: _h6(hg.seed(_chain(spark, sf), self_links=False).join(_chain(spark, sf).select(F.col("dst").alias("src"), F.col("src").alias("dst")), ["src", "dst"], "left_semi")))
query("h_apply", f"WITH {POSE} SELECT v AS vertex, CAST(c * 3 - s * 2 + tx AS BIGINT) AS x, CAST(s * 3 + c * 2 + ty AS BIGINT) AS y FROM po")(lambda spark, sf: (lambda p: _poses(spark, sf).select("vertex", p[0].cast("long").alias("x"), p[1].cast("long").alias("y")))(hg.apply_point(hg.entries(), F.lit(3.0), F.lit(2.0))))
query("h_normalise", f"WITH {POSE} SELECT v AS vertex, CAST(c AS DOUBLE) AS h00, CAST(tx AS DOUBLE) AS h02 FROM po")(lambda spark, sf: (lambda m: _poses(spark, sf).select("vertex", m[0].alias("h00"), m[2].alias("h02")))(hg.normalise([c * 4 for c in hg.entries()])))
query("h_graph_temporal", f"WITH {RANK} SELECT CAST(a.label AS BIGINT) AS video_id, count(*) AS links FROM rk a JOIN rk b ON a.label = b.label AND b.r - a.r BETWEEN 1 AND 3 GROUP BY 1")(lambda spark, sf: hg.temporal_graph(_ranks(spark, sf), 3).groupBy("video_id").agg(F.count(F.lit(1)).alias("links")))
query("h_graph_random", f"WITH {RANK} SELECT CAST(a.label AS BIGINT) AS video_id, count(*) AS links FROM rk a JOIN rk b ON a.label = b.label AND a.r < b.r WHERE ((a.r - 1) * 7919 + (b.r - 1) * 104729) % 10 < 2 GROUP BY 1")(lambda spark, sf: hg.random_graph(_ranks(spark, sf), 2, 10).groupBy("video_id").agg(F.count(F.lit(1)).alias("links")))
query("h_graph_dense", f"WITH {RANK} SELECT CAST(label AS BIGINT) AS video_id, CAST(count(*) * (count(*) - 1) // 2 AS BIGINT) AS links FROM rk GROUP BY 1")(lambda spark, sf: hg.dense_graph(_ranks(spark, sf)).groupBy("video_id").agg(F.count(F.lit(1)).alias("links")))
BROKEN = f"WITH RECURSIVE {RANK}, lk AS (SELECT a.vec_id AS a, b.vec_id AS b FROM rk a JOIN rk b ON a.label = b.label AND b.r - a.r BETWEEN 1 AND 3 WHERE (31 * a.vec_id + 17 * b.vec_id) % 10 >= 5), bo AS (SELECT a, b FROM lk UNION ALL SELECT b, a FROM lk)"
query("h_components", f"{BROKEN}, re AS (SELECT DISTINCT a AS v, a AS o FROM bo UNION SELECT bo.b, re.o FROM re JOIN bo ON re.v = bo.a) SELECT v AS vertex, min(o) AS component FROM re GROUP BY 1")(lambda spark, sf: hg.components(_broken(spark, sf)))
query("h_closure_broken", f"{BROKEN}, re AS (SELECT DISTINCT a AS v, a AS o FROM bo UNION SELECT bo.b, re.o FROM re JOIN bo ON re.v = bo.a), {POSE} SELECT re.o AS src, re.v AS dst, {H_AB} FROM re JOIN po a ON a.v = re.o JOIN po b ON b.v = re.v")(lambda spark, sf: _h6(hg.close(_broken(spark, sf))[0]))


@query("h_to_reference", f"WITH {POSE}, {RANK}, t AS (SELECT label, min(vec_id) AS ref FROM embeddings GROUP BY 1) SELECT a.v AS src, b.v AS dst, CAST((ra.r - 1 + 7) // 8 AS INTEGER) AS hops, {H_AB} FROM po a JOIN rk ra ON ra.vec_id = a.v JOIN t ON t.label = a.label JOIN po b ON b.v = t.ref")
def h_to_reference(spark, sf):
    """Every frame to the first of its clip."""
    targets = tables.load_table(spark, sf, "embeddings", "vec_id", "label").groupBy("label").agg(F.min("vec_id").alias("vertex")).select("vertex")
    r = _ranks(spark, sf)
    links = hg.pose_links(_poses(spark, sf), _named(hg.temporal_graph(r, 8), r))
    out = hg.to_target(links, targets)
    return out.select("src", "dst", "hops", *(F.round(h).cast("long").alias(h) for h in H6))


ROUNDS = f"""WITH {RANK}, n AS (SELECT CAST(max(r) - 1 AS BIGINT) AS longest FROM rk), h AS (SELECT abs(a.r - b.r) AS hops FROM rk a JOIN rk b ON a.label = b.label AND a.vec_id <> b.vec_id), rd AS (SELECT unnest(range(1, 20)) AS round)
  SELECT round, count(h.hops) AS new_pairs FROM rd LEFT JOIN h ON h.hops > power(2, round - 1) AND h.hops <= power(2, round) WHERE power(2, round - 1) < (SELECT longest FROM n) * 2 GROUP BY 1"""


@query("h_closure_rounds", ROUNDS)
def h_closure_rounds(spark, sf):
    """The ledger: after round r all pairs up to 2^r links apart are there, and one more round sees the end."""
    return spark.createDataFrame([(x["round"], x["new_pairs"]) for x in hg.ledger(_chain(spark, sf))], "round long, new_pairs long")




@query("h_frontiers", f"SELECT frontier, round, new_pairs FROM ({ROUNDS}), (SELECT unnest(['sharp', 'all']) AS frontier)")
def h_frontiers(spark, sf):
    """Both frontiers add the same pairs in each round; they differ in the candidates they look at."""
    ledgers = [(f, x["round"], x["new_pairs"]) for f in ("sharp", "all") for x in hg.ledger(_chain(spark, sf), frontier=f)]
    return spark.createDataFrame(ledgers, "frontier string, round long, new_pairs long")


query("h_adjacency_udtf", f"WITH {RANK} SELECT a.vec_id AS src, b.vec_id AS dst, CAST(2 AS INTEGER) AS hops FROM rk a JOIN rk b ON a.label = b.label AND abs(a.r - b.r) = 2")(lambda spark, sf: hg.adjacency_round(hg.adjacency_lists(hg.seed(_chain(spark, sf)))))

# ---- registration ---------------------------------------------------------------------------------------------

SHIFTED = "sh AS (SELECT f.frame_no, CAST(((pos // 8 + f.frame_no % 3) % 8) * 8 + (pos % 8 + f.frame_no % 5) % 8 AS INTEGER) AS pos, v FROM px, (SELECT DISTINCT frame_no FROM px) f WHERE px.frame_no = 0)"


def _shifts_of(frames: DataFrame) -> DataFrame:
    """ref shifted cyclically by (f mod 3, f mod 5) for frame f."""
    i = lambda p: (F.pmod(F.floor(p / 8) - F.col("frame_no") % 3, F.lit(8)) * 8 + F.pmod(p % 8 - F.col("frame_no") % 5, F.lit(8)) + 1).cast("int")
    return frames.select("video_id", "frame_no", F.transform(F.sequence(F.lit(0), F.lit(63)), lambda p: F.element_at("ref", i(p))).alias("pixels"))


def _shifted(spark, sf):
    frames = tables.gray_frames(spark, sf)
    ref = frames.where("frame_no = 0").select(F.col("pixels").alias("ref"))
    return _shifts_of(frames.select("video_id", "frame_no").join(F.broadcast(ref)))


query("reg_shift_ssd", "SELECT vec_id AS frame_no, CAST(vec_id % 3 AS INTEGER) AS dy, CAST(vec_id % 5 AS INTEGER) AS dx, CAST(0 AS BIGINT) AS residual FROM embeddings")(lambda spark, sf: register.to_reference(_shifted(spark, sf), 0, 8).select("frame_no", "dy", "dx", "residual"))
query("reg_shift_phase", ORACLES["reg_shift_ssd"])(lambda spark, sf: register.to_reference(_shifted(spark, sf), 0, 8, kind="phase").select("frame_no", "dy", "dx", "residual"))
query("reg_reference", f"{with_sql('px')} SELECT e.vec_id AS frame_no, pos, v FROM embeddings e, px WHERE px.frame_no = 0")(lambda spark, sf: register.to_reference(_shifted(spark, sf), 0, 8).select("frame_no", F.posexplode("pixels").alias("pos", "v")))


@query("reg_failures", f"""{with_sql('px')}, o AS (SELECT frame_no, dy, dx, sum((r.v - x.v) * (r.v - x.v)) AS d FROM (SELECT range AS dy FROM range(8)), (SELECT range AS dx FROM range(8)), (SELECT pos, v FROM px WHERE frame_no = 0) r, px x WHERE x.frame_no > 0 AND x.pos = ((r.pos // 8 + dy) % 8) * 8 + (r.pos % 8 + dx) % 8 GROUP BY 1, 2, 3)
  SELECT frame_no, CAST(min(d) AS BIGINT) AS residual, min(d) <= 64 AS ok FROM o GROUP BY 1""")
def reg_failures(spark, sf):
    """Other frames can't be registered to the first."""
    return register.to_reference(tables.gray_frames(spark, sf), 0, 8, limit=1.0).where("frame_no > 0").select("frame_no", "residual", "ok")


query("warp_nearest", f"{with_sql('px')}, t AS (SELECT DISTINCT frame_no, pos FROM px) SELECT t.frame_no, t.pos, s.v FROM t LEFT JOIN px s ON s.frame_no = t.frame_no AND t.pos % 8 - 2 BETWEEN 0 AND 7 AND t.pos // 8 + 1 BETWEEN 0 AND 7 AND s.pos = (t.pos // 8 + 1) * 8 + t.pos % 8 - 2")(lambda spark, sf: register.warp_nearest(tables.gray_pixels(spark, sf), 8, 8, [1, 0, 2, 0, 1, -1, 0, 0, 1]).select("frame_no", "pos", "v"))


@query("reg_clips", f"WITH {SQL['clip']} SELECT video_id, frame_no, CAST(frame_no % 3 AS INTEGER) AS dy, CAST(frame_no % 5 AS INTEGER) AS dx, CAST(0 AS BIGINT) AS residual FROM clip")
def reg_clips(spark, sf):
    """Many clips at once, each registered to its own first frame."""
    frames = tables.clip_frames(spark, sf)
    first = frames.where("frame_no = 0").select("video_id", F.col("pixels").alias("ref"))
    return register.to_reference(_shifts_of(frames.select("video_id", "frame_no").join(first, "video_id")), 0, 8).select("video_id", "frame_no", "dy", "dx", "residual")


@query("reg_points", f"WITH {POSE}, {RANK}, lk AS (SELECT a.vec_id AS a, b.vec_id AS b FROM rk a JOIN rk b ON a.label = b.label AND b.r = a.r + 1) SELECT a.v AS src, b.v AS dst, CAST(12 AS BIGINT) AS n, CAST(9 AS BIGINT) AS inliers, {H_AB} FROM lk JOIN po a ON a.v = lk.a JOIN po b ON b.v = lk.b")
def reg_points(spark, sf):
    """Neighbouring frames registered by point correspondences, of which a quarter are wrong."""
    grid = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(11).cast("long"))).alias("i")
    points = _chain(spark, sf).select("*", grid).withColumns({"xs": (F.col("i") % 4 * 7 + F.col("i")).cast("double"), "ys": (F.floor(F.col("i") / 4) * 11 + F.col("i") % 3).cast("double")})
    x, y = hg.apply_point(hg.entries(), F.col("xs"), F.col("ys"))
    off = F.when(F.col("i") % 4 == 3, 40.0 + 13 * F.col("i")).otherwise(0.0)
    found = register.pair_homographies(points.select("src", "dst", "xs", "ys", (x + off).alias("xd"), (y - 2 * off).alias("yd")))
    return found.select("src", "dst", "n", "inliers", *(F.round(h).cast("long").alias(h) for h in H6))


@query("mosaic_mean", f"{with_sql('px')}, {POSE}, t AS (SELECT label, min(vec_id) AS ref FROM embeddings GROUP BY 1), l AS (SELECT a.v AS src, b.v AS dst, {H_AB} FROM po a JOIN t ON t.label = a.label JOIN po b ON b.v = t.ref) SELECT dst, CAST(h10 * (pos % 8) + h11 * (pos // 8) + h12 AS BIGINT) AS cy, CAST(h00 * (pos % 8) + h01 * (pos // 8) + h02 AS BIGINT) AS cx, count(*) AS n, round(CAST(sum(px.v) AS DOUBLE) / count(*), 6) AS v FROM px JOIN l ON l.src = px.frame_no GROUP BY 1, 2, 3")
def mosaic_mean(spark, sf):
    """Each clip on the canvas of its first frame."""
    poses = _poses(spark, sf)
    refs = poses.groupBy("label").agg(F.min("vertex").alias("b"))
    links = hg.pose_links(poses, poses.select("label", F.col("vertex").alias("a")).join(refs, "label").select("a", "b"))
    return register.mosaic(tables.gray_pixels(spark, sf).select(F.col("frame_no").alias("vertex"), "pos", "v"), links, 8)


@query("bg_after_reg", "SELECT vec_id AS frame_no, CAST(0 AS BIGINT) AS n_fg FROM embeddings")
def bg_after_reg(spark, sf):
    """A jittering view of one scene: once registered, nothing is foreground."""
    still = register.to_reference(_shifted(spark, sf), 0, 8)
    return bg.frame_stats(bg.block_mask(tables.pixel_rows(still), 50)).select("frame_no", "n_fg")


# ---- storage and measures -------------------------------------------------------------------------------------

STORED = f"{with_sql('px')} SELECT frame_no, pos, v FROM px"


def _scratch(spark, name: str) -> str:
    import uuid

    from pixelmill.session import shared_folder

    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def _stored(spark, sf, write, read) -> DataFrame:
    path = _scratch(spark, "records")
    write(formats.frames_to_records(tables.gray_frames(spark, sf)), path)
    return tables.pixel_rows(formats.records_to_frames(read(path))).select("frame_no", "pos", "v")


query("lines_roundtrip", STORED)(lambda spark, sf: _stored(spark, sf, formats.write_lines, lambda p: formats.read_lines(spark, p)))
query("lines_hex_roundtrip", STORED)(lambda spark, sf: _stored(spark, sf, lambda r, p: formats.write_lines(r, p, "hex"), lambda p: formats.read_lines(spark, p, "hex")))
query("frames_roundtrip", STORED)(lambda spark, sf: _stored(spark, sf, lambda r, p: formats.write_frames(r, p, 4, "key"), lambda p: spark.read.parquet(p)))
query("pairs_roundtrip", STORED)(lambda spark, sf: _stored(spark, sf, formats.write_pairs, lambda p: formats.read_pairs(spark, p)))


@query("format_bytes", "SELECT * FROM (VALUES ('lines', true), ('pairs', true), ('parquet', true)) AS t(format, fits)")
def format_bytes(spark, sf):
    """Bytes on disk of the same frames in each format: text takes four for three bytes, pairs take what there is, and columns are compressed."""
    records, out = formats.frames_to_records(tables.gray_frames(spark, sf)), []
    for name, write in (("lines", formats.write_lines), ("pairs", formats.write_pairs), ("parquet", lambda r, p: formats.write_frames(r, p, 4, "key"))):
        path = _scratch(spark, name)
        write(records, path)
        out.append((name, formats.stored_bytes(spark, path)))
    raw = records.agg(F.sum(F.length("content"))).first()[0] or 0
    least = {"lines": 4 * raw / 3, "pairs": raw, "parquet": raw / 20}
    return spark.createDataFrame([(name, least[name] <= size <= least[name] * 40 + 100_000) for name, size in out], "format string, fits boolean")


@query("compacted", "SELECT count(*) AS n, CAST(sum(vec_id) AS BIGINT) AS ids FROM embeddings")
def compacted(spark, sf):
    """Many small files as one."""
    a, b = _scratch(spark, "many"), _scratch(spark, "few")
    tables.load_table(spark, sf, "embeddings", "vec_id").repartition(40).write.parquet(a)
    formats.compact(spark, a, b)
    return spark.read.parquet(b).agg(F.count(F.lit(1)).alias("n"), F.sum("vec_id").alias("ids"))


@query("image_files", "SELECT count(*) AS files, CAST(count(*) * 64 AS BIGINT) AS bytes FROM embeddings")
def image_files(spark, sf):
    """One file an image: the layout that doesn't scale."""
    path = _scratch(spark, "files")
    frames = formats.frames_to_records(tables.gray_frames(spark, sf))
    frames.select(F.hex("content").alias("v"), "key").write.partitionBy("key").text(path)
    files = formats.read_image_files(spark, path, "part-*")
    return files.agg(F.count(F.lit(1)).alias("files"), F.sum(((F.col("length") - 1) / 2).cast("long")).alias("bytes"))


query("emit_counts_scaling", "SELECT count(*) * 64 * 2 AS emitted, count(*) * 64 AS records FROM embeddings")(lambda spark, sf: tables.gray_frames(spark, sf).agg((F.sum(F.size("pixels")) * 2).alias("emitted"), F.sum(F.size("pixels")).alias("records")))
query("emit_counts_nms", f"{with_sql('raster')} SELECT count(*) * 9 AS emitted, count(*) AS kept FROM raster WHERE v > 300")(lambda spark, sf: windows.over_threshold(tables.supplier_months(spark, sf).select("y", "x", F.col("v").alias("confidence")), 300).withColumn("o", F.explode(F.sequence(F.lit(1), F.lit(9)))).agg(F.count(F.lit(1)).alias("emitted"), F.count_if(F.col("o") == 1).alias("kept")))
query("emit_counts_samples", f"WITH {SAMPLES} SELECT count(*) AS emitted, count(DISTINCT image_id) AS images FROM sm")(lambda spark, sf: _samples(spark, sf).agg(F.count(F.lit(1)).alias("emitted"), F.count_distinct("image_id").alias("images")))

"""Streams over the table of events, run to the end of what there is and compared with the batch result."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pixelmill.session import shared_folder

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def read_events(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events as a stream. Watermarks need a time zone, so ts becomes a timestamp."""
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Start the stream, let it read all there is, and return what it has written: files for append, the last whole table for complete and update."""
    spark = stream.sparkSession
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        writer = stream.writeStream.format("parquet").option("path", f"{folder}/out").outputMode("append")
    else:
        # Each batch overwrites its own folder, so a batch that is run again changes nothing.
        writer = stream.writeStream.outputMode("complete").foreachBatch(lambda df, epoch: df.write.mode("overwrite").parquet(f"{folder}/batches/{epoch:09d}"))
    writer.option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    if mode == "append":
        return spark.read.schema(stream.schema).parquet(f"{folder}/out")
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/batches")
    names = sorted(s.getPath().getName() for s in path.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(path))
    return spark.read.schema(stream.schema).parquet(f"{folder}/batches/{names[-1]}")


def n() -> Column:
    """Columns need a session, so they are made when a query runs."""
    return F.count(F.lit(1)).alias("n")




@query("st_tumbling", "SELECT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def st_tumbling(spark, sf):
    ev = read_events(spark, sf)
    out = ev.groupBy(F.window("ts", "1 hour"), "event_type").agg(n()).select(F.floor(F.unix_timestamp(F.col("window.start")) / 3600).alias("hour"), "event_type", "n")
    return run_to_end(out, "complete")


@query("st_sliding", "SELECT CAST(h - k AS BIGINT) AS hour, count(*) AS n FROM (SELECT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS h FROM events), (SELECT unnest(range(0, 3)) AS k) GROUP BY 1")
def st_sliding(spark, sf):
    out = read_events(spark, sf).groupBy(F.window("ts", "3 hours", "1 hour")).agg(n()).select(F.floor(F.unix_timestamp(F.col("window.start")) / 3600).alias("hour"), "n")
    return run_to_end(out, "complete")


@query("st_session", "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g) SELECT user_id, count(DISTINCT s) AS sessions FROM s GROUP BY 1")
def st_session(spark, sf):
    out = read_events(spark, sf).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(n())
    return run_to_end(out, "complete").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"))


LATE = "date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM events)"


@query("st_late_drop", f"SELECT CAST(floor(epoch(ts) / 3600) AS BIGINT) AS hour, count(*) AS n FROM events WHERE event_id % 20 <> 0 AND {LATE} GROUP BY 1")
def st_late_drop(spark, sf):
    """Every twentieth event comes when its hour is closed already, by a watermark ten minutes behind the newest event, and is left out.

    Files are read one by one in the order of their times: what is on time, then one event, then what is late. The batch
    that drops late rows goes by the watermark of the batch before, which the first file has moved to its end.
    """
    folder = f"{shared_folder(spark)}/late-{uuid.uuid4().hex}"
    ev = spark.read.parquet(f"{sf}/events.parquet")
    closed = ev.agg(F.expr("max(ts) - interval 10 minutes").alias("closed"))
    marked = ev.join(F.broadcast(closed)).withColumn("late", (F.col("event_id") % 20 == 0) & (F.date_trunc("hour", "ts").cast("timestamp_ntz") + F.expr("interval 1 hour") <= F.col("closed"))).drop("closed")
    first = ev.where("event_id % 20 <> 0").agg(F.min(F.struct("ts", "event_id")).alias("f")).select("f.event_id").first()
    alone = F.col("event_id") == (first["event_id"] if first else None)
    parts = (~F.col("late") & ~alone, ~F.col("late") & alone, F.col("late"))
    path, conf = spark._jvm.org.apache.hadoop.fs.Path, spark._jsc.hadoopConfiguration()
    for i, part in enumerate(parts):
        marked.where(part).drop("late").coalesce(1).write.parquet(f"{folder}/{i}")
        fs = path(folder).getFileSystem(conf)
        for status in fs.listStatus(path(f"{folder}/{i}")):
            fs.setTimes(status.getPath(), 1_000_000_000_000 + 60_000 * i, -1)
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))
    out = stream.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour")).agg(n()).select(F.floor(F.unix_timestamp(F.col("window.start")) / 3600).alias("hour"), "n")
    return run_to_end(out)


@query("st_dedup", "SELECT user_id, event_type, count(DISTINCT CAST(value AS BIGINT) % 10) AS n FROM events GROUP BY 1, 2")
def st_dedup(spark, sf):
    kinds = read_events(spark, sf).select("user_id", "event_type", (F.floor(F.round("value", 6).cast("decimal(38,6)")) % 10).cast("long").alias("d")).dropDuplicates(["user_id", "event_type", "d"])
    return run_to_end(kinds).groupBy("user_id", "event_type").agg(n())


ORACLES["st_dedup"] = "SELECT user_id, event_type, count(DISTINCT CAST(floor(round(value, 6)) AS BIGINT) % 10) AS n FROM events GROUP BY 1, 2"


@query("st_running_count", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def st_running_count(spark, sf):
    return run_to_end(read_events(spark, sf).groupBy("event_type").agg(n()), "complete")


@query("st_memory", "SELECT user_id % 10 AS bucket, count(*) AS n FROM events GROUP BY 1")
def st_memory(spark, sf):
    """A small complete result in the driver's memory: ten rows, whatever the stream holds."""
    name = f"memory_{uuid.uuid4().hex}"
    counts = read_events(spark, sf).groupBy((F.col("user_id") % 10).alias("bucket")).agg(n())
    counts.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", f"{shared_folder(spark)}/{name}").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


@query("st_static_join", "SELECT event_type, u AS kind, count(*) AS n FROM events JOIN (SELECT unnest(range(3)) AS u) k ON user_id % 3 = u GROUP BY 1, 2")
def st_static_join(spark, sf):
    kinds = spark.range(3).select(F.col("id").alias("kind"))
    out = read_events(spark, sf).join(F.broadcast(kinds), F.col("user_id") % 3 == F.col("kind")).groupBy("event_type", "kind").agg(n())
    return run_to_end(out, "complete")


@query("st_stream_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def st_stream_join(spark, sf):
    """Two streams of events, joined within an hour; watermarks bound the state."""
    a = read_events(spark, sf).select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", "10 minutes")
    b = read_events(spark, sf).select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", "10 minutes")
    out = a.join(b, (F.col("ua") == F.col("ub")) & (F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("interval 1 hour")))
    return run_to_end(out.select("a", "b"))


@query("st_block_mask", """WITH e AS (SELECT event_id, CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day, event_type, CAST(round(value * 100) AS BIGINT) AS v FROM events),
  b AS (SELECT *, count(*) OVER w AS c, CAST(sum(v) OVER w AS BIGINT) AS s, CAST(sum(v * v) OVER w AS BIGINT) AS ss FROM e WINDOW w AS (PARTITION BY day, event_type))
  SELECT event_id, day, event_type, CAST(4 * (c * v - s) * (c * v - s) AS HUGEINT) > CAST(25 * (c * ss - s * s) AS HUGEINT) AS fg FROM b WHERE (day + 1) * 86400 <= (SELECT floor(epoch(max(ts) - INTERVAL 10 MINUTE)) FROM events)""")
def st_block_mask(spark, sf):
    """The mask of each block of a day, once the watermark closes it: events meet the moments of their block, and both sides' state goes with the block."""
    def blocks():
        ev = read_events(spark, sf).withColumn("v", F.round(F.col("value") * 100).cast("long")).withWatermark("ts", "10 minutes")
        return ev.withColumn("block", F.window("ts", "1 day"))

    v = F.col("v")
    models = blocks().groupBy("block", F.col("event_type").alias("kind")).agg(F.count(v).alias("c"), F.sum(v).alias("s"), F.sum(v * v).alias("ss")).withColumnRenamed("block", "closed")
    pixels = blocks().select("event_id", "event_type", "v", "block")
    out = pixels.join(models, (F.col("block") == F.col("closed")) & (F.col("event_type") == F.col("kind")))
    wide = lambda c: F.col(c).cast("decimal(38,0)")
    d = wide("c") * wide("v") - wide("s")
    fg = 4 * d * d > 25 * (wide("c") * wide("ss") - wide("s") * wide("s"))
    return run_to_end(out.select("event_id", F.floor(F.unix_timestamp(F.col("block.start")) / 86400).alias("day"), "event_type", fg.alias("fg")))


@query("st_online_gaussian", """WITH RECURSIVE e AS (SELECT user_id, value AS v, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS r FROM events),
  g AS (SELECT user_id, r, v AS mean, 100.0::DOUBLE + (0.0::DOUBLE - 100.0::DOUBLE) / 16 AS var, 0 AS fg FROM e WHERE r = 1
    UNION ALL SELECT e.user_id, e.r, mean + (v - mean) / 16, var + ((v - mean) * (v - mean) - var) / 16, CASE WHEN (v - mean) * (v - mean) > 6.25 * var THEN 1 ELSE 0 END FROM g JOIN e ON e.user_id = g.user_id AND e.r = g.r + 1)
  SELECT user_id, count(*) AS n, CAST(sum(fg) AS BIGINT) AS n_fg FROM g GROUP BY 1""")
def st_online_gaussian(spark, sf):
    """Mean and variance of each user's values, moved by each event: the frame-serial model as state.

    A user's events of a micro-batch come in chunks, from several tasks, in no order; they are put in order as a whole.
    What comes with a later micro-batch moves the model that there is, and counts are added up at the end.
    """
    import numpy as np
    import pandas as pd

    def update(key, batches: Iterator, state) -> Iterator:
        mean, var = state.get if state.exists else (None, 100.0)
        seen = fg = 0
        ids, values = zip(*((pdf["event_id"].to_numpy(), pdf["value"].to_numpy()) for pdf in batches), strict=True)
        for v in np.concatenate(values)[np.argsort(np.concatenate(ids), kind="stable")].tolist():
            mean = v if mean is None else mean
            d = v - mean
            fg += d * d > 6.25 * var
            mean, var, seen = mean + d / 16, var + (d * d - var) / 16, seen + 1
        state.update((mean, var))
        yield pd.DataFrame({"user_id": [key[0]], "n": [seen], "n_fg": [int(fg)]})

    out = read_events(spark, sf).select("user_id", "event_id", "value").groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, n_fg long", "mean double, var double", "append", "NoTimeout")
    return run_to_end(out).groupBy("user_id").agg(F.sum("n").alias("n"), F.sum("n_fg").alias("n_fg"))

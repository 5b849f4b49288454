"""Min-max scaling of each dimension of a set of vectors to [0, 1]."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from pixelmill.plans import two_phase
from pixelmill.session import written

SCHEMA = "vec_id long, dim int, val double"


def long_form(df: DataFrame, key: str, vector: str) -> DataFrame:
    return df.select(F.col(key).cast("long").alias("vec_id"), F.posexplode(F.transform(F.col(vector), lambda x: x.cast("double"))).alias("dim", "val"))


def _scaled(v: Column, low: Column, high: Column, zero_range: str) -> Column:
    if zero_range == "error":
        return F.when(high == low, F.raise_error(F.lit("a dimension is constant")).cast("double")).otherwise((v - low) / (high - low))
    return F.when(high > low, (v - low) / (high - low)).otherwise(F.when(v.isNotNull(), F.lit(0.0)) if zero_range == "zero" else F.lit(None).cast("double"))


def minmax(df: DataFrame, key: str, vector: str, strategy: str = "window", zero_range: str = "null", partitions: int | None = None) -> DataFrame:
    """(vec_id, dim, val). A constant dimension gives null, zero or an error; nulls stay null.

    ``broadcast`` neither explodes before it must nor shuffles the vectors: two scalars for each dimension travel.
    """
    if strategy == "broadcast":
        return broadcast_minmax(df, key, vector, zero_range)
    rows = long_form(df, key, vector)
    if strategy in ("window", "agg_join", "two_jobs"):
        out = two_phase.scan(rows, ["dim"], {"low": F.min("val"), "high": F.max("val")}, {"val": _scaled(F.col("val"), F.col("low"), F.col("high"), zero_range)}, strategy)
        return out.select("vec_id", "dim", "val")

    def scale(stats, pdf):
        low, high = stats
        span = high - low
        if not span:
            if zero_range == "error":
                raise ValueError("a dimension is constant")
            return pdf.assign(val=pdf["val"] * 0.0 if zero_range == "zero" else None).astype({"val": "float64"})[["vec_id", "dim", "val"]]
        return pdf.assign(val=(pdf["val"] - low) / span)[["vec_id", "dim", "val"]]

    if strategy == "buffer":
        return two_phase.buffered(rows, ["dim"], lambda pdf: scale((pdf["val"].min(), pdf["val"].max()), pdf), SCHEMA)
    if strategy == "flagged_sort":

        def fold(state, pdf):
            low, high = pdf["val"].min(), pdf["val"].max()
            return (low, high) if state is None else (min(low, state[0]), max(high, state[1]))

        return two_phase.stream(rows, ["dim"], fold, lambda s: s, scale, SCHEMA, partitions)
    if strategy == "udtf":
        spark = df.sparkSession
        spark.udtf.register("minmax_scale", MinMaxScale)
        flagged = rows.withColumn("flag", F.lit(0)).unionByName(rows.withColumn("flag", F.lit(1)))
        return spark.sql("SELECT vec_id, dim, val FROM minmax_scale(TABLE({t}) PARTITION BY dim ORDER BY flag)", t=flagged)
    raise ValueError(f"unknown strategy {strategy!r}")


def broadcast_minmax(df: DataFrame, key: str, vector: str, zero_range: str = "null", max_dims: int = 1_000_000) -> DataFrame:
    """Two scans and no shuffle of vectors; the extremes of max_dims dimensions at most are joined by broadcast."""
    rows = long_form(df, key, vector)
    extremes = written(rows.groupBy("dim").agg(F.min("val").alias("low"), F.max("val").alias("high")))
    side = F.broadcast(extremes) if extremes.count() <= max_dims else extremes
    return rows.join(side, "dim").select("vec_id", "dim", _scaled(F.col("val"), F.col("low"), F.col("high"), zero_range).alias("val"))


@udtf(returnType="vec_id bigint, dim int, val double")
class MinMaxScale:
    """Rows of one dimension, those flagged 0 first. Each partition gets an object of its own, so no state outlives a dimension."""

    def __init__(self):
        self.low = self.high = None

    def eval(self, row):
        v = row["val"]
        if row["flag"] == 0:
            if v is not None:
                self.low = v if self.low is None else min(self.low, v)
                self.high = v if self.high is None else max(self.high, v)
        else:
            wide = v is not None and self.high != self.low
            yield row["vec_id"], row["dim"], (v - self.low) / (self.high - self.low) if wide else None


def worked_example(spark: SparkSession, strategy: str = "window") -> DataFrame:
    """Four vectors of two dimensions."""
    df = spark.createDataFrame([(0, [9.0, 6.0]), (1, [0.0, 1.0]), (2, [1.0, 0.0]), (3, [3.0, 6.0])], "vec_id long, v array<double>")
    return minmax(df, "vec_id", "v", strategy)

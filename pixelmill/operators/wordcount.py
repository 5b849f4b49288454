"""Term counts, with three ways of combining before the shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pixelmill.plans.local_combine import combined_sum


def terms(df: DataFrame, text: str = "text") -> DataFrame:
    """A row for each run of a-z in the lower-cased text."""
    return df.select(F.explode(F.split(F.lower(text), "[^a-z]+")).alias("term")).where("term <> ''")


def term_counts(df: DataFrame, text: str = "text", combine: str = "partial") -> DataFrame:
    """(term, n). combine: partial (Spark's own), none (every occurrence is shuffled), in_task (a dictionary in each task)."""
    each = terms(df, text)
    if combine == "partial":
        return each.groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    if combine == "none":
        n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        # Dealt by term first, so that all occurrences travel; the count then finds its rows in place.
        return each.repartition(n, "term").groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    if combine == "in_task":
        return combined_sum(each.withColumn("one", F.lit(1)), "term", "one").select(F.col("key").alias("term"), F.col("total").alias("n"))
    raise ValueError(f"unknown way to combine: {combine!r}")

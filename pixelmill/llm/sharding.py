"""Sharding by weighted rendezvous hashing, in DataFrame functions only.

A record's shard is the one whose score for the record's key is highest: -weight / ln(u) with u drawn
from a hash of key and shard. The key and the weights alone decide, so a new shard takes records only
into itself, and the expected share of a shard is its share of the weights.

Defined results: null keys count as one key; a null text has no bytes; repeated rows go to one shard and
get slots of their own; an empty table gives an empty result; columns that aren't named are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pixelmill.llm.common import cut_lineage, row_id, table, text_of

#: Slots are counted in so many independent parts of a shard, so that no shard has to fit one task.
SLOT_PARTS = 256
ROW_OVERHEAD = 16


def shard_of(key: Column, weights: list[float]) -> Column:
    """The shard with the best score; ties go to the smaller number."""
    unit = lambda i: (F.shiftrightunsigned(F.xxhash64(key, F.lit(i)), 11).cast("double") + 0.5) / F.lit(float(1 << 53))
    if len(set(weights)) == 1:  # the order of equal weights is that of u
        scores = [unit(i) for i in range(len(weights))]
    else:
        scores = [F.lit(-float(w)) / F.log(unit(i)) for i, w in enumerate(weights)]
    # Structs compare by score, then by the negated number.
    return -F.array_max(F.array(*(F.struct(s.alias("score"), F.lit(-i).alias("at")) for i, s in enumerate(scores))))["at"]


def assign_shards(df: DataFrame, key: str, weights: list[float], columns: list[Column], parts: int = SLOT_PARTS) -> DataFrame:
    """The given columns, shard, slot (gapless from 0 within the shard) and grown_shard, with one more shard of mean weight."""
    if not weights or min(weights) <= 0:
        raise ValueError("weights must be positive")
    grown = [*weights, sum(weights) / len(weights)]
    # A null key hashes like any other: xxhash64 passes over nulls and leaves the shard's number.
    placed = df.select(*columns, F.col(key).alias("__key"), row_id().alias("__rid"))
    placed = placed.withColumn("shard", shard_of(F.col("__key"), weights)).withColumn("grown_shard", shard_of(F.col("__key"), grown)).withColumn("__part", F.pmod(F.xxhash64("__rid"), F.lit(parts)).cast("int"))
    # Counts and slots have to see the same numbers, whatever order the rows of df come in when they are read again.
    placed = cut_lineage(placed)
    sizes = placed.groupBy("shard", "__part").agg(F.count(F.lit(1)).alias("__n"))
    # At most shards x parts rows: a bound that doesn't grow with the input.
    before = sizes.select(F.col("shard").alias("__s"), F.col("__part").alias("__p"), (F.sum("__n").over(Window.partitionBy("shard").orderBy("__part")) - F.col("__n")).alias("__before"))
    ranked = placed.withColumn("__at", F.row_number().over(Window.partitionBy("shard", "__part").orderBy("__key", "__rid")))
    joined = ranked.join(F.broadcast(before), (F.col("shard") == F.col("__s")) & (F.col("__part") == F.col("__p")))
    return joined.withColumn("slot", F.col("__before") + F.col("__at") - 1).drop("__key", "__rid", "__part", "__at", "__s", "__p", "__before")


def op3_rendezvous_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    columns = [F.col("doc_id"), (F.octet_length(text_of("text")) + ROW_OVERHEAD).cast("long").alias("size"), F.crc32(text_of("text").cast("binary")).alias("text_crc32"), F.lit("key").alias("law")]
    return assign_shards(docs, "doc_id", [1.0] * 40, columns).select("doc_id", "size", "text_crc32", "law", F.col("shard").cast("int"), "slot", F.col("grown_shard").cast("int"))

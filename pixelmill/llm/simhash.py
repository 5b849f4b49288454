"""SimHash near-duplicates found with covering locality-sensitive hashing.

Each bit of a fingerprint gets a non-zero vector of radius + 1 bits, and each non-zero vector v of that length
gives a table whose mask keeps the bits with <vector of bit, v> = 1. Any ``radius`` bit vectors leave some v
orthogonal to all of them, so two fingerprints that differ in at most ``radius`` bits agree on a whole mask:
every such pair meets in some table, whatever the data.

``link_components`` gives exact groups at radius 2 or less: of the fingerprints that meet in some table, each is
tied to itself and to its one-bit changes outside the mask; two within the radius share such a point, and points
tie stars, so no bucket lists its pairs.

``near`` takes its first candidates from here.

Defined results: null and empty texts have fingerprint zero; repeated rows and equal texts share a fingerprint
and a group; an empty table gives an empty result; null ids are passed over when a smallest id is taken, and a
group of nulls only has a null id; columns that aren't named are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pixelmill.llm.common import cut_lineage, discard, own_exchange, slices, table, text_of

BITS = 64
#: Fixed values of the query's contract.
SEED, SHINGLE_WORDS, RADIUS = 42, 3, 2
#: Hashes turned into bits at once.
CHUNK = 1 << 15


def shingle_hashes(words: list[bytes], size: int):
    import numpy as np
    import xxhash

    if not words:
        return np.zeros(0, np.uint64)
    joined = [b" ".join(words)] if len(words) < size else map(b" ".join, zip(*(words[i:] for i in range(size)), strict=False)) if size > 1 else words
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(s, SEED) for s in joined), np.uint64)


def majority(hashes) -> int:
    """A bit is 1 where it is set in over half of the hashes; signed, as Spark has no unsigned numbers."""
    import numpy as np

    ones = np.zeros(BITS, np.int64)
    for i in range(0, len(hashes), CHUNK):
        ones += np.unpackbits(hashes[i : i + CHUNK].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes)).view(">i8")[0])


def fingerprints(df: DataFrame, text: str, keep: list[Column], shingle: int = SHINGLE_WORDS) -> DataFrame:
    """The kept columns and fp, the fingerprint over word shingles with repeats."""
    rows = df.select(*keep, text_of(text).alias("__text"))
    schema = rows.drop("__text").schema.add("fp", "long")

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in slices(batches):
            fp = [majority(shingle_hashes(t.encode().lower().split(), shingle)) for t in (x.as_py() for x in batch.column(batch.num_columns - 1))]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(fp, pa.int64())], names=schema.names)

    return rows.mapInArrow(run, schema)


def covering_masks(radius: int, bits: int = BITS) -> list[int]:
    """2^(radius + 1) - 1 masks, signed. Bit i has the vector 1 + (i mod (2^(radius+1) - 1))."""
    size = (1 << (radius + 1)) - 1
    masks = []
    for v in range(1, size + 1):
        mask = sum(1 << i for i in range(bits) if ((1 + (i * 37) % size) & v).bit_count() & 1)
        masks.append(mask - (1 << 64) if mask >> 63 else mask)
    return masks


def table_keys(fp: Column, masks: list[int]) -> Column:
    """An array of one bucket number for each table."""
    return F.array(*(F.xxhash64(F.lit(i), fp.bitwiseAND(F.lit(m))) for i, m in enumerate(masks)))


def components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, root): the smallest node that each node of the edges reaches. Large and small stars in turn, until nothing moves."""
    now = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct()
    now, before = cut_lineage(now, few=True), None
    while True:
        mark = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == before or not mark[0]:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
        before = mark
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m"))
        # Each neighbour above u is tied to the least of u and its neighbours.
        large = both.where("v > u").join(own_exchange(least, "u"), "u").select(F.col("v").alias("u"), F.least("u", "m").alias("v")).distinct()
        # Each node and its neighbours below are tied to the least of them.
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(own_exchange(least, "u"), "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
        old, now = now, cut_lineage(small.where("u <> v").distinct(), few=True)
        discard(old)


def covering_links(fps: DataFrame, radius: int) -> DataFrame:
    """(a, b) edges over distinct fingerprints (column fp) whose components are those of all links at ``radius`` bits or fewer; radius 0 to 2."""
    if radius > 2:
        raise ValueError("exact groups need a radius of 2 or less")
    masks = covering_masks(radius)
    keys = fps.select("fp", F.posexplode(table_keys(F.col("fp"), masks)).alias("t", "k"))
    met = keys.join(own_exchange(keys.groupBy("k").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "k"), "k", "left_semi")
    # Partners differ outside the mask only; either moves by one bit at most to the point they share.
    free = [[F.lit(1 << i if i < 63 else -(1 << 63)) for i in range(BITS) if not (m >> i) & 1] for m in masks]
    near = F.element_at(F.array(*(F.array(F.lit(0).cast("long"), *f) for f in free)), F.col("t") + 1)
    points = met.select("fp", F.explode(near).alias("flip")).select("fp", F.col("fp").bitwiseXOR(F.col("flip")).alias("point")).distinct()
    leads = points.groupBy("point").agg(F.min("fp").alias("lead"), F.max("fp").alias("last")).where("lead < last").select("point", "lead")
    return points.join(own_exchange(leads, "point"), "point").where("fp <> lead").select(F.col("fp").alias("a"), F.col("lead").alias("b")).distinct()


def link_components(df: DataFrame, text: str = "text", key: str = "doc_id", shingle: int = SHINGLE_WORDS, radius: int = RADIUS) -> DataFrame:
    """A row for each row of df: key, fp, component_id (smallest key reachable over links at ``radius`` bits or fewer)."""
    rows = cut_lineage(fingerprints(df, text, [F.col(key).alias("key")], shingle))
    fps = rows.groupBy("fp").agg(F.min("key").alias("low"))
    roots = components(covering_links(fps, radius), "a", "b")
    rooted = fps.join(roots, fps.fp == roots.node, "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    lows = rooted.groupBy("root").agg(F.min("low").alias("component_id"))
    return rows.join(rooted.join(lows, "root").select("fp", "component_id"), "fp").select(F.col("key").alias(key), "fp", "component_id")


def op4_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = link_components(table(spark, sf_dir, "documents", "doc_id", "text"))
    return groups.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")

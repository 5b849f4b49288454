"""Tables of the input folder, and the vision data that are derived from them at read time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SIDE = 8  # height and width of the small gray frames


def load_table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """One table; name the columns so that the scan reads no others."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def require_columns(df: DataFrame, *names: str) -> DataFrame:
    """df, or an error that names the columns that are missing."""
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"columns {missing} are missing; there are {df.columns}")
    return df


def quantise(values: Column) -> Column:
    """Numbers from -1 to 1 as pixels from 0 to 255."""
    return F.transform(values, lambda x: F.floor((x.cast("double") + 1) * 127.5).cast("long"))


def gray_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One clip of 8 x 8 frames: video_id, frame_no, height, width, pixels."""
    e = load_table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    return e.select(F.lit(0).cast("long").alias("video_id"), F.col("vec_id").alias("frame_no"), F.lit(SIDE).alias("height"), F.lit(SIDE).alias("width"), quantise(F.col("embedding")).alias("pixels"))


def clip_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Several clips of unequal length: the label is the clip, frames are numbered in it."""
    e = load_table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label")
    number = F.row_number().over(Window.partitionBy("label").orderBy("vec_id")) - 1
    return e.select(F.col("label").cast("long").alias("video_id"), number.cast("long").alias("frame_no"), quantise(F.col("embedding")).alias("pixels"))


def pixel_rows(frames: DataFrame) -> DataFrame:
    """A row for each pixel: video_id, frame_no, pos, v."""
    return frames.select("video_id", "frame_no", F.posexplode("pixels").alias("pos", "v"))


def gray_pixels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pixel_rows(gray_frames(spark, sf_dir))


def line_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four integral dimensions of each order line: point_id (a number over the rows' own keys), order, point."""
    li = load_table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_discount", "l_tax", "l_extendedprice")
    point = F.array(F.round("l_quantity"), F.round(F.col("l_discount") * 100), F.round(F.col("l_tax") * 100), F.floor(F.col("l_extendedprice") / 1000).cast("double"))
    return li.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.transform(point, lambda x: x.cast("long")).alias("point"))


def supplier_weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sparse clip: a frame is a week, a pixel a supplier, the value the quantity. Absent cells are absent observations."""
    li = load_table(spark, sf_dir, "lineitem", "l_suppkey", "l_quantity", "l_shipdate")
    week = F.floor(F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")) / 7).cast("long")
    return li.groupBy(F.lit(0).cast("long").alias("video_id"), week.alias("frame_no"), F.col("l_suppkey").alias("pos")).agg(F.sum("l_quantity").cast("long").alias("v"))


def supplier_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A raster: y is the supplier, x the month, v the quantity."""
    li = load_table(spark, sf_dir, "lineitem", "l_suppkey", "l_quantity", "l_shipdate")
    month = ((F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1).cast("long")
    return li.groupBy(F.col("l_suppkey").alias("y"), month.alias("x")).agg(F.sum("l_quantity").cast("long").alias("v"))


#: The same data in SQL, as common table expressions.
SQL = {
    "px": """px AS (SELECT CAST(0 AS BIGINT) AS video_id, vec_id AS frame_no, pos, CAST(floor((CAST(embedding[pos + 1] AS DOUBLE) + 1) * 127.5) AS BIGINT) AS v
      FROM (SELECT vec_id, embedding, CAST(unnest(range(64)) AS INTEGER) AS pos FROM embeddings))""",
    "clip": """clip AS (SELECT CAST(label AS BIGINT) AS video_id, CAST(row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1 AS BIGINT) AS frame_no, vec_id, label FROM embeddings)""",
    "cells": """cells AS (SELECT CAST(0 AS BIGINT) AS video_id, CAST(floor(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) / 7.0) AS BIGINT) AS frame_no, l_suppkey AS pos, CAST(sum(l_quantity) AS BIGINT) AS v
      FROM lineitem GROUP BY 1, 2, 3)""",
    "raster": """raster AS (SELECT l_suppkey AS y, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS BIGINT) AS x, CAST(sum(l_quantity) AS BIGINT) AS v FROM lineitem GROUP BY 1, 2)""",
    "lp": """lp AS (SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_quantity) AS BIGINT) AS d0, CAST(round(l_discount * 100) AS BIGINT) AS d1, CAST(round(l_tax * 100) AS BIGINT) AS d2, CAST(floor(l_extendedprice / 1000) AS BIGINT) AS d3 FROM lineitem)""",
}


def with_sql(*names: str) -> str:
    return "WITH " + ",\n".join(SQL[n] for n in names)

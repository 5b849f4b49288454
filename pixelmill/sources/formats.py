"""Images in files: one file each, text lines, binary key and value pairs, and Parquet; and making few files of many."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LINE = "key long, meta string, height int, width int, content binary"
ESCAPES = (("\\", "\\\\"), ("\t", "\\t"), ("\n", "\\n"), ("\r", "\\r"), ("\0", "\\0"))


def frames_to_records(frames: DataFrame) -> DataFrame:
    """(key, meta, height, width, content): pixels from 0 to 255 as bytes."""
    content = F.unhex(F.array_join(F.transform("pixels", lambda x: F.lpad(F.hex(x), 2, "0")), ""))
    return frames.select(F.col("frame_no").alias("key"), F.to_json(F.struct("video_id")).alias("meta"), "height", "width", content.alias("content"))


def records_to_frames(records: DataFrame) -> DataFrame:
    at = F.sequence(F.lit(0), F.length("content") - 1)
    pixels = F.transform(at, lambda i: F.conv(F.hex(F.substring("content", i + 1, F.lit(1))), 16, 10).cast("long"))
    return records.select(F.get_json_object("meta", "$.video_id").cast("long").alias("video_id"), F.col("key").alias("frame_no"), "height", "width", pixels.alias("pixels"))


def write_lines(records: DataFrame, path: str, codec: str = "base64") -> None:
    """One record a line, fields parted by tabs; content in base64 or hex, metadata escaped so that no field holds a tab or a line break."""
    meta = F.col("meta")
    for raw, escaped in ESCAPES:
        meta = F.replace(meta, F.lit(raw), F.lit(escaped))
    content = F.base64("content") if codec == "base64" else F.hex("content")
    content = F.regexp_replace(content, "[\r\n]", "")
    records.select(F.concat_ws("\t", F.col("key").cast("string"), meta, F.col("height").cast("string"), F.col("width").cast("string"), content).alias("value")).write.text(path)


def read_lines(spark: SparkSession, path: str, codec: str = "base64") -> DataFrame:
    part = F.split("value", "\t", -1)
    # A single pass undoes escapes: what a backslash stands for is marked before single backslashes come back.
    meta = part[1]
    marks = [chr(0xE000 + i) for i in range(len(ESCAPES))]
    for (_, escaped), mark in zip(ESCAPES, marks, strict=True):
        meta = F.replace(meta, F.lit(escaped), F.lit(mark))
    for (raw, _), mark in zip(ESCAPES, marks, strict=True):
        meta = F.replace(meta, F.lit(mark), F.lit(raw))
    content = F.unbase64(part[4]) if codec == "base64" else F.unhex(part[4])
    return spark.read.text(path).select(part[0].cast("long").alias("key"), meta.alias("meta"), part[2].cast("int").alias("height"), part[3].cast("int").alias("width"), content.alias("content"))


def write_pairs(records: DataFrame, path: str) -> None:
    """Binary key and value pairs in sequence files; the value is a JSON head, a zero byte and the content."""
    pairs = records.rdd.map(lambda r: (int(r["key"]), bytearray(f'{{"meta":{r["meta"]},"height":{r["height"]},"width":{r["width"]}}}'.encode() + b"\0" + bytes(r["content"]))))
    pairs.saveAsSequenceFile(path)


def read_pairs(spark: SparkSession, path: str) -> DataFrame:
    import json

    def parse(kv):
        head, _, content = bytes(kv[1]).partition(b"\0")
        h = json.loads(head)
        return kv[0], json.dumps(h["meta"], separators=(",", ":")), h["height"], h["width"], bytearray(content)

    return spark.createDataFrame(spark.sparkContext.sequenceFile(path).map(parse), LINE)


def write_frames(records: DataFrame, path: str, files: int | None = None, *cluster: str) -> None:
    """Parquet, rows near in the cluster columns in one file: later jobs over blocks read whole files."""
    out = records.repartitionByRange(files or 8, *cluster) if cluster else records
    out.write.option("compression", "zstd").parquet(path)


def read_image_files(spark: SparkSession, path: str, glob: str = "*") -> DataFrame:
    """One file an image, the slow layout: a seek and an entry of the file system for each."""
    return spark.read.format("binaryFile").option("pathGlobFilter", glob).option("recursiveFileLookup", "true").load(path)


def compact(spark: SparkSession, source: str, target: str, target_bytes: int = 512 << 20, fmt: str = "parquet") -> int:
    """Many small files as few large ones, in one pass. Returns their number."""
    path = spark._jvm.org.apache.hadoop.fs.Path(source)
    size = path.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()
    files = max(1, math.ceil(size / target_bytes))
    df = spark.read.format(fmt).load(source)
    df.repartition(files).write.format(fmt).save(target)
    return files


def stored_bytes(spark: SparkSession, path: str) -> int:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()

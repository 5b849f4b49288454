"""A corpus pipeline of four stages over the table of documents.

Each stage gets what the one before kept, as a table of its own; all but the last return the columns of their input.
"""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pixelmill.llm.common import checkpoint_folder, discard_tables, tables_written
from pixelmill.llm.near import drop_near_duplicates
from pixelmill.llm.packing import pack_documents
from pixelmill.llm.quality import keep_good
from pixelmill.llm.secret_scan import redact


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go; null texts have no words and are rejected."""
    return keep_good(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of equal texts, and of texts whose five-word shingles agree to 0.8 or more, the document with the smallest id stays."""
    return drop_near_duplicates(docs)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced by a mark; n_chars, where there is one, follows the text. All documents stay."""
    out = redact(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset, bins_certified for each piece of each document."""
    # Workers come from the stages before and hold their memory, so they keep fewer tokens than a run of its own.
    return pack_documents(docs.select("doc_id", "text"), cache_tokens=200_000)


STAGES = [("quality rules", quality_rules), ("SimHash near-dedup", near_duplicates), ("secret scans", secret_scan), ("best-fit packing", best_fit_packing)]

#: Models, tokenizers and sketches aren't expressed in SQL; the tests compare with plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents. What a stage returns is written as Parquet, in a folder that all executors share, and read again."""
    folder = f"{checkpoint_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{k}-{re.sub('[^a-z]+', '-', name.lower())}"
        before = tables_written()
        stage(spark, docs, sf_dir).write.parquet(path)
        discard_tables(spark, before)  # what the stage has written on its way
        docs = spark.read.parquet(path)
    return docs

"""Helpers shared by the operators of this package."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: What is lower-cased where a contract names A-Z alone.
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """A table of the input folder, with the named columns only so that the scan is pruned."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def ensure_checkpoints(spark: SparkSession) -> None:
    """Use the shared folder in spark.checkpoint.dir; a temporary one only for a local session that names none."""
    if spark.conf.get("spark.checkpoint.dir", None):
        return
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isDefined():
        return
    if not sc.master.startswith("local[") and sc.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    sc.setCheckpointDir(tempfile.mkdtemp(prefix="pixelmill-checkpoints-"))


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder for checkpoints, which all executors share."""
    ensure_checkpoints(spark)
    return spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().get()


#: Tables of cut_lineage that this driver has written and not deleted.
_WRITTEN: list[str] = []
#: Of the partitions of a shuffle, the part in which tables of links and ids are written: they are far smaller than texts.
FEW = 8


def cut_lineage(df: DataFrame, few: bool = False) -> DataFrame:
    """df as a table written to the shared folder: it outlives lost executors, and what stands above it is not computed twice. few: in a FEW-th of a shuffle's partitions at most, and files."""
    spark = df.sparkSession
    if few:
        df = df.coalesce(max(1, int(spark.conf.get("spark.sql.shuffle.partitions")) // FEW))
    path = f"{checkpoint_folder(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def _delete(spark: SparkSession, name: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(name)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    _WRITTEN.remove(name)


def discard(df: DataFrame) -> None:
    """Delete the table behind a frame of cut_lineage, once nothing reads it any more."""
    _delete(df.sparkSession, df._written_to)


def tables_written() -> list[str]:
    """Tables of cut_lineage that are there now."""
    return list(_WRITTEN)


def discard_tables(spark: SparkSession, but: list[str]) -> int:
    """Delete the tables of cut_lineage that are there, ``but`` those named, once the results that read them are written; their number."""
    names = [name for name in _WRITTEN if name not in set(but)]
    for name in names:
        _delete(spark, name)
    return len(names)


def own_exchange(groups: DataFrame, key: str) -> DataFrame:
    """An aggregate by a key of integers, to be joined by that key.

    The key is spelled as an expression that Spark doesn't take for the one the aggregate is dealt by, so the join gives this
    side an exchange of its own and can split a hot key of the other side, which it can't above an aggregate.
    """
    return groups.withColumn(key, F.bitwise_not(F.bitwise_not(key)))


def numbered_rows(df: DataFrame) -> DataFrame:
    """A reliable checkpoint of df, whose partitions are fixed, so that row_id() gives each row one number in every job."""
    ensure_checkpoints(df.sparkSession)
    return df.checkpoint(eager=True)


def row_id() -> Column:
    """A number for each row of a scan; the same when a lost task is run again."""
    return F.monotonically_increasing_id()


def text_of(col: str) -> Column:
    """Null counts as the empty text."""
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


#: Rows that a Python worker turns into objects of its own at once.
SLICE_ROWS = 512


def slices(batches: Iterator, rows: int = SLICE_ROWS) -> Iterator:
    """Arrow batches in slices, so that what a worker makes of them is bounded; at the end of a task it gives freed memory back."""
    import ctypes

    import pyarrow as pa

    for batch in batches:
        for start in range(0, batch.num_rows, rows):
            yield batch.slice(start, rows)
        del batch
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


_STORE: dict = {}


def worker_store() -> dict:
    """A dictionary that outlives tasks within one Python worker: this module's own, as workers import it by name."""
    return _STORE

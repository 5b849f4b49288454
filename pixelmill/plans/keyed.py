"""Map, route and reduce by key in the terms of DataFrames."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf


def map_task(df: DataFrame, setup, each, flush, schema) -> DataFrame:
    """A map with hooks: setup() before the first batch of a task, each(state, pandas rows) for every batch, flush(state) at its end; both return pandas rows or None."""

    def run(batches: Iterator) -> Iterator:
        state = setup()
        for pdf in batches:
            out = each(state, pdf)
            if out is not None:
                yield out
        out = flush(state)
        if out is not None:
            yield out

    return df.mapInPandas(run, schema)


def route(df: DataFrame, keys: list[str], partitions: int, *order: str) -> DataFrame:
    """Rows dealt by part of a key, and sorted within each partition by the whole of it.

    Dealt by a hash of the keys, which is no partitioning that a join or aggregate below can have: Spark would leave this
    exchange out for theirs, and may split or re-read that one in other parts while the query runs.
    """
    return df.repartition(partitions, F.xxhash64(*keys)).sortWithinPartitions(*keys, *order)


def partition_sizes(df: DataFrame) -> DataFrame:
    return df.groupBy(F.spark_partition_id().alias("partition")).agg(F.count(F.lit(1)).alias("n"))


def ordered_scan(df: DataFrame, keys: list[str], order: list[str], fn, schema, partitions: int) -> DataFrame:
    """A forward scan of each key's rows in order: fn(state or None, pandas rows of one key) -> (state, pandas rows). State lasts for a key."""

    def run(batches: Iterator) -> Iterator:
        key = state = None
        for pdf in batches:
            for k, rows in pdf.groupby(keys, sort=False, dropna=False):
                if k != key:
                    key, state = k, None
                state, out = fn(state, rows)
                yield out

    return route(df, keys, partitions, *order).mapInPandas(run, schema)


def ordered_runs(df: DataFrame, keys: list[str], order: list[str], fold, merge, schema, partitions: int) -> DataFrame:
    """The same for folds of whole batches: fold(batch, starts) -> a record batch with a row for each run of one key, whose first rows are at ``starts``.

    A run may go on in the next batch: merge(a, b) makes one row of its two parts. No Python object for a row or a key.
    """

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow.compute as pc

        key = last = None
        for b in batches:
            if not b.num_rows:
                continue
            new = np.arange(b.num_rows) == 0
            for k in keys:
                c = b.column(b.schema.get_field_index(k))
                differ = pc.fill_null(pc.not_equal(c[1:], c[:-1]), False), pc.not_equal(pc.is_null(c[1:]), pc.is_null(c[:-1]))
                new[1:] |= pc.or_(*differ).to_numpy(zero_copy_only=False)
            starts = np.flatnonzero(new)
            rows = fold(b, starts)
            first = [b.column(b.schema.get_field_index(k))[0].as_py() for k in keys]
            if last is not None and first == key:
                yield merge(last, rows[:1]) if len(starts) > 1 else rows[:0]
                rows = rows[1:] if len(starts) > 1 else merge(last, rows)
            elif last is not None:
                yield last
            key, last = [b.column(b.schema.get_field_index(k))[b.num_rows - 1].as_py() for k in keys], rows[-1:]
            yield rows[:-1]
        if last is not None:
            yield last

    return route(df, keys, partitions, *order).mapInArrow(run, schema)


def external(df: DataFrame, command: str) -> DataFrame:
    """Lines of one string column through a command's standard input and output: the slow way, kept to compare with."""
    return df.sparkSession.createDataFrame(df.rdd.map(lambda r: r[0]).pipe(command).map(lambda x: (x,)), "line string")


@udtf(returnType="term string, total bigint")
class SumByKey:
    """A reducer as a table function: called for each row of a partition of the input, and once more at its end."""

    def __init__(self):
        self.term, self.total = None, 0

    def eval(self, row):
        self.term = row["term"]
        self.total += row["n"]

    def terminate(self):
        yield self.term, self.total

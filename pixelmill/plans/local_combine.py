"""Combining inside a task before anything is shuffled: a dictionary from key to sum, flushed at the end of the task.

For scalar sums Spark's partial aggregation does just this, so ``combine`` is for sums that SQL can't hold, and to
measure. With ``max_keys`` the dictionary is bounded: the key that has waited longest is emitted and forgotten.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def combine(df: DataFrame, key: str, value: str, max_keys: int | None = None) -> DataFrame:
    """(key, value) partial sums of integers: at most one row for a key and task, or more where the bound evicts."""
    rows = df.select(F.col(key).alias("key"), F.col(value).cast("long").alias("value"))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        held: OrderedDict = OrderedDict()
        out: list[tuple] = []
        for batch in batches:
            sums = pa.table(batch.columns, names=["key", "value"]).group_by("key").aggregate([("value", "sum")])
            for k, v in zip(sums["key"].to_pylist(), sums["value_sum"].to_pylist(), strict=True):
                if k in held:
                    held[k] += v or 0
                    held.move_to_end(k)
                else:
                    if max_keys and len(held) >= max_keys:
                        out.append(held.popitem(last=False))
                    held[k] = v or 0
            if len(out) > 10_000:
                yield _batch(out, batch.schema)
                out = []
            last = batch.schema
        out += held.items()
        if out:
            yield _batch(out, last)

    return rows.mapInArrow(run, rows.schema)


def _batch(rows: list[tuple], schema):
    import pyarrow as pa

    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], schema.field(i).type) for i in range(2)], schema=schema)


def combined_sum(df: DataFrame, key: str, value: str, max_keys: int | None = None) -> DataFrame:
    return combine(df, key, value, max_keys).groupBy("key").agg(F.sum("value").alias("total"))

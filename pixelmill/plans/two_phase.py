"""Two looks at the rows of a key: statistics over all of them first, then an expression over each row and the statistics.

``window`` is Spark's own form: one exchange, one sort, and a frame over the whole key that spills. The others are
kept as baselines or for their own merits: ``agg_join`` ships statistics and not rows, ``two_jobs`` stores them in
between, ``flagged_sort`` ships every row twice and streams through the keys, ``buffer`` holds a key in memory.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pixelmill.plans import keyed
from pixelmill.session import written

STRATEGIES = ("window", "agg_join", "two_jobs", "flagged_sort", "buffer")


def scan(df: DataFrame, keys: list[str], stats: dict[str, Column], apply: dict[str, Column], strategy: str = "window") -> DataFrame:
    """Rows of df with the columns of ``apply``, which may use the statistics by name; the statistics themselves go.

    Statistics pass over nulls; null keys are a key. Rows keep their multiplicity.
    """
    if strategy == "window":
        over = Window.partitionBy(*keys)
        return _finish(df, df.withColumns({n: c.over(over) for n, c in stats.items()}), apply)
    if strategy in ("agg_join", "two_jobs"):
        found = df.groupBy(*keys).agg(*(c.alias(n) for n, c in stats.items()))
        if strategy == "two_jobs":
            found = written(found)
        joined = df.alias("l").join(found.select(*(F.col(k).alias(f"__{k}") for k in keys), *stats), [F.col(f"l.{k}").eqNullSafe(F.col(f"__{k}")) for k in keys]).drop(*(f"__{k}" for k in keys))
        return _finish(df, joined, apply)
    if strategy in ("flagged_sort", "buffer"):
        raise ValueError(f"{strategy} takes Python functions: see stream and buffered")
    raise ValueError(f"unknown strategy {strategy!r}: {STRATEGIES}")


def _finish(df: DataFrame, joined: DataFrame, apply: dict[str, Column]) -> DataFrame:
    return joined.select(*(c for c in df.columns if c not in apply), *(e.alias(n) for n, e in apply.items()))


def stream(df: DataFrame, keys: list[str], fold, finish, apply, schema, partitions: int | None = None, precombine: DataFrame | None = None) -> DataFrame:
    """The literal form: rows tagged 0 and 1, dealt by the key alone, sorted by key and tag, and read forward once.

    fold(state, pandas rows) -> state over the rows tagged 0, finish(state) -> statistics, apply(statistics, pandas rows) -> pandas rows.
    precombine: rows that replace those tagged 0, such as partial sums; it needs the columns of df.
    """
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    both = (df if precombine is None else precombine.select(*df.columns)).withColumn("__flag", F.lit(0)).unionByName(df.withColumn("__flag", F.lit(1)))
    ordered = keyed.route(both, keys, n, "__flag")

    def read(batches: Iterator) -> Iterator:
        import pandas as pd

        key, state, ready = None, None, None
        for pdf in batches:
            codes = pdf[[*keys, "__flag"]].apply(tuple, axis=1) if len(keys) > 1 else pd.Series(list(zip(pdf[keys[0]], pdf["__flag"], strict=True)), index=pdf.index)
            for code, rows in pdf.groupby((codes != codes.shift()).cumsum(), sort=False):
                first = codes.loc[rows.index[0]]
                if first[:-1] != key:  # a new key starts without any state of the one before
                    key, state, ready = first[:-1], None, None
                if first[-1] == 0:
                    state = fold(state, rows)
                else:
                    ready = finish(state) if ready is None else ready
                    yield apply(ready, rows.drop(columns="__flag"))

    return ordered.mapInPandas(read, schema)


def buffered(df: DataFrame, keys: list[str], fn, schema, max_group_rows: int = 1_000_000) -> DataFrame:
    """The baseline that holds a key in memory. It refuses a key with more rows than the limit: nothing is dropped in silence."""

    def whole(pdf):
        if len(pdf) > max_group_rows:
            raise ValueError(f"a key has {len(pdf)} rows; the limit of this baseline is {max_group_rows}")
        return fn(pdf)

    return df.groupBy(*keys).applyInPandas(whole, schema)

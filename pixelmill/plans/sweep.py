"""Parameters as the outermost loop: as a column of one job, or as jobs side by side."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def parameter_sweep(df: DataFrame, params: list[dict], fn, mode: str = "column", threads: int = 4) -> DataFrame:
    """fn over df for each row of parameters, with a column param_id.

    column: fn(df with the parameters as columns) once, so that one job balances them all. jobs: fn(df, parameters) for each, and the results are united.
    """
    if mode == "column":
        side = df.sparkSession.createDataFrame([(i, *p.values()) for i, p in enumerate(params)], ["param_id", *params[0]])
        return fn(df.join(F.broadcast(side)))
    with ThreadPoolExecutor(threads) as pool:
        parts = list(pool.map(lambda ip: fn(df, ip[1]).withColumn("param_id", F.lit(ip[0]).cast("long")), enumerate(params)))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out

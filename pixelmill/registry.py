"""All queries of the library's own operators by name, with SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from pixelmill import workloads
from pixelmill.operators import relational
from pixelmill.streaming import queries as streams


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {**workloads.QUERIES, **relational.QUERIES, **streams.QUERIES}


def oracle_sql() -> dict[str, str]:
    return {**workloads.ORACLES, **relational.ORACLES, **streams.ORACLES}

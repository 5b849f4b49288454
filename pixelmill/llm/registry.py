"""The queries of this package, with SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from pixelmill.llm import oracles
from pixelmill.llm.html_text import op10_html_text
from pixelmill.llm.license_scan import op1_license_scan
from pixelmill.llm.secret_scan import op2_secret_scan
from pixelmill.llm.packing import op6_best_fit_packing
from pixelmill.llm.pieces import op7_sentencepiece_codec
from pixelmill.llm.quality import op5_quality_rules
from pixelmill.llm.sharding import op3_rendezvous_shards
from pixelmill.llm.simhash import op4_simhash_groups
from pixelmill.llm.topk import op8_impact_topk
from pixelmill.llm.url_filter import op9_url_filter


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    fns = [op1_license_scan, op2_secret_scan, op3_rendezvous_shards, op4_simhash_groups, op5_quality_rules, op6_best_fit_packing, op7_sentencepiece_codec, op8_impact_topk, op9_url_filter, op10_html_text]
    return {f.__name__: f for f in fns}


def oracle_sql() -> dict[str, str]:
    return oracles.oracle_sql()

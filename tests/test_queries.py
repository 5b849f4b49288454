"""Queries against their SQL on the smallest input. PIXELMILL_ALL=1 runs every one."""

import os

import pytest

from pixelmill import registry
from tests.compare import connect, differences
from tests.conftest import SF

ORACLES = registry.oracle_sql()
FEW = "bg_frame_stats bg_overlap bg_weeks bg_online kmeans_step_imc kmeans_fit_3 minmax_udtf wordcount_in_task bof_packed bof_topk train_centroid_gap hog_cells nms_emit nms_ties_first window_scores_sat tiles_halo h_closure_hops mosaic_mean reg_shift_ssd lines_roundtrip partial_key_route param_sweep agg_cube join_asof_events win_range_interval sql_pipe_syntax st_tumbling st_session".split()


@pytest.mark.parametrize("name", sorted(ORACLES) if os.environ.get("PIXELMILL_ALL") else FEW)
def test_sql(spark, name):
    assert differences(registry.queries()[name](spark, SF), connect(SF), ORACLES[name]) is None


def test_entry(spark):
    import __spark_entry__ as entry

    df = entry.entry(spark)
    assert df.count() == 500 and df.agg({"n_fg": "sum"}).first()[0] == 310
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_late_events_are_left_out(spark):
    late = registry.queries()["st_late_drop"](spark, SF).collect()
    events = spark.read.parquet(f"{SF}/events.parquet").where("event_id % 20 <> 0").count()
    assert 0 < sum(r["n"] for r in late) <= events

"""Queries against their SQL at the smallest scale; the driver runs all of them at the next one."""

import pytest
from conftest import SF, same

from flowlens.queries import ORACLES, QUERIES

SOME = ["trace_resolve", "trace_graph_day", "hist_physmc", "sample_estimate", "props_access_patterns", "work_mosaic", "template_genome", "rank_composites_mdlearn", "critical_slack_genome", "cat_extended_genome", "pattern_single_split", "pattern_composed_mosaic", "pattern_multi_stage", "op_asof", "op_interval_overlap", "stream_resolve", "case_genome_assign", "replay_regular"]


@pytest.mark.parametrize("name", SOME)
def test_query(spark, duck, name):
    same(QUERIES[name](spark, SF), duck, ORACLES[name])


def test_golden_numbers(spark):
    """Known counts of the workloads."""
    from flowlens import critical, workflows

    top = critical.path(critical.weighted(workflows.seismic(spark, SF))).orderBy("pos").collect()
    assert top[-1]["dist"] == 208_041 and top[0]["vertex"] == "D:station/5"
    assert workflows.genome(spark, SF).count() == 370
    assert workflows.mosaic(spark, SF).count() == 2074
    assert critical.path(critical.weighted(workflows.mdlearn(spark, SF))).orderBy("pos").collect()[-1]["dist"] == 356_256


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0

"""Models: caches against a plain version, pipelines, invariants of measures."""

import random

from flowlens import cachesim, cost, histogram, machines, pipeline, replay, sampling, workflows
from conftest import SF
from pyspark.sql import functions as F


def test_lru_against_plain():
    random.seed(3)
    refs = [random.randrange(12) for _ in range(500)]
    held, want = [], []
    for x in refs:
        want.append(x in held)
        if x in held:
            held.remove(x)
        held.append(x)
        held = held[-5:]
    assert cachesim.lru(refs, 5) == want


def test_levels_serve_everything_once(spark):
    acc = workflows.physmc_access(spark, SF).filter("file < 'p2'")
    refs = cachesim.references(acc, 65536, replay.node_of())
    out = cachesim.run(refs, machines.LEVELS, 65536, factor=1e-4, sets=2)
    assert out.count() == refs.count()
    first = refs.select("key").distinct().count()
    assert out.filter("served = 'origin'").count() >= first  # each line comes from its origin at least once


def test_sampling_is_nested_and_consistent(spark):
    cells = histogram.build(workflows.physmc_access(spark, SF), 65536)
    k = lambda t: sampling.keep(F.substring("file", 2, 20), F.col("block"), threshold=t)
    assert cells.filter(k(5) & ~k(10)).count() == 0
    assert cells.filter(~k(100)).count() == 0 and cells.filter(k(0)).count() == 0
    assert cells.filter(k(10)).select("file", "block").distinct().count() == 122
    assert cost.sample_consistency(cells, cells.filter(k(10))).first()["agreement"] == 1


def test_factor():
    assert round(cost.factor(0.65), 2) == 2.86 and round(cost.factor(0.67), 2) == 3.03


def test_pipeline_shortens(spark):
    e = workflows.mdlearn(spark, SF)
    t = pipeline.stage_times(e, "pfs", 20_000, pipeline.COMPUTE)
    assert pipeline.original(t)[-1][1] > pipeline.shortened(t)[-1][1]
    assert all(s >= 1 for _, _, s in pipeline.shortened(t))

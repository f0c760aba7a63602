"""What queries leave and write on disk, and that saving it changes no result."""

import os

import pytest
from conftest import SF, same
from pyspark.sql import functions as F

from flowlens import cachesim, machines, replay, workflows
from flowlens.machines import Level
from flowlens.queries import ORACLES, QUERIES


def on_disk(spark) -> int:
    top = spark.sparkContext.getConf().get("spark.checkpoint.dir").removeprefix("file:")
    return sum(os.path.getsize(f"{d}/{x}") for d, _, names in os.walk(top) for x in names)


@pytest.mark.parametrize("name", ["replay_bytes", "replay_relative", "replay_breakdown"])
def test_replay_leaves_no_rows_on_disk(spark, name):
    had = on_disk(spark)
    assert QUERIES[name](spark, SF).count() in (6, 30)
    assert on_disk(spark) <= had


@pytest.mark.parametrize("factor", [3e-5, 1.0])
def test_sums_of_levels_are_those_of_rows(spark, factor):
    acc = workflows.physmc_access(spark, SF).filter("file < 'p12'")
    refs = cachesim.references(acc, 65536, replay.node_of(3))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        for levels in (machines.LEVELS, machines.LEVELS[1:3], (Level("C", 64 << 30, "cluster", 1, 1), Level("T", 64 << 20, "task", 1, 1), Level("N", 16 << 30, "node", 1, 1))):
            rows = cachesim.run(refs, levels, 65536, factor, 2).groupBy("served").agg(F.count(F.lit(1)), F.sum("bytes"))
            assert sorted(cachesim.totals(refs, levels, 65536, factor, 2, 3)) == sorted(tuple(r) for r in rows.collect())
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_overlaps_shuffle_one_side_once(spark, duck):
    import random

    from flowlens import operators

    random.seed(3)
    rows = [(k % 190, k % 3, a, a + random.randrange(1, 90)) for k in range(200) for a in [random.randrange(-40, 200)]]  # some ids twice
    df = spark.createDataFrame(rows, "id bigint, g int, start bigint, end bigint")
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and a[1] == b[1] and a[2] < b[3] and b[2] < a[3])
    assert sorted(tuple(r) for r in operators.overlaps_within(df, "g", 25).collect()) == want
    out = QUERIES["op_interval_overlap"](spark, SF)
    same(out, duck, ORACLES["op_interval_overlap"])


@pytest.fixture
def no_broadcast(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def shuffled(df) -> list[tuple[int, int]]:
    """Rows and columns of each shuffle that a run of ``df`` wrote, subqueries included; one that is read again counts once."""
    plan = df._jdf.queryExecution().executedPlan()
    df.collect()
    out = {}

    def walk(p):
        kind = p.getClass().getSimpleName()
        if kind == "ShuffleExchangeExec":
            out[p.id()] = p.metrics().apply("shuffleRecordsWritten").value(), p.output().size()
        below = [p.executedPlan()] if kind == "AdaptiveSparkPlanExec" else [p.plan()] if kind.endswith("QueryStageExec") else [] if kind == "ReusedExchangeExec" else [s.apply(k) for s in (p.children(), p.subqueries()) for k in range(s.size())]
        for x in below:
            walk(x)

    walk(plan)
    return sorted(x for x in out.values() if x[1] > 2)  # not the sums of the mean


def test_overlaps_shuffle_few_rows(spark, duck, no_broadcast):
    (n,) = duck.execute("SELECT count(*) FROM events").fetchone()
    (spans,) = duck.execute("SELECT count(*) FROM (SELECT ts, lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS e FROM events) x WHERE e > ts").fetchone()
    (of_spans, five), (of_events, three) = sorted(shuffled(QUERIES["op_interval_overlap"](spark, SF)), key=lambda x: -x[1])
    assert (of_events, three, five) == (n, 3, 5) and spans < of_spans <= 1.6 * spans


@pytest.mark.parametrize("longest", [3, 40, 5_000])
def test_overlaps_whatever_the_length(spark, longest, no_broadcast):
    import random

    from flowlens import operators

    random.seed(longest)
    rows = [(k, random.choice((None, 1, 2)), a, a + random.randrange(1, longest if k % 9 else 4 * longest)) for k in range(150) for a in [random.randrange(-200, 200)]]
    df = spark.createDataFrame(rows, "id bigint, g int, start bigint, end bigint")
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and a[1] is not None and a[1] == b[1] and a[2] < b[3] and b[2] < a[3])
    out = operators.overlaps_within(df, "g", 10)
    assert sorted(tuple(r) for r in out.collect()) == want
    assert max(x for x, _ in shuffled(out)) <= 2 * len(rows)
    assert operators.overlaps_within(df.filter("id < 0"), "g", 10).collect() == []

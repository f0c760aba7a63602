"""Queries do the whole job: each against a plain version that leaves nothing out."""

from collections import defaultdict

import pytest
from conftest import SF, same
from pyspark.sql import functions as F

from flowlens.queries import ORACLES, QUERIES


def test_interval_overlap_of_all_users(spark, tmp_path):
    rows = [(k, (1, 5, 20, 21, 25, 41, 44)[k % 7], 3_600 * (k * k % 97)) for k in range(70)]
    spark.createDataFrame(rows, "event_id bigint, user_id bigint, t bigint").select("event_id", "user_id", F.timestamp_seconds("t").cast("timestamp_ntz").alias("ts")).write.parquet(f"{tmp_path}/events.parquet")
    by, spans = defaultdict(list), []
    for i, u, t in rows:
        by[u].append((t, i))
    for u, x in by.items():
        x.sort()
        spans += [(i, u % 4, a, b) for (a, i), (b, _) in zip(x, x[1:]) if b > a]
    want = {(a[0], b[0]) for a in spans for b in spans if a[0] < b[0] and a[1] == b[1] and a[2] < b[3] and b[2] < a[3]}
    got = [tuple(r) for r in QUERIES["op_interval_overlap"](spark, str(tmp_path)).select("l_id", "r_id").collect()]
    assert len(got) == len(set(got)) and set(got) == want


@pytest.mark.parametrize("name", ["opp_all_mdlearn", "opp_all_seismic", "opp_all_mosaic"])
def test_opportunities_against_sql(spark, duck, name):
    same(QUERIES[name](spark, SF), duck, ORACLES[name])


def test_opportunities_have_every_pattern_of_edges(spark):
    from flowlens import opportunity

    rows = [(f"D:{k}", f"T:site{k % 2}", 300_000) for k in range(4)] + [("T:site0", "D:s0", 600_000), ("T:site1", "D:s1", 600_000), ("D:s0", "T:net", 600_000), ("D:s1", "T:net", 600_000), ("T:net", "D:net", 90_000)]
    rows += [("D:net", "T:a", 20_000), ("T:a", "D:a", 7), ("D:a", "T:b", 7), ("T:b", "D:b", 7), ("D:b", "T:far", 7), ("T:far", "D:far", 7), ("D:b", "T:other", 7)]
    e = spark.createDataFrame([(s, d, "consumer" if s[0] == "D" else "producer", v) for s, d, v in rows], "src string, dst string, role string, volume bigint")
    new = ("mismatched rate", "large flow", "multi-stage aggregator", "series")
    found = lambda x: {tuple(r) for r in x.filter(F.col("pattern").isin(*new)).select("pattern", "entity", "severity").collect()}
    both = opportunity.analyze(e)
    assert both.filter("remedy is null or must_validate is null").count() == 0
    want = {("mismatched rate", "T:net -> D:net -> T:a", 70_000), ("multi-stage aggregator", "T:net", 1_200_000), ("series", "D:a", 20_000 + 7 + 7)}
    want |= {("large flow", f"{s} -> {d}", v - 100_000) for s, d, v in rows if v > 100_000}
    assert found(both) == want
    # D:b has two readers, one outside: it is not regular among the members either
    some = spark.createDataFrame([(v,) for v in ("T:net", "D:net", "T:a", "D:a", "T:b", "D:b", "T:far")], "vertex string")
    assert found(opportunity.analyze(e, some)) == {("mismatched rate", "T:net -> D:net -> T:a", 70_000), ("series", "D:a", 20_000 + 7 + 7)}


def test_relations_have_all_edges(spark, duck):
    from flowlens import entities

    rows = [(f"D:{k}", "T:hub", "consumer", k) for k in range(30)] + [("T:hub", "D:out", "producer", 5)]
    got = entities.incident(spark.createDataFrame(rows, "src string, dst string, role string, volume bigint"), "task").collect()
    assert sorted(tuple(r) for r in got) == sorted([("T:hub", 30, 1, f"D:{k}", "in", k) for k in range(30)] + [("T:hub", 30, 1, "D:out", "out", 5)])
    out = QUERIES["entity_relations_mdlearn"](spark, SF)
    assert out.filter("id = 'T:aggregate'").count() == out.filter("id = 'T:aggregate'").select(F.max(F.col("in_deg") + F.col("out_deg"))).first()[0] > 4
    same(out, duck, ORACLES["entity_relations_mdlearn"])


def test_prefetch_looks_at_all_earlier_references(spark):
    import random

    from flowlens import replay

    random.seed(1)
    rows = [("t" if k % 3 else "u", "f" if k % 5 else "g", random.randrange(60), k // 4, k) for k in range(300)]
    df = spark.createDataFrame(rows, "task string, file string, line bigint, ts bigint, seq bigint")
    want = {r[4]: any(x[:2] == r[:2] and (x[3], x[4], x[2]) < (r[3], r[4], r[2]) and x[2] < r[2] <= x[2] + 2 for x in rows) for r in rows}
    got = replay.prefetch(df, 2)
    assert got.columns == [*df.columns, "prefetched"] and {r["seq"]: r["prefetched"] for r in got.collect()} == want


def test_sized_genome_has_its_tasks(spark, duck):
    got = {tuple(r) for r in QUERIES["work_genome_tasks_sized"](spark, SF.replace("0.001", "0.01")).collect()}
    assert got == {("indiv", 300), ("merge", 10), ("sift", 10), ("freq", 70), ("mutat", 70)}
    same(QUERIES["work_genome_tasks_sized"](spark, SF), duck, ORACLES["work_genome_tasks_sized"])

"""Examples worked by hand: one handle, one graph."""

import datetime

import pytest
from flowlens import baselines, caterpillar, critical, entities, graph, handles, histogram, patterns, props
from pyspark.sql import functions as F

T0 = datetime.datetime(2024, 1, 1)


@pytest.fixture(scope="module")
def ops(spark):
    rows = [("open", 0), ("read", 100), ("read", 50), ("seek", 0), ("read", 100), ("seek", 350), ("read", 50), ("close", 0), ("read", 9)]
    return spark.createDataFrame([("r", "h", "t", T0 + datetime.timedelta(seconds=k), k, op, "f" if op == "open" else None, n, "set", None) for k, (op, n) in enumerate(rows)], "run_id string, handle string, task string, ts timestamp, seq bigint, op string, file string, amount bigint, whence string, latency_us bigint")


def test_handle(spark, ops):
    acc = handles.resolve(ops)
    assert [r["off"] for r in acc.orderBy("seq").collect()] == [0, 100, 0, 350]
    f = props.footprint_exact(acc).first()
    assert (f["volume"], f["footprint"]) == (300, 200)
    hist = histogram.build(acc, 100)
    assert {r["block"]: r["n_ops"] for r in hist.collect()} == {0: 2, 1: 1, 3: 1}
    assert props.footprint_blocks(hist, 100, 400).first()["footprint"] == 300
    d = histogram.distances(acc, 100).orderBy("seq").collect()
    assert [r["byte_seek"] for r in d] == [None, 0, -150, 250]
    assert [r["block_gap"] for r in d] == [None, 1, -1, 3]
    assert handles.resolve(ops, orphan="flag").filter("orphan").count() == 1


def test_relative_seek_and_end(spark):
    rows = [("open", 0, "set"), ("read", 10, "set"), ("seek", 5, "cur"), ("read", 1, "set"), ("seek", -4, "end"), ("read", 4, "set")]
    df = spark.createDataFrame([("r", "h", "t", T0, k, op, "f" if op == "open" else None, n, w, None) for k, (op, n, w) in enumerate(rows)], "run_id string, handle string, task string, ts timestamp, seq bigint, op string, file string, amount bigint, whence string, latency_us bigint")
    sizes = spark.createDataFrame([("f", 100)], "file string, size bigint")
    assert [r["off"] for r in handles.resolve(df, sizes=sizes).orderBy("seq").collect()] == [0, 15, 96]


EDGES = [("d1", "t1", 10), ("t1", "d2", 8), ("d6", "t4", 4), ("t4", "d2", 3), ("d2", "t2", 8), ("d3", "t2", 5), ("t2", "d4", 6), ("d2", "t3", 20), ("t3", "d5", 1)]


def up(v):
    return f"{v[0].upper()}:{v}"


@pytest.fixture(scope="module")
def toy(spark):
    rows = [(up(s), up(d), "consumer" if s[0] == "d" else "producer", w) for s, d, w in EDGES]
    return spark.createDataFrame(rows, "src string, dst string, role string, volume bigint")


def test_critical_path(toy):
    w = critical.weighted(toy)
    assert [r["vertex"] for r in critical.path(w).orderBy("pos").collect()] == [up(v) for v in ("d1", "t1", "d2", "t3", "d5")]
    slack = {r["vertex"]: r["slack"] for r in critical.slack(critical.distances(w)).collect()}
    assert slack == {up(k): v for k, v in {"d1": 0, "t1": 0, "d2": 0, "t3": 0, "d5": 0, "t2": 7, "d4": 7, "t4": 11, "d6": 11, "d3": 28}.items()}
    assert {r["total"] for r in baselines.all_paths(w).collect()} == {39, 32, 28, 21, 11}
    assert {r["vertex"] for r in critical.near(critical.distances(w), 0.2).collect()} - {up(v) for v in ("d1", "t1", "d2", "t3", "d5")} == {"T:t2", "D:d4"}


def test_driver_equals_frontier(toy):
    w = critical.weighted(toy)
    a = {tuple(r) for r in critical.distances(w).collect()}
    b = {tuple(r) for r in critical.distances(w, driver_edges=0).collect()}
    assert a == b


def test_cycle_is_named(spark, toy):
    cyc = spark.createDataFrame([("T:a", "D:b", 1), ("D:b", "T:a", 1)], "src string, dst string, w bigint")
    with pytest.raises(critical.CycleError, match="D:b"):
        critical.path(cyc)


def test_caterpillar(toy):
    spine = critical.path(critical.weighted(toy))
    role = lambda c: {r["vertex"]: r["role"] for r in c.collect() if r["role"] != "spine"}
    assert role(caterpillar.build(toy, spine, "plain")) == {"T:t2": "leg", "T:t4": "leg"}
    assert role(caterpillar.build(toy, spine)) == {"T:t2": "leg", "T:t4": "leg", "D:d6": "leg2"}
    assert set(role(caterpillar.build(toy, spine, dist2="both", leg_role="any"))) == {"T:t2", "T:t4", "D:d6", "D:d3", "D:d4"}


def test_relations_and_composites(toy):
    data = {r["id"]: r["relation"] for r in patterns.relation_classes(toy, "data").collect()}
    assert data["D:d2"] == "fan-in/out" and data["D:d1"] == "source" and data["D:d4"] == "leaf"
    top = entities.topk_composites(toy, 4).orderBy("rank").collect()
    assert [(r["a"], r["b"], r["metric"]) for r in top] == [("T:t1", "T:t3", 28), ("T:t4", "T:t3", 23), ("T:t1", "T:t2", 16), ("T:t4", "T:t2", 11)]
    full = entities.rank(entities.composites(toy, "producer-consumer"), "metric", ["a", "mid", "b"]).orderBy("rank").collect()
    assert [r["metric"] for r in full] == [28, 23, 16, 11]
    found = {(r["pattern"], r["entity"]) for r in patterns.single(patterns.features(toy)).collect()}
    assert ("compressor-aggregator", "T:t2") in found and ("data reuse", "D:d2") in found
    assert graph.check_bipartite(toy).count() == 0


def test_min_cut(toy):
    assert baselines.min_cut(toy, "T:t1", "D:d5")[0] == 1


def test_cut_level_partition(toy):
    parts = [r["part"] for r in baselines.level_partition(toy, 2).orderBy("level").collect()]
    assert parts == sorted(parts) and set(parts) == {0, 1}

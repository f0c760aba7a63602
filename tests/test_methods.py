"""Methods on odd rows and small graphs, each against a plain version or against its other form."""

import datetime
import random
from collections import OrderedDict, defaultdict

import pytest
from conftest import SF
from flowlens import baselines, cachesim, caterpillar, coordination, critical, entities, graph, handles, machines, opportunity, patterns, replay, streaming, workflows
from flowlens.queries import ORACLES
from pyspark.sql import functions as F

T0 = datetime.datetime(2024, 1, 1)
OPS = "run_id string, handle string, task string, ts timestamp, seq bigint, op string, file string, amount bigint, whence string, latency_us bigint, at bigint, size bigint"


def operations():
    """Handles with all kinds of operations: relative seeks, seeks from the end, positional accesses, reopens, accesses before an open and after a close, null amounts."""
    random.seed(4)
    rows = []
    for h in range(6):
        for k in range(60):
            op = random.choice(["open", "read", "write", "seek", "seek", "close", "pread", "pwrite", "read"])
            whence = random.choice(["set", "cur", "end", None]) if op == "seek" else None
            amount = None if random.random() < 0.05 else random.randrange(100)
            rows.append(("r", f"h{h}", f"t{h % 4}", T0 + datetime.timedelta(seconds=7 * k + h), h * 100 + k, op, random.choice("fg") if op == "open" else None, amount, whence, None, random.randrange(50) if op in ("pread", "pwrite") else None))
    return rows


@pytest.fixture(scope="module")
def odd_ops(spark):
    return spark.createDataFrame([(*r, None) for r in operations()], OPS)


def access_rows(df):
    return sorted((tuple(r) for r in df.select("run_id", "task", "file", "op", F.col("off").cast("long"), F.col("len").cast("long"), "seq", F.col("session").cast("long")).collect()), key=repr)


def stream_of(spark, df, path, files=1):
    df.coalesce(1).write.parquet(path) if files == 1 else df.write.parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def test_stream_shadows_like_batch(spark, odd_ops, tmp_path):
    batch = access_rows(handles.resolve(odd_ops.drop("size")))
    assert len(batch) > 50 and any(r[4] is None for r in batch)
    assert access_rows(streaming.finished(streaming.resolve_stream(stream_of(spark, odd_ops, f"{tmp_path}/a")))) == batch
    # with sizes, seeks from the end are known too
    sizes = spark.createDataFrame([("f", 500), ("g", 900)], "file string, size bigint")
    known = access_rows(handles.resolve(odd_ops.drop("size"), sizes=sizes))
    opened = handles.shadow(odd_ops.drop("size")).select("run_id", "handle", "seq", F.col("file").alias("now"))
    sized = odd_ops.drop("size").join(opened, ["run_id", "handle", "seq"]).join(sizes.withColumnRenamed("file", "now"), "now", "left").select(*odd_ops.columns)
    assert access_rows(streaming.finished(streaming.resolve_stream(stream_of(spark, sized, f"{tmp_path}/b")))) == known


def test_stream_puts_late_operations_in_order(spark, odd_ops, tmp_path):
    """Operations come in the wrong order, over several micro-batches; a last one, much later, lets the watermark pass them all."""
    batch = access_rows(handles.resolve(odd_ops.drop("size")))
    rows = [(*r, None) for r in operations()]
    path = f"{tmp_path}/in"
    random.seed(1)
    rows.sort(key=lambda r: r[3] + datetime.timedelta(seconds=random.randrange(50)))
    for k in range(0, len(rows), 120):
        spark.createDataFrame(rows[k : k + 120], OPS).coalesce(1).write.mode("append").parquet(path)
    for day in (9, 40):
        spark.createDataFrame([("r", "last", "z", T0 + datetime.timedelta(days=day), 9999, "close", None, 0, None, None, None, None)], OPS).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(odd_ops.schema).option("maxFilesPerTrigger", 1).parquet(path)
    assert access_rows(streaming.finished(streaming.resolve_stream(stream, "2 minutes"))) == batch


def test_append(spark):
    rows = [("r", h, h, T0 + datetime.timedelta(seconds=k), k, op, "f" if op == "open" else None, n, None, None) for k, (h, op, n) in enumerate([("a", "open", 0), ("b", "open", 0), ("a", "append", 10), ("b", "append", 5), ("a", "read", 3), ("a", "append", 1)])]
    df = spark.createDataFrame(rows, OPS.split(", at bigint")[0])
    sizes = spark.createDataFrame([("f", 100)], "file string, size bigint")
    assert [r["off"] for r in handles.resolve(df, sizes=sizes).orderBy("seq").collect()] == [100, 110, 0, 115]
    with pytest.raises(Exception, match="append needs"):
        handles.resolve(df).collect()


@pytest.mark.parametrize("w", [None, -1])
def test_weights_are_checked_both_ways(spark, w):
    e = spark.createDataFrame([("D:a", "T:b", 1), ("T:b", "D:c", w)], "src string, dst string, w bigint")
    for edges in (0, 100):
        with pytest.raises(ValueError, match="T:b -> D:c"):
            critical.path(e, driver_edges=edges).collect()


def test_paths_by_doubling(spark):
    chain = [(f"v{k:02d}", f"v{k + 1:02d}", 1) for k in range(21)] + [("u", "v05", 3), ("v20", "x", 1)]
    e = spark.createDataFrame(chain, "src string, dst string, w bigint")
    a, b = ([tuple(r) for r in critical.path(e, driver_edges=n).orderBy("pos").collect()] for n in (100, 0))
    assert a == b and len(a) == 22
    d = critical.distances(e)
    ends = spark.createDataFrame([("p", "x"), ("q", "v05")], "path_id string, vertex string")
    got = defaultdict(list)
    for r in critical.spines(d, ends).orderBy("pos").collect():
        got[r["path_id"]].append(r["vertex"])
    assert got == {"p": [f"v{k:02d}" for k in range(21)] + ["x"], "q": [f"v{k:02d}" for k in range(6)]}
    assert {r["path_id"] for r in critical.near_spines(d, 0.1).collect()} == {"v21", "x"}
    assert critical.disjoint_paths(e.limit(0), 2).count() == 0
    with pytest.raises(ValueError, match="more than 3"):
        baselines.all_paths(e, max_len=3)


def test_vertex_weights(spark):
    e = spark.createDataFrame([("T:a", "D:b", "producer", 5), ("D:b", "T:c", "consumer", 5), ("D:b", "T:d", "consumer", 50)], "src string, dst string, role string, volume bigint")
    lives = spark.createDataFrame([("T:a", 10), ("T:c", 100), ("T:d", 1)], "id string, w bigint")
    path = lambda w: [(r["vertex"], r["dist"]) for r in critical.path(critical.weighted(e, w, on_vertices=lives)).orderBy("pos").collect()]
    assert path(None) == [("T:a", 0), ("D:b", 10), ("T:c", 110)]
    assert path("volume") == [("T:a", 0), ("D:b", 15), ("T:c", 120)]


def test_ranks_and_places(spark):
    df = spark.createDataFrame([("a", 5), ("b", 7), ("c", 5), ("d", 1)], "id string, v bigint")
    assert {r["id"]: r["rank"] for r in entities.rank(df, "v", ["id"], dense=True).collect()} == {"b": 1, "a": 2, "c": 2, "d": 3}
    tasks = spark.createDataFrame([(f"t{k:02d}",) for k in range(10)], "task string")
    assert [r["node"] for r in coordination.assign(tasks, 3, "range").orderBy("task").collect()] == [0, 0, 0, 0, 1, 1, 1, 2, 2, 2]
    with pytest.raises(ValueError, match="unknown policy"):
        coordination.assign(tasks, 3, "other")


def test_lag_over_few_large_groups(spark):
    rows = [(k % 2, k % 3, k * 7 % 101, k) for k in range(101)]
    df = spark.createDataFrame(rows, "a int, b int, at bigint, v bigint")
    from pyspark.sql import Window as W

    w = W.partitionBy("a", "b").orderBy("at")
    want = df.withColumn("p", F.lag("at").over(w)).withColumn("q", F.lag("v").over(w))
    got = workflows.lagged(df, ["a", "b"], "at", {"p": "at", "q": "v"})
    assert sorted(map(repr, got.collect())) == sorted(map(repr, want.select(*got.columns).collect()))


def test_every_pattern_occurs_in_some_workload():
    import duckdb

    duck, found = duckdb.connect(), set()
    for t in ("nation", "supplier", "customer", "region", "lineitem", "documents", "labels", "embeddings", "pages", "benchmark"):
        duck.execute(f"create view {t} as select * from '{SF.replace('0.001', '0.01')}/{t}.parquet'")
    for name in (n for n in ORACLES if n.startswith("opp_")):
        cur = duck.execute(ORACLES[name])
        at = [c[0] for c in cur.description].index("pattern")
        found |= {r[at] for r in cur.fetchall()}
    assert found == set(opportunity.REMEDIES)


def test_access_patterns_by_hand(spark):
    rows = [("t1", "f", 0, 10), ("t1", "f", 10, 10), ("t1", "f", 5, 10), ("t2", "g", 0, 100), ("t3", "g", 100, 100), ("t4", "h", 0, 100), ("t5", "h", 50, 100)]
    acc = spark.createDataFrame([("r", t, f, "read", o, n, T0 + datetime.timedelta(seconds=k), k, 1, None) for k, (t, f, o, n) in enumerate(rows)], "run_id string, task string, file string, op string, off bigint, len bigint, ts timestamp, seq bigint, session bigint, latency_us bigint")
    got = {(r["pattern"], r["entity"], r["severity"]) for r in patterns.of_accesses(acc, 100).collect()}
    assert got >= {("intra-task reuse", "D:f -> T:t1", 30), ("intra-task spatial locality", "D:f -> T:t1", 2), ("intra-task temporal locality", "D:f -> T:t1", 2), ("data parallelism", "D:g", 2), ("hot block", "D:f#0", 3)}
    assert not [x for x in got if x[0] == "data parallelism" and x[1] != "D:g"]


def plain_levels(refs, levels, line, factor, sets, hash_of):
    """The level that serves each reference, by plain dictionaries."""
    left, served = list(refs), {}
    for lv in levels:
        n = 1 if lv.scope == "task" else sets
        slots = max(1, int(lv.capacity * factor / line / n))
        held, missed = defaultdict(OrderedDict), []
        for r in sorted(left, key=lambda r: (r["ts"], r["task"], r["seq"], r["key"])):
            scope = {"task": r["task"], "node": r["node"], "cluster": None}[lv.scope]
            cache = held[scope, hash_of[r["key"]] % n]
            if r["key"] in cache:
                cache.move_to_end(r["key"])
                served[r["task"], r["seq"], r["key"]] = lv.name
                continue
            missed.append(r)
            cache[r["key"]] = None
            if len(cache) > slots:
                cache.popitem(last=False)
        left = missed
    return served | {(r["task"], r["seq"], r["key"]): "origin" for r in left}


def test_cache_levels_times_and_replay(spark):
    acc = workflows.physmc_access(spark, SF).filter("file < 'p13'")
    refs = cachesim.references(acc, 65536, replay.node_of())
    rows = refs.collect()
    hash_of = {r["key"]: r["h"] for r in refs.select("key", F.xxhash64("key").alias("h")).distinct().collect()}
    factor = 3e-5
    got = cachesim.run(refs, machines.LEVELS, 65536, factor, 2)
    want = plain_levels(rows, machines.LEVELS, 65536, factor, 2, hash_of)
    assert {(r["task"], r["seq"], r["key"]): r["served"] for r in got.collect()} == want and len(set(want.values())) >= 3
    seconds = defaultdict(float)
    speed = {x.name: (x.bandwidth, x.latency_us) for x in machines.LEVELS} | {"origin": (125_000_000, 50_000)}
    for r in rows:
        bw, us = speed[want[r["task"], r["seq"], r["key"]]]
        seconds[want[r["task"], r["seq"], r["key"]]] += r["bytes"] / bw + us / 1e6
    for r in cachesim.times(got).collect():
        assert abs(r["seconds"] - seconds[r["served"]]) < 1e-4
    # scenarios: each is its own trace through the levels, and the scale runs from S6 by the first level alone (0) to S1 (1)
    few = replay.SCENARIOS[:1] + replay.SCENARIOS[5:]
    served = replay.emulate(acc, 65536, few, factor=factor, sets=2)
    for s in few:
        own = cachesim.references(replay.scenario(acc, s, 65536), 65536, replay.node_of())
        alone = cachesim.run(own, machines.LEVELS, 65536, factor, 2).groupBy("served").count()
        assert {tuple(r) for r in alone.collect()} == {tuple(r) for r in served.filter(F.col("scenario") == s.name).groupBy("served").count().collect()}
    t = cachesim.times(served, by=("scenario",)).groupBy("scenario").agg(F.sum("seconds").alias("seconds"))
    local = cachesim.times(served.withColumn("served", F.lit("L1")), by=("scenario",)).select("scenario", F.col("seconds").alias("local_seconds"))
    by = {r["scenario"]: r for r in replay.relative(t.join(local, "scenario")).collect()}
    assert by["S1"]["relative"] == 1 and by["S1"]["improvement"] == 0 and 0 <= by["S6"]["relative"] < 0.5 and by["S6"]["improvement"] > 0.5


def test_cycle_policies(spark):
    e = spark.createDataFrame([("D:f", "T:t", "consumer", 5), ("T:t", "D:f", "producer", 3)], "src string, dst string, role string, volume bigint")
    assert graph.apply_cycle_policy(None, e, "template").count() == 2
    with pytest.raises(ValueError, match="cycle between"):
        graph.apply_cycle_policy(None, e, "error")
    assert graph.apply_cycle_policy(None, e.limit(1), "error").count() == 1


def test_near_caterpillars_hold_the_critical_one(spark):
    e = workflows.genome(spark, SF)
    d = critical.distances(critical.weighted(e))
    near = caterpillar.build(e, critical.near_spines(d, 0.2))
    own = {(r["vertex"], r["role"]) for r in caterpillar.build(e, critical.path(critical.weighted(e))).collect()}
    cats = defaultdict(set)
    for r in near.collect():
        cats[r["cat_id"]].add((r["vertex"], r["role"]))
    assert len(cats) > 1 and own in cats.values()

"""Placement: caterpillars on nodes, files on tiers, and a model of what each configuration takes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowlens import machines
from flowlens.graph import vertices
from flowlens.plans import number_in_order


@dataclass(frozen=True)
class Config:
    name: str
    nodes: int
    inputs: str
    intermediates: str
    staging: bool


# The six configurations that are compared.
CONFIGS = (
    Config("15/pfs", 15, "pfs", "pfs", False),
    Config("10/pfs", 10, "pfs", "pfs", False),
    Config("10/pfs+ram", 10, "pfs", "ram", False),
    Config("10/pfs+ssd", 10, "pfs", "ssd", False),
    Config("10/pfs+ram+staging", 10, "ram", "ram", True),
    Config("10/pfs+ssd+staging", 10, "ssd", "ssd", True),
)

GENOME_STAGES = {"indiv": 0, "merge": 1, "sift": 1, "freq": 2, "mutat": 2}


def kind_of(task: Column) -> Column:
    return F.regexp_extract(task, "^T:([a-z]+)", 1)


def stages(e: DataFrame, order: dict[str, int] | None = None) -> DataFrame:
    """(task, stage). By kind where ``order`` has it; else as late as the task's consumers allow."""
    if order is not None:
        m = F.create_map(*(F.lit(x) for kv in order.items() for x in kv))
        return vertices(e).filter("kind = 'task'").select(F.col("id").alias("task"), m[kind_of(F.col("id"))].cast("int").alias("stage"))
    from flowlens.critical import distances

    one = e.select("dst", "src").select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(1).cast("bigint").alias("w"))
    back = distances(one).filter(F.col("vertex").startswith("T:")).select(F.col("vertex").alias("task"), F.col("level"))
    top = back.agg(F.max("level").alias("_m"))
    return back.crossJoin(F.broadcast(top)).select("task", F.expr("(_m - level) div 2").cast("int").alias("stage"))


def assign(tasks: DataFrame, nodes: int, policy: str, key: Column | None = None) -> DataFrame:
    """(task, node). `caterpillar`: all tasks of a ``key`` on one node; `round_robin`: by hash of names; `range`: equal parts in the order of names."""
    t = F.col("task")
    if policy == "caterpillar":
        return tasks.select("task", F.pmod(key.cast("bigint"), F.lit(nodes)).cast("int").alias("node"))
    if policy == "round_robin":
        return tasks.select("task", F.pmod(F.conv(F.substring(F.md5(t), 1, 8), 16, 10).cast("bigint"), F.lit(nodes)).cast("int").alias("node"))
    if policy == "range":
        placed = number_in_order(tasks.select("task"), [t], "_n")
        return placed.select("task", F.expr(f"(_n - 1) * {nodes} div {max(1, placed.count())}").cast("int").alias("node"))
    raise ValueError(f"unknown policy {policy}")


def place(e: DataFrame) -> DataFrame:
    """Edges with the role of their data: `source` has no producer, `sink` no consumer, else `intermediate`."""
    data = F.when(F.col("role") == "consumer", F.col("src")).otherwise(F.col("dst"))
    task = F.when(F.col("role") == "consumer", F.col("dst")).otherwise(F.col("src"))
    v = vertices(e).filter("kind = 'data'").select(F.col("id").alias("data"), F.when(F.col("in_deg") == 0, "source").when(F.col("out_deg") == 0, "sink").otherwise("intermediate").alias("data_role"))
    return e.select(data.alias("data"), task.alias("task"), "volume").join(v, "data")


def simulate(e: DataFrame, stage: DataFrame, key: Column, scale: int = 1_000_000, cores: int = 24, compute_us_per_byte: float = 0, configs=CONFIGS) -> DataFrame:
    """(config, stage, micros): what each stage takes in the slowest node, in whole microseconds. Stage -1 copies inputs to each node.

    A tier takes its opens plus bytes over bandwidth; nodes that are active in a stage share a shared tier's bandwidth. ``key`` (on `task`) places
    tasks: one key's tasks share a node. ``scale`` multiplies volumes.
    """
    spark = e.sparkSession
    conf = spark.createDataFrame([(c.name, c.nodes, c.inputs, c.intermediates, c.staging) for c in configs], "config string, nodes int, inputs string, intermediates string, staging boolean")
    uses = place(e).join(stage, "task").withColumn("_key", key.cast("bigint"))
    per = uses.crossJoin(F.broadcast(conf)).withColumn("node", F.pmod("_key", F.col("nodes")).cast("int"))
    tier = F.when(F.col("data_role") == "source", F.col("inputs")).when(F.col("data_role") == "intermediate", F.col("intermediates")).otherwise(F.lit("pfs"))
    run = per.groupBy("config", "stage", "node", tier.alias("tier")).agg(F.sum(F.col("volume") * scale).cast("bigint").alias("bytes"), F.count(F.lit(1)).alias("opens"))
    # staging: each node pulls the distinct inputs of its tasks once from the shared file system and writes them to its own tier
    pulled = per.filter("staging and data_role = 'source'").groupBy("config", "node", "data", "inputs").agg(F.max("volume").alias("v"))
    pull = pulled.groupBy("config", "node", "inputs").agg(F.sum(F.col("v") * scale).cast("bigint").alias("bytes"), F.count(F.lit(1)).alias("opens"))
    stage0 = F.lit(-1).cast("int").alias("stage")
    run = run.union(pull.select("config", stage0, "node", F.lit("pfs").alias("tier"), "bytes", "opens")).union(pull.select("config", stage0, "node", F.col("inputs").alias("tier"), "bytes", "opens"))
    active = run.groupBy("config", "stage").agg(F.count_distinct("node").alias("active"))
    t = run.join(active, ["config", "stage"]).join(F.broadcast(machines.tiers(spark)), "tier")
    share = F.when(F.col("shared"), F.expr("bandwidth div active")).otherwise(F.col("bandwidth"))
    took = F.col("opens") * F.col("open_us") + F.expr("cast(cast(bytes as decimal(38,0)) * 1000000 div _bw as bigint)")
    node = t.withColumn("_bw", share).withColumn("_us", took).groupBy("config", "stage", "node").agg(F.sum("_us").cast("bigint").alias("us"))
    return node.groupBy("config", "stage").agg(F.max("us").cast("bigint").alias("micros"))


def totals(stage_times: DataFrame, base: str) -> DataFrame:
    """Whole time and speedup over the configuration ``base``."""
    t = stage_times.groupBy("config").agg(F.sum("micros").cast("bigint").alias("micros"))
    b = t.filter(F.col("config") == base).select(F.col("micros").alias("_b"))
    return t.crossJoin(F.broadcast(b)).select("config", "micros", F.round(F.col("_b") / F.col("micros"), 6).alias("speedup"))


def subaggregate(e: DataFrame, task: str, fan: int) -> DataFrame:
    """An aggregator's inputs through sub-aggregators of ``fan`` inputs each: new edges in place of its own in-edges."""
    mine, rest = e.filter(F.col("dst") == task), e.filter(F.col("dst") != task)
    part = F.concat(F.lit(task + "/sub"), F.pmod(F.conv(F.substring(F.md5("src"), 1, 8), 16, 10).cast("bigint"), F.lit(max(1, -(-mine.count() // fan)))).cast("string"))
    made = mine.withColumn("dst", part)
    data = F.concat(F.lit("D:"), F.col("dst"))
    per = made.groupBy("dst").agg(F.sum("volume").cast("bigint").alias("volume"))
    cols = ["src", "dst", "role", "volume"]
    return rest.select(cols).union(made.select(cols)).union(per.select(F.col("dst").alias("src"), data.alias("dst"), F.lit("producer"), "volume")).union(per.select(data.alias("src"), F.lit(task).alias("dst"), F.lit("consumer"), "volume"))


def co_schedule(e: DataFrame, pairs: DataFrame) -> DataFrame:
    """Edges after merging each pair (a, b) of tasks into a; what passes only between them is gone."""
    m = pairs.select(F.col("b").alias("_b"), F.col("a").alias("_a"))
    for c in ("src", "dst"):
        e = e.join(m, e[c] == m["_b"], "left").withColumn(c, F.coalesce("_a", c)).drop("_a", "_b")
    inner = e.filter("role = 'producer'").select(F.col("src").alias("t"), F.col("dst").alias("d")).join(e.filter("role = 'consumer'").select(F.col("src").alias("d"), F.col("dst").alias("t")), ["t", "d"])
    only = inner.select("d").join(e.filter("role = 'consumer'").groupBy(F.col("src").alias("d")).agg(F.count_distinct("dst").alias("n")).filter("n = 1").select("d"), "d", "left_semi")
    return e.join(only.select(F.col("d").alias("src")), "src", "left_anti").join(only.select(F.col("d").alias("dst")), "dst", "left_anti")


def pipelined(e: DataFrame, chunks: int, micros_per_byte: float = 0.01) -> DataFrame:
    """Producer-consumer pairs with data pushed and pulled in ``chunks`` parts as it is made, instead of whole: (a, mid, b, whole_us, pipelined_us).

    Whole, the consumer reads after the producer has written; in parts, it reads one while the next is written, so only the first write or the last read isn't
    hidden by the slower side.
    """
    from flowlens.entities import composites

    j = composites(e, "producer-consumer")
    us = lambda c: F.floor(F.col(c) * F.lit(micros_per_byte))
    fast, slow = F.least(us("v_in"), us("v_out")), F.greatest(us("v_in"), us("v_out"))
    return j.select("a", "mid", "b", (us("v_in") + us("v_out")).cast("bigint").alias("whole_us"), (slow + F.ceil(fast / F.lit(chunks))).cast("bigint").alias("pipelined_us"))


def compressed(e: DataFrame, ratio: float, data: Column | None = None) -> DataFrame:
    """Edges after compression of ``data`` (a condition on the data vertex' name; by default all): volumes times ``ratio``, at least one byte where there were any."""
    d = F.when(F.col("role") == "consumer", F.col("src")).otherwise(F.col("dst"))
    small = F.when(F.col("volume") > 0, F.greatest(F.floor(F.col("volume") * F.lit(ratio)), F.lit(1))).otherwise(F.col("volume")).cast("bigint")
    hit = F.lit(True) if data is None else data
    return e.withColumn("_data", d).withColumn("volume", F.when(hit, small).otherwise(F.col("volume"))).drop("_data")

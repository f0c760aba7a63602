"""The flow graph: edges from histograms, vertices from edges, and what can be checked of both."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


@dataclass
class FlowGraph:
    vertices: DataFrame
    edges: DataFrame
    kind: str = "dag"


def edges(hist: DataFrame) -> DataFrame:
    """A pair's reads are an edge data -> task, its writes one task -> data."""
    data, task = F.concat(F.lit("D:"), F.col("file")), F.concat(F.lit("T:"), F.col("task"))
    read = F.col("op") == "read"
    df = hist.groupBy("run_id", "task", "file", "op").agg(
        F.sum("bytes").cast("bigint").alias("volume"), F.sum("n_ops").cast("bigint").alias("n_ops"), F.count(F.lit(1)).alias("n_blocks"), F.sum("latency_us").cast("bigint").alias("latency_us"), F.min("first_ts").alias("first_ts"), F.max("last_ts").alias("last_ts")
    )
    return df.select("run_id", F.when(read, data).otherwise(task).alias("src"), F.when(read, task).otherwise(data).alias("dst"), F.when(read, "consumer").otherwise("producer").alias("role"), "volume", "n_ops", "n_blocks", "latency_us", "first_ts", "last_ts")


def vertices(e: DataFrame) -> DataFrame:
    """One row per vertex: kind, degrees, distinct neighbours' volumes. Commutative aggregates over both ends: one exchange."""
    ends = e.select(F.col("src").alias("id"), F.lit(0).alias("i"), F.lit(1).alias("o"), F.lit(0).cast("bigint").alias("iv"), F.col("volume").alias("ov")).union(
        e.select(F.col("dst").alias("id"), F.lit(1).alias("i"), F.lit(0).alias("o"), F.col("volume").alias("iv"), F.lit(0).cast("bigint").alias("ov"))
    )
    agg = ends.groupBy("id").agg(F.sum("i").alias("in_deg"), F.sum("o").alias("out_deg"), F.sum("iv").cast("bigint").alias("in_vol"), F.sum("ov").cast("bigint").alias("out_vol"))
    return agg.select("id", F.when(F.col("id").startswith("D:"), "data").otherwise("task").alias("kind"), "in_deg", "out_deg", "in_vol", "out_vol")


def build(e: DataFrame, kind: str = "dag") -> FlowGraph:
    return FlowGraph(vertices(e), e, kind)


def from_static(deps: DataFrame) -> FlowGraph:
    """From declared dependencies (src, dst) without volumes."""
    src = F.col("src").startswith("D:")
    return build(deps.select("src", "dst", F.when(src, "consumer").otherwise("producer").alias("role"), F.lit(0).cast("bigint").alias("volume")))


def task_dag(e: DataFrame) -> DataFrame:
    """The plain task graph: t -> u where t writes what u reads, with the shared data's count."""
    p = e.filter("role = 'producer'").select(F.col("src").alias("t"), F.col("dst").alias("d"))
    c = e.filter("role = 'consumer'").select(F.col("src").alias("d"), F.col("dst").alias("u"))
    return p.join(c, "d").groupBy("t", "u").agg(F.count(F.lit(1)).alias("n_data"))


def uniform(e: DataFrame) -> DataFrame:
    """All accesses alike: every edge weighs 1."""
    return e.withColumn("volume", F.lit(1).cast("bigint"))


def check_bipartite(e: DataFrame) -> DataFrame:
    """Edges that don't join data and task, or whose role doesn't fit."""
    s, d = F.substring("src", 1, 2), F.substring("dst", 1, 2)
    ok = ((s == "D:") & (d == "T:") & (F.col("role") == "consumer")) | ((s == "T:") & (d == "D:") & (F.col("role") == "producer"))
    return e.filter(~ok)


def dangling(g: FlowGraph) -> DataFrame:
    """Ends of edges that aren't vertices."""
    ends = g.edges.select(F.col("src").alias("id")).union(g.edges.select(F.col("dst").alias("id"))).distinct()
    return ends.join(g.vertices.select("id"), "id", "left_anti")


def same_structure(a: DataFrame, b: DataFrame) -> DataFrame:
    """Edges of only one of two runs, with the side that has them; none if the structure is the same."""
    x, y = a.select("src", "dst"), b.select("src", "dst")
    return x.exceptAll(y).withColumn("side", F.lit("a")).union(y.exceptAll(x).withColumn("side", F.lit("b")))


def versioned_by_day(acc: DataFrame) -> DataFrame:
    """An acyclic graph of accesses: a task is a user's day; a file has a version per day written; a read takes the newest version of an
    earlier day, else version 0. Every edge chain goes forward in days.
    """
    df = acc.select("task", "file", "op", F.to_date("ts").alias("day"), "len")
    per = df.groupBy("task", "file", "op", "day").agg(F.sum("len").cast("bigint").alias("volume"))
    at = lambda d: F.date_format(d, "yyyy-MM-dd")
    task = F.concat(F.lit("T:"), F.col("task"), F.lit("@"), at(F.col("day")))
    out = per.filter("op = 'write'").groupBy(task.alias("src"), F.concat(F.lit("D:"), F.col("file"), F.lit("@"), at(F.col("day"))).alias("dst")).agg(F.sum("volume").cast("bigint").alias("volume"))
    written = per.filter("op = 'write'").select("file", "day").distinct().select("file", "day", F.col("day").alias("written"), F.lit(None).cast("string").alias("task"), F.lit(None).cast("bigint").alias("volume"), F.lit(1).alias("k"))
    reads = per.filter("op = 'read'").select("file", "day", F.lit(None).cast("date").alias("written"), "task", "volume", F.lit(0).alias("k"))
    # a read sorts before the write of its own day: what it sees is strictly older
    w = W.partitionBy("file").orderBy("day", "k").rowsBetween(W.unboundedPreceding, -1)
    seen = written.unionByName(reads).withColumn("v", F.last("written", ignorenulls=True).over(w)).filter("k = 0")
    ver = F.concat(F.lit("D:"), F.col("file"), F.lit("@"), F.coalesce(at(F.col("v")), F.lit("0")))
    in_ = seen.groupBy(ver.alias("src"), task.alias("dst")).agg(F.sum("volume").cast("bigint").alias("volume"))
    return in_.select("src", "dst", F.lit("consumer").alias("role"), "volume").union(out.select("src", "dst", F.lit("producer").alias("role"), "volume"))


def versioned_by_session(acc: DataFrame) -> DataFrame:
    """A task is one open session; a file's version counts the write sessions that opened on it before. ``acc`` has session and seq."""
    s = acc.groupBy("task", "session", "file", "op").agg(F.sum("len").cast("bigint").alias("volume"), F.min("seq").alias("at"))
    first = s.groupBy("task", "session", "file").agg(F.min("at").alias("at"), F.max(F.when(F.col("op") == "write", 1).otherwise(0)).alias("w"))
    w = W.partitionBy("file").orderBy("at").rowsBetween(W.unboundedPreceding, -1)
    first = first.withColumn("v", F.coalesce(F.sum("w").over(w), F.lit(0)))
    j = s.drop("at").join(first.select("task", "session", "file", "v"), ["task", "session", "file"])
    t = F.concat(F.lit("T:"), F.col("task"), F.lit("#"), F.col("session").cast("string"))
    d = lambda v: F.concat(F.lit("D:"), F.col("file"), F.lit("#"), v.cast("string"))
    r = j.filter("op = 'read'").select(d(F.col("v")).alias("src"), t.alias("dst"), F.lit("consumer").alias("role"), "volume")
    return r.union(j.filter("op = 'write'").select(t.alias("src"), d(F.col("v") + 1).alias("dst"), F.lit("producer").alias("role"), "volume"))


def apply_cycle_policy(acc: DataFrame, hist_edges: DataFrame, policy: str = "version") -> DataFrame:
    """`version`: edges between days' versions; `session`: between sessions' versions; `template`: edges as they are; `error`: raises if a task and a file have both roles."""
    if policy == "version":
        return versioned_by_day(acc)
    if policy == "session":
        return versioned_by_session(acc)
    if policy == "template":
        return hist_edges
    both = hist_edges.join(hist_edges.select(F.col("src").alias("dst"), F.col("dst").alias("src")), ["src", "dst"]).limit(1).collect()
    if both:
        raise ValueError(f"cycle between {both[0]['src']} and {both[0]['dst']}")
    return hist_edges


def levels_sql(e: DataFrame, max_depth: int = 50) -> DataFrame:
    """(vertex, level): the longest number of edges from a source, by a recursive query. For shallow graphs; deeper ones go through ``critical.distances``."""
    e.select("src", "dst").distinct().createOrReplaceTempView("_flow_edges")
    return e.sparkSession.sql(
        f"""WITH RECURSIVE walk(vertex, level) AS (
        SELECT DISTINCT src, 0 FROM _flow_edges WHERE src NOT IN (SELECT dst FROM _flow_edges)
        UNION ALL SELECT dst, level + 1 FROM walk JOIN _flow_edges ON src = vertex WHERE level < {max_depth})
        SELECT vertex, max(level) AS level FROM walk GROUP BY vertex"""
    )

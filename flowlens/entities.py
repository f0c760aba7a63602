"""Entities of a flow graph and their ranking."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from flowlens.graph import vertices

COMBINE = {
    "sum": lambda a, b: a + b,
    "in": lambda a, b: a,
    "out": lambda a, b: b,
    "min": F.least,
    "max": F.greatest,
}


def perspective(e: DataFrame, view: str) -> DataFrame:
    """The graph from the side of tasks, of data or of flows."""
    if view == "flow":
        return e.select(F.col("src").alias("a"), F.col("dst").alias("b"), "role", "volume")
    kind = {"task": "T:", "data": "D:"}[view]
    return vertices(e).filter(F.col("id").startswith(kind))


def relations(e: DataFrame, kind: str, members: int | None = None) -> DataFrame:
    """A vertex with all its neighbours: counts and volumes, and their names (the first ``members`` by name, if given).

    Names are kept for vertices of up to ``members`` neighbours only when asked for: a hub's names don't fit one row.
    """
    v = vertices(e).filter(F.col("id").startswith({"data": "D:", "task": "T:"}[kind]))
    if members is None:
        return v
    ends = e.select(F.col("dst").alias("id"), F.col("src").alias("other"), F.lit("in").alias("side"), "volume").union(e.select(F.col("src").alias("id"), F.col("dst").alias("other"), F.lit("out").alias("side"), "volume"))
    w = W.partitionBy("id").orderBy("other", "side")
    top = ends.withColumn("k", F.row_number().over(w)).filter(F.col("k") <= members)
    return v.join(top.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("other", "side", "volume"))).alias("legs")), "id")


def incident(e: DataFrame, kind: str) -> DataFrame:
    """Relations with all their edges, a row per edge: id, in_deg, out_deg, other, side, volume. No row grows with a hub."""
    ends = e.select(F.col("dst").alias("id"), F.col("src").alias("other"), F.lit("in").alias("side"), "volume").union(e.select(F.col("src").alias("id"), F.col("dst").alias("other"), F.lit("out").alias("side"), "volume"))
    return relations(e, kind).select("id", "in_deg", "out_deg").join(ends, "id")


def composites(e: DataFrame, kind: str, combine: str = "sum") -> DataFrame:
    """Two edges that meet: `producer-consumer` is task, data, task; `consumer-producer` is data, task, data. Grows with in times out degree: see ``topk_composites``."""
    mid = {"producer-consumer": "producer", "consumer-producer": "consumer"}[kind]
    a = e.filter(F.col("role") == mid).select(F.col("src").alias("a"), F.col("dst").alias("mid"), F.col("volume").alias("v_in"))
    b = e.filter(F.col("role") != mid).select(F.col("src").alias("mid"), F.col("dst").alias("b"), F.col("volume").alias("v_out"))
    return a.join(b, "mid").select("a", "mid", "b", "v_in", "v_out", COMBINE[combine](F.col("v_in"), F.col("v_out")).alias("metric"))


def project(e: DataFrame, kind: str, where: str | Column | None = None) -> DataFrame:
    """Entities of one kind, restricted by a criterion in SQL or as a Column."""
    if kind in ("data", "task"):
        out = perspective(e, kind)
    elif kind in ("data-relation", "task-relation"):
        out = relations(e, kind.split("-")[0])
    elif kind in ("producer", "consumer"):
        out = e.filter(F.col("role") == kind)
    else:
        out = composites(e, kind)
    return out if where is None else out.filter(where)


def rank(df: DataFrame, by: str, ties: list[str], k: int | None = None, dense: bool = False) -> DataFrame:
    """``df`` ranked by ``by``, largest first, ``ties`` ascending. With ``k`` only the first k, found without a full sort.

    Without ``k`` the ranks come from a range sort with offsets per partition, not from one task.
    """
    order = [F.col(by).desc(), *(F.col(c).asc() for c in ties)]
    if k is not None:
        top = df.orderBy(*order).limit(k)
        w = W.orderBy(*order)  # over k rows
        return top.withColumn("rank", (F.dense_rank() if dense else F.row_number()).over(W.orderBy(F.col(by).desc()) if dense else w).cast("int"))
    from flowlens.plans import number_in_order, written

    if dense:
        values = number_in_order(df.select(by).distinct(), [F.col(by).desc()], "rank")
        return written(df).join(values.select(F.col(by).alias("_v"), "rank"), F.col(by).eqNullSafe(F.col("_v"))).drop("_v")
    return number_in_order(df, order, "rank")


def topk_composites(e: DataFrame, k: int, kind: str = "producer-consumer") -> DataFrame:
    """The k largest composites by sum without making all: of a vertex's in- and out-edges only the k largest can be in one. Exact for any sum, min or max."""
    mid = {"producer-consumer": "producer", "consumer-producer": "consumer"}[kind]
    a = e.filter(F.col("role") == mid).select(F.col("src").alias("a"), F.col("dst").alias("mid"), F.col("volume").alias("v_in"))
    b = e.filter(F.col("role") != mid).select(F.col("src").alias("mid"), F.col("dst").alias("b"), F.col("volume").alias("v_out"))
    first = lambda df, v, n: df.withColumn("_k", F.row_number().over(W.partitionBy("mid").orderBy(F.col(v).desc(), n))).filter(F.col("_k") <= k).drop("_k")
    j = first(a, "v_in", "a").join(first(b, "v_out", "b"), "mid").withColumn("metric", F.col("v_in") + F.col("v_out"))
    return rank(j.select("a", "mid", "b", "v_in", "v_out", "metric"), "metric", ["a", "mid", "b"], k)

"""Generalized critical paths: the longest path for any property, slack, near-critical vertices, several weights and several paths.

dist(v) is the largest sum of weights of a path that ends in v, backdist(v) of one that starts there. Ties go to the smallest
predecessor by name; the end is the vertex of the largest dist, then the smallest name.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from flowlens.graph import vertices
from flowlens.plans import DRIVER_EDGES, choose, release, ship, written

DIST = T.StructType([T.StructField("vertex", T.StringType()), T.StructField("level", T.IntegerType()), T.StructField("dist", T.LongType()), T.StructField("pred", T.StringType()), T.StructField("backdist", T.LongType())])


class CycleError(ValueError):
    """The graph has a cycle; the message names vertices on it."""


def weighted(e: DataFrame, weight: str | Column | None = "volume", min_branch: int = 3, min_join: int = 2, on_vertices: DataFrame | None = None) -> DataFrame:
    """Edges (src, dst, w): any numeric property of edges, such as volume, footprint, rate or latency_us. `branch_join` counts data that at least ``min_branch`` tasks
    read and tasks that read at least ``min_join`` data; `fan_in` only the latter. ``on_vertices`` (id, w) adds weights of vertices, such as the lives of tasks; with
    ``weight`` None these alone count. A vertex's weight is on its in-edges, and a source's on its out-edges.
    """
    if on_vertices is not None:
        own = F.lit(0) if weight is None else F.coalesce(F.col(weight) if isinstance(weight, str) else weight, F.lit(0))
        v = vertices(e).select("id", (F.col("in_deg") == 0).alias("is_source")).join(on_vertices.select("id", F.col("w").alias("c")), "id", "left")
        j = e.select("src", "dst", own.alias("own")).join(v.select(F.col("id").alias("dst"), F.col("c").alias("cd")), "dst").join(v.select(F.col("id").alias("src"), F.col("c").alias("cs"), "is_source"), "src")
        extra = F.coalesce("cd", F.lit(0)) + F.when(F.col("is_source"), F.coalesce("cs", F.lit(0))).otherwise(0)
        return j.select("src", "dst", (F.col("own") + extra).cast("bigint").alias("w"))
    if isinstance(weight, str) and weight in ("branch_join", "fan_in"):
        v = vertices(e)
        task = (F.col("kind") == "task") & (F.col("in_deg") >= min_join)
        data = (F.col("kind") == "data") & (F.col("out_deg") >= min_branch)
        c = v.select("id", (task | data if weight == "branch_join" else task).cast("bigint").alias("c"), (F.col("in_deg") == 0).alias("is_source"))
        j = e.select("src", "dst").join(c.select(F.col("id").alias("dst"), F.col("c").alias("cd")), "dst").join(c.select(F.col("id").alias("src"), F.col("c").alias("cs"), "is_source"), "src")
        return j.select("src", "dst", (F.col("cd") + F.when(F.col("is_source"), F.col("cs")).otherwise(0)).cast("bigint").alias("w"))
    w = F.col(weight) if isinstance(weight, str) else weight
    return e.select("src", "dst", w.cast("bigint").alias("w"))


def longest(rows: Iterable[tuple[str, str, int]]) -> list[tuple[str, int, int, str | None, int]]:
    """(vertex, level, dist, pred, backdist) of every vertex, in O(V + E). Parallel edges count by their heaviest."""
    best: dict[tuple[str, str], int] = {}
    for s, d, w in rows:
        if w is None or w < 0:
            raise ValueError(f"no weight, or a negative one, on {s} -> {d}")
        best[s, d] = max(w, best.get((s, d), 0))
    out, inn, deg = defaultdict(list), defaultdict(list), defaultdict(int)
    names: dict[str, None] = {}
    for (s, d), w in best.items():
        out[s].append((d, w))
        inn[d].append((s, w))
        deg[d] += 1
        names[s] = names[d] = None
    ready = [v for v in names if not deg[v]]
    order, level = [], dict.fromkeys(ready, 0)
    while ready:
        v = ready.pop()
        order.append(v)
        for d, _ in out[v]:
            deg[d] -= 1
            level[d] = max(level.get(d, 0), level[v] + 1)
            if not deg[d]:
                ready.append(d)
    if len(order) < len(names):
        raise CycleError("cycle through " + ", ".join(sorted(v for v in names if deg[v])[:5]))
    dist, pred, back = dict.fromkeys(names, 0), dict.fromkeys(names), dict.fromkeys(names, 0)
    for v in order:
        for s, w in sorted(inn[v]):
            if pred[v] is None or dist[s] + w > dist[v]:
                dist[v], pred[v] = dist[s] + w, s
    for v in reversed(order):
        for d, w in out[v]:
            back[v] = max(back[v], back[d] + w)
    return [(v, level[v], dist[v], pred[v], back[v]) for v in names]


def _relax(e: DataFrame, src: str, dst: str, max_rounds: int) -> DataFrame:
    """(vertex, dist): rounds of joins, each only from the vertices that the last one changed; as many as the longest path has edges."""
    v = e.select(F.col(src).alias("vertex")).union(e.select(F.col(dst).alias("vertex"))).distinct()
    now = table = written(v.select("vertex", F.lit(0).cast("bigint").alias("dist")))
    moved = now
    for _ in range(max_rounds):
        step = moved.join(e.select(F.col(src).alias("vertex"), F.col(dst).alias("to"), "w"), "vertex").groupBy("to").agg(F.max(F.col("dist") + F.col("w")).alias("cand"))
        nxt = written(now.join(step.withColumnRenamed("to", "vertex"), "vertex", "left").select("vertex", F.greatest("dist", F.coalesce("cand", F.col("dist"))).alias("dist"), (F.col("cand") > F.col("dist")).alias("moved")))
        moved = nxt.filter("moved").select("vertex", "dist")
        now = nxt.select("vertex", "dist")
        release(table)
        table = nxt
        if moved.isEmpty():
            return now
    bad = [r["vertex"] for r in moved.orderBy("vertex").limit(5).collect()]
    raise CycleError("cycle near " + ", ".join(bad))


def _levels(e: DataFrame, max_rounds: int) -> DataFrame:
    return _relax(e.select("src", "dst", F.lit(1).cast("bigint").alias("w")), "src", "dst", max_rounds).select("vertex", F.col("dist").cast("int").alias("level"))


def frontier(e: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """``longest`` as rounds of joins over the whole cluster, for graphs that don't fit one task. Lineage is cut in every round."""
    bad = e.filter("w is null or w < 0").select("src", "dst").limit(1).collect()
    if bad:
        raise ValueError(f"no weight, or a negative one, on {bad[0]['src']} -> {bad[0]['dst']}")
    e = written(e.groupBy("src", "dst").agg(F.max("w").alias("w")))
    fwd, back, lev = _relax(e, "src", "dst", max_rounds), _relax(e, "dst", "src", max_rounds), _levels(e, max_rounds)
    d = fwd.select("vertex", "dist")
    hit = e.join(d.select(F.col("vertex").alias("src"), F.col("dist").alias("ds")), "src").join(d.select(F.col("vertex").alias("dst"), F.col("dist").alias("dd")), "dst").filter("ds + w = dd")
    pred = hit.groupBy(F.col("dst").alias("vertex")).agg(F.min("src").alias("pred"))
    return d.join(lev, "vertex").join(pred, "vertex", "left").join(back.select("vertex", F.col("dist").alias("backdist")), "vertex").select("vertex", "level", "dist", "pred", "backdist")


def by_component(e: DataFrame, key: DataFrame) -> DataFrame:
    """``longest`` within each component: ``key`` gives (vertex, comp). Components are tasks of their own; each must fit one."""
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = longest(zip(pdf["src"], pdf["dst"], pdf["w"], strict=True))
        return pd.DataFrame(rows, columns=["vertex", "level", "dist", "pred", "backdist"]).assign(comp=pdf["comp"].iloc[0])

    ship(e.sparkSession)
    return e.join(key.select(F.col("vertex").alias("src"), "comp"), "src").groupBy("comp").applyInPandas(run, "vertex string, level int, dist long, pred string, backdist long, comp string")


def distances(e: DataFrame, driver_edges: int = DRIVER_EDGES) -> DataFrame:
    """(vertex, level, dist, pred, backdist) by the way that fits the number of edges, which is counted first."""
    spark = e.sparkSession
    rows = e.limit(driver_edges + 1).collect() if driver_edges else []
    if driver_edges and choose(len(rows), driver_edges=driver_edges) == "driver":
        return spark.createDataFrame(longest((r["src"], r["dst"], r["w"]) for r in rows), DIST)
    return frontier(e)


def slack(d: DataFrame) -> DataFrame:
    """``distances`` with the length of the longest path less that of the longest one through the vertex."""
    top = d.agg(F.max("dist").alias("_len"))
    return d.crossJoin(F.broadcast(top)).select("vertex", "level", "dist", "pred", "backdist", (F.col("_len") - F.col("dist") - F.col("backdist")).cast("bigint").alias("slack"))


def near(d: DataFrame, eps: float) -> DataFrame:
    """Vertices whose slack is at most ``eps`` of the longest path."""
    top = d.agg(F.max("dist").alias("_len"))
    return slack(d).crossJoin(F.broadcast(top)).filter(F.col("slack") <= F.col("_len") * eps).drop("_len")


def spines(d: DataFrame, ends: DataFrame) -> DataFrame:
    """The paths to ``ends`` (path_id, vertex): path_id, pos, vertex, dist. Predecessors are followed in steps that double, so rounds grow with the logarithm of
    the longest path, and any number of paths are found at once. Levels rise along a path, so they order it.
    """
    on = written(ends.select("path_id", "vertex"))
    jump, n = written(d.filter("pred is not null").select("vertex", F.col("pred").alias("to"))), on.count()
    while True:
        more = written(on.union(on.join(jump, "vertex").select("path_id", F.col("to").alias("vertex"))).distinct())
        release(on)
        on, before, n = more, n, more.count()
        if n == before:
            break
        far = written(jump.join(jump.select(F.col("vertex").alias("to"), F.col("to").alias("next")), "to").select("vertex", F.col("next").alias("to")))
        release(jump)
        jump = far
    w = W.partitionBy("path_id").orderBy("level")  # a path is as long as the graph is deep at most
    return on.join(d.select("vertex", "level", "dist"), "vertex").select("path_id", (F.row_number().over(w) - 1).alias("pos"), "vertex", "dist")


def spine_from(d: DataFrame, end: str | None = None, path_id: str = "0") -> DataFrame:
    """The path to ``end`` (by default the farthest vertex): path_id, pos, vertex, dist."""
    last = d.orderBy(F.col("dist").desc(), "vertex").limit(1) if end is None else d.filter(F.col("vertex") == end)
    return spines(d, last.select(F.lit(path_id).alias("path_id"), "vertex"))


def near_spines(d: DataFrame, eps: float) -> DataFrame:
    """The critical path to each sink whose longest path is at most ``eps`` shorter than the critical path: near-critical paths, named by their sinks. ``d``: see ``distances``."""
    top = d.agg(F.max("dist").alias("_l"))
    last = d.filter("backdist = 0").join(d.select(F.col("pred").alias("vertex")).filter("vertex is not null").distinct(), "vertex", "left_anti")
    ends = last.crossJoin(F.broadcast(top)).filter(F.col("dist") >= F.col("_l") * (1 - eps))
    return spines(d, ends.select(F.col("vertex").alias("path_id"), "vertex"))


SPINE = T.StructType([T.StructField("path_id", T.StringType()), T.StructField("pos", T.IntegerType()), T.StructField("vertex", T.StringType()), T.StructField("dist", T.LongType())])


def _walk(rows: list, end: str | None) -> list:
    by = {r[0]: r for r in rows}
    v = end if end is not None else min(by, key=lambda x: (-by[x][2], x))
    out = []
    while v is not None:
        out.append(by[v])
        v = by[v][3]
    return out[::-1]


def path(e: DataFrame, driver_edges: int = DRIVER_EDGES) -> DataFrame:
    """The critical path of weighted edges."""
    rows = e.limit(driver_edges + 1).collect() if driver_edges else []
    if driver_edges and len(rows) <= driver_edges:
        got = longest((r["src"], r["dst"], r["w"]) for r in rows)
        return e.sparkSession.createDataFrame([("0", k, r[0], r[2]) for k, r in enumerate(_walk(got, None))] if got else [], SPINE)
    return spine_from(written(frontier(e)))


def paths_per_key(e: DataFrame, keyed: DataFrame) -> DataFrame:
    """One critical path per key: ``keyed`` gives (vertex, key) for the edges' sources; a group's edges are one task's."""
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        got = _walk(longest(zip(pdf["src"], pdf["dst"], pdf["w"], strict=True)), None)
        return pd.DataFrame([(str(pdf["key"].iloc[0]), k, r[0], r[2]) for k, r in enumerate(got)], columns=["path_id", "pos", "vertex", "dist"])

    ship(e.sparkSession)
    j = e.join(keyed.select(F.col("vertex").alias("dst"), "key"), "dst")
    return j.select("key", "src", "dst", "w").groupBy("key").applyInPandas(run, SPINE)


def sweep(e: DataFrame, weights: dict[str, str | Column]) -> DataFrame:
    """Critical paths for several properties, with each pair's overlap (shared vertices of all)."""
    parts = [path(weighted(e, w)).withColumn("path_id", F.lit(n)) for n, w in weights.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def overlap(spines: DataFrame) -> DataFrame:
    """Jaccard similarity of every two paths' vertices."""
    a, b = spines.select(F.col("path_id").alias("a"), "vertex"), spines.select(F.col("path_id").alias("b"), "vertex")
    n = spines.groupBy("path_id").count()
    both = a.join(b, "vertex").filter("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("n_shared"))
    j = both.join(n.select(F.col("path_id").alias("a"), F.col("count").alias("na")), "a").join(n.select(F.col("path_id").alias("b"), F.col("count").alias("nb")), "b")
    return j.select("a", "b", "n_shared", F.round(F.col("n_shared") / (F.col("na") + F.col("nb") - F.col("n_shared")), 6).alias("jaccard"))


def disjoint_paths(e: DataFrame, k: int) -> DataFrame:
    """Up to ``k`` critical paths without common vertices: each is found after the vertices of those before are taken away."""
    left, out = e, e.sparkSession.createDataFrame([], SPINE)
    for i in range(k):
        p = written(path(left).withColumn("path_id", F.lit(str(i))))
        if p.isEmpty():
            break
        out = out.union(p)
        gone = p.select("vertex")
        left = left.join(gone, left["src"] == gone["vertex"], "left_anti").join(gone, left["dst"] == gone["vertex"], "left_anti")
    return out


def components(e: DataFrame, max_rounds: int = 200) -> DataFrame:
    """(vertex, comp): the smallest name reachable when directions are ignored. Labels spread along edges and jump to their label's label, so rounds grow with the logarithm of a chain."""
    both = written(e.select("src", "dst").union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct())
    now = table = written(both.select(F.col("src").alias("vertex")).distinct().select("vertex", F.col("vertex").alias("comp")))
    for _ in range(max_rounds):
        near_ = both.join(now.select(F.col("vertex").alias("dst"), "comp"), "dst").groupBy(F.col("src").alias("vertex")).agg(F.min("comp").alias("m"))
        step = now.join(near_, "vertex").select("vertex", F.least("comp", "m").alias("comp"), F.col("comp").alias("was"))
        hop = step.join(step.select(F.col("vertex").alias("comp"), F.col("comp").alias("c2")), "comp").select("vertex", F.least("comp", "c2").alias("comp"), "was")
        nxt = written(hop)
        release(table)
        table = nxt
        if nxt.filter("comp <> was").isEmpty():
            return nxt.select("vertex", "comp")
        now = nxt.select("vertex", "comp")
    raise RuntimeError("components did not settle")

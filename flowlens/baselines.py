"""What the engine's methods are compared with."""

from __future__ import annotations

from collections import deque

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from flowlens import histogram
from flowlens.critical import distances


def trace_size(acc: DataFrame) -> DataFrame:
    """A full trace: a record per operation."""
    return acc.agg(F.count(F.lit(1)).alias("n_ops"), F.sum("len").cast("bigint").alias("bytes"))


def naive_histogram(acc: DataFrame, block: int = 4096) -> DataFrame:
    """A histogram of small fixed blocks: its size follows the files' sizes."""
    return histogram.build(acc, block)


def op_sample(acc: DataFrame, modulus: int = 100, threshold: int = 10) -> DataFrame:
    """A sample of operations, whatever their location: by hash of the operation."""
    h = F.pmod(F.conv(F.substring(F.md5(F.concat_ws(":", "task", F.col("seq").cast("string"))), 1, 8), 16, 10).cast("bigint"), F.lit(modulus))
    return acc.filter(h < threshold)


def per_task_sample(cells: DataFrame, modulus: int = 100, threshold: int = 10) -> DataFrame:
    """A sample of locations by a rule that differs between tasks."""
    h = F.pmod(F.conv(F.substring(F.md5(F.concat_ws(":", "task", "file", F.col("block").cast("string"))), 1, 8), 16, 10).cast("bigint"), F.lit(modulus))
    return cells.filter(h < threshold)


def match_motif(e: DataFrame, motif: list[tuple[str, str]]) -> DataFrame:
    """All embeddings of a small graph: a join per edge, distinct vertices. Exponential in the motif; for tests of small graphs."""
    out = None
    for a, b in motif:
        step = e.select(F.col("src").alias(a), F.col("dst").alias(b)).distinct()
        if out is None:
            out = step
        else:
            on = [c for c in (a, b) if c in out.columns]
            if not on:
                raise ValueError("each edge of a motif must share a vertex with one before it")
            out = out.join(step, on)
    names = sorted({v for edge in motif for v in edge})
    for i, x in enumerate(names):
        for y in names[i + 1 :]:
            out = out.filter(F.col(x) != F.col(y))
    return out.select(names)


def all_paths(e: DataFrame, max_len: int = 64) -> DataFrame:
    """All paths from sources to sinks with their weights: (path, total). For tests of tiny graphs; a path of more than ``max_len`` edges is an error."""
    src = e.join(e.select(F.col("dst").alias("src")).distinct(), "src", "left_anti")
    now, done = src.select(F.array("src", "dst").alias("path"), F.col("w").alias("total")), None
    for _ in range(max_len):
        step = e.select(F.col("src").alias("_s"), F.col("dst").alias("_d"), F.col("w").alias("_w"))
        nxt = now.withColumn("_end", F.element_at("path", -1)).join(step, F.col("_end") == F.col("_s"), "left")
        ended = nxt.filter("_d is null").select("path", "total")
        done = ended if done is None else done.union(ended)
        now = nxt.filter("_d is not null").select(F.concat("path", F.array("_d")).alias("path"), (F.col("total") + F.col("_w")).alias("total"))
        if now.isEmpty():
            return done
    raise ValueError(f"a path has more than {max_len} edges")


def min_cut(e: DataFrame, s: str, t: str, max_edges: int = 10_000) -> tuple[int, set[str]]:
    """Least volume that parts ``s`` from ``t``, and the side of ``s``. By augmenting paths on one machine, so only for graphs of up to ``max_edges``."""
    rows = e.groupBy("src", "dst").agg(F.sum("volume").alias("v")).limit(max_edges + 1).collect()
    if len(rows) > max_edges:
        raise ValueError(f"more than {max_edges} edges")
    cap: dict[str, dict[str, int]] = {}
    for r in rows:
        cap.setdefault(r["src"], {})[r["dst"]] = cap.get(r["src"], {}).get(r["dst"], 0) + int(r["v"])
        cap.setdefault(r["dst"], {}).setdefault(r["src"], 0)
    flow = 0
    while True:
        seen, todo = {s: None}, deque([s])
        while todo and t not in seen:
            v = todo.popleft()
            for u, c in cap.get(v, {}).items():
                if c > 0 and u not in seen:
                    seen[u] = v
                    todo.append(u)
        if t not in seen:
            return flow, set(seen)
        way, v = [], t
        while seen[v] is not None:
            way.append((seen[v], v))
            v = seen[v]
        least = min(cap[a][b] for a, b in way)
        for a, b in way:
            cap[a][b] -= least
            cap[b][a] += least
        flow += least


def level_partition(e: DataFrame, parts: int) -> DataFrame:
    """An acyclic partition into runs of whole levels of about equal volume: (level, n_vertices, weight, part)."""
    d = distances(e.select("src", "dst", F.lit(1).cast("bigint").alias("w"))).select("vertex", "level")
    out = e.groupBy(F.col("src").alias("vertex")).agg(F.sum("volume").cast("bigint").alias("v"))
    per = d.join(out, "vertex", "left").groupBy("level").agg(F.count(F.lit(1)).alias("n_vertices"), F.coalesce(F.sum("v"), F.lit(0)).cast("bigint").alias("weight"))
    w = W.orderBy("level").rowsBetween(W.unboundedPreceding, -1)  # over the levels, as many as the graph is deep
    tot = W.partitionBy(F.lit(1))
    before = F.coalesce(F.sum("weight").over(w), F.lit(0))
    return per.withColumn("part", F.least(F.lit(parts - 1), F.floor(before * parts / F.greatest(F.sum("weight").over(tot), F.lit(1)))).cast("int"))

"""The opportunity table: patterns on caterpillars, ranked by severity, with remedies."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens import patterns
from flowlens.coordination import kind_of
from flowlens.plans import number_in_order, written

#: Pattern -> (remedies, whether the analyst must validate it).
REMEDIES = {
    "data subset": ("stage or cache only the part that is used", False),
    "excess movement": ("filter at the source; cache near the task", False),
    "data reuse": ("cache in local storage", False),
    "inter-task producer-consumer": ("keep both tasks on one node; pipeline the data", False),
    "inter-task many consumers": ("share a cache; group consumers of the same data", False),
    "data volume": ("compress, filter, or place on a faster tier", False),
    "data non-use": ("do not write it, or filter it early", False),
    "parallelism trade-off": ("tune the number of producers to the consumer", True),
    "aggregator": ("fold into the consumer; stage inputs locally; use sub-aggregators", False),
    "compressor-aggregator": ("run it on the producers' node so that only the small result moves", False),
    "splitter": ("run the consumers with it; push parts as they are made", False),
    "data splitter": ("read disjoint parts in parallel; replicate", False),
    "congested branch": ("replicate or stage per node; spread in time", False),
    "many small files": ("coalesce files; buffer writes", False),
    "aggregator then regular": ("run both as one task", False),
    "splitter then regular": ("run the branch's task with the splitter", False),
    "aggregator then splitters": ("skip the merged file; send parts straight to their readers", True),
    "mismatched rate": ("buffer; match the parallelism of both sides", False),
    "large flow": ("compress, filter, or place on a faster tier", False),
    "multi-stage aggregator": ("place stages by locality; fold neighbouring stages together", False),
    "series": ("run the tasks as one; keep the data between them local", False),
    "inter-task instances": ("retain the data; share a cache between the instances", False),
    "critical flow": ("bias resources to it; move its data ahead of time", False),
    "non-critical flow": ("start the consumer without it: push or pull it as it is made; free its resources", True),
    "compute-bound task": ("add tasks; its flows have room", True),
    "intra-task reuse": ("cache the hot blocks", False),
    "intra-task spatial locality": ("prefetch blocks; cache", False),
    "intra-task temporal locality": ("cache with a bias to recent blocks", False),
    "hot block": ("pin it in a cache", False),
    "data parallelism": ("read in parallel; co-schedule consumers; parallel or metadata-fast storage", False),
}


def analyze(e: DataFrame, members: DataFrame | None = None, capacity: int = 100_000, ratio: int = 2, min_depth: int = 2, min_len: int = 3, acc: DataFrame | None = None, block: int | None = None, eps: float = 0.2, **thresholds) -> DataFrame:
    """All patterns of ``e``, restricted to entities whose vertices are among ``members`` (vertex): rank, pattern, entity, severity, remedy, must_validate.

    Patterns of edges are always looked for; those of rates, stalls and compute-bound tasks if ``e`` is measured (see ``workflows.measured``); those of
    accesses if ``acc`` and a block size are given. One feature row per vertex serves all single-vertex patterns; compositions join over shared data. The
    cost is linear in edges but for compositions, which grow with a hub's in times out degree and are restricted to members first, and for the rounds of
    `series`, `multi-stage aggregator` and `non-critical flow`. Ranks are per pattern, from one range sort, so a pattern with many rows is ranked in parallel.
    """
    if members is not None:
        m = written(members.select("vertex").distinct())
        e_in = e.join(m.select(F.col("vertex").alias("src")), "src", "left_semi").join(m.select(F.col("vertex").alias("dst")), "dst", "left_semi")
        e_in = written(e_in)  # read by every pattern of edges
    else:
        e_in = e
    f = patterns.features(e)
    if members is not None:
        f = f.join(m.select(F.col("vertex").alias("id")), "id", "left_semi")
    f = written(f)  # read by every composition
    found = patterns.single(f, capacity=capacity, **thresholds).union(patterns.composed(e_in, f)).union(patterns.rate_mismatch(e_in, ratio)).union(patterns.large_flows(e_in, capacity))
    stages = patterns.multi_stage(e_in, f, min_depth).join(f, "id").select(F.lit("multi-stage aggregator").alias("pattern"), F.lit("task").alias("entity_type"), F.col("id").alias("entity"), F.col("in_vol").alias("severity"))
    runs = patterns.series(e_in, min_len, f).select(F.lit("series").alias("pattern"), F.lit("series").alias("entity_type"), F.col("first").alias("entity"), "severity")
    found = found.union(stages).union(runs).union(patterns.instances(e_in, kind_of)).union(patterns.partial_inputs(e_in, eps))
    if "life_us" in e.columns:
        bound = patterns.compute_bound(patterns.tasks_of(e)).join(f.select("id"), "id", "left_semi")
        found = found.union(patterns.stalling(e_in)).union(bound.select(F.lit("compute-bound task"), F.lit("task"), "id", F.col("lifetime_us")))
    if acc is not None:
        own = patterns.of_accesses(acc, block)
        if members is not None:
            own = own.join(m, F.concat(F.lit("D:"), F.col("file")) == F.col("vertex"), "left_semi")
            own = own.filter("task is null").union(own.filter("task is not null").join(m, F.concat(F.lit("T:"), F.col("task")) == F.col("vertex"), "left_semi"))
        found = found.union(own.select(*patterns.OUT))
    remedy = F.create_map(*(F.lit(x) for k, (r, _) in REMEDIES.items() for x in (k, r)))
    check = F.create_map(*(F.lit(x) for k, (_, v) in REMEDIES.items() for x in (k, v)))
    placed = number_in_order(found, [F.col("pattern"), F.col("severity").desc(), F.col("entity")], "_n")
    first = placed.groupBy("pattern").agg(F.min("_n").alias("_first"))  # a row per pattern
    rank = (F.col("_n") - F.col("_first") + 1).cast("int").alias("rank")
    return placed.join(F.broadcast(first), "pattern").select("pattern", rank, "entity_type", "entity", "severity", remedy[F.col("pattern")].alias("remedy"), check[F.col("pattern")].alias("must_validate"))

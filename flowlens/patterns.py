"""Opportunity patterns from local neighbourhoods: each needs a vertex and its edges, or two such that share a vertex."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from flowlens import histogram
from flowlens.critical import components, distances
from flowlens.entities import composites
from flowlens.graph import vertices

OUT = ["pattern", "entity_type", "entity", "severity"]


def classify(i: Column, o: Column) -> Column:
    """A relation's class by in- and out-degree."""
    return F.when(i == 0, "source").when(o == 0, "leaf").when((i == 1) & (o == 1), "regular").when((i > 1) & (o == 1), "fan-in").when((i == 1) & (o > 1), "fan-out").otherwise("fan-in/out")


def features(e: DataFrame, sizes: DataFrame | None = None) -> DataFrame:
    """One wide row per vertex, from one exchange: degrees, volumes, footprints, mean and variation of inputs, relation class, size of data.

    Footprints are the edges' column ``footprint``, else their volumes. The size of data is what ``sizes`` (id, size) has, else the unique bytes that are
    written to it, else those of its largest read.
    """
    zero = F.lit(0).cast("bigint")
    none = F.lit(None).cast("bigint")
    foot = F.col("footprint" if "footprint" in e.columns else "volume")
    ends = e.select(F.col("dst").alias("id"), F.col("volume").alias("iv"), none.alias("ov"), foot.alias("fi"), none.alias("fo")).union(e.select(F.col("src").alias("id"), none.alias("iv"), F.col("volume").alias("ov"), none.alias("fi"), foot.alias("fo")))
    v = ends.groupBy("id").agg(
        F.count("iv").alias("in_deg"), F.count("ov").alias("out_deg"), F.coalesce(F.sum("iv"), zero).cast("bigint").alias("in_vol"), F.coalesce(F.sum("ov"), zero).cast("bigint").alias("out_vol"),
        F.avg("iv").alias("in_mean"), (F.stddev_pop("iv") / F.nullif(F.avg("iv"), F.lit(0.0))).alias("in_cv"), F.max("fo").alias("max_out"),
        F.coalesce(F.sum("fi"), zero).cast("bigint").alias("in_foot"), F.coalesce(F.sum("fo"), zero).cast("bigint").alias("out_foot"),
    )
    size = F.when(F.col("in_deg") > 0, F.col("in_foot")).otherwise(F.col("max_out"))
    if sizes is not None:
        v = v.join(sizes.select("id", F.col("size").alias("_s")), "id", "left")
        size = F.coalesce("_s", size)
    v = v.withColumn("kind", F.when(F.col("id").startswith("D:"), "data").otherwise("task")).withColumn("relation", classify(F.col("in_deg"), F.col("out_deg")))
    return v.withColumn("size", F.when(F.col("kind") == "data", size)).drop("_s", "max_out")


def relation_classes(e: DataFrame, kind: str) -> DataFrame:
    return features(e).filter(F.col("kind") == kind).select("id", "in_deg", "out_deg", "relation")


def predicates(capacity: int = 100_000, tol: float = 0.1, max_cv: float = 0.5, compress: float = 0.9, small_bytes: int = 4096, min_small: int = 4, min_congested: int = 3) -> dict[str, tuple[Column, Column]]:
    """Pattern -> (condition, severity in bytes at stake) on the columns of ``features``."""
    c = F.col
    data, task = c("kind") == "data", c("kind") == "task"
    ratio = c("out_vol") / F.nullif(c("in_vol"), F.lit(0))
    joins = task & (c("in_deg") >= 2) & (c("out_deg") == 1)
    return {
        "data subset": (data & (c("out_deg") == 1) & (c("out_foot") < c("size")), c("size") - c("out_foot")),
        "excess movement": (data & (c("out_deg") == 1) & (F.greatest("in_vol", "out_vol") > c("size")), F.greatest("in_vol", "out_vol") - c("size")),
        "data reuse": (data & (c("in_deg") >= 1) & (c("out_vol") > c("size")), c("out_vol") - c("size")),
        "inter-task producer-consumer": (data & (c("in_deg") >= 1) & (c("out_deg") >= 1), c("out_vol")),
        "inter-task many consumers": (data & (c("out_deg") >= 2), c("out_vol") - F.least("size", "out_vol")),
        "data volume": (data & (c("out_vol") > capacity), c("out_vol") - capacity),
        "data non-use": (data & (c("in_deg") >= 1) & (c("out_vol") < c("size")), c("size") - c("out_vol")),
        "parallelism trade-off": (task & (c("in_deg") >= 2), c("in_vol")),
        "aggregator": (joins & (F.abs(ratio - 1) <= tol) & (c("in_cv") <= max_cv), c("in_vol")),
        "compressor-aggregator": (joins & (ratio <= compress), c("in_vol")),
        "splitter": (task & (c("out_deg") >= 2), c("out_vol")),
        "data splitter": (data & (c("out_deg") >= 2), c("out_vol")),
        "congested branch": (data & (c("out_deg") >= min_congested), c("out_vol")),
        "many small files": (task & (c("in_deg") >= min_small) & (c("in_mean") < small_bytes), c("in_vol")),
    }


def single(f: DataFrame, **thresholds) -> DataFrame:
    """All single-vertex patterns in one narrow pass over ``features``: a row per pattern that holds."""
    found = F.array(*(F.when(cond, F.struct(F.lit(name).alias("pattern"), sev.cast("bigint").alias("severity"))) for name, (cond, sev) in predicates(**thresholds).items()))
    return f.select(F.col("kind").alias("entity_type"), F.col("id").alias("entity"), F.explode(F.filter(found, lambda x: x.isNotNull())).alias("p")).select(F.col("p.pattern").alias("pattern"), "entity_type", "entity", F.col("p.severity").alias("severity"))


def large_flows(e: DataFrame, capacity: int) -> DataFrame:
    """Edges whose volume is above what a tier holds."""
    return e.filter(F.col("volume") > capacity).select(F.lit("large flow").alias("pattern"), F.lit("edge").alias("entity_type"), F.concat_ws(" -> ", "src", "dst").alias("entity"), (F.col("volume") - capacity).alias("severity"))


def rate_mismatch(e: DataFrame, ratio: int = 2) -> DataFrame:
    """Producer-consumer pairs of which one side's rate (the edges' column ``rate``, bytes per second) is at least ``ratio`` times the other's; where edges have no rates, their bytes stand for them."""
    j = composites(e.withColumn("volume", F.col("rate")) if "rate" in e.columns else e, "producer-consumer")
    hi, lo = F.greatest("v_in", "v_out"), F.least("v_in", "v_out")
    return j.filter((hi >= ratio * lo) & (lo > 0)).select(F.lit("mismatched rate").alias("pattern"), F.lit("producer-consumer").alias("entity_type"), F.concat_ws(" -> ", "a", "mid", "b").alias("entity"), F.expr("greatest(v_in, v_out) - least(v_in, v_out)").cast("bigint").alias("severity"))


def intra_task_reuse(hist: DataFrame, min_freq: int = 2) -> DataFrame:
    """Pairs that read a block several times: how many blocks, the hottest one's accesses, bytes beyond the first time."""
    hot = hist.filter((F.col("op") == "read") & (F.col("n_ops") >= min_freq))
    return hot.groupBy("task", "file").agg(F.count(F.lit(1)).alias("n_hot"), F.max("n_ops").alias("max_ops"), F.sum("bytes").cast("bigint").alias("severity"))


def hot_blocks(hist: DataFrame, share: float = 0.1) -> DataFrame:
    """The most read tenth of the blocks: all with as many accesses as the last of that tenth has. The cut comes from the numbers of blocks by number of accesses, not from a sort of blocks."""
    per = hist.filter("op = 'read'").groupBy("file", "block").agg(F.sum("n_ops").cast("bigint").alias("n_ops"))
    levels = per.groupBy("n_ops").agg(F.count(F.lit(1)).alias("n"))
    down = levels.withColumn("upto", F.sum("n").over(W.orderBy(F.col("n_ops").desc()))).withColumn("all", F.sum("n").over(W.partitionBy(F.lit(1))))  # a row per number of accesses
    cut = down.filter(F.col("upto") >= F.col("all") * share).agg(F.max("n_ops").alias("_cut"))
    return per.crossJoin(F.broadcast(cut)).filter(F.col("n_ops") >= F.col("_cut")).drop("_cut")


def locality(acc: DataFrame, block: int, min_share: float = 0.5) -> DataFrame:
    """Pairs by the share of distances below a block (spatial), and of steps within one block (temporal)."""
    w = W.partitionBy("task", "file", "op").orderBy("ts", "seq")
    gap, b = F.col("off") - F.lag(F.col("off") + F.col("len")).over(w), F.floor(F.col("off") / block)
    d = acc.select("task", "file", "op", gap.alias("gap"), (b - F.lag(b).over(w)).alias("step")).filter("gap is not null")
    g = d.groupBy("task", "file", "op").agg(F.count(F.lit(1)).alias("n"), F.round(F.count_if(F.abs("gap") < block) / F.count(F.lit(1)), 6).alias("spatial"), F.round(F.count_if(F.col("step") == 0) / F.count(F.lit(1)), 6).alias("temporal"))
    return g.select("task", "file", "op", "n", "spatial", "temporal", (F.col("spatial") >= min_share).alias("is_spatial"), (F.col("temporal") >= min_share).alias("is_temporal"))


def inter_task(e: DataFrame, rule: int, kind_of=None) -> DataFrame:
    """Data that tasks share: (1) producer and consumer; (2) several instances of one kind; (3) several consumers."""
    v = vertices(e).filter("kind = 'data'")
    if rule == 1:
        return v.filter("in_deg >= 1 and out_deg >= 1").select("id", (F.col("in_deg") + F.col("out_deg")).alias("n_tasks"))
    if rule == 3:
        return v.filter("out_deg >= 2").select("id", F.col("out_deg").alias("n_tasks"))
    c = e.filter("role = 'consumer'").select(F.col("src").alias("id"), kind_of(F.col("dst")).alias("task_kind"), "dst")
    return c.groupBy("id", "task_kind").agg(F.count_distinct("dst").alias("n_tasks")).filter("n_tasks >= 2")


def data_parallel(hist: DataFrame, blocks_of: int, max_overlap: int = 0) -> DataFrame:
    """Files by whether consumers read disjoint blocks: the most consumers of a block, and the blocks read of all ``blocks_of``."""
    per = hist.filter("op = 'read'").groupBy("file", "block").agg(F.count_distinct("task").alias("n"))
    f = per.groupBy("file").agg(F.max("n").alias("most"), F.count(F.lit(1)).alias("n_blocks"))
    return f.select("file", "most", "n_blocks", F.round(F.col("n_blocks") / blocks_of, 6).alias("coverage"), (F.col("most") <= max_overlap + 1).alias("disjoint"))


def non_use(e: DataFrame) -> DataFrame:
    """Data that is written and never read."""
    made = e.filter("role = 'producer'").groupBy(F.col("dst").alias("id")).agg(F.sum("volume").cast("bigint").alias("unused"))
    return made.join(e.filter("role = 'consumer'").select(F.col("src").alias("id")), "id", "left_anti")


def critical_flows(e: DataFrame, members: DataFrame) -> DataFrame:
    """Edges with both ends on a caterpillar's spine, in path order."""
    sp = members.filter("role = 'spine'").select("cat_id", "vertex", "pos")
    a, b = sp.select("cat_id", F.col("vertex").alias("src"), F.col("pos").alias("p")), sp.select("cat_id", F.col("vertex").alias("dst"), F.col("pos").alias("q"))
    return e.join(a, "src").join(b, ["cat_id", "dst"]).filter("q = p + 1").select("cat_id", "src", "dst", "volume")


def stalling(e: DataFrame, share: float = 0.25) -> DataFrame:
    """Flows that stall their task: blocked for at least ``share`` of the time of their open stream. ``e`` has latency_us and open_us."""
    return e.filter(F.col("latency_us") >= F.col("open_us") * share).select(F.lit("critical flow").alias("pattern"), F.lit("edge").alias("entity_type"), F.concat_ws(" -> ", "src", "dst").alias("entity"), F.col("latency_us").alias("severity"))


def partial_inputs(e: DataFrame, eps: float = 0.2) -> DataFrame:
    """Non-critical flows: a consumer of several data might proceed without such an input, as the longest path through it is shorter by more than ``eps`` of the longest one. Must be validated."""
    d = distances(e.select("src", "dst", F.col("volume").alias("w")))
    top = d.agg(F.max("dist").alias("_l"))
    many = e.filter("role = 'consumer'").groupBy("dst").agg(F.count(F.lit(1)).alias("_n")).filter("_n >= 2").select("dst")
    j = e.join(many, "dst", "left_semi").join(d.select(F.col("vertex").alias("src"), F.col("dist").alias("_a")), "src").join(d.select(F.col("vertex").alias("dst"), F.col("backdist").alias("_b")), "dst").crossJoin(F.broadcast(top))
    late = j.filter((F.col("role") == "consumer") & (F.col("_l") - F.col("_a") - F.col("volume") - F.col("_b") > F.col("_l") * eps))
    return late.select(F.lit("non-critical flow").alias("pattern"), F.lit("edge").alias("entity_type"), F.concat_ws(" -> ", "src", "dst").alias("entity"), F.col("volume").alias("severity"))


def instances(e: DataFrame, kind_of) -> DataFrame:
    """Data that several instances of one kind of task read: the bytes that they move together."""
    c = e.filter("role = 'consumer'").select("src", kind_of(F.col("dst")).alias("kind"), "dst", "volume")
    g = c.groupBy("src", "kind").agg(F.count_distinct("dst").alias("n"), F.sum("volume").cast("bigint").alias("severity")).filter("n >= 2")
    return g.select(F.lit("inter-task instances").alias("pattern"), F.lit("data").alias("entity_type"), F.concat_ws(" <- ", "src", "kind").alias("entity"), "severity")


def of_accesses(acc: DataFrame, block: int, min_coverage: float = 0.9) -> DataFrame:
    """The patterns that need accesses, as rows like those of ``single``: reuse within tasks, locality, hot blocks and data parallelism."""
    hist = histogram.build(acc, block)
    edge = F.concat(F.lit("D:"), F.col("file"), F.lit(" -> T:"), F.col("task"))
    row = lambda df, pattern, kind, entity, severity: df.select(F.lit(pattern).alias("pattern"), F.lit(kind).alias("entity_type"), entity.alias("entity"), severity.cast("bigint").alias("severity"), "file", "task" if "task" in df.columns else F.lit(None).cast("string").alias("task"))
    near = locality(acc.filter("op = 'read'"), block)
    extent = hist.filter("op = 'read'").groupBy("file").agg((F.max("block") + 1).alias("_blocks"), F.count_distinct("task").alias("_tasks"))
    apart = data_parallel(hist, 1).join(extent, "file").filter((F.col("disjoint")) & (F.col("_tasks") >= 2) & (F.col("n_blocks") >= F.col("_blocks") * min_coverage))
    return (
        row(intra_task_reuse(hist), "intra-task reuse", "edge", edge, F.col("severity")).union(row(near.filter("is_spatial"), "intra-task spatial locality", "edge", edge, F.col("n")))
        .union(row(near.filter("is_temporal"), "intra-task temporal locality", "edge", edge, F.col("n"))).union(row(hot_blocks(hist), "hot block", "block", F.concat(F.lit("D:"), F.col("file"), F.lit("#"), F.col("block").cast("string")), F.col("n_ops")))
        .union(row(apart, "data parallelism", "data", F.concat(F.lit("D:"), F.col("file")), F.col("n_blocks")))
    )


def noncritical(slacks: DataFrame, eps: float = 0.2) -> DataFrame:
    """Vertices with slack above ``eps`` of the longest path: their flows can wait."""
    top = slacks.agg(F.max("dist").alias("_l"))
    return slacks.crossJoin(F.broadcast(top)).filter(F.col("slack") > F.col("_l") * eps).select("vertex", "slack")


def _tasks(f: DataFrame, which: str) -> DataFrame:
    return single(f).filter(F.col("pattern").isin(*which.split("|"))).select(F.col("entity").alias("id")).distinct()


def _follow(e: DataFrame, first: DataFrame, then: DataFrame, pattern: str) -> DataFrame:
    """Task, data, task where the first and the last are of given kinds."""
    j = composites(e, "producer-consumer").join(first.select(F.col("id").alias("a")), "a", "left_semi").join(then.select(F.col("id").alias("b")), "b", "left_semi")
    return j.select(F.lit(pattern).alias("pattern"), F.lit("composition").alias("entity_type"), F.concat_ws(" -> ", "a", "mid", "b").alias("entity"), (F.col("v_in") + F.col("v_out")).alias("severity"))


def composed(e: DataFrame, f: DataFrame) -> DataFrame:
    """Two-step patterns over shared data: aggregator then regular task, splitter then regular task, aggregator then splitters."""
    agg, regular = _tasks(f, "aggregator|compressor-aggregator"), f.filter("kind = 'task' and relation = 'regular'").select("id")
    out = _follow(e, agg, regular, "aggregator then regular").union(_follow(e, _tasks(f, "splitter"), regular, "splitter then regular"))
    wide = f.filter("kind = 'data' and in_deg >= 1 and out_deg >= 2").select(F.col("id").alias("mid"), "out_vol")
    p = e.filter("role = 'producer'").select(F.col("src").alias("a"), F.col("dst").alias("mid"), "volume").join(agg.select(F.col("id").alias("a")), "a", "left_semi").join(wide, "mid")
    scatter = p.select(F.lit("aggregator then splitters").alias("pattern"), F.lit("composition").alias("entity_type"), F.concat_ws(" -> ", "a", "mid").alias("entity"), (F.col("volume") + F.col("out_vol")).cast("bigint").alias("severity"))
    return out.union(scatter)


def multi_stage(e: DataFrame, f: DataFrame, min_depth: int = 2) -> DataFrame:
    """Aggregators by the longest chain of aggregators that ends there."""
    agg = _tasks(f, "aggregator|compressor-aggregator")
    j = composites(e, "producer-consumer").join(agg.select(F.col("id").alias("a")), "a", "left_semi").join(agg.select(F.col("id").alias("b")), "b", "left_semi")
    links = j.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit(1).cast("bigint").alias("w")).distinct()
    return distances(links).select(F.col("vertex").alias("id"), (F.col("dist") + 1).cast("bigint").alias("depth")).filter(F.col("depth") >= min_depth)


def series(e: DataFrame, min_len: int = 3, f: DataFrame | None = None) -> DataFrame:
    """Maximal runs of regular vertices: first name, length, volume of the edges within. ``f``: features, if those of ``e`` alone are not meant."""
    reg = (features(e) if f is None else f).filter("relation = 'regular'").select("id")
    inner = e.join(reg.select(F.col("id").alias("src")), "src", "left_semi").join(reg.select(F.col("id").alias("dst")), "dst", "left_semi")
    comp = components(inner)
    n = comp.groupBy("comp").agg(F.count(F.lit(1)).alias("n_vertices"))
    v = inner.join(comp.select(F.col("vertex").alias("src"), "comp"), "src").groupBy("comp").agg(F.sum("volume").cast("bigint").alias("severity"))
    return n.join(v, "comp").filter(F.col("n_vertices") >= min_len).select(F.col("comp").alias("first"), "n_vertices", "severity")


def compute_bound(tasks: DataFrame, low: float = 0.5, long: float = 1.5) -> DataFrame:
    """Tasks with at most ``low`` of the bytes per second of all tasks together, that live at least ``long`` times the mean life. ``tasks`` has (id, volume, lifetime_us)."""
    r = tasks.filter("lifetime_us > 0")
    whole = r.agg(F.sum("volume").cast("double").alias("_v"), F.sum("lifetime_us").cast("double").alias("_t"), F.count(F.lit(1)).alias("_n"))
    slow, lasting = F.col("volume") / F.col("lifetime_us") <= F.lit(low) * (F.col("_v") / F.col("_t")), F.col("lifetime_us") >= F.lit(long) * (F.col("_t") / F.col("_n"))
    return r.crossJoin(F.broadcast(whole)).filter(slow & lasting).select("id", "volume", "lifetime_us")


def tasks_of(e: DataFrame) -> DataFrame:
    """(id, volume, lifetime_us) of the tasks of measured edges."""
    t = F.when(F.col("role") == "consumer", F.col("dst")).otherwise(F.col("src"))
    return e.groupBy(t.alias("id")).agg(F.sum("volume").cast("bigint").alias("volume"), F.max("life_us").alias("lifetime_us"))

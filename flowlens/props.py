"""Properties of accesses, edges and vertices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def task_lifetime(acc: DataFrame) -> DataFrame:
    """Microseconds from a task's first access to its last one's end."""
    end = F.unix_micros("ts") + F.coalesce("latency_us", F.lit(0))
    return acc.groupBy("run_id", "task").agg((F.max(end) - F.min(F.unix_micros("ts"))).cast("bigint").alias("lifetime_us"), F.count(F.lit(1)).alias("n_ops"), F.sum("len").cast("bigint").alias("volume"))


def file_lifetime(ops: DataFrame) -> DataFrame:
    """Per file: sessions, summed and longest open time and whole span; sessions that are never closed count apart."""
    w = W.partitionBy("run_id", "handle").orderBy("ts", "seq")
    edges = ops.filter(F.col("op").isin("open", "close"))
    nxt = edges.select("run_id", "op", "file", F.unix_micros("ts").alias("t"), F.lead("op").over(w).alias("nop"), F.lead(F.unix_micros("ts")).over(w).alias("nt")).filter("op = 'open'")
    took = F.when(F.col("nop") == "close", F.col("nt") - F.col("t"))
    return nxt.groupBy("run_id", "file").agg(F.count(F.lit(1)).alias("n_sessions"), F.count_if(took.isNull()).alias("n_unclosed"), F.sum(took).cast("bigint").alias("open_us"), F.max(took).cast("bigint").alias("longest_us"), (F.max(F.when(F.col("nop") == "close", F.col("nt"))) - F.min("t")).cast("bigint").alias("span_us"))


def block_frequency(hist: DataFrame) -> DataFrame:
    """Accesses per block of a file over all tasks, and the tasks that touch it."""
    return hist.groupBy("run_id", "file", "op", "block").agg(F.sum("n_ops").cast("bigint").alias("n_ops"), F.count_distinct("task").alias("n_tasks"))


def footprint_blocks(hist: DataFrame, block: int, size: int | None = None, by: tuple[str, ...] = ("run_id", "task", "file", "op")) -> DataFrame:
    """Distinct blocks times their size; the file's last block is clipped to ``size``."""
    cells = hist.select(*by, "block").distinct()
    width = F.lit(block).cast("bigint") if size is None else F.least(F.lit(block).cast("bigint"), F.lit(size) - F.col("block") * block)
    return cells.groupBy(*by).agg(F.sum(width).cast("bigint").alias("footprint"))


def footprint_exact(acc: DataFrame, by: tuple[str, ...] = ("run_id", "task", "file", "op")) -> DataFrame:
    """Length of the union of the byte ranges: what each range adds beyond the furthest end before it."""
    w = W.partitionBy(*by).orderBy("off", "len", "seq").rowsBetween(W.unboundedPreceding, -1)
    reach = F.max(F.col("off") + F.col("len")).over(w)
    new = F.greatest(F.lit(0), F.col("off") + F.col("len") - F.greatest(F.col("off"), F.coalesce(reach, F.col("off"))))
    return acc.withColumn("_new", new).groupBy(*by).agg(F.sum("_new").cast("bigint").alias("footprint"), F.sum("len").cast("bigint").alias("volume"))


def footprint_hll(hist: DataFrame, block: int, by: tuple[str, ...] = ("run_id", "file")) -> DataFrame:
    """Approximate distinct blocks times their size, from mergeable sketches."""
    return hist.groupBy(*by).agg((F.hll_sketch_estimate(F.hll_sketch_agg("block")) * block).cast("bigint").alias("footprint"))


def open_time(ops: DataFrame) -> DataFrame:
    """(run_id, task, file, open_us): how long a task's streams of a file were open, over all sessions. A session ends with the handle's next close or open, else with its last operation."""
    by = W.partitionBy("run_id", "handle").orderBy("ts", "seq")
    t = F.unix_micros("ts")
    edge = F.when(F.col("op").isin("open", "close"), t)
    end = F.coalesce(F.first(edge, ignorenulls=True).over(by.rowsBetween(1, W.unboundedFollowing)), F.max(t).over(by.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)))
    s = ops.select("run_id", "task", "file", "op", t.alias("_t"), end.alias("_end")).filter("op = 'open'")
    return s.groupBy("run_id", "task", "file").agg(F.sum(F.col("_end") - F.col("_t")).cast("bigint").alias("open_us"))


def ratios(acc: DataFrame, lifetime: DataFrame, opened: DataFrame) -> DataFrame:
    """Per pair and op: operations and bytes per second of the task's life, and the share of the time of the pair's open streams (``opened``: see ``open_time``) that it was blocked. Null for a time of 0."""
    per = acc.groupBy("run_id", "task", "file", "op").agg(F.count(F.lit(1)).alias("n_ops"), F.sum("len").cast("bigint").alias("volume"), F.sum(F.coalesce("latency_us", F.lit(0))).cast("bigint").alias("latency_us"))
    sec = F.nullif(F.col("lifetime_us"), F.lit(0)) / 1e6
    j = per.join(lifetime.select("run_id", "task", "lifetime_us"), ["run_id", "task"]).join(opened, ["run_id", "task", "file"], "left")
    r = lambda c, n: F.round(c / sec, 6).alias(n)
    return j.select("run_id", "task", "file", "op", r(F.col("n_ops"), "op_rate"), r(F.col("volume"), "data_rate"), F.round(F.col("latency_us") / F.nullif(F.col("open_us"), F.lit(0)), 6).alias("blocking"))


def access_patterns(acc: DataFrame, size: int, block: int) -> DataFrame:
    """Per file: mean distance, share of distance 0 and below a block, reuse, subset, non-use, distinct consumers."""
    w = W.partitionBy("run_id", "task", "file", "op").orderBy("ts", "seq")
    gap = F.abs(F.col("off") - F.lag(F.col("off") + F.col("len")).over(w))
    d = acc.withColumn("_gap", gap).groupBy("run_id", "file").agg(
        F.sum("len").cast("bigint").alias("volume"), F.count_distinct(F.when(F.col("op") == "read", F.col("task"))).alias("consumers"), F.sum("_gap").cast("bigint").alias("gap_sum"), F.count("_gap").alias("n_gaps"), F.count_if(F.col("_gap") == 0).alias("n_zero"), F.count_if(F.col("_gap") < block).alias("n_small")
    )
    f = footprint_exact(acc, ("run_id", "file")).select("run_id", "file", "footprint")
    r = lambda a, b: F.round(a / F.nullif(b, F.lit(0)), 6)
    sub = F.col("footprint") / F.lit(size)
    return d.join(f, ["run_id", "file"]).select("file", "volume", "footprint", "consumers", r(F.col("gap_sum"), F.col("n_gaps")).alias("mean_distance"), r(F.col("n_zero"), F.col("n_gaps")).alias("zero_share"), r(F.col("n_small"), F.col("n_gaps")).alias("small_share"), r(F.col("volume"), F.col("footprint")).alias("reuse"), F.round(sub, 6).alias("subset"), F.round(1 - sub, 6).alias("non_use"))


def concurrency(sessions: DataFrame, mode: str = "peak") -> DataFrame:
    """Users of a file at once. ``sessions`` has (file, task, start, end); `distinct` counts tasks, `peak` sweeps starts and ends (an end goes before a start at the same time)."""
    if mode == "distinct":
        return sessions.groupBy("file").agg(F.count_distinct("task").alias("users"))
    ev = sessions.select("file", F.col("start").alias("t"), F.lit(1).alias("d")).union(sessions.select("file", F.col("end").alias("t"), F.lit(-1).alias("d")))
    w = W.partitionBy("file").orderBy("t", "d").rowsBetween(W.unboundedPreceding, 0)
    return ev.withColumn("n", F.sum("d").over(w)).groupBy("file").agg(F.max("n").cast("bigint").alias("users"))


def block_edges(hist: DataFrame, file: str) -> DataFrame:
    """One file's edges, block by block."""
    return hist.filter(F.col("file") == file).select("task", "op", "block", "n_ops", "bytes")


def volume_share(e: DataFrame, key) -> DataFrame:
    """Share of all volume by kind of task."""
    task = F.when(F.col("role") == "consumer", F.col("dst")).otherwise(F.col("src"))
    per = e.groupBy(key(task).alias("kind")).agg(F.sum("volume").cast("bigint").alias("volume"))
    total = e.agg(F.sum("volume").alias("_all"))
    return per.crossJoin(F.broadcast(total)).select("kind", "volume", F.round(F.col("volume") / F.col("_all"), 6).alias("share"))


def used_fraction(e: DataFrame, accessed: DataFrame) -> DataFrame:
    """Per data vertex: the bytes used of the bytes produced. ``accessed`` has (id, footprint)."""
    made = e.filter("role = 'producer'").groupBy(F.col("dst").alias("id")).agg(F.sum("volume").cast("bigint").alias("produced"))
    return made.join(accessed, "id", "left").select("id", "produced", F.coalesce("footprint", F.lit(0)).cast("bigint").alias("used"), F.round(F.coalesce("footprint", F.lit(0)) / F.nullif(F.col("produced"), F.lit(0)), 6).alias("fraction"))

"""Templates and averages: instances of a task merged, several runs combined."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def strip_instance(v: Column) -> Column:
    """A vertex's kind: all after the first slash, or digits at the end, goes."""
    return F.regexp_replace(F.regexp_replace(v, "/.*$", ""), "[0-9]+$", "")


def collapse(e: DataFrame, task_key=strip_instance, data_key=strip_instance, agg: str = "sum") -> DataFrame:
    """Edges between merged vertices; loops are kept. ``agg``: `sum`, `avg` or `hist` (counts of volumes by power of two)."""
    def key(c: str) -> Column:
        v = F.col(c)
        return F.when(v.startswith("T:"), task_key(v) if task_key else v).otherwise(data_key(v) if data_key else v)

    g = e.select(key("src").alias("src"), key("dst").alias("dst"), "role", "volume").groupBy("src", "dst", "role")
    n = F.count(F.lit(1)).alias("n_edges")
    if agg == "sum":
        return g.agg(n, F.sum("volume").cast("bigint").alias("volume"))
    if agg == "avg":
        return g.agg(n, F.round(F.avg("volume"), 6).alias("volume"))
    return histogram_of(e.select(key("src").alias("src"), key("dst").alias("dst"), "role", "volume"), ["src", "dst", "role"])


def histogram_of(df: DataFrame, by: list[str], value: str = "volume") -> DataFrame:
    """The values' counts by power of two, an array of (bin, n) of 64 entries at most."""
    bin_ = F.when(F.col(value) <= 0, F.lit(-1)).otherwise(F.floor(F.log2(value))).cast("int")
    per = df.groupBy(*by, bin_.alias("bin")).agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy(*by).agg(F.array_sort(F.collect_list(F.struct("bin", "n"))).alias("hist"))


def average(runs: DataFrame, how: str = "mean") -> DataFrame:
    """Edges of several runs (run_id) as one graph: mean volume over the runs that have the edge, and the share of runs that do."""
    if how == "hist":
        return histogram_of(runs, ["src", "dst", "role"])
    total = runs.agg(F.count_distinct("run_id").alias("_runs"))
    per = runs.groupBy("src", "dst", "role").agg(F.count_distinct("run_id").alias("n_runs"), F.round(F.avg("volume"), 6).alias("mean_volume"), F.min("volume").alias("min_volume"), F.max("volume").alias("max_volume"))
    return per.crossJoin(F.broadcast(total)).select("src", "dst", "role", "n_runs", "mean_volume", "min_volume", "max_volume", F.round(F.col("n_runs") / F.col("_runs"), 6).alias("presence"))

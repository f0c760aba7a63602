"""Measures of space, error, work and time."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean, pstdev

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens.histogram import STATISTICS


def histogram_cells(hist: DataFrame) -> DataFrame:
    """Cells and numbers of a histogram, and its pairs."""
    return hist.agg(F.count(F.lit(1)).alias("n_cells"), (F.count(F.lit(1)) * len(STATISTICS)).alias("n_numbers"), F.count_distinct("task", "file", "op").alias("n_pairs"))


def pairs(acc: DataFrame) -> DataFrame:
    return acc.agg(F.count_distinct("task", "file").alias("n_pairs"))


def space_report(acc: DataFrame, hist: DataFrame, naive: DataFrame) -> DataFrame:
    """Records of a trace, cells of the histogram and of a naive one, and their ratios."""
    a = acc.agg(F.count(F.lit(1)).alias("n_ops"), F.count_distinct("task", "file").alias("n_pairs"))
    h, n = hist.agg(F.count(F.lit(1)).alias("n_cells")), naive.agg(F.count(F.lit(1)).alias("n_naive"))
    return a.crossJoin(h).crossJoin(n).select("n_ops", "n_pairs", "n_cells", "n_naive", F.round(F.col("n_cells") / F.col("n_ops"), 6).alias("cells_per_op"), F.round(F.col("n_cells") / F.col("n_naive"), 6).alias("cells_per_naive"))


def sample_rate(cells: DataFrame, kept, modulus: int, threshold: int) -> DataFrame:
    """Set and observed share of locations."""
    loc = cells.select("file", "block", kept.alias("k")).distinct()
    return loc.agg(F.count(F.lit(1)).alias("n_locations"), F.count_if(F.col("k")).alias("n_kept")).select("n_locations", "n_kept", F.lit(threshold / modulus).alias("rate"), F.round(F.col("n_kept") / F.col("n_locations"), 6).alias("observed"))


def sample_error(est: DataFrame) -> DataFrame:
    """Relative error of ``sampling.estimate`` rows: mean absolute and of the total."""
    e = F.abs(F.col("estimate") - F.col("full")) / F.nullif(F.col("full"), F.lit(0))
    return est.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(e), 6).alias("mean_error"), F.round(F.abs(F.sum("estimate") - F.sum("full")) / F.sum("full"), 6).alias("total_error"))


def sample_consistency(cells: DataFrame, kept: DataFrame) -> DataFrame:
    """Of the locations that several tasks touch and some task keeps: the share that all of them keep. 1 under a rule of location alone."""
    n = cells.select("task", "file", "block").distinct().groupBy("file", "block").agg(F.count(F.lit(1)).alias("n"))
    k = kept.select("task", "file", "block").distinct().groupBy("file", "block").agg(F.count(F.lit(1)).alias("k"))
    j = n.join(k, ["file", "block"]).filter("n > 1")
    return j.agg(F.count(F.lit(1)).alias("n_locations"), F.count_if(F.col("n") == F.col("k")).alias("n_agreed"), F.round(F.count_if(F.col("n") == F.col("k")) / F.nullif(F.count(F.lit(1)), F.lit(0)), 6).alias("agreement"))


def work(e: DataFrame, d: DataFrame) -> DataFrame:
    """Edges and vertices visited and levels of an analysis."""
    return e.agg(F.count(F.lit(1)).alias("n_edges")).crossJoin(d.agg(F.count(F.lit(1)).alias("n_vertices"), (F.max("level") + 1).alias("n_levels"))).withColumn("work", F.col("n_edges") + F.col("n_vertices"))


def speedup(times: DataFrame, base: str, name: str = "config", value: str = "seconds") -> DataFrame:
    """Speedup and improvement of each configuration over ``base``: speedup = 1 / (1 - improvement)."""
    b = times.filter(F.col(name) == base).select(F.col(value).alias("_b"))
    return times.crossJoin(F.broadcast(b)).select(name, value, F.round(F.col("_b") / F.col(value), 6).alias("speedup"), F.round(1 - F.col(value) / F.col("_b"), 6).alias("improvement"))


def factor(improvement: float) -> float:
    return 1 / (1 - improvement)


def io_rate(acc: DataFrame) -> DataFrame:
    """Bytes per second between the first and the last access."""
    return acc.agg(F.sum("len").cast("bigint").alias("bytes"), F.round((F.unix_micros(F.max("ts")) - F.unix_micros(F.min("ts"))) / 1e6, 6).alias("seconds")).withColumn("rate", F.round(F.col("bytes") / F.nullif(F.col("seconds"), F.lit(0.0)), 6))


def repeat(run: Callable[[], object], times: int = 3) -> dict[str, float]:
    """Mean, deviation and least of wall seconds over several runs."""
    took = []
    for _ in range(times):
        t = time.perf_counter()
        run()
        took.append(time.perf_counter() - t)
    return {"mean": mean(took), "sd": pstdev(took), "min": min(took)}


def analysis_time(spark, run: Callable[[], DataFrame], times: int = 3) -> DataFrame:
    """What an analysis takes, its rows computed and counted ``times`` times: rows, and mean, deviation and least of wall seconds."""
    n = []
    took = repeat(lambda: n.append(run().count()), times)
    return spark.createDataFrame([(n[-1], times, took["mean"], took["sd"], took["min"])], "n_rows bigint, times int, mean double, sd double, least double")

"""Spatial sampling: whether a location is kept depends on the location alone, so every task keeps the same ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def residue(*parts: Column, modulus: int = 100, seed: int | None = None, fast: bool = False) -> Column:
    """A location's residue. The md5 form has the same value in any engine; ``fast`` is for Spark alone."""
    if fast:
        return F.pmod(F.xxhash64(*parts, F.lit(seed or 0)), F.lit(modulus))
    joined = F.concat_ws(":", *(p.cast("string") for p in parts), *([F.lit(str(seed))] if seed is not None else []))
    return F.pmod(F.conv(F.substring(F.md5(joined), 1, 8), 16, 10).cast("bigint"), F.lit(modulus))


def keep(*location: Column, modulus: int = 100, threshold: int = 10, seed: int | None = None, fast: bool = False) -> Column:
    """True for the kept share threshold / modulus of locations. The domain is up to the caller: (file, block), block or file. A larger threshold keeps all that a smaller one does."""
    return residue(*location, modulus=modulus, seed=seed, fast=fast) < threshold


def estimate(cells: DataFrame, by: list[str], value: str, kept: Column, modulus: int = 100, threshold: int = 10) -> DataFrame:
    """Estimated total of ``value`` per ``by`` from the kept cells, each standing for modulus / threshold; its standard error; the true total.

    The error is that of a Bernoulli sample of locations: (1 - r) / r^2 times the sum of squared values.
    """
    r = threshold / modulus
    v = F.col(value)
    total = F.sum(F.when(kept, v).otherwise(0)).cast("bigint")
    square = F.sum(F.when(kept, v.cast("double") * v).otherwise(0.0))
    return cells.groupBy(*by).agg(
        F.count(F.lit(1)).alias("n_cells"), F.count_if(kept).alias("n_kept"), F.sum(v).cast("bigint").alias("full"), (total * modulus / threshold).cast("bigint").alias("estimate"), F.round(F.sqrt(square * (1 - r)) / r, 3).alias("std_error")
    )


def fit_threshold(cells: DataFrame, residue_of: Column, budget: int, modulus: int = 100) -> DataFrame:
    """Cells kept under each threshold, and whether they fit ``budget``. One row per residue: the running sum is over ``modulus`` rows at most."""
    per = cells.groupBy((residue_of + 1).cast("int").alias("threshold")).agg(F.count(F.lit(1)).alias("n"))
    run = per.select("threshold", F.sum("n").over(W.orderBy("threshold")).cast("bigint").alias("n_cells"))
    return run.withColumn("fits", F.col("n_cells") <= budget)

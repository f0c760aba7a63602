"""Writers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens import sampling


def write_hist(hist: DataFrame, path: str, modulus: int = 100, buckets: int = 10) -> None:
    """Histogram cells by run and location bucket: a sampled read of threshold T opens only the buckets below T."""
    bucket = F.floor(sampling.residue(F.col("file"), F.col("block"), modulus=modulus) * buckets / modulus).cast("int")
    hist.withColumn("loc_bucket", bucket).repartition("run_id", "loc_bucket").sortWithinPartitions("file", "block").write.partitionBy("run_id", "loc_bucket").parquet(path)


def write_graph(edges: DataFrame, levels: DataFrame, path: str) -> None:
    """Edges by the level of their source, so that a round of a longest-path search reads one folder."""
    edges.join(levels.select(F.col("vertex").alias("src"), "level"), "src").repartition("level").write.partitionBy("level").parquet(path)


def ranking_csv(ranked: DataFrame, path: str, top: int = 1000) -> None:
    """The first rows of a ranking as one CSV file."""
    ranked.filter(F.col("rank") <= top).coalesce(1).sortWithinPartitions("rank").write.option("header", "true").csv(path)

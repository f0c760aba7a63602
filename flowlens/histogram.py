"""Block histograms: the accesses of each (task, file, op) folded into a bounded number of blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

PAIR = ["run_id", "task", "file", "op"]
#: The statistics of a cell; their number is fixed.
STATISTICS = ("n_ops", "bytes", "latency_us", "gap_sum", "gap_min", "gap_max", "n_gap0", "n_small_gap", "first_ts", "last_ts")


def block_sizes(files: DataFrame, k: int = 64, min_block: int = 1, history: DataFrame | None = None, guidance: dict[str, int] | None = None) -> DataFrame:
    """Block size per file so that a file has ``k`` blocks at most.

    ``files`` has (file, size); the size of a file that is being written comes from ``history``, an earlier run, where it is null.
    ``guidance`` maps patterns of names to block sizes and goes before both.
    """
    df = files.select("file", "size")
    if history is not None:
        df = df.join(history.select("file", F.col("size").alias("_was")), "file", "left").withColumn("size", F.coalesce("size", "_was")).drop("_was")
    block = F.greatest(F.ceil(F.col("size") / F.lit(k)).cast("bigint"), F.lit(min_block).cast("bigint"))
    for pattern, size in (guidance or {}).items():
        block = F.when(F.col("file").rlike(pattern), F.lit(size).cast("bigint")).otherwise(block)
    return df.withColumn("block", F.coalesce(block, F.lit(min_block).cast("bigint")))


def distances(acc: DataFrame, block: Column | int | None = None, by: list[str] | None = None) -> DataFrame:
    """``acc`` with ``byte_seek`` (start of an access less the end of the one before in its pair), and ``block_gap`` if a block size is given."""
    w = W.partitionBy(*(by or PAIR)).orderBy("ts", "seq")
    out = acc.withColumn("byte_seek", F.col("off") - F.lag(F.col("off") + F.col("len")).over(w))
    if block is None:
        return out
    b = F.lit(block) if isinstance(block, int) else block
    number = F.floor(F.col("off") / b)
    return out.withColumn("block_gap", number - F.lag(number).over(w))


def cells(acc: DataFrame, block: Column | int) -> DataFrame:
    """One row per access and block that it touches, with the bytes that fall there. An access of length 0 touches its own block with 0 bytes."""
    b = (F.lit(block) if isinstance(block, int) else block).cast("bigint")
    df = acc.withColumn("_b", b)
    last = F.greatest(F.col("off"), F.col("off") + F.col("len") - 1)
    df = df.withColumn("block", F.explode(F.sequence(F.expr("off div _b"), F.floor(last / F.col("_b")).cast("bigint"))))
    lo, hi = F.greatest(F.col("off"), F.col("block") * F.col("_b")), F.least(F.col("off") + F.col("len"), (F.col("block") + 1) * F.col("_b"))
    return df.withColumn("bytes", F.greatest(hi - lo, F.lit(0)).cast("bigint")).drop("_b")


def build(acc: DataFrame, block: Column | int, kept: Column | None = None, by: list[str] | None = None, small: int | None = None) -> DataFrame:
    """The histogram. Distances are taken on all accesses, then locations are sampled by ``kept``, then cells are aggregated: what is
    shuffled wide is one row per cell and map task. A distance belongs to the later access and to its first block.
    """
    by = by or PAIR
    size = block if isinstance(block, int) else None
    df = cells(distances(acc), block)
    first = F.when(F.col("block") == F.floor(F.col("off") / (F.lit(block) if isinstance(block, int) else block)), F.col("byte_seek"))
    df = df.withColumn("_gap", first)
    if kept is not None:
        df = df.filter(kept)
    gap = F.col("_gap")
    near = small if small is not None else size
    return df.groupBy(*by, "block").agg(
        F.count(F.lit(1)).alias("n_ops"), F.sum("bytes").cast("bigint").alias("bytes"), F.sum("latency_us").cast("bigint").alias("latency_us"), F.sum(F.abs(gap)).cast("bigint").alias("gap_sum"), F.min(gap).alias("gap_min"), F.max(gap).alias("gap_max"),
        F.count_if(gap == 0).alias("n_gap0"), F.count_if(F.abs(gap) < (near if near is not None else 1)).alias("n_small_gap"), F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"),
    )


def pack(hist: DataFrame) -> DataFrame:
    """One row per pair, its cells as a map from block to (n_ops, bytes). A pair has a bounded number of blocks, so its map is bounded too."""
    cell = F.struct("block", F.struct("n_ops", "bytes").alias("cell"))
    return hist.groupBy(*PAIR).agg(F.map_from_entries(F.array_sort(F.collect_list(cell))).alias("cells"))

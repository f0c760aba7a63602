"""Sharding by proportional stratified interleaving.

Rows are shuffled by a seeded hash and ranked within their source; (rank - 1/2) / (rows of the source) spreads each source
evenly over the unit interval. The order of these fractions is cut into shards of equal row counts, so each holds the sources
in the proportions of the whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens.llm.common import Scratch, number_rows, seeded_hash

SEED, SHARDS = "shard-1", 24


def assign(rows: DataFrame, shards: int = SHARDS, seed: str = SEED, source: str = "source", key: str = "doc_id") -> DataFrame:
    """``rows`` with ``shard`` (0 to ``shards`` - 1) and ``slot`` (place there, from 0, without gaps). Row counts differ by one at most.

    Carries all columns of ``rows`` through two range sorts, so pass only those that are needed. The ranks within a source come
    from one global numbering in the order (source, hash), so a source of any size is ranked in parallel. A null source is a
    source of its own; rows with equal key are told apart by their place in the input. Columns ``shard`` and ``slot`` of ``rows`` are replaced. Empty tables give no rows.
    """
    scratch = Scratch(rows.sparkSession)
    rows = rows.drop("shard", "slot")
    slim = rows.select(F.struct(*(F.col(f"`{c}`") for c in rows.columns)).alias("_row"), F.col(source).cast("string").alias("_src"), seeded_hash(seed, F.col(key)).alias("_hash"), F.col(key).alias("_key"))
    slim = scratch.keep(slim.withColumn("_tie", F.monotonically_increasing_id()))
    placed = number_rows(scratch, slim, ["_src", "_hash", "_key", "_tie"], "_at")
    starts = slim.groupBy(F.col("_src").alias("_s")).agg(F.count(F.lit(1)).alias("_n"))
    first = placed.groupBy(F.col("_src").alias("_s")).agg(F.min("_at").alias("_first"))
    sources = starts.join(first, starts["_s"].eqNullSafe(first["_s"])).select(starts["_s"], "_n", "_first")
    share = (F.col("_at") - F.col("_first") + 0.5) / F.col("_n")
    ranked = scratch.keep(placed.join(sources, F.col("_src").eqNullSafe(F.col("_s"))).select("_row", "_src", "_hash", "_key", "_tie", share.alias("_share")))
    dealt = number_rows(scratch, ranked, ["_share", "_src", "_hash", "_key", "_tie"], "_pos")
    total = ranked.count()
    shard = f"(_pos * {shards} div {max(total, 1)})"
    begin = f"(({max(total, 1)} * {shard} + {shards - 1}) div {shards})"  # the smallest place that falls into this shard
    return scratch.settle(dealt.select("_row.*", F.expr(f"cast({shard} as int)").alias("shard"), F.expr(f"_pos - {begin}").alias("slot")))


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, seed: str = SEED) -> None:
    """The documents themselves, one folder per shard, in slot order within each file."""
    made = assign(docs, shards, seed)
    made.repartition("shard", F.floor(F.col("slot") / 1_000_000)).sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)

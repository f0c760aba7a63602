"""Mixing sources to target weights by hash-threshold histograms.

Every document has a seeded 60-bit hash. Sizes are summed by source and hash bucket; the bucket in which a source's budget
is reached is split into finer buckets, whose sizes are summed again over the rows of that bucket only, until one hash
value is left. The outcome is one threshold per source: a document is in if its hash is below. Nothing is sorted, and a
larger budget always contains a smaller one.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from flowlens.llm.common import Scratch, seeded_hash, words

SEED = "mix-1"
HASH_BITS, LEVEL_BITS = 60, 12
#: Weights of the sources in code point order, null last, repeating; share of all sizes to take; most repeats.
WEIGHTS, SHARE, REPEATS = (3, 1, 2), Fraction(3, 2), 2
#: Sources are settings of a mixture: one weight each. More than this is an error, not a sample.
MAX_SOURCES = 200_000


def document_hash(seed: str = SEED) -> Column:
    return seeded_hash(seed, F.col("doc_id"), F.col("text"))


def targets(sizes: dict[str | None, int], weights: dict[str | None, int], share: Fraction = SHARE, repeats: int = REPEATS) -> dict[str | None, float]:
    """Targets by weight; one above ``repeats`` times its source's size stops there and the rest is dealt again by weight."""
    left, budget, out = set(sizes), share * sum(sizes.values()), {}
    while left:
        w = sum(weights[s] for s in left)
        over = [s for s in left if w and repeats * sizes[s] * w <= weights[s] * budget]
        if not over:
            return out | {s: float(budget) / w * weights[s] if w else 0.0 for s in left}
        budget -= sum(repeats * sizes[s] for s in over)
        out |= {s: float(repeats * sizes[s]) for s in over}
        left -= set(over)
    return out


def plan_mix(scratch: Scratch, slim: DataFrame, weights=WEIGHTS, share: Fraction = SHARE, repeats: int = REPEATS) -> DataFrame:
    """From ``slim`` (source, size, hash; a written table): one row per source with its size, target, whole rounds and threshold.

    Sums by source and bucket, 4096 a source and level at most, stay in Spark; one row per source and level reaches the driver.
    """
    spark = slim.sparkSession
    by_source = slim.groupBy("source").agg(F.sum("size").alias("size"))
    rows = by_source.limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"a mixture takes at most {MAX_SOURCES} sources")
    sizes = {r["source"]: int(r["size"] or 0) for r in rows}
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    goal = targets(sizes, {s: weights[k % len(weights)] for k, s in enumerate(names)}, share, repeats)
    rounds = {s: min(repeats, int(goal[s] // sizes[s])) if sizes[s] else 0 for s in names}
    need = {s: goal[s] - rounds[s] * sizes[s] for s in names}
    low = {s: 0 for s in names}  # hashes below are in
    open_ = {s for s in names if need[s] > 0 and rounds[s] < repeats}
    rest = slim.filter("size > 0")
    shift = HASH_BITS
    while open_ and shift > 0:
        shift -= LEVEL_BITS
        kinds = T.StructType([T.StructField("e_source", T.StringType()), T.StructField("e_at", T.LongType()), T.StructField("need", T.DoubleType())])
        edge = spark.createDataFrame([(s, low[s] >> (shift + LEVEL_BITS), need[s]) for s in open_], kinds)
        rest_here = rest.join(F.broadcast(edge), F.col("source").eqNullSafe(F.col("e_source")) & (F.shiftright("hash", shift + LEVEL_BITS) == F.col("e_at"))).drop("e_source", "e_at")
        if shift == HASH_BITS - 2 * LEVEL_BITS:  # the boundary buckets are a small part of the rows: later levels read only those
            rest_here = scratch.keep(rest_here)
            rest = rest_here.drop("need")
        sums = rest_here.groupBy("source", "need", F.shiftright("hash", shift).alias("b")).agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("n"))
        upto = sums.withColumn("upto", F.sum("size").over(W.partitionBy("source").orderBy("b")))  # 4096 buckets a source at most
        edge_of = F.min(F.when(F.col("upto") > F.col("need"), F.struct("b", (F.col("upto") - F.col("size")).alias("before"), "size", "n")))
        found = {r["source"]: r["edge"] for r in upto.groupBy("source").agg(edge_of.alias("edge")).collect()}
        for s in list(open_):
            at = found.get(s)
            if at is None:  # all that is left here is in
                low[s] = ((low[s] >> (shift + LEVEL_BITS)) + 1) << (shift + LEVEL_BITS) if s in found else low[s]
                open_.discard(s)
                continue
            need[s] -= at["before"]
            low[s] = at["b"] << shift
            if at["n"] == 1 or shift == 0:  # one document, or one hash value, is left: in if that comes nearer
                low[s] = (at["b"] + (2 * need[s] >= at["size"])) << shift
                open_.discard(s)
    kinds = T.StructType([T.StructField("m_source", T.StringType()), T.StructField("source_size", T.LongType()), T.StructField("target", T.DoubleType()), T.StructField("rounds", T.LongType()), T.StructField("threshold", T.LongType())])
    return spark.createDataFrame([(s, sizes[s], goal[s], rounds[s], low[s]) for s in names], kinds)


def slim_of(docs: DataFrame, seed: str = SEED) -> DataFrame:
    """doc_id, source, size in words and hash: all that planning needs."""
    return docs.select("doc_id", F.col("source").cast("string").alias("source"), F.size(words(F.col("text"))).cast("long").alias("size"), document_hash(seed).alias("hash"))


def with_copies(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """``rows`` (source, hash, any others) with their source's plan and ``copies``: its whole rounds, and one more below its threshold, which is 0 for
    a source that needs no part of a round. The plan has one row per source, MAX_SOURCES at most. Columns of the plan's names are replaced."""
    rows = rows.drop("source_size", "target", "rounds", "threshold", "copies")
    made = rows.join(F.broadcast(plan), F.col("source").eqNullSafe(F.col("m_source")), "left").drop("m_source")
    extra = F.when(F.col("hash") < F.col("threshold"), F.lit(1)).otherwise(F.lit(0))
    return made.withColumn("copies", F.col("rounds") + extra)


def mix(docs: DataFrame, seed: str = SEED, weights=WEIGHTS, share: Fraction = SHARE, repeats: int = REPEATS) -> DataFrame:
    """``docs`` with each row as often as the mixture takes it (0 to ``repeats`` times), in the columns of ``docs``, whatever their names.

    Null or empty texts have size 0: they come with whole rounds, and below the threshold. A null source is a source of its own. Equal rows have
    equal hashes and go together. A source of size 0 is left out; an empty table gives no rows.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark)
    slim = scratch.keep(slim_of(docs, seed))
    plan = plan_mix(scratch, slim, weights, share, repeats)
    keyed = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("_row"), F.col("source").cast("string").alias("source"), document_hash(seed).alias("hash"))
    return scratch.settle(with_copies(keyed, plan).filter("copies > 0").select("_row", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("_row.*"))

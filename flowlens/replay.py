"""Trace replay: what-if changes of access traces, emulated through the cache levels."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from flowlens import cachesim
from flowlens.machines import LEVELS
from flowlens.plans import freed, release, written_in_turn


@dataclass(frozen=True)
class Scenario:
    name: str
    regular: bool
    ensemble: int
    filter: int


# Access pattern, tasks per group, and reduction of transfers of the six scenarios.
SCENARIOS = (Scenario("S1", False, 1, 1), Scenario("S2", True, 1, 1), Scenario("S3", False, 4, 1), Scenario("S4", True, 4, 1), Scenario("S5", True, 1, 4), Scenario("S6", True, 4, 4))


#: From so many accesses on, steps by task or by file are taken in so many turns, for the disk; below, turns would only cost time.
IN_TURNS, TURNS = 2_000_000, 4


def regularize(acc: DataFrame, block: int) -> DataFrame:
    """Accesses in the order of addresses, with a file's touched blocks packed densely: one mapping per file, so shared lines still match."""
    return _ordered(_packed(acc, block), block)


def _packed(acc: DataFrame, block: int) -> DataFrame:
    """``acc`` with ``d``: the place of an access's block among the blocks of its file that any access touches."""
    b = F.expr(f"off div {block}")
    dense = acc.select("file", b.alias("b")).distinct().withColumn("d", F.dense_rank().over(W.partitionBy("file").orderBy("b")) - 1)
    return acc.withColumn("b", b).join(dense, ["file", "b"]).drop("b")


def _ordered(packed: DataFrame, block: int) -> DataFrame:
    w = W.partitionBy("task").orderBy("file", "off", "seq")
    start = F.min("ts").over(W.partitionBy("task"))
    return packed.withColumn("_seq", F.row_number().over(w).cast("bigint")).withColumn("ts", start).withColumn("off", (F.col("d") * block + F.col("off") % block).cast("bigint")).withColumn("seq", F.col("_seq")).drop("d", "_seq")


def ensemble(acc: DataFrame, group: int) -> DataFrame:
    """``group`` tasks as one: task numbers divided by ``group``."""
    return acc.withColumn("task", F.concat(F.lit("mc"), F.expr(f"cast(regexp_extract(task, '([0-9]+)$', 1) as bigint) div {group}").cast("string")))


def filter_(acc: DataFrame, factor: int) -> DataFrame:
    """Only one part in ``factor`` of the bytes is moved, stored densely."""
    return acc.withColumn("off", F.expr(f"off div {factor}")).withColumn("len", F.greatest(F.expr(f"len div {factor}"), F.lit(1)).cast("bigint"))


def write_buffer(acc: DataFrame, size: int) -> DataFrame:
    """Writes of one pair gathered into writes of ``size`` bytes: (task, file, n_before, n_after)."""
    w = acc.filter("op = 'write'").groupBy("task", "file").agg(F.count(F.lit(1)).alias("n_before"), F.sum("len").cast("bigint").alias("bytes"))
    return w.select("task", "file", "n_before", F.least("n_before", F.ceil(F.col("bytes") / size)).cast("bigint").alias("n_after"))


def prefetch(refs: DataFrame, n: int) -> DataFrame:
    """References that the ``n`` lines after an earlier reference of the same task and file would have brought in."""
    if n < 1:
        return refs.withColumn("prefetched", F.lit(False))
    order, pair = F.struct("ts", "seq", "line"), ["task", "file"]
    first = refs.groupBy(*pair, "line").agg(F.min(order).alias("_first"))
    # the first use of a line counts for each of the n lines after it
    ahead = first.select(*pair, "_first", F.explode(F.sequence(F.col("line") + 1, F.col("line") + n)).alias("line")).groupBy(*pair, "line").agg(F.min("_first").alias("_first"))
    return refs.join(ahead, [*pair, "line"], "left").select(*refs.columns, F.coalesce(F.col("_first") < order, F.lit(False)).alias("prefetched"))


def scenario(acc: DataFrame, s: Scenario, block: int) -> DataFrame:
    df = regularize(acc, block) if s.regular else acc
    df = ensemble(df, s.ensemble) if s.ensemble > 1 else df
    return (filter_(df, s.filter) if s.filter > 1 else df).withColumn("scenario", F.lit(s.name))


def node_of(nodes: int = 10):
    return F.pmod(F.regexp_extract("task", "([0-9]+)$", 1).cast("bigint"), F.lit(nodes))


def emulate(acc: DataFrame, block: int, scenarios=SCENARIOS, levels=LEVELS, line: int = 65536, factor: float = 1.0, sets: int = 16, nodes: int = 10) -> DataFrame:
    """(scenario, served, n_refs, bytes, share) of all scenarios in one run through the levels."""
    refs = None
    for s in scenarios:
        r = cachesim.references(scenario(acc, s, block), line, node_of(nodes)).withColumn("scenario", F.lit(s.name))
        refs = r if refs is None else refs.unionByName(r)
    return cachesim.run(refs, levels, line, factor, sets, ("scenario",))


def totals(acc: DataFrame, block: int, scenarios=SCENARIOS, levels=LEVELS, line: int = 65536, factor: float = 1.0, sets: int = 16, nodes: int = 10, turns: int | None = None) -> DataFrame:
    """(scenario, served, n_refs, bytes): the sums of `emulate`. One scenario after the other, and what one has left on disk goes before the next.

    Steps by task or by file go in ``turns``, each over a share of the tasks or files; TURNS from IN_TURNS accesses on.
    """
    turns = turns or (TURNS if acc.count() >= IN_TURNS else 1)
    spark, out = acc.sparkSession, []
    cols = ["task", "file", "off", "len", "ts", "seq"]
    base = written_in_turn(lambda mine: acc.filter(mine).select(*cols), "task", turns)
    for regular in (False, True):
        some = [s for s in scenarios if s.regular == regular]
        if some and regular:
            packed = written_in_turn(lambda mine: _packed(base.filter(mine), block), "file", turns)  # noqa: B023
            release(base)
            base = written_in_turn(lambda mine: _ordered(packed.filter(mine), block).select(*cols), "task", turns)  # noqa: B023
            release(packed)
        for s in some:
            refs = cachesim.references(scenario(base, replace(s, regular=False), block), line, node_of(nodes))
            out += [(s.name, *r) for r in cachesim.totals(refs, levels, line, factor, sets, turns)]
            freed(spark)
    release(base)
    return spark.createDataFrame(out, "scenario string, served string, n_refs bigint, bytes bigint")


def relative(seconds: DataFrame, base: str = "S1", best: str = "S6") -> DataFrame:
    """Time of each scenario on a scale from 0 (``best``, all from the first level) to 1 (``base``), and its improvement over ``base``. ``seconds`` has (scenario, seconds, local_seconds)."""
    b = seconds.agg(F.max(F.when(F.col("scenario") == base, F.col("seconds"))).alias("_b"), F.max(F.when(F.col("scenario") == best, F.col("local_seconds"))).alias("_o"))
    t = F.col("seconds")
    return seconds.crossJoin(F.broadcast(b)).select("scenario", "seconds", F.round((t - F.col("_o")) / F.nullif(F.col("_b") - F.col("_o"), F.lit(0.0)), 6).alias("relative"), F.round(1 - t / F.col("_b"), 6).alias("improvement"))


def copy_first(acc: DataFrame, file_size: int, bandwidth: int = 125_000_000) -> DataFrame:
    """Copying all files of each task over the WAN before it starts: bytes and seconds."""
    pairs = acc.select("task", "file").distinct()
    return pairs.agg((F.count(F.lit(1)) * file_size).cast("bigint").alias("bytes"), F.round(F.count(F.lit(1)) * file_size / bandwidth, 6).alias("seconds"))

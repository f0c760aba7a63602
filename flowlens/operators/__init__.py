"""Relational operators around the methods: thin compositions of DataFrame operations, each with a plan that holds at scale."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: A side is broadcast only up to so many rows, counted first.
BROADCAST_ROWS = 100_000


def equi(left: DataFrame, right: DataFrame, on: list[str], hint: str | None = None) -> DataFrame:
    """Inner join; ``hint`` may be `merge` or `shuffle_hash`."""
    return left.join(right.hint(hint) if hint else right, on)


def bcast(left: DataFrame, small: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """Broadcasts ``small`` if it has BROADCAST_ROWS rows at most, else joins by shuffling."""
    fits = small.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    return left.join(F.broadcast(small) if fits else small, on, how)


def asof(left: DataFrame, right: DataFrame, by: list[str], ts: str, value: str, strict: bool = False) -> DataFrame:
    """``left`` with the ``value`` of the newest row of ``right`` at or before (``strict``: before) its time, per ``by``. One sort, no range join."""
    a = left.withColumn("_k", F.lit(0 if strict else 1)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(*by, ts, F.lit(1 if strict else 0).alias("_k"), F.col(value).alias("_v"))
    both = a.unionByName(b, allowMissingColumns=True).withColumn("_left", F.col("_k") == (0 if strict else 1))
    w = W.partitionBy(*by).orderBy(ts, "_k").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).filter("_left").drop("_k", "_v", "_left")


def interval_overlap(left: DataFrame, right: DataFrame, by: str, bin_size: int) -> DataFrame:
    """Pairs of rows whose [start, end) overlap, with equal ``by``: an equi-join on time bins; each pair comes from the first bin that both touch."""
    def binned(df: DataFrame, p: str) -> DataFrame:
        cols = [F.col(c).alias(f"{p}_{c}") for c in df.columns if c != by]
        return df.select(F.col(by), *cols).withColumn("_bin", F.explode(F.sequence(F.floor(F.col(f"{p}_start") / bin_size), F.floor((F.col(f"{p}_end") - 1) / bin_size))))

    a, b = binned(left, "l"), binned(right, "r")
    first = F.greatest(F.floor(F.col("l_start") / bin_size), F.floor(F.col("r_start") / bin_size))
    return a.join(b, [by, "_bin"]).filter((F.col("l_start") < F.col("r_end")) & (F.col("r_start") < F.col("l_end")) & (F.col("_bin") == first)).drop("_bin")


def overlaps_within(df: DataFrame, by: str, bin_size: int) -> DataFrame:
    """(l_id, r_id), l_id < r_id: pairs of rows (id, start, end, ``by``) of one table whose [start, end) overlap, with equal ``by``.

    A pair overlaps where the later of the two starts, and comes from that bin. A row goes to each bin it touches, so a bin is as many times ``bin_size`` as
    twice the mean length takes: a row goes to 1.5 bins on average. The mean is a subquery, which reads what ``df`` shuffles anyway. Both sides of the join
    are the same rows, so one shuffle serves both; times count within the bin, -1 for a start before it, and rows go in order, which leaves little in a row.
    """
    bin_, id_ = F.col("_bin"), F.col("id")
    df = df.filter(F.col(by).isNotNull())  # the join needs it; for the mean too, so that both read one shuffle
    mean = df.agg(F.avg(F.col("end") - F.col("start"))).scalar()
    width = bin_size * F.greatest(F.ceil(mean * 2 / bin_size), F.lit(1))
    # a sort straight below a join would be dropped; below the explode it stays
    spans = df.sortWithinPartitions(by, "id").withColumn("_size", width).withColumn("_bin", F.explode(F.sequence(F.floor(F.col("start") / F.col("_size")), F.floor((F.col("end") - 1) / F.col("_size")))))
    start = bin_ * F.col("_size")
    spans = spans.select(by, "_bin", id_, F.greatest(F.col("start") - start, F.lit(-1)).alias("_lo"), F.least(F.col("end") - start, F.col("_size")).alias("_hi"))
    x, y = (spans.select(by, "_bin", *(F.col(c).alias(f"{p}{c}") for c in ("id", "_lo", "_hi"))) for p in "xy")
    earlier = (F.col("x_lo") < F.col("y_lo")) | ((F.col("x_lo") == F.col("y_lo")) & (F.col("x_lo") + F.col("y_lo") >= 0) & (F.col("xid") < F.col("yid")))
    # the last condition follows from the others; it keeps the columns of both sides equal
    pairs = x.join(y, [by, "_bin"]).filter(earlier & (F.col("y_lo") < F.col("x_hi")) & (F.col("x_lo") < F.col("y_hi")))
    return pairs.select(F.least("xid", "yid").alias("l_id"), F.greatest("xid", "yid").alias("r_id")).filter("l_id < r_id")


def range_join(left: DataFrame, classes: DataFrame, value: str, lo: str, hi: str) -> DataFrame:
    """Each row with the class whose [lo, hi) holds its value; ``classes`` is a small table, checked, and broadcast."""
    if classes.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS:
        raise ValueError("too many classes to broadcast; bin the values instead")
    return left.join(F.broadcast(classes), (F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi)))


def middle_join(producers: DataFrame, consumers: DataFrame, salt: int | None = None) -> DataFrame:
    """Producers (a, mid) with consumers (mid, b). With ``salt``, a hub's producers are dealt over so many partitions, and its consumers go to each."""
    if not salt:
        return producers.join(consumers, "mid")
    p = producers.withColumn("_s", F.pmod(F.xxhash64("a"), F.lit(salt)))
    c = consumers.withColumn("_s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salt - 1).cast("long"))))
    return p.join(c, ["mid", "_s"]).drop("_s")


def cross(left: DataFrame, tiny: DataFrame) -> DataFrame:
    if tiny.limit(1001).count() > 1000:
        raise ValueError("the right side of cross is for a few settings")
    return left.crossJoin(F.broadcast(tiny))


def grouping(df: DataFrame, keys: list[str], aggs: dict[str, Column], kind: str = "rollup") -> DataFrame:
    """`rollup`, `cube` or `sets` (each key alone and none) with the grouping id."""
    g = df.groupingSets([[c] for c in keys] + [[]], *keys) if kind == "sets" else getattr(df, kind)(*keys)
    return g.agg(F.grouping_id().cast("bigint").alias("gid"), *(c.alias(n) for n, c in aggs.items()))


def topk(df: DataFrame, k: int, by: list[Column], per: list[str] | None = None) -> DataFrame:
    """The first k rows, overall or per group; neither sorts more than it must."""
    if not per:
        return df.orderBy(*by).limit(k)
    return df.withColumn("_k", F.row_number().over(W.partitionBy(*per).orderBy(*by))).filter(F.col("_k") <= k).drop("_k")


def running(df: DataFrame, by: list[str], order: list[str], value: str, rows: tuple[int, int] | None = None, name: str = "running") -> DataFrame:
    w = W.partitionBy(*by).orderBy(*order)
    return df.withColumn(name, F.sum(value).over(w.rowsBetween(*(rows or (W.unboundedPreceding, 0)))))


def trailing_rate(df: DataFrame, by: list[str], ts: str, value: str, seconds: int) -> DataFrame:
    """Sum over the last ``seconds`` before and at each row."""
    w = W.partitionBy(*by).orderBy(F.unix_seconds(F.col(ts).cast("timestamp"))).rangeBetween(-seconds, 0)
    return df.withColumn("trailing", F.sum(value).over(w))


def islands(df: DataFrame, by: list[str], order: list[str], breaks: Column) -> DataFrame:
    """``df`` with ``island``: how often ``breaks`` has held so far."""
    w = W.partitionBy(*by).orderBy(*order).rowsBetween(W.unboundedPreceding, 0)
    return df.withColumn("island", F.sum(F.when(breaks, 1).otherwise(0)).over(w))


def fill_state(df: DataFrame, by: list[str], order: list[str], value: str) -> DataFrame:
    """``df`` with ``filled``: the last value so far that isn't null, ``first_known``: the first one of the group, and ``second_known``."""
    w = W.partitionBy(*by).orderBy(*order)
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return df.withColumn("filled", F.last(value, ignorenulls=True).over(w.rowsBetween(W.unboundedPreceding, 0))).withColumn("first_known", F.first(value, ignorenulls=True).over(whole)).withColumn("second_known", F.nth_value(value, 2, ignoreNulls=True).over(whole))


def total_sort(df: DataFrame, order: list[Column], name: str = "place") -> DataFrame:
    """``df`` with its place in a total order, from 1, by a range sort; no task sees all rows."""
    from flowlens.plans import number_in_order

    return number_in_order(df, order, name)


def union(dfs: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), dfs)


def pivot_sum(df: DataFrame, by: list[str], key: str, values: list, value: str) -> DataFrame:
    return df.groupBy(*by).pivot(key, values).agg(F.sum(value))


def cluster(df: DataFrame, keys: list[str], order: list[str] | None = None) -> DataFrame:
    return df.repartition(*keys).sortWithinPartitions(*keys, *(order or []))


def page(df: DataFrame, n: int, offset: int, order: list[Column]) -> DataFrame:
    return df.orderBy(*order).offset(offset).limit(n)

"""Handle shadowing: the address of every read and write, rebuilt from the stream of operations on opaque handles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

MOVING, PLACED = ("read", "write"), ("pread", "pwrite")
ACCESS_OPS = (*MOVING, *PLACED, "append")


def shadow(ops: DataFrame, sizes: DataFrame | None = None) -> DataFrame:
    """``ops`` with ``session`` (opens so far), ``is_open``, the open ``file`` and ``off``, the address of each access.

    A position starts at 0 on open, is set by a seek of whence `set` (or `end`, if ``sizes`` (file, size) knows the file),
    moved by a seek of whence `cur`, and advanced by each read and write. `pread` and `pwrite` leave it: their address is in ``whence``'s
    place, the column ``at`` if there is one. `append` writes at the file's end: its size (0 if ``sizes`` doesn't know it) and all appended before, by any handle; without
    ``sizes`` it is an error. All windows share one exchange and one sort by (run, handle).
    """
    by = W.partitionBy("run_id", "handle").orderBy("ts", "seq")
    op, amount = F.col("op"), F.coalesce(F.col("amount"), F.lit(0))
    upto, before = by.rowsBetween(W.unboundedPreceding, 0), by.rowsBetween(W.unboundedPreceding, -1)
    whence = F.coalesce(F.col("whence"), F.lit("set"))
    df = ops.withColumn("session", F.sum(F.when(op == "open", 1).otherwise(0)).over(upto).cast("bigint"))
    df = df.withColumn("is_open", F.coalesce(F.last(F.when(op.isin("open", "close"), op), ignorenulls=True).over(upto) == "open", F.lit(False)))
    df = df.withColumn("file", F.last(F.when(op == "open", F.col("file")), ignorenulls=True).over(upto))
    if sizes is not None:
        df = df.join(sizes.select(F.col("file"), F.col("size").alias("_size")), "file", "left")
    else:
        df = df.withColumn("_size", F.lit(None).cast("bigint"))
    fixed = (op == "open") | ((op == "seek") & (whence != "cur"))
    base = F.when(op == "open", F.lit(0)).when((op == "seek") & (whence == "set"), amount).when((op == "seek") & (whence == "end"), F.col("_size") + amount)
    # advances before this row, less those before the last fixed position
    move = F.when(op.isin(*MOVING), amount).when((op == "seek") & (whence == "cur"), amount).otherwise(0)
    df = df.withColumn("_moved", F.coalesce(F.sum(move).over(before), F.lit(0)))
    df = df.withColumn("_anchor", F.last(F.when(fixed, F.struct(base.alias("base"), F.col("_moved").alias("moved"))), ignorenulls=True).over(upto))
    off = F.col("_anchor.base") + F.col("_moved") - F.col("_anchor.moved")
    if "at" in ops.columns:
        off = F.when(op.isin(*PLACED), F.col("at")).otherwise(off)
    if sizes is not None:
        grown = W.partitionBy("run_id", "file").orderBy("ts", "seq").rowsBetween(W.unboundedPreceding, -1)
        added = F.coalesce(F.sum(F.when(op == "append", amount)).over(grown), F.lit(0))
        off = F.when(op == "append", F.coalesce(F.col("_size"), F.lit(0)) + added).otherwise(off)
    else:
        off = F.when(op == "append", F.raise_error(F.lit("the address of an append needs the files' sizes")).cast("bigint")).otherwise(off)
    return df.withColumn("off", off.cast("bigint")).drop("_moved", "_anchor", "_size")


def resolve(ops: DataFrame, orphan: str = "drop", sizes: DataFrame | None = None) -> DataFrame:
    """Accesses with addresses. ``orphan``: `drop` leaves out accesses on handles that aren't open, `flag` keeps them with ``orphan``."""
    df = shadow(ops, sizes).filter(F.col("op").isin(*ACCESS_OPS))
    kind = F.when(F.col("op").isin("read", "pread"), "read").otherwise("write")
    cols = ["run_id", "task", "file", kind.alias("op"), "off", F.col("amount").alias("len"), "ts", "seq", "session", "latency_us"]
    if orphan == "flag":
        return df.select(*cols, (~F.col("is_open")).alias("orphan"))
    return df.filter("is_open").select(*cols)


def diagnostics(ops: DataFrame) -> DataFrame:
    """Per operation: rows, rows on a handle that isn't open, zero lengths, reopens of an open handle, opens that are never closed."""
    by = W.partitionBy("run_id", "handle").orderBy("ts", "seq")
    edge = F.when(F.col("op").isin("open", "close"), F.col("op"))
    df = shadow(ops)
    was = F.last(edge, ignorenulls=True).over(by.rowsBetween(W.unboundedPreceding, -1))
    next_ = F.first(edge, ignorenulls=True).over(by.rowsBetween(1, W.unboundedFollowing))
    df = df.select("op", "is_open", "amount", was.alias("was"), next_.alias("next"))
    n = lambda c: F.count_if(F.coalesce(c, F.lit(False))).alias
    op = F.col("op")
    return df.groupBy("op").agg(
        F.count(F.lit(1)).alias("n_rows"), n(op.isin("read", "write", "seek") & ~F.col("is_open"))("n_orphan"), n(op.isin("read", "write") & (F.col("amount") == 0))("n_zero"),
        n((op == "open") & (F.col("was") == "open"))("n_reopen"), n((op == "open") & (F.col("next").isNull() | (F.col("next") == "open")))("n_unclosed"), n((op == "close") & (F.coalesce(F.col("was"), F.lit("close")) == "close"))("n_stray_close"),
    )

"""Online measurement: the same rules on a stream of handle operations."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowlens import histogram
from flowlens.plans import shared, ship


def watermarked(df: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Event time with a bound on lateness. Watermarks need a timestamp with zone, so local ones are cast (the session's zone is UTC)."""
    return df.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def tumbling(df: DataFrame, width: str) -> DataFrame:
    return df.groupBy(F.window("ts", width)).agg(F.count(F.lit(1)).alias("n"), F.sum("amount").cast("bigint").alias("amount"))


def sliding(df: DataFrame, width: str, slide: str) -> DataFrame:
    return df.groupBy(F.window("ts", width, slide)).agg(F.count(F.lit(1)).alias("n"), F.sum("amount").cast("bigint").alias("amount"))


def sessions(df: DataFrame, gap: str) -> DataFrame:
    """A task's life by inactivity."""
    return df.groupBy("task", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))


def enrich(df: DataFrame, catalog: DataFrame, on: str = "file") -> DataFrame:
    """Stream with a static catalog."""
    return df.join(catalog, on, "left")


def open_close(df: DataFrame, within: str = "2 days") -> DataFrame:
    """File lifetimes: each open with the closes of its handle within a bound. Both sides are watermarked streams."""
    o = df.filter("op = 'open'").select(F.col("handle").alias("h1"), F.col("file"), F.col("ts").alias("opened"))
    c = df.filter("op = 'close'").select(F.col("handle").alias("h2"), F.col("ts").alias("closed"))
    return o.join(c, F.expr(f"h1 = h2 AND closed >= opened AND closed <= opened + interval {within}"))


def dedupe(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.dropDuplicatesWithinWatermark(keys)


#: Stands for a position that isn't known: after a seek from the end of a file of unknown size.
_UNKNOWN = -(1 << 62)
_COLUMNS = ["run_id", "task", "file", "op", "off", "len", "ts", "seq", "session", "latency_us"]
_ROW = ["ts", "seq", "op", "task", "file", "amount", "whence", "at", "size", "latency_us"]


def _advance(state: tuple, r: tuple) -> tuple[tuple, tuple | None]:
    """One operation under the rules of ``handles.shadow``: the new state (is_open, file, position, session), and the access's row."""
    is_open, file, pos, session = state
    ts, seq, op, task, name, amount, whence, at, size, latency = r
    n = 0 if amount is None or amount != amount else int(amount)
    if op == "open":
        return (True, name or "", 0, session + 1), None
    if op == "close":
        return (False, file, pos, session), None
    if op == "seek":
        if whence == "cur":
            pos = pos if pos == _UNKNOWN else pos + n
        elif whence == "end":
            pos = _UNKNOWN if size is None or size != size else int(size) + n
        else:
            pos = n
        return (is_open, file, pos, session), None
    off = None if pos == _UNKNOWN else pos
    if op in ("pread", "pwrite") and at is not None and at == at:
        off = int(at)
    elif op == "append":
        off = None
    row = (task, file, "read" if op in ("read", "pread") else "write", off, None if amount is None or amount != amount else int(amount), ts, int(seq), session, latency) if is_open else None
    if op in ("read", "write") and pos != _UNKNOWN:
        pos += n
    return (is_open, file, pos, session), row


def _shadow(ordered: bool, idle_ms: int):
    def run(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        """One handle's accesses in a micro-batch. The state is its open file, session and position, and, if ``ordered``, the operations that wait for the watermark."""
        *now, held = state.get if state.exists else (False, "", 0, 0, b"")
        rows = pickle.loads(held) if held else []
        if not state.hasTimedOut:
            for pdf in batches:
                rows += list(pdf[_ROW].itertuples(index=False, name=None))
        rows.sort(key=lambda r: (r[0], r[1]))
        ready, rest = rows, []
        if ordered:
            mark = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
            ready, rest = [r for r in rows if r[0] <= mark], [r for r in rows if r[0] > mark]
        out, now = [], tuple(now)
        for r in ready:
            now, row = _advance(now, r)
            if row is not None:
                out.append((key[0], *row))
        if ordered and state.hasTimedOut and not rest and not now[0]:
            state.remove()  # closed, nothing waits, and idle since
        else:
            state.update((*now, pickle.dumps(rest) if rest else b""))
            if ordered:
                wake = int(rest[0][0].timestamp() * 1000) + 1 if rest else state.getCurrentWatermarkMs() + idle_ms
                state.setTimeoutTimestamp(max(wake, state.getCurrentWatermarkMs() + 1))
        made = pd.DataFrame(out, columns=_COLUMNS)
        yield made.astype({"off": "Int64", "len": "Int64", "seq": "int64", "session": "int64", "latency_us": "Int64", "ts": "datetime64[ns]"})

    return run


def resolve_stream(ops: DataFrame, delay: str | None = None, idle: str = "1 day") -> DataFrame:
    """Handle shadowing with state per run and handle, by the rules of the batch (``handles.resolve``): all whences, positional accesses and open sessions.

    Without ``delay`` rows of a micro-batch are put in order, and order across batches is the stream's. With it, the operations of a handle wait until the watermark of that
    delay has passed them, so late ones are put in order too; a closed handle's state goes after ``idle`` without operations, and its sessions are then counted
    anew. ``ops`` may have ``at`` (address of positional accesses) and ``size`` (of the file, for seeks from its end). An append's address needs all handles of the
    file: it is null here.
    """
    ship(ops.sparkSession)
    more = [F.col(c) if c in ops.columns else F.lit(None).cast("bigint").alias(c) for c in ("at", "size")]
    cols = ops.select("run_id", "handle", F.col("ts").cast("timestamp").alias("ts"), "seq", "op", "task", "file", "amount", "whence", *more, "latency_us")
    if delay is not None:
        cols = cols.withWatermark("ts", delay)
    idle_ms = int(pd.Timedelta(idle).total_seconds() * 1000)
    kinds = "run_id string, task string, file string, op string, off long, len long, ts timestamp, seq long, session long, latency_us long"
    return cols.groupBy("run_id", "handle").applyInPandasWithState(_shadow(delay is not None, idle_ms), kinds, "is_open boolean, file string, pos long, session long, held binary", "append", "NoTimeout" if delay is None else "EventTimeTimeout")


#: Statistics of cells that merge by sums, minima and maxima. Distances need the access before, and are left to the batch.
MERGED = {"n_ops": F.sum, "bytes": F.sum, "latency_us": F.sum, "first_ts": F.min, "last_ts": F.max}


def merge_histogram(path: str, block: int = 4096):
    """For ``foreachBatch``: cells of a batch as a new part; ``merged`` folds the parts (sums, minima and maxima commute)."""
    def run(batch: DataFrame, batch_id: int) -> None:
        cells = histogram.cells(batch, block).groupBy("run_id", "task", "file", "op", "block").agg(F.count(F.lit(1)).alias("n_ops"), F.sum("bytes").cast("bigint").alias("bytes"), F.sum("latency_us").cast("bigint").alias("latency_us"), F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"))
        cells.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return run


def merged(spark: SparkSession, path: str) -> DataFrame:
    """The histogram of all batches so far."""
    return spark.read.parquet(path).groupBy("run_id", "task", "file", "op", "block").agg(*(f(c).alias(c) for c, f in MERGED.items()))


def finished(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns what came out: all rows in mode `append`, the last state of the result in mode `complete`."""
    spark = df.sparkSession
    out, check = shared(spark), shared(spark)
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", check).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(out)
    last = []

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{batch_id}")
        last.append(batch_id)

    q = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", check).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{out}/{last[-1]}") if last else spark.createDataFrame([], df.schema)


def late_report(df: DataFrame, delay: str) -> DataFrame:
    """In batch form: operations that come more than ``delay`` after the newest one before them in arrival order (``seq``)."""
    from pyspark.sql import Window as W

    newest = F.max("ts").over(W.partitionBy("run_id", "handle").orderBy("seq").rowsBetween(W.unboundedPreceding, -1))
    return df.withColumn("_late", F.col("ts") < newest - F.expr(f"interval {delay}")).groupBy("op").agg(F.count_if(F.coalesce("_late", F.lit(False))).alias("n_late"))


class _Streamed:
    """Stands for a session whose reads are streams: a table is a folder, or a file of the folder above it."""

    def __init__(self, spark: SparkSession, schema):
        self.spark, self.schema, self.read = spark, schema, self

    def parquet(self, path: str) -> DataFrame:
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        fs = p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        reader = self.spark.readStream.schema(self.schema)
        if fs.getFileStatus(p).isDirectory():
            return reader.parquet(path)
        return reader.option("pathGlobFilter", p.getName()).parquet(p.getParent().toString())


def event_stream(spark: SparkSession, sf_dir: str, timed: bool = False) -> DataFrame:
    """The event table as a stream of handle operations."""
    from flowlens import workflows

    raw = spark.read.parquet(f"{sf_dir}/events.parquet")
    return workflows.trace_ops(_Streamed(spark, raw.schema), sf_dir, timed)  # type: ignore[arg-type]


def resolve_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event table as a stream, resolved, and what came out."""
    return finished(resolve_stream(event_stream(spark, sf_dir))).select("task", "file", "op", "off", "len", "seq")

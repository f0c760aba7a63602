"""Strategies that depend on the size of what is at hand, and plan building blocks that Catalyst lacks."""

from __future__ import annotations

import atexit
import gc
import io
import os
import re
import tempfile
import uuid
import zipfile
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Graphs of up to so many edges go through one task; larger ones through rounds of joins.
DRIVER_EDGES = 200_000


def shared(spark: SparkSession) -> str:
    """A new path in the folder that ``spark.checkpoint.dir`` names; where that is unset, in a folder of our own on one machine, and an error on a cluster."""
    sc = spark.sparkContext
    d = sc._jsc.sc().getCheckpointDir()
    if not d.isDefined():
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not re.match(r"local(\[|$)", sc.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="flowlens-"))
        d = sc._jsc.sc().getCheckpointDir()
    return f"{d.get()}/{uuid.uuid4().hex}"


_PATHS: dict[int, tuple[DataFrame, str]] = {}


def written(df: DataFrame) -> DataFrame:
    """``df`` as a table in the shared folder: cuts lineage and outlives an executor. It goes by ``release``, or when the driver's process ends."""
    return written_in_turn(lambda _: df, None, 1)


def written_in_turn(make: Callable[[Column], DataFrame], key: str | None, turns: int) -> DataFrame:
    """One table, `written` in so many turns: ``make`` gets the condition that keeps a turn's share of the values of ``key``. Only one turn's shuffle is on disk at once."""
    path = None
    for k in range(turns):
        df = make(F.pmod(F.xxhash64(key), F.lit(turns)) == k if turns > 1 else F.lit(True))
        path = path or shared(df.sparkSession)
        df.write.mode("append").parquet(path)
        schema, spark = df.schema, df.sparkSession
        if turns > 1:
            del df
            freed(spark)
    out = spark.read.schema(schema).parquet(path)
    if not _PATHS:
        atexit.register(lambda: release(*(x for x, _ in list(_PATHS.values()))))
    _PATHS[id(out)] = out, path
    return out


def release(*frames: DataFrame) -> None:
    """Deletes the tables of frames that ``written`` made and that nothing reads any more."""
    for df in frames:
        held, path = _PATHS.pop(id(df), (None, None))
        sc = df.sparkSession.sparkContext
        if path and sc._jsc is not None:
            p = sc._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


def freed(spark: SparkSession) -> None:
    """Shuffle files of jobs whose frames are gone are deleted: that takes a collection of the driver's garbage, in Python and then in the JVM."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def ship(spark: SparkSession) -> None:
    """Send the package to the executors' Python workers, once a session."""
    sc = spark.sparkContext
    if getattr(sc, "_flowlens_shipped", False):
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w") as z:
        for folder, _, names in os.walk(root):
            for n in sorted(x for x in names if x.endswith(".py")):
                full = os.path.join(folder, n)
                z.write(full, os.path.relpath(full, os.path.dirname(root)))
    path = os.path.join(tempfile.mkdtemp(prefix="flowlens-zip-"), "flowlens_bundle.zip")
    with open(path, "wb") as f:
        f.write(data.getvalue())
    sc.addPyFile(path)
    sc._flowlens_shipped = True


def number_in_order(df: DataFrame, order: list, name: str) -> DataFrame:
    """Row numbers from 1 in a global order, by a range sort and an offset per partition."""
    sorted_ = written(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_id", F.monotonically_increasing_id()))
    part = F.shiftright("_id", 33)
    at, rows = 0, []
    for r in sorted(sorted_.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()):  # a row per partition
        rows.append((r["p"], at))
        at += r["n"]
    starts = df.sparkSession.createDataFrame(rows, T.StructType([T.StructField("_p", T.LongType()), T.StructField("_at", T.LongType())]))
    number = F.col("_at") + F.col("_id").bitwiseAND(F.lit((1 << 33) - 1)) + 1
    return sorted_.withColumn("_p", part).join(F.broadcast(starts), "_p").withColumn(name, number.cast("int")).drop("_p", "_at", "_id")


def choose(n_edges: int, largest_component: int | None = None, driver_edges: int = DRIVER_EDGES, component_edges: int = 2_000_000) -> str:
    """How to find longest paths: `driver`, `component` (one task per component) or `frontier` (a round of joins per level)."""
    if n_edges <= driver_edges:
        return "driver"
    if largest_component is not None and largest_component <= component_edges:
        return "component"
    return "frontier"


def small(df: DataFrame, rows: int) -> bool:
    """Whether a frame has at most so many rows, without counting beyond that."""
    return df.limit(rows + 1).count() <= rows

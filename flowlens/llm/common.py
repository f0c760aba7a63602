"""Shared plumbing: the cluster's shared folder, written intermediate tables, global numbering, word rules.

Intermediate results are Parquet tables in the folder that ``spark.checkpoint.dir`` names, so a lost executor
costs a re-read and never a lost block. Nothing here keeps rows on one machine.
"""

from __future__ import annotations

import atexit
import gc
import io
import os
import re
import tempfile
import time
import uuid
import zipfile

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Seconds between two collections of the driver's garbage at least.
COLLECT_S = 5
#: Words for near-duplicates, quality and mixing: runs of anything but ASCII white space.
SPACED = r"[^\x20\x09-\x0D]+"


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; where that is unset, a folder of our own on one machine, and an error on a cluster."""
    sc = spark.sparkContext
    found = sc._jsc.sc().getCheckpointDir()
    if not found.isDefined():
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not re.match(r"local(\[|$)", sc.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="flowlens-"))
        found = sc._jsc.sc().getCheckpointDir()
    return found.get()


class Scratch:
    """Written tables of one run: ``keep`` writes and rereads a frame, ``drop`` deletes the table of a frame that is used up.

    Tables that a returned frame still reads go when the driver's process ends, or with the folder of ``spark.checkpoint.dir``.
    """

    collected = 0.0

    def __init__(self, spark: SparkSession):
        self.spark, self.base, self.paths, self.made = spark, f"{shared_folder(spark)}/{uuid.uuid4().hex}", {}, 0
        atexit.register(self.close)

    def close(self) -> None:
        if self.spark.sparkContext._jsc is not None:
            self._delete(self.base)

    def keep(self, df: DataFrame) -> DataFrame:
        self.made += 1
        path = f"{self.base}/{self.made}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = (out, path)
        return out

    def _delete(self, path: str) -> None:
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)

    def drop(self, *frames: DataFrame) -> None:
        for df in frames:
            _, path = self.paths.pop(id(df), (None, None))
            if path:
                self._delete(path)
        # shuffle files of steps that are written already go once the driver's garbage is collected
        if time.monotonic() - Scratch.collected > COLLECT_S:
            gc.collect()
            self.spark.sparkContext._jvm.System.gc()
            Scratch.collected = time.monotonic()

    def settle(self, out: DataFrame) -> DataFrame:
        """Deletes all tables that ``out`` doesn't read."""
        used = list(out.inputFiles())
        gone = [df for df, path in self.paths.values() if not any(f"{path.rsplit('/', 2)[-2]}/{path.rsplit('/', 1)[-1]}/" in f for f in used)]
        self.drop(*gone)
        return out


def ship(spark: SparkSession) -> None:
    """Send the package to the executors' Python workers, once a session."""
    sc = spark.sparkContext
    if getattr(sc, "_flowlens_shipped", False):
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w") as z:
        for folder, _, names in os.walk(root):
            for n in sorted(names):
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    path = os.path.join(tempfile.mkdtemp(prefix="flowlens-zip-"), "flowlens_bundle.zip")
    with open(path, "wb") as f:
        f.write(data.getvalue())
    sc.addPyFile(path)
    sc._flowlens_shipped = True


def sliced(batches, rows: int = 512):
    """Arrow batches in pieces of at most ``rows`` rows, so that what is made of a piece stays small. Spark bounds a batch's bytes."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once; a plain reference inside a lambda would compute it per element."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words(text: Column, pattern: str = SPACED) -> Column:
    """All words of a text; of a null text, none."""
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(pattern), F.lit(0))


def seeded_hash(seed: str, *cols: Column) -> Column:
    """A 60-bit hash that DuckDB can compute too: the first 15 hexadecimal digits of an md5. Nulls count as ``~``."""
    joined = F.concat_ws(":", F.lit(seed), *(F.coalesce(c.cast("string"), F.lit("~")) for c in cols))
    return F.conv(F.substring(F.md5(joined), 1, 15), 16, 10).cast("long")


def number_rows(scratch: Scratch, df: DataFrame, order: list[str], name: str) -> DataFrame:
    """``df`` (a written table) with ``name``: its row number from 0 in the order of ``order``, over all rows.

    A range partitioning sorts in parallel; each partition numbers its own rows, and only a row count per partition goes
    to the driver. The numbers are written before use, so a repeated task can't deal them anew.
    """
    spark = df.sparkSession
    mid = (1 << 33) - 1
    made = scratch.keep(
        df.repartitionByRange(*[F.col(c) for c in order]).sortWithinPartitions(*order).withColumn("_mid", F.monotonically_increasing_id())
    )
    part, local = F.shiftright("_mid", 33), F.col("_mid").bitwiseAND(F.lit(mid))
    counts = made.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("n")).collect()  # one row per partition
    offset, rows = 0, []
    for r in sorted(counts, key=lambda r: r["_part"]):
        rows.append((r["_part"], offset))
        offset += r["n"]
    schema = T.StructType([T.StructField("_part", T.LongType()), T.StructField("_offset", T.LongType())])
    starts = spark.createDataFrame(rows, schema)
    return made.withColumn("_part", part).join(F.broadcast(starts), "_part").withColumn(name, F.col("_offset") + local).drop("_part", "_offset", "_mid")

"""Functions for SQL and for what built-in functions can't express."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from flowlens.plans import ship


def _residue(location: str, modulus: int = 100) -> int:
    return int(hashlib.md5(location.encode()).hexdigest()[:8], 16) % modulus


def keep_udf(threshold: int = 10, modulus: int = 100):
    """The sampling rule as a vectorised function; equal to the expression in ``sampling.keep``."""
    def run(location: pd.Series) -> pd.Series:
        return location.map(lambda x: int(hashlib.md5(x.encode()).hexdigest()[:8], 16) % modulus < threshold)

    return F.pandas_udf(run, "boolean")


def union_length_udf():
    """Aggregate: length of the union of [off, off + len)."""
    def run(off: pd.Series, length: pd.Series) -> int:
        end, total = None, 0
        for a, n in sorted(zip(off.tolist(), length.tolist(), strict=True)):
            b = a + n
            if end is None or a > end:
                total, end = total + n, b
            elif b > end:
                total, end = total + b - end, b
        return int(total)

    run.__annotations__ = {"off": pd.Series, "length": pd.Series, "return": int}
    return F.pandas_udf(run, "long")


class ExplodeBlocks:
    """Table function: the blocks that an access touches."""

    def eval(self, off: int, length: int, block: int):
        for b in range(off // block, max(off, off + length - 1) // block + 1):
            yield b, max(0, min(off + length, (b + 1) * block) - max(off, b * block))


class LongestPath:
    """Table function over a partitioned table of edges (src, dst, w): dist and backdist of each vertex of its part."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["src"], row["dst"], row["w"]))

    def terminate(self):
        from flowlens.critical import longest

        for v, level, dist, _, back in longest(self.rows):
            yield v, level, dist, back


def register(spark: SparkSession) -> None:
    """SQL names: `flow_keep(location, modulus, threshold)` (pure SQL), `flow_keep_py(location)`, `explode_blocks(off, len, block)`, `longest_path(TABLE(edges) PARTITION BY ...)`."""
    ship(spark)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION flow_keep(location STRING, modulus INT, threshold INT) RETURNS BOOLEAN RETURN pmod(cast(conv(substring(md5(location), 1, 8), 16, 10) as bigint), modulus) < threshold")
    spark.udf.register("flow_keep_py", keep_udf())
    spark.udtf.register("explode_blocks", F.udtf(ExplodeBlocks, returnType="block bigint, bytes bigint"))
    spark.udtf.register("longest_path", F.udtf(LongestPath, returnType="vertex string, level int, dist bigint, backdist bigint"))


def views(spark: SparkSession, accesses=None, histograms=None, edges=None, caterpillar=None, opportunities=None) -> None:
    """Temporary views for criteria in plain SQL."""
    for name, df in (("accesses", accesses), ("histograms", histograms), ("edges", edges), ("caterpillar", caterpillar), ("opportunities", opportunities)):
        if df is not None:
            df.createOrReplaceTempView(name)

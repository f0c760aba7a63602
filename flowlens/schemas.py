"""The fixed schemas of the engine, and a check that a frame has one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T



def _schema(text: str) -> T.StructType:
    fields = []
    kinds = {"string": T.StringType(), "bigint": T.LongType(), "int": T.IntegerType(), "timestamp": T.TimestampType(), "double": T.DoubleType(), "boolean": T.BooleanType()}
    for part in text.split(","):
        name, kind = part.split()
        fields.append(T.StructField(name, kinds[kind]))
    return T.StructType(fields)


HANDLE_OP = _schema("run_id string, handle string, task string, ts timestamp, seq bigint, op string, file string, amount bigint, whence string, latency_us bigint")
ACCESS = _schema("run_id string, task string, file string, op string, off bigint, len bigint, ts timestamp, seq bigint, session bigint, latency_us bigint")
EDGE = _schema("src string, dst string, role string, volume bigint")


def conform(df: DataFrame, schema: T.StructType) -> DataFrame:
    """``df`` in the columns and types of ``schema``; missing columns are null, others go."""
    have = set(df.columns)
    return df.select(*((F.col(f.name) if f.name in have else F.lit(None)).cast(f.dataType).alias(f.name) for f in schema))

"""Scans and imports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from flowlens.schemas import HANDLE_OP, conform


def table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """A Parquet table; ``cols`` prunes the scan's columns."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def trace(spark: SparkSession, path: str, fmt: str = "csv", schema: T.StructType = HANDLE_OP, mode: str = "PERMISSIVE") -> DataFrame:
    """A log of handle operations as csv, json or parquet. Under PERMISSIVE, lines that don't parse keep their text in `_bad`."""
    if fmt == "parquet":
        return conform(spark.read.parquet(path), schema)
    wide = T.StructType([*schema.fields, T.StructField("_bad", T.StringType())]) if mode == "PERMISSIVE" else schema
    reader = spark.read.schema(wide).option("mode", mode).option("columnNameOfCorruptRecord", "_bad").option("header", "true")
    return reader.format(fmt).load(path)


def trace_stream(spark: SparkSession, path: str, schema: T.StructType, max_files: int = 1, fmt: str = "parquet") -> DataFrame:
    """The files of a folder as micro-batches of ``max_files``."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).format(fmt).load(path)


def parse_arrow(lines: DataFrame, text: str = "value") -> DataFrame:
    """Raw tab-separated log lines (see ``syscall_log``) as handle operations, parsed in Arrow batches; lines that don't have eight fields are left out."""
    import pyarrow as pa
    import pyarrow.compute as pc

    def run(batches):
        kinds = [("run_id", pa.string()), ("handle", pa.string()), ("task", pa.string()), ("ts_us", pa.int64()), ("seq", pa.int64()), ("op", pa.string()), ("file", pa.string()), ("amount", pa.int64())]
        for b in batches:
            parts = pc.split_pattern(b.column(0), "\t")
            parts = parts.filter(pc.fill_null(pc.equal(pc.list_value_length(parts), 8), False))
            cols = []
            for k, (_, kind) in enumerate(kinds):
                c = pc.list_element(parts, k)
                cols.append(pc.if_else(pc.equal(c, "-"), None, c).cast(kind))
            yield pa.RecordBatch.from_arrays(cols, [n for n, _ in kinds])

    return lines.select(text).mapInArrow(run, "run_id string, handle string, task string, ts_us bigint, seq bigint, op string, file string, amount bigint")

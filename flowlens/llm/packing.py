"""Packing by power-of-two decomposition.

A document of L tokens (its ids, then the end id) is cut into whole pieces of the longest length and then into one piece for
each binary digit of the rest, longest first. Every piece is a sequence of its own, so no sequence crosses documents and
none is padded; training batches take sequences of one length, from one bucket.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens.llm.common import ship
from flowlens.llm.token_cache import default_path, prove

LONGEST = 2048
END_ID = 1


def binary_pieces(tokens: int, longest: int = LONGEST) -> list[tuple[int, int]]:
    """(start, length) of each piece: powers of two that never grow and add up to ``tokens``."""
    if longest & (longest - 1):
        raise ValueError("the longest piece must be a power of two")
    out, at = [], 0
    while at < tokens:
        size = min(longest, 1 << (tokens - at).bit_length() - 1)
        out.append((at, size))
        at += size
    return out


def pack(docs: DataFrame, longest: int = LONGEST, path: str | None = None) -> DataFrame:
    """One row per piece: doc_id, start, length, ids (little-endian unsigned 32-bit), doc_tokens, bucket (log2 of length), sequence_id, offset.

    Null and empty texts give one piece, the end id. Very long texts are packed whole, piece after piece. Repeated rows, and rows without or with
    equal doc_id, are packed as often as they occur; other columns aren't read; an empty table gives no rows. One narrow pass: ids stay where their
    document was read. A sequence id joins the number of the row's partition and its place there, so it is unique whatever the order of rows.
    """
    spark = docs.sparkSession
    ship(spark)
    proof = spark.sparkContext.broadcast(prove(path or default_path()))  # as large as the vocabulary

    def cut(batches):
        from flowlens.llm.token_cache import Tokens, default_path

        tokens, end = Tokens.of(path or default_path(), proof.value), END_ID.to_bytes(4, "little")
        kinds = [("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids", pa.binary()), ("doc_tokens", pa.int64())]

        def batch(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, (_, k) in zip(zip(*rows, strict=True), kinds, strict=True)], [n for n, _ in kinds])

        rows: list[tuple] = []
        held = 0
        for b in batches:
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                ids = tokens.ids(text) + end
                n = len(ids) // 4
                rows += [(doc_id, s, k, ids[4 * s : 4 * (s + k)], n) for s, k in binary_pieces(n, longest)]
                held += len(ids)
                if held > 8 << 20:
                    yield batch(rows)
                    rows, held = [], 0
        if rows:
            yield batch(rows)

    made = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(cut, "doc_id long, start long, length long, ids binary, doc_tokens long")
    return made.withColumn("bucket", F.log2("length").cast("int")).withColumn("sequence_id", F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long"))


def write_buckets(pieces: DataFrame, path: str, files_per_bucket: int = 8) -> None:
    """Sequences in one folder per length, dealt at random over ``files_per_bucket`` files each: a reader takes batches of one length."""
    dealt = pieces.repartition(F.col("bucket"), F.pmod(F.xxhash64("sequence_id"), F.lit(files_per_bucket)))
    dealt.write.partitionBy("bucket").parquet(path)


def digest(pieces: DataFrame) -> DataFrame:
    """The pieces with a checksum in place of their ids."""
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "bucket")

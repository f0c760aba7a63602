"""Nearest neighbours by a block matrix join.

Vectors are normed and rounded to 8-bit integers with a scale and the length of what rounding lost. Blocks of queries go to all
tasks in rounds of bounded size; candidates stay where they are read, and each batch of them meets each query block as a tile. In a tile, one
integer matrix product gives every cosine with an error bound; a candidate whose upper bound is below what its query already has as k-th best
can't be among the k nearest and is left. The rest is recomputed in double precision from the original vectors, and
heaps merge the k nearest of the tiles and then of the tasks. The result is exact, and nothing but k rows a query and task is shuffled.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens.llm.common import Scratch, ship, sliced

#: Rows of a tile: queries and candidates.
QUERY_BLOCK, CANDIDATE_BLOCK = 256, 4096
#: Bytes of queries that go to all tasks at once; more queries take more rounds.
ROUND_BYTES = 32 << 20
#: Pairs recomputed at once, for bounded memory.
PAIRS = 50_000


def _dot(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row by row, summed from the first component to the last."""
    out = a[:, 0] * b[:, 0]
    for j in range(1, a.shape[1]):
        out = out + a[:, j] * b[:, j]
    return out


def _encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """id, dims, vector (doubles), norm, codes (8-bit), scale, length of the rounding error. Unusable vectors are left out.

    Vectors are scaled by a power of two, which changes no cosine and keeps squares of very large and very small components in range.
    """
    for b in sliced(batches, 2048):
        rows = []
        for i, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            if i is None or not v or any(x is None for x in v):
                continue
            x = np.array(v, np.float64)[None]
            top = np.abs(x).max()
            if not np.isfinite(top) or top == 0:
                continue
            x = np.ldexp(x, -int(np.frexp(top)[1]))
            norm = float(np.sqrt(_dot(x, x))[0])
            u = x[0] / norm
            scale = float(np.abs(u).max() / 127)
            code = np.rint(u / scale).astype(np.int8)
            rows.append((i, len(v), x.tobytes(), norm, code.tobytes(), scale, float(np.linalg.norm(u - code * scale))))
        kinds = [("id", pa.int64()), ("dims", pa.int32()), ("vec", pa.binary()), ("norm", pa.float64()), ("code", pa.binary()), ("scale", pa.float64()), ("lost", pa.float64())]
        cols = list(zip(*rows, strict=True)) if rows else [[] for _ in kinds]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, (_, k) in zip(cols, kinds, strict=True)], [n for n, _ in kinds])


_ENCODED = "id long, dims int, vec binary, norm double, code binary, scale double, lost double"


def _arrays(x: pd.DataFrame, d: int) -> dict[str, np.ndarray]:
    kind = np.float32 if 127 * 127 * d < 1 << 24 else np.float64  # whole numbers below 2^24 are exact in single precision
    mat = lambda name, t: np.frombuffer(b"".join(x[name]), t).reshape(len(x), d)
    return {"id": x["id"].to_numpy(), "code": mat("code", np.int8).astype(kind), "vec": mat("vec", np.float64)} | {n: x[n].to_numpy() for n in ("norm", "scale", "lost")}


def _tile(q: dict, c: dict, heaps: list[dict[int, float]], k: int, enough: int) -> None:
    """Puts a tile's nearest candidates into the heaps (candidate id -> cosine) of its queries."""
    est = (q["code"] @ c["code"].T).astype(np.float64) * q["scale"][:, None] * c["scale"]
    # |x.y - x'.y'| <= |x - x'| |y| + |x'| |y - y'|, and |x'| <= 1 + |x - x'|
    off = q["lost"][:, None] + (1 + q["lost"][:, None]) * c["lost"] + 1e-9
    est[q["id"][:, None] == c["id"]] = -np.inf
    low, n = est - off, len(c["id"])
    floor = np.partition(low, n - enough, axis=1)[:, n - enough] if n > enough else np.full(len(est), -np.inf)
    floor = np.maximum(floor, [min(h.values()) if len(h) >= k else -np.inf for h in heaps])
    row, col = np.nonzero((est + off >= floor[:, None]) & np.isfinite(est))
    for p in range(0, len(row), PAIRS):
        r, s = row[p : p + PAIRS], col[p : p + PAIRS]
        score = _dot(q["vec"][r], c["vec"][s]) / (q["norm"][r] * c["norm"][s])
        for a, i, v in zip(r.tolist(), c["id"][s].tolist(), score.tolist(), strict=True):
            if v > heaps[a].get(i, -np.inf):
                heaps[a][i] = v
    for a in set(row.tolist()):
        if len(heaps[a]) > k:
            heaps[a] = dict(heapq.nsmallest(k, heaps[a].items(), key=lambda x: (-x[1], x[0])))


def _search(sent, k: int):
    """All candidates of a task against all queries of a round."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole = sent.value
        blocks = []
        for d, own in whole.groupby("dims"):
            for at in range(0, len(own), QUERY_BLOCK):
                blocks.append((d, _arrays(own.iloc[at : at + QUERY_BLOCK], d), [{} for _ in range(min(QUERY_BLOCK, len(own) - at))]))
        for b in sliced(batches, CANDIDATE_BLOCK):
            for d, c in b.to_pandas().groupby("dims"):
                # of equal vectors the k + 1 smallest ids can be needed, no more
                c = c.drop_duplicates(["id", "vec"]).sort_values("id").groupby("vec", sort=False).head(k + 1)
                enough = k + len(c) - c["id"].nunique()  # ids with several vectors count once
                arrays = _arrays(c, d)
                for e, q, heaps in blocks:
                    if e == d:
                        _tile(q, arrays, heaps, k, enough)
        for _, q, heaps in blocks:
            rows = [(a, i, v) for a, h in zip(q["id"].tolist(), heaps, strict=True) for i, v in h.items()]
            if rows:
                a, i, v = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(i, pa.int64()), pa.array(v, pa.float64())], ["query_id", "vec_id", "score"])

    return run


def _merge(k: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """A heap per query of this partition, the farthest of its k nearest on top."""
        heaps: dict[int, list] = {}
        for b in batches:
            for a, i, v in zip(b["query_id"].tolist(), b["vec_id"].tolist(), b["score"].tolist(), strict=True):
                h = heaps.setdefault(a, [])
                old = next((x for x in h if -x[1] == i), None)
                if old is not None:
                    if v > old[0]:
                        h.remove(old)
                        heapq.heapify(h)
                        heapq.heappush(h, (v, -i))
                elif len(h) < k:
                    heapq.heappush(h, (v, -i))
                else:
                    heapq.heappushpop(h, (v, -i))
        rows = [(a, n, -i, v) for a, h in heaps.items() for n, (v, i) in enumerate(sorted(h, reverse=True), 1)]
        yield pd.DataFrame(rows, columns=["query_id", "rank", "vec_id", "score"]).astype({"query_id": "int64", "rank": "int32", "vec_id": "int64", "score": "float64"})

    return run


def nearest(vectors: DataFrame, queries, k: int = 5, id_col: str = "vec_id", vector: str = "embedding", round_bytes: int = ROUND_BYTES) -> DataFrame:
    """The ``k`` nearest rows by cosine of each row for which the condition ``queries`` holds: query_id, rank, vec_id, score.

    Rows without id, and vectors that are null, empty, zero or hold null or non-finite components, take no part. Only vectors of
    equal length are compared. A row of the query's own id isn't a candidate; an id with several vectors counts once, by its nearest.
    Ties go to the smaller id. Other columns aren't read; an empty table gives no rows. Queries are dealt over rounds by hash, as many as
    keep a round's queries at about ``round_bytes``; each round reads all candidates once.
    """
    spark = vectors.sparkSession
    ship(spark)
    scratch = Scratch(spark)
    base = scratch.keep(vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).mapInArrow(_encode, _ENCODED))
    asked = scratch.keep(base.filter(queries(F.col("id"))).dropDuplicates(["id", "vec"]))
    size = asked.agg(F.sum(9 * F.col("dims") + 64)).first()[0] or 0
    rounds = max(1, -(-size // round_bytes))
    made = spark.createDataFrame([], "query_id long, vec_id long, score double")
    for n in range(rounds):
        part = asked.filter(F.pmod(F.xxhash64("id", "vec"), F.lit(rounds)) == n).toPandas()  # about ``round_bytes``
        if len(part):
            found = base.mapInArrow(_search(spark.sparkContext.broadcast(part), k), "query_id long, vec_id long, score double")
            made = scratch.keep(made.union(found)) if n + 1 < rounds else made.union(found)
    return scratch.settle(made.repartition("query_id").mapInPandas(_merge(k), "query_id long, rank int, vec_id long, score double"))

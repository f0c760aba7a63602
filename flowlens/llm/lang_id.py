"""Language identification by nearest centroid.

A text becomes a TF-IDF vector of hashed byte 1- to 3-grams, of length one. Each language is a few centroids, clustered
from a bounded sample of labelled texts; a text takes the language of the centroid with the largest cosine. Texts that are
farther from it than the training texts of its cluster ever were, with a margin, are rejected.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens.llm.common import ship, sliced

DIMS = 4096
#: Training texts a fit reads at most: this many in expectation over all languages, dealt evenly, chosen by hash.
MAX_TRAIN = 2_400
CENTROIDS = 3
#: Labels a fit takes at most (one text each then); more is an error.
MAX_LANGS = MAX_TRAIN
#: Hashes are cut at a share of this many.
MODULUS = 1 << 60
#: A text is rejected if its cosine is below this share of the smallest seen in training for its cluster.
REJECT_SHARE = 0.5

_FOLD = bytes(b if b >= 128 or 97 <= b <= 122 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def grams(text: str) -> np.ndarray:
    """Counts of hashed byte 1-, 2- and 3-grams of the whole text, case folded, with all but letters as blanks."""
    out = np.zeros(DIMS, np.int64)
    raw = np.frombuffer((" " + text.lower() + " ").encode("utf-8", "replace").translate(_FOLD), np.uint8)
    for at in range(0, len(raw), 1 << 20):  # pieces of a megabyte, so that a very long text needs no more memory
        b = raw[at : at + (1 << 20) + 2].astype(np.uint32)
        one = b[: 1 << 20]
        pair = b[:-1][: 1 << 20] * np.uint32(257) + b[1:][: 1 << 20]
        out += np.bincount((one * np.uint32(2654435761)) >> np.uint32(20), minlength=DIMS)
        if len(pair):
            out += np.bincount(((pair + np.uint32(70001)) * np.uint32(2246822519)) >> np.uint32(20), minlength=DIMS)
        if len(b) > 2:
            three = (pair[: len(b) - 2] * np.uint32(257) + b[2:][: 1 << 20][: len(pair)]) if len(pair) >= len(b) - 2 else pair * np.uint32(257) + b[2 : 2 + len(pair)]
            out += np.bincount(((three + np.uint32(900001)) * np.uint32(3266489917)) >> np.uint32(20), minlength=DIMS)
    return out


def unit(counts: np.ndarray, idf: np.ndarray | float = 1.0) -> np.ndarray:
    v = np.log1p(counts, dtype=np.float32) * idf
    n = np.sqrt((v * v).sum(axis=-1, keepdims=True))
    return v / np.where(n == 0, 1, n)


@dataclass
class Centroids:
    langs: list[str]
    vectors: np.ndarray
    floors: np.ndarray
    idf: np.ndarray

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, cosine and rejection of each text; `und`, 0 and True for a text without letters."""
        lang, score, reject = ["und"] * len(texts), np.zeros(len(texts)), np.ones(len(texts), bool)
        for at in range(0, len(texts), 256):
            some = [k for k in range(at, min(at + 256, len(texts))) if texts[k] and has_letter(texts[k])]
            if not some or not self.langs:
                continue
            near = unit(np.stack([grams(texts[k]) for k in some]), self.idf) @ self.vectors.T
            best = near.argmax(axis=1)
            for k, b, row in zip(some, best, near, strict=True):
                lang[k], score[k], reject[k] = self.langs[b], min(1.0, max(0.0, float(row[b]))), row[b] < self.floors[b]
        return lang, score, reject


def _cluster(x: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Spherical k-means from mutually far starting points; no random numbers. Centroids, and each one's smallest cosine."""
    mean = x.mean(axis=0)
    starts = [int((x @ mean).argmax())]
    while len(starts) < min(k, len(x)):
        starts.append(int((x @ x[starts].T).max(axis=1).argmin()))
    c = x[starts]
    for _ in range(10):
        own = (x @ c.T).argmax(axis=1)
        c = np.stack([x[own == j].mean(axis=0) if (own == j).any() else c[j] for j in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-9)
    near = x @ c.T
    own = near.argmax(axis=1)
    return c, np.array([near[own == j, j].min() if (own == j).any() else 1.0 for j in range(len(c))])


def threshold(each: int, n: int) -> int:
    """Below which of MODULUS hashes a row is taken, so that about ``each`` of ``n`` are."""
    return min(MODULUS, MODULUS * each // n)


def fit(docs: DataFrame, max_train: int = MAX_TRAIN, per_lang: int = CENTROIDS, reject_share: float = REJECT_SHARE) -> Centroids:
    """Centroids from labelled texts: lang not null, crc32 of doc_id (null: empty) modulo 4 not 2, a letter in the text.

    At most about ``max_train`` different texts are read, dealt evenly over the languages and chosen by hash of the text; rare languages keep all, and
    a text counts once a language however often it is repeated. Null, empty and letterless texts teach nothing; without any texts left all are `und`.
    """
    spark = docs.sparkSession
    ship(spark)
    rows = docs.select("doc_id", "text", F.col("lang").cast("string").alias("lang")).filter("lang is not null and text is not null").filter(~held_out())
    sizes = {r["lang"]: r["count"] for r in rows.groupBy("lang").agg(F.approx_count_distinct(F.xxhash64("text"), 0.02).alias("count")).limit(MAX_LANGS + 1).collect()}
    if len(sizes) > MAX_LANGS:
        raise ValueError(f"more than {MAX_LANGS} languages")
    if not sizes:
        return Centroids([], np.zeros((0, DIMS), np.float32), np.zeros(0), np.ones(DIMS, np.float32))
    each = max(1, max_train // len(sizes))
    cut = F.lit(0)
    for lang, n in sorted(sizes.items()):
        cut = F.when(F.col("lang") == lang, F.lit(threshold(each, n))).otherwise(cut)
    some = rows.filter(F.pmod(F.xxhash64("text"), F.lit(MODULUS)) < cut).groupBy("lang", F.md5("text").alias("key")).agg(F.first("text").alias("text")).select("lang", "text")

    def count(batches):
        for b in sliced(batches, 256):
            keep = [(la, grams(t)) for la, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) if has_letter(t)]
            yield pa.RecordBatch.from_arrays([pa.array([la for la, _ in keep], pa.string()), pa.array([np.minimum(g, 2**31 - 1).astype("<i4").tobytes() for _, g in keep], pa.binary())], ["lang", "grams"])

    got = some.mapInArrow(count, "lang string, grams binary").orderBy("lang", F.md5("grams")).collect()
    langs: list[str] = []
    vectors, floors = [], []
    counts = np.stack([np.frombuffer(r["grams"], "<i4") for r in got]) if got else np.zeros((0, DIMS), "<i4")
    of = np.array([r["lang"] for r in got], object)
    idf = np.log((1 + len(counts)) / (1 + (counts > 0).sum(axis=0))).astype(np.float32) + 1
    x = unit(counts, idf) if len(counts) else counts
    for lang in sorted(set(of)):
        c, low = _cluster(x[of == lang], per_lang)
        langs += [lang] * len(c)
        vectors.append(c)
        floors.append(low * reject_share)
    return Centroids(langs, np.concatenate(vectors).astype(np.float32) if vectors else np.zeros((0, DIMS), np.float32), np.concatenate(floors) if floors else np.zeros(0), idf)


def held_out():
    """crc32 of doc_id as text (null: empty) modulo 4 is 2."""
    return F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), F.lit(4)) == 2


def with_language(docs: DataFrame, model: Centroids) -> DataFrame:
    """``docs`` with a struct ``_lang`` (lang, score, rejected), from the whole text alone, of any length. Null, empty and letterless texts: `und`, 0, rejected.
    Ties go to the first centroid, by name of its language. Repeated rows get equal results; a column ``_lang`` is replaced; an empty table gives no rows."""
    ship(docs.sparkSession)

    @F.pandas_udf("lang string, score double, rejected boolean")
    def predict(text: pd.Series) -> pd.DataFrame:
        lang, score, reject = model.predict(list(text))
        return pd.DataFrame({"lang": lang, "score": score, "rejected": reject})

    return docs.withColumn("_lang", predict("text"))

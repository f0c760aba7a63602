"""MinHash near-duplicates: candidates by banding, links confirmed on full sets, classes by connected components.

Recall. With 40 bands of 5 minima a pair of similarity 0.8 shares no band with probability 1.3e-7, and less above; the signature
test before the comparison of full sets leaves out such a pair with probability 3e-7. All else loses nothing.

No pairs within a bucket. Every member of a bucket is compared with the bucket's pivot, its smallest id, and links make classes.
Only buckets that still hold several classes go on, with all their members: such a member's shingles are put in order of
frequency, rarest first, and two sets that link must share a shingle among the first few of each (prefix filter). Members
of one such shingle meet in a join whose condition holds the rest: different classes, sizes that allow a link, and
enough left after the shared place on both sides (positional filter). The largest class of a shingle is on one side of the join
only, so a group of n copies with m strays costs n times m cheap tests, and only what passes becomes a row.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from flowlens.llm.common import Scratch, ship, sliced

#: Number of bands and minima in each.
BANDS = 40, 5
SEED = 20_251
#: Similarity of a link, in hundredths.
PERCENT = 80
#: Signatures that agree in a smaller share are no link (five standard deviations below 0.8).
LIKELY = 0.66
#: Members of a pivot that one task compares with it, at about.
BLOCK = 512

_MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x + _MIX[0]
    x = (x ^ (x >> np.uint64(30))) * _MIX[1]
    x = (x ^ (x >> np.uint64(27))) * _MIX[2]
    return x ^ (x >> np.uint64(31))


def shingles(text: str | None, width: int = 2) -> np.ndarray:
    """The text's set of word shingles as sorted distinct 64-bit hashes. A-Z is lower-cased; words end at ASCII white space."""
    from xxhash import xxh3_64_intdigest

    ws = text.encode("utf-8", "replace").lower().split() if text else []
    if not ws:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(xxh3_64_intdigest, ws), np.uint64, len(ws))
    width = min(width, len(h))
    n = len(h) - width + 1
    acc = _mix(h[:n] + np.uint64(width))
    for k in range(1, width):
        acc = _mix(acc ^ (h[k : k + n] * _MIX[1]))
    return np.unique(acc)


def _hashes(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(SEED)
    a = rng.integers(0, 2**64, n, dtype=np.uint64) | np.uint64(1)
    return a[:, None], rng.integers(0, 2**64, n, dtype=np.uint64)[:, None]


_FAMILY = _hashes(BANDS[0] * BANDS[1])


def minima(s: np.ndarray) -> np.ndarray:
    """The minimum of each universal hash a*x+b (mod 2^64) over the set, in pieces that fit a processor's cache."""
    a, b = _FAMILY
    width = max(32, 100_000 // len(a))
    return reduce(np.minimum, ((a * s[k : k + width] + b).min(axis=1) for k in range(0, len(s), width)))


def bands(m: np.ndarray) -> np.ndarray:
    """One 64-bit key per band, of the band's number and its minima."""
    key = np.arange(BANDS[0], dtype=np.uint64)
    for col in (m >> np.uint64(16)).reshape(BANDS).T:
        key = _mix(key ^ col)
    return key.view(np.int64)


def _scan(width: int):
    """doc_id, size of set, digest of set, band keys."""

    def run(batches):
        from xxhash import xxh3_128_digest

        for b in sliced(batches):
            sets = [shingles(t, width) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([xxh3_128_digest(s.tobytes()) if len(s) else None for s in sets], pa.binary()), pa.array([bands(minima(s)) if len(s) else None for s in sets], pa.list_(pa.int64()))],
                ["doc_id", "n_shingles", "digest", "bands"],
            )

    return run, "doc_id long, n_shingles long, digest binary, bands array<long>"


def _sets(width: int):
    """id, digest of set, 8 bits of each minimum, whole set."""

    def run(batches):
        from xxhash import xxh3_128_digest

        for b in sliced(batches):
            sets = [shingles(t, width) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([xxh3_128_digest(s.tobytes()) for s in sets], pa.binary()), pa.array([(minima(s) >> np.uint64(48)).astype("u1").tobytes() if len(s) else b"" for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())],
                ["id", "digest", "sig", "shingles"],
            )

    return run, "id long, digest binary, sig binary, shingles binary"


def _likely(sig_a: pd.Series, sig_b: pd.Series) -> pd.Series:
    a, b = (np.frombuffer(b"".join(x), "u1").reshape(len(x), -1) for x in (sig_a, sig_b))
    return pd.Series((a == b).mean(axis=1) >= LIKELY)


def _linked(a: pd.Series, b: pd.Series) -> pd.Series:
    """Whether two full sets link, in whole numbers: 100 * intersection >= 80 * union."""
    out = np.zeros(len(a), bool)
    for k, (x, y) in enumerate(zip(a, b, strict=True)):
        x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
        if 100 * min(len(x), len(y)) >= PERCENT * max(len(x), len(y)):
            both = len(np.intersect1d(x, y, assume_unique=True))
            out[k] = 100 * both >= PERCENT * (len(x) + len(y) - both)
    return pd.Series(out)


def confirm(scratch: Scratch, pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b), a written table, that link. Signatures decide first, alone, so full sets move only for likely pairs: each ``b`` once
    a pair, and each ``a`` once for BLOCK pairs or so, which also splits the pairs of a pivot with many members.
    """
    sig = lambda k: sets.select(F.col("id").alias(k), F.col("sig").alias(f"sig_{k}"))
    likely = F.pandas_udf(_likely, "boolean")
    near = scratch.keep(pairs.join(sig("b"), "b").join(sig("a"), "a").filter(likely("sig_a", "sig_b")).select("a", "b").distinct())
    blocks = near.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("n"))
    whole = lambda k: sets.select(F.col("id").alias(k), F.col("shingles").alias(f"sh_{k}"))
    left = near.join(blocks, "a").withColumn("k", F.pmod(F.xxhash64("b"), F.col("n")).cast("int")).drop("n").join(whole("b"), "b")
    right = blocks.join(whole("a"), "a").withColumn("k", F.explode(F.sequence(F.lit(0), F.col("n") - 1))).drop("n")
    linked = F.pandas_udf(_linked, "boolean")
    return scratch.keep(left.join(right, ["a", "k"]).filter(linked("sh_a", "sh_b")).select("a", "b").distinct())


def _spread(batches):
    """One row per shingle of each set: set, id, class, size of set, shingle."""
    for b in sliced(batches, 64):
        sets = [np.frombuffer(x, np.uint64) for x in b.column(3).to_pylist()]
        n = np.array([len(s) for s in sets], np.int64)
        each = lambda k: pa.array(np.repeat(b.column(k).to_numpy(zero_copy_only=False), n), pa.int64())
        yield pa.RecordBatch.from_arrays([each(0), each(1), each(2), pa.array(np.repeat(n, n)), pa.array(np.concatenate([*sets, np.zeros(0, np.uint64)]).view(np.int64))], ["sid", "id", "c", "n", "key"])


def prefix_pairs(scratch: Scratch, held: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, b): the pairs of rows (id, c) of ``held`` with different ``c`` that the prefix, size and positional filters leave.

    Of two sets of n <= m shingles that link, the smaller has one of its first n - ceil(1.6 n / 1.8) + 1 shingles among the first m - ceil(0.8 m) + 1 of
    the larger, in any one order for all sets; the order is by frequency within ``held``, counted whole. Shingles
    of one set only are passed over, but keep their places.
    """
    t = PERCENT
    whole = scratch.keep(sets.select("sid", "id", "shingles").join(held, "id").select("sid", "id", "c", "shingles"))
    spread = whole.mapInArrow(_spread, "sid long, id long, c long, n long, key long")
    counts = spread.groupBy("key").agg(F.count(F.lit(1)).alias("f")).filter("f > 1")
    own = W.partitionBy("sid")
    placed = spread.join(counts, "key").withColumn("place", F.col("n") - F.count(F.lit(1)).over(own) + F.row_number().over(own.orderBy("f", "key")) - 1)
    first = placed.filter(F.expr(f"place <= n - ({t} * n + 99) div 100")).withColumn("early", F.expr(f"place <= n - ({2 * t} * n + {99 + t}) div {100 + t}"))
    keys = scratch.keep(first.select("key", "id", "c", "n", "place", "early"))
    many = keys.groupBy("key", "c").agg(F.count(F.lit(1)).alias("k")).groupBy("key").agg(F.max_by("c", F.struct("k", "c")).alias("top"), F.count(F.lit(1)).alias("classes")).filter("classes > 1")
    met = scratch.keep(keys.join(many.drop("classes"), "key").withColumn("main", F.col("c") == F.col("top")).drop("top"))
    x, y = met.alias("x"), met.filter("not main").alias("y")
    possible = F.expr(
        f"""x.key = y.key and x.c <> y.c and (x.main or x.id < y.id) and 100 * least(x.n, y.n) >= {t} * greatest(x.n, y.n)
        and (x.early and x.n <= y.n or y.early and y.n <= x.n) and {100 + t} * least(x.n - x.place, y.n - y.place) >= {t} * (x.n + y.n)"""
    )
    pairs = scratch.keep(x.join(y, possible).select(F.least("x.id", "y.id").alias("a"), F.greatest("x.id", "y.id").alias("b")).distinct())
    scratch.drop(whole, keys, met)
    return pairs


def components(scratch: Scratch, links: DataFrame) -> DataFrame:
    """(node, root) of every node that has a link, root being the smallest node of its component.

    Large-star and small-star in turn until nothing changes: each node is tied to its smallest neighbour, then all its
    smaller neighbours are. Rounds grow with the logarithm of the longest chain. Only a count and a checksum of the links come back.
    """
    now, before = scratch.keep(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct()), None
    while True:
        seen = tuple(now.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first())
        if seen == before or seen[0] == 0:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
        before = seen
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").union(least.select("u", F.col("m").alias("v"))).distinct()
        after = scratch.keep(small)
        scratch.drop(now)
        now = after


def classes(docs: DataFrame, width: int = 5, scratch: Scratch | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id, kept.

    Texts that are null, empty or without words have no set, link with nothing and are kept. Texts of any length count whole. Rows without
    doc_id have no component (null) and are kept. Rows with one doc_id are one node, even with different texts. Other columns aren't
    read. An empty table gives no rows.
    """
    spark = docs.sparkSession
    ship(spark)
    scratch = scratch or Scratch(spark)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    run, kinds = _scan(width)
    base = scratch.keep(texts.mapInArrow(run, kinds))
    nodes = base.filter("doc_id is not null and n_shingles > 0")
    # equal sets are one node, named by their smallest id
    same = scratch.keep(nodes.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.max("doc_id").alias("last"), F.first("bands").alias("bands")))
    keyed = same.select(F.col("rep").alias("id"), F.explode("bands").alias("key"))
    held = keyed.groupBy("key").agg(F.min("id").alias("pivot"), F.max("id").alias("last")).filter("pivot <> last").drop("last")
    members = scratch.keep(keyed.join(held, "key"))
    run, kinds = _sets(width)
    sets = texts.join(members.select(F.col("id").alias("doc_id")).distinct(), "doc_id", "left_semi").mapInArrow(run, kinds)
    sets = scratch.keep(sets.withColumn("sid", F.monotonically_increasing_id()))
    if sets.count() > sets.select("id").distinct().count():  # repeated rows
        sets = scratch.keep(sets.dropDuplicates(["id", "digest"]))
    links = confirm(scratch, scratch.keep(members.filter("id <> pivot").select(F.col("pivot").alias("a"), F.col("id").alias("b")).distinct()), sets)
    # an id whose rows have different texts joins their classes
    several = nodes.groupBy("doc_id").agg(F.min("digest").alias("x"), F.max("digest").alias("y")).filter("x <> y").select("doc_id")
    own = nodes.join(several, "doc_id", "left_semi").join(same.select("digest", "rep"), "digest").select(F.col("doc_id").alias("a"), F.col("rep").alias("b")).filter("a <> b")
    comps = components(scratch, links.union(own))
    scratch.drop()
    # buckets that still hold several classes
    classed = members.join(comps.withColumnRenamed("node", "id"), "id", "left").select("key", "id", F.coalesce("root", "id").alias("c"))
    mixed = classed.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).filter("lo <> hi").select("key")
    rest = scratch.keep(classed.join(mixed, "key", "left_semi").select("id", "c").distinct())
    if not rest.isEmpty():
        late = confirm(scratch, prefix_pairs(scratch, rest, sets), sets)
        if not late.isEmpty():
            comps = components(scratch, late.union(comps.select(F.col("node").alias("a"), F.col("root").alias("b"))))
    copies = same.filter("rep <> last").select("digest", "rep")
    out = base.select("doc_id", "n_shingles", "digest").join(copies, "digest", "left").withColumn("rep", F.coalesce("rep", "doc_id"))
    out = out.join(comps.select(F.col("node").alias("rep"), F.col("root").alias("_root")), "rep", "left")
    component = F.coalesce("_root", "rep")
    return scratch.settle(out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept")))


#: Ids that are sent to all executors at most; more are joined by a shuffle.
SENT_IDS = 1_000_000


def keep_one(docs: DataFrame, width: int = 5) -> DataFrame:
    """``docs`` without all but one document (the smallest id) of each class.

    Rows without id stay. Of several rows with the smallest id of a class one stays for each different text. Null and empty texts and
    texts without words stay. Columns of any name and kind are carried along.
    """
    scratch = Scratch(docs.sparkSession)
    found = scratch.keep(classes(docs, width, scratch).select("doc_id", "kept").filter("doc_id is not null"))
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.col("doc_id").cast("long").alias("id"), F.md5("text").alias("text"))
    gone = found.groupBy("doc_id").agg(F.bool_and("kept").alias("kept"), F.count(F.lit(1)).alias("n"))
    gone = scratch.keep(gone.filter("not kept or n > 1").select(F.col("doc_id").alias("id"), F.when(F.col("kept"), F.lit(True)).alias("repeated")))
    n = gone.groupBy("repeated").count().collect()  # two rows at most
    sent = F.broadcast(gone) if sum(r["count"] for r in n) <= SENT_IDS else gone
    out = rows.join(sent.select("id"), "id", "left_anti").select("row")
    if any(r["repeated"] for r in n):
        several = rows.join(gone.filter("repeated").select("id"), "id", "left_semi").dropDuplicates(["id", "text"]).select("row")
        out = out.union(several)
    return scratch.settle(out.select("row.*"))

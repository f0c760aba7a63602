"""Workloads on the given tables: each returns handle operations, accesses, or edges (src, dst, role, volume).

A `D:` vertex is data, a `T:` vertex is a task; role `consumer` is data -> task, `producer` task -> data.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from flowlens.plans import written
from flowlens.sources import table


def name(*parts: str | Column) -> Column:
    return F.concat(*(F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts))


def edges_of(df: DataFrame, src: Column, dst: Column, volume: Column | int) -> DataFrame:
    """One kind of edge; the role follows from the source's prefix."""
    v = F.lit(volume) if isinstance(volume, int) else volume
    out = df.select(src.alias("src"), dst.alias("dst"), v.cast("bigint").alias("volume"))
    return out.select("src", "dst", F.when(F.col("src").startswith("D:"), "consumer").otherwise("producer").alias("role"), "volume")


def union(*parts: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


#: A declared model of times, as the tables have none: microseconds per operation, bytes per microsecond of reads, of writes and of compute, and how many times a kind
#: of task computes on its bytes (others: once).
OP_US, READ_RATE, WRITE_RATE, COMPUTE_RATE = 100, 200, 100, 50
COMPUTE = {"project": 8, "sim": 10, "train": 6, "freq": 4, "mutat": 4}
#: Unique bytes of edges that read some bytes several times; of all other edges every byte counts once.
FOOTPRINTS = {
    "mdlearn": "if(src = 'D:combined' and dst = 'T:train', volume div 3, volume)",  # training reads its half three times
    "seismic": "if(src like 'D:station/%', volume div 2, volume)",  # each signal is read twice to be correlated
    "split": "if(src like 'D:body/%', volume div 2, volume)",  # half of each body is read, and twice
}


def measured(e: DataFrame, footprint: str = "volume") -> DataFrame:
    """Edges with the properties of a measured run: footprint, latency_us (blocked time), open_us (time of its open stream), life_us (of its task) and rate (bytes per second of that life).

    Times follow the declared model: an edge is blocked for its operation and transfer; its stream is open meanwhile and while the task computes; a task
    lives as long as its transfers and its compute.
    """
    consumer = F.col("role") == "consumer"
    task = F.when(consumer, F.col("dst")).otherwise(F.col("src"))
    x = e.withColumn("footprint", F.expr(footprint).cast("bigint")).withColumn("task", task)
    x = x.withColumn("latency_us", F.expr(f"{OP_US} + volume div if(role = 'consumer', {READ_RATE}, {WRITE_RATE})"))
    kind = F.regexp_extract("task", "^T:([a-z]+)", 1)
    times = F.lit(1)
    for k, n in COMPUTE.items():
        times = F.when(kind == k, F.lit(n)).otherwise(times)
    per = x.groupBy("task").agg(F.sum(F.when(consumer, F.col("volume")).otherwise(0)).alias("i"), F.sum(F.when(consumer, 0).otherwise(F.col("volume"))).alias("o"), F.sum("latency_us").alias("l"))
    per = per.withColumn("n", times).select("task", F.expr(f"greatest(i, o) * n div {COMPUTE_RATE}").alias("compute_us"), "l")
    out = x.join(per, "task").withColumn("life_us", F.col("l") + F.col("compute_us")).withColumn("open_us", F.col("latency_us") + F.col("compute_us"))
    return out.select(*e.columns, "footprint", "latency_us", "open_us", "life_us", F.expr("volume * 1000000 div life_us").alias("rate"))


def trace_ops(spark: SparkSession, sf_dir: str, timed: bool = False) -> DataFrame:
    """TRACE: user events as operations on a handle per user. ``timed`` adds latencies by a declared model: 20 microseconds and one for 16 bytes."""
    latency = F.when(F.col("event_type").isin("click", "purchase"), 20 + F.floor(F.round(F.col("value") * 100) / 16)) if timed else F.lit(None)
    op = F.create_map(*(F.lit(x) for pair in (("signup", "open"), ("click", "read"), ("purchase", "write"), ("view", "seek"), ("error", "close")) for x in pair))
    e = table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type", "value", "props"])
    user = name("u", F.col("user_id"))
    return e.select(
        F.lit("run0").alias("run_id"), user.alias("handle"), user.alias("task"), F.col("ts").cast("timestamp").alias("ts"), F.col("event_id").alias("seq"), op[F.col("event_type")].alias("op"),
        name("f", F.get_json_object("props", "$.k")).alias("file"), F.round(F.col("value") * 100).cast("bigint").alias("amount"), F.lit("set").alias("whence"), latency.cast("bigint").alias("latency_us"),
    )


def physmc_access(spark: SparkSession, sf_dir: str) -> DataFrame:
    """PHYSMC: groups of orders read files of a shared dataset, one block per line number."""
    li = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_shipdate"]).withColumn("task", name("mc", F.expr("l_orderkey div 5")))
    order = ["l_shipdate", "l_partkey", "l_linenumber", "l_orderkey", "l_suppkey", "l_quantity"]  # rows equal in these differ in no column below
    return li.select(
        F.lit("run0").alias("run_id"), "task", name("p", F.col("l_partkey")).alias("file"), F.lit("read").alias("op"), ((F.col("l_linenumber") - 1) * 65536).cast("bigint").alias("off"),
        (F.col("l_quantity") * 1024).cast("bigint").alias("len"), F.col("l_shipdate").cast("timestamp").alias("ts"), F.row_number().over(W.partitionBy("task").orderBy(*order)).cast("bigint").alias("seq"), F.lit(1).cast("bigint").alias("session"), F.lit(None).cast("bigint").alias("latency_us"),
    )


PHYSMC_FILE_SIZE, PHYSMC_BLOCK = 7 * 65536, 65536


def physmc(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_quantity"])
    pairs = li.groupBy(F.expr("l_orderkey div 5").alias("t"), "l_partkey").agg(F.sum((F.col("l_quantity") * 1024).cast("bigint")).alias("v"))
    return edges_of(pairs, name("D:p", F.col("l_partkey")), name("T:mc", F.col("t")), F.col("v"))


def _supplied(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers with the volume and count of their line items."""
    li = table(spark, sf_dir, "lineitem", ["l_suppkey", "l_quantity"])
    per = li.groupBy(F.col("l_suppkey").alias("s")).agg(F.sum("l_quantity").cast("bigint").alias("v"), F.count(F.lit(1)).alias("c"))
    return table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]).select(F.col("s_suppkey").alias("s"), F.col("s_nationkey").alias("n")).join(per, "s")


def _chunked(spark: SparkSession, sf_dir: str, chroms: int, chunks: int) -> DataFrame:
    """As ``_supplied``, for chunks (by part) of the first nations instead of suppliers."""
    li = table(spark, sf_dir, "lineitem", ["l_suppkey", "l_partkey", "l_quantity"])
    sup = table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]).filter(F.col("s_nationkey") < chroms)
    k = F.pmod(F.col("l_partkey"), F.lit(chunks))
    per = li.join(sup, F.col("l_suppkey") == F.col("s_suppkey")).groupBy(F.col("s_nationkey").alias("n"), k.alias("k")).agg(F.sum("l_quantity").cast("bigint").alias("v"), F.count(F.lit(1)).alias("c"))
    return per.select(name(F.col("n"), "/", F.col("k")).alias("s"), "n", "v", "c")


def genome(spark: SparkSession, sf_dir: str, chroms: int | None = None, chunks: int = 30, groups: int = 7) -> DataFrame:
    """GENOME: chromosomes (nations) read in chunks (suppliers), merged, sifted and analysed per population (market segment).

    With ``chroms``, a sized variant: so many nations, ``chunks`` chunks by part in each, and ``groups`` populations by customer.
    """
    sup = _supplied(spark, sf_dir) if chroms is None else _chunked(spark, sf_dir, chroms, chunks)
    cust = table(spark, sf_dir, "customer", ["c_nationkey", "c_custkey" if chroms else "c_mktsegment"])
    if chroms:
        cust = cust.select("c_nationkey", F.pmod("c_custkey", F.lit(groups)).alias("c_mktsegment"))
    per_n = sup.groupBy("n").agg(F.sum("c").alias("c"))
    cu_n = per_n.join(cust.groupBy(F.col("c_nationkey").alias("n")).agg(F.count(F.lit(1)).alias("cu")), "n", "left").select("n", "c", F.coalesce("cu", F.lit(0)).alias("cu"))
    cu_ng = cust.groupBy(F.col("c_nationkey").alias("n"), F.col("c_mktsegment").alias("g")).agg(F.count(F.lit(1)).alias("cg"))
    ng = cu_n.crossJoin(F.broadcast(cust.select(F.col("c_mktsegment").alias("g")).distinct())).join(cu_ng, ["n", "g"], "left")
    s, n, g, c, cu = (F.col(x) for x in ("s", "n", "g", "c", "cu"))
    out = F.coalesce("cg", F.lit(0))
    parts = [
        edges_of(sup, name("D:chrom/", n), name("T:indiv/", s), F.col("v")),
        edges_of(sup, F.lit("D:columns"), name("T:indiv/", s), 1000),
        edges_of(sup, name("T:indiv/", s), name("D:part/", s), 10 * c),
        edges_of(sup, name("D:part/", s), name("T:merge/", n), 10 * c),
        edges_of(cu_n, name("T:merge/", n), name("D:merged/", n), 4 * c),
        edges_of(cu_n, name("D:annot/", n), name("T:sift/", n), 100 * cu),
        edges_of(cu_n, name("T:sift/", n), name("D:sifted/", n), 20 * cu),
    ]
    for kind in ("freq", "mutat"):
        task = name(f"T:{kind}/", n, "/", g)
        parts += [edges_of(ng, name("D:merged/", n), task, 4 * c), edges_of(ng, name("D:sifted/", n), task, 20 * cu), edges_of(ng, task, name(f"D:{kind}out/", n, "/", g), out)]
    return union(*parts)


GENOME_BLOCK = 4096


def genome_access(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The reads of GENOME's chunk tasks: each one a part of its chromosome's file that begins on a block of its own."""
    sup = _supplied(spark, sf_dir)
    before = W.partitionBy("n").orderBy("s").rowsBetween(W.unboundedPreceding, -1)
    blocks = F.expr(f"(v + {GENOME_BLOCK - 1}) div {GENOME_BLOCK}")
    off = (F.coalesce(F.sum(blocks).over(before), F.lit(0)) * GENOME_BLOCK).cast("bigint")
    return sup.select(F.lit("run0").alias("run_id"), name("indiv/", F.col("s")).alias("task"), name("chrom/", F.col("n")).alias("file"), F.lit("read").alias("op"), off.alias("off"), F.col("v").alias("len"), F.lit("2024-01-01").cast("timestamp").alias("ts"), F.lit(1).cast("bigint").alias("seq"), F.lit(1).cast("bigint").alias("session"), F.lit(None).cast("bigint").alias("latency_us"))


def mdlearn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """MDLEARN: simulations (labels) are aggregated; training reads half of it three times, inference once."""
    e = table(spark, sf_dir, "embeddings", ["vec_id", "label"])
    sim = e.groupBy("label").agg((256 * F.count(F.lit(1))).alias("v"))
    tot = e.agg((256 * F.count(F.lit(1))).alias("all"), (256 * F.count_if(F.col("vec_id") % 2 == 0)).alias("half"))
    label = F.col("label")
    return union(
        edges_of(sim, name("T:sim/", label), name("D:sim/", label), F.col("v")), edges_of(sim, name("D:sim/", label), F.lit("T:aggregate"), F.col("v")), edges_of(tot, F.lit("T:aggregate"), F.lit("D:combined"), F.col("all")),
        edges_of(tot, F.lit("D:combined"), F.lit("T:train"), 3 * F.col("half")), edges_of(tot, F.lit("D:combined"), F.lit("T:infer"), F.col("half")), edges_of(tot, F.lit("T:train"), F.lit("D:model"), 1000),
        edges_of(tot, F.lit("D:model"), F.lit("T:infer"), 1000), edges_of(tot, F.lit("T:infer"), F.lit("D:result"), 2000),
    )


def lagged(df: DataFrame, by: list[str], order: str, cols: dict[str, str]) -> DataFrame:
    """``df`` with the values that the row before has, in the order of ``order`` within ``by``, for few and large groups.

    A range sort deals the rows over all tasks, however few groups there are; each partition takes what its rows need from within, and its first row of
    a group from the last row of that group in an earlier partition, of which there is one a partition and group.
    """
    keys = [*by, order]
    placed = written(df.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_p", F.spark_partition_id()))
    own = W.partitionBy("_p", *by).orderBy(order)
    within = placed.withColumns({n: F.lag(c).over(own) for n, c in cols.items()}).withColumn("_first", F.row_number().over(own) == 1)
    ends = placed.groupBy("_p", *by).agg(F.max_by(F.struct(*set(cols.values())), order).alias("_end"))
    before = ends.withColumn("_end", F.lag("_end").over(W.partitionBy(*by).orderBy("_p")))
    same = [within["_p"] == before["_p"], *(within[c].eqNullSafe(before[c]) for c in by)]
    j = within.join(before, reduce(lambda a, b: a & b, same), "left")
    return j.select(*(within[c] for c in df.columns), *(F.when(F.col("_first"), F.col(f"_end.{c}")).otherwise(within[n]).alias(n) for n, c in cols.items()))


def mosaic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """MOSAIC: images are projected, differenced with their neighbour, corrected and added up per source."""
    d = lagged(table(spark, sf_dir, "documents", ["doc_id", "source", "lang", "n_chars"]), ["source", "lang"], "doc_id", {"prev": "doc_id", "prev_n": "n_chars"})
    i, n, src = F.col("doc_id"), F.col("n_chars"), F.col("source")
    diff = d.filter("prev is not null").withColumn("m", F.expr("least(n_chars, prev_n) div 10"))
    per = d.groupBy("source").agg(F.sum("n_chars").alias("sum"))
    has = diff.select("source").distinct()
    m = F.col("m")
    return union(
        edges_of(d, name("D:raw/", i), name("T:project/", i), n), edges_of(d, name("T:project/", i), name("D:proj/", i), n), edges_of(diff, name("D:proj/", i), name("T:diff/", i), n), edges_of(diff, name("D:proj/", F.col("prev")), name("T:diff/", i), F.col("prev_n")),
        edges_of(diff, name("T:diff/", i), name("D:diff/", i), m), edges_of(diff, name("D:diff/", i), name("T:fit/", i), m), edges_of(diff, name("T:fit/", i), name("D:coef/", i), 16), edges_of(diff, name("D:coef/", i), name("T:model/", src), 16),
        edges_of(has, name("T:model/", src), name("D:bg/", src), 64), edges_of(d, name("D:bg/", src), name("T:correct/", i), 64), edges_of(d, name("D:proj/", i), name("T:correct/", i), n), edges_of(d, name("T:correct/", i), name("D:corr/", i), n),
        edges_of(d, name("D:corr/", i), name("T:add/", src), n), edges_of(per, name("T:add/", src), name("D:mosaic/", src), F.expr("sum div 2")),
    )


def seismic(spark: SparkSession, sf_dir: str, year: int | None = None) -> DataFrame:
    """SEISMIC: stations (suppliers) -> sites (nations) -> nets (regions) -> one archive; of one ship year or of all."""
    li = table(spark, sf_dir, "lineitem", ["l_suppkey", "l_quantity", "l_shipdate"])
    li = li if year is None else li.filter((F.col("l_shipdate") >= F.lit(f"{year}-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit(f"{year + 1}-01-01").cast("timestamp_ntz")))
    per = li.groupBy(F.col("l_suppkey").alias("s")).agg(F.sum("l_quantity").cast("bigint").alias("v"))
    place = table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]).join(F.broadcast(table(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"])), F.col("s_nationkey") == F.col("n_nationkey"))
    st = place.select(F.col("s_suppkey").alias("s"), F.col("s_nationkey").alias("n"), F.col("n_regionkey").alias("r")).join(per, "s")
    site, net, tot = (st.groupBy(*k).agg(F.sum("v").alias("v")) for k in (("n", "r"), ("r",), ()))
    s, n, r, v = (F.col(x) for x in ("s", "n", "r", "v"))
    tot = tot.filter("v is not null")
    return union(
        edges_of(st, name("D:station/", s), name("T:site/", n), v), edges_of(site, name("T:site/", n), name("D:site/", n), v), edges_of(site, name("D:site/", n), name("T:net/", r), v), edges_of(net, name("T:net/", r), name("D:net/", r), v),
        edges_of(net, name("D:net/", r), F.lit("T:archive"), v), edges_of(tot, F.lit("T:archive"), F.lit("D:archive"), F.expr("v div 4")),
    )


def chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """CHAIN: each turn of a conversation reads the message before and writes its own."""
    t = table(spark, sf_dir, "conversations", ["conv_id", "turn", "text"]).select("conv_id", "turn", F.length("text").alias("n"))
    c, k = F.col("conv_id"), F.col("turn")
    read = t.withColumn("before", F.lag("n").over(W.partitionBy("conv_id").orderBy("turn"))).filter("before is not null")
    return union(edges_of(t, name("T:turn/", c, "/", k), name("D:msg/", c, "/", k), F.col("n")), edges_of(read, name("D:msg/", c, "/", k - 1), name("T:turn/", c, "/", k), F.col("before")))


def nonuse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """NONUSE: sources write documents; labelling reads some of them."""
    d = table(spark, sf_dir, "documents", ["doc_id", "source", "n_chars"])
    labelled = d.join(table(spark, sf_dir, "labels", ["doc_id"]).distinct(), "doc_id", "left_semi")
    doc = name("D:doc/", F.col("doc_id"))
    return union(edges_of(d, name("T:ingest/", F.col("source")), doc, F.col("n_chars")), edges_of(labelled, doc, name("T:label/", F.col("source")), F.col("n_chars")))


def split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """SPLIT: a page is split into head, body and links; the body goes on into a join with the benchmark, the links into a task that makes one list of them."""
    p = table(spark, sf_dir, "pages", ["page_id", "html"]).select("page_id", F.length("html").alias("n"), (F.instr("html", "<body") - 1).alias("head"), F.expr("size(split(html, 'href=', -1)) - 1").alias("links"))
    bench = table(spark, sf_dir, "benchmark", ["text"]).agg(F.sum(F.length("text")).alias("b"))
    i, text = F.col("page_id"), name("T:text/", F.col("page_id"))
    page = name("T:page/", i)
    return union(
        edges_of(p, name("D:html/", i), page, F.col("n")), edges_of(p, page, name("D:head/", i), F.col("head")), edges_of(p, page, name("D:body/", i), F.col("n") - F.col("head")), edges_of(p, page, name("D:links/", i), F.col("links")),
        edges_of(p, name("D:body/", i), text, F.col("n") - F.col("head")), edges_of(p.crossJoin(F.broadcast(bench)), F.lit("D:bench"), text, F.col("b")),
        edges_of(p, name("D:links/", i), name("T:crawl/", i), F.col("links")), edges_of(p, name("T:crawl/", i), name("D:urls/", i), F.col("links")),
    )


WORKFLOWS = {f.__name__: f for f in (genome, mdlearn, physmc, mosaic, seismic, chain, nonuse, split)}
YEARS = tuple(range(1995, 2002))


def runs(spark: SparkSession, sf_dir: str, years: tuple[int, ...] = YEARS) -> DataFrame:
    """RUNS: SEISMIC per ship year, as run_id."""
    return union(*(seismic(spark, sf_dir, y).withColumn("run_id", F.lit(str(y))) for y in years))

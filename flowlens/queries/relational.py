"""Relational operators, scalar functions and UDFs on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql import Window as W

from flowlens import critical, functions, operators, streaming, workflows
from flowlens.queries import register
from flowlens.queries.sql import EDGES, LONGEST, TRACE, WEIGHTS, query
from flowlens.sources import parse_arrow, table

C = F.col
register("op_scan_filter", lambda s, d: table(s, d, "lineitem", ["l_orderkey", "l_partkey", "l_quantity", "l_returnflag"]).filter("l_quantity > 45 and l_returnflag in ('A', 'R')"), "SELECT l_orderkey, l_partkey, l_quantity, l_returnflag FROM lineitem WHERE l_quantity > 45 AND l_returnflag IN ('A', 'R')")
register("op_derive", lambda s, d: table(s, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.expr("o_orderkey div 5").alias("block")), "SELECT o_orderkey, year(o_orderdate) AS y, o_orderkey // 5 AS block FROM orders")
register("op_dedupe", lambda s, d: table(s, d, "lineitem", ["l_orderkey", "l_linenumber"]).distinct(), "SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem")
register("op_equi_merge", lambda s, d: operators.equi(table(s, d, "lineitem", ["l_orderkey", "l_quantity"]).withColumnRenamed("l_orderkey", "k"), table(s, d, "orders", ["o_orderkey", "o_orderstatus"]).withColumnRenamed("o_orderkey", "k"), ["k"], "merge").groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("bigint").alias("q")), "SELECT o_orderstatus, count(*) AS n, sum(l_quantity)::BIGINT AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
register("op_broadcast", lambda s, d: operators.bcast(table(s, d, "supplier", ["s_suppkey", "s_nationkey"]).withColumnRenamed("s_nationkey", "k"), table(s, d, "nation", ["n_nationkey", "n_name"]).withColumnRenamed("n_nationkey", "k"), ["k"]).select("s_suppkey", "n_name"), "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
register("op_outer", lambda s, d: table(s, d, "documents", ["doc_id", "n_chars"]).join(table(s, d, "labels", ["doc_id", "quality"]), "doc_id", "full").select("doc_id", "n_chars", "quality"), "SELECT doc_id, n_chars, quality FROM documents FULL JOIN labels USING (doc_id)")
register("op_semi", lambda s, d: table(s, d, "documents", ["doc_id"]).join(table(s, d, "labels", ["doc_id"]), "doc_id", "left_semi"), "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
register("op_anti", lambda s, d: table(s, d, "documents", ["doc_id"]).join(table(s, d, "labels", ["doc_id"]), "doc_id", "left_anti"), "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
register("op_asof", lambda s, d: (lambda e: operators.asof(e.filter("event_type = 'click'").select("event_id", "user_id", "ts"), e.filter("event_type = 'signup'").select("user_id", "ts", C("event_id").alias("open_id")), ["user_id"], "ts", "open_id").select("event_id", "open_id"))(table(s, d, "events")),
         "SELECT c.event_id, (SELECT max_by(o.event_id, o.ts) FROM events o WHERE o.event_type = 'signup' AND o.user_id = c.user_id AND o.ts <= c.ts) AS open_id FROM events c WHERE c.event_type = 'click'")


def _intervals(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(s, d, "events", ["event_id", "user_id", "ts"]).withColumn("next", F.lead("ts").over(w))  # alone, so the window shuffles three columns and not also what is made of them
    e = e.select(C("event_id").alias("id"), F.expr("cast(user_id % 4 as int)").alias("g"), F.unix_micros(C("ts").cast("timestamp")).alias("start"), F.unix_micros(C("next").cast("timestamp")).alias("end"))
    return e.filter("end > start")


register("op_interval_overlap", lambda s, d: operators.overlaps_within(_intervals(s, d), "g", 6 * 3_600_000_000),
         "WITH i AS (SELECT * FROM (SELECT event_id AS id, user_id % 4 AS g, epoch_us(ts) AS st, epoch_us(lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS en FROM events) x WHERE en > st) SELECT a.id AS l_id, b.id AS r_id FROM i a JOIN i b ON a.g = b.g AND a.id < b.id AND a.st < b.en AND b.st < a.en")
register("op_range_join", lambda s, d: operators.range_join(workflows.physmc_access(s, d).select("task", "len"), s.createDataFrame([("small", 0, 8192), ("medium", 8192, 32768), ("large", 32768, 1 << 40)], "size string, lo bigint, hi bigint"), "len", "lo", "hi").groupBy("size").agg(F.count(F.lit(1)).alias("n")), "SELECT CASE WHEN l_quantity * 1024 < 8192 THEN 'small' WHEN l_quantity * 1024 < 32768 THEN 'medium' ELSE 'large' END AS size, count(*) AS n FROM lineitem GROUP BY 1")
register("op_middle_join_salted", lambda s, d: (lambda e: operators.middle_join(e.filter("role = 'producer'").select(C("src").alias("a"), C("dst").alias("mid")), e.filter("role = 'consumer'").select(C("src").alias("mid"), C("dst").alias("b")), 4).groupBy("mid").agg(F.count(F.lit(1)).alias("n")))(workflows.genome(s, d)), query([EDGES["genome"]], "SELECT p.dst AS mid, count(*) AS n FROM e p JOIN e c ON p.dst = c.src WHERE p.role = 'producer' GROUP BY 1"))
register("op_cross", lambda s, d: operators.cross(table(s, d, "region", ["r_name"]), s.createDataFrame([("S1",), ("S2",)], "scenario string")), "SELECT r_name, scenario FROM region, (VALUES ('S1'), ('S2')) v(scenario)")
register("op_hash_agg", lambda s, d: table(s, d, "lineitem", ["l_returnflag", "l_linestatus", "l_quantity"]).groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("bigint").alias("q"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi")), "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::BIGINT AS q, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY 1, 2")
register("op_distinct_agg", lambda s, d: table(s, d, "lineitem", ["l_returnflag", "l_partkey", "l_suppkey"]).groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("p"), F.count_distinct("l_suppkey").alias("s")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS p, count(DISTINCT l_suppkey) AS s FROM lineitem GROUP BY 1")
register("op_sort_agg", lambda s, d: table(s, d, "supplier", ["s_nationkey", "s_suppkey"]).groupBy("s_nationkey").agg(F.array_join(F.array_sort(F.collect_list("s_suppkey")), ",").alias("members"), F.max_by("s_suppkey", "s_suppkey").alias("last")), "SELECT s_nationkey, array_to_string(list_sort(list(s_suppkey)), ',') AS members, max(s_suppkey) AS last FROM supplier GROUP BY 1")
_PLACES = "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _places(s, d):
    li = table(s, d, "lineitem", ["l_suppkey", "l_quantity"]).groupBy("l_suppkey").agg(F.sum("l_quantity").cast("bigint").alias("q"))
    n = table(s, d, "nation", ["n_nationkey", "n_name", "n_regionkey"]).join(F.broadcast(table(s, d, "region", ["r_regionkey", "r_name"])), C("n_regionkey") == C("r_regionkey"))
    return li.join(table(s, d, "supplier", ["s_suppkey", "s_nationkey"]), C("l_suppkey") == C("s_suppkey")).join(F.broadcast(n), C("s_nationkey") == C("n_nationkey"))


register("op_grouping_sets", lambda s, d: operators.grouping(_places(s, d), ["r_name", "n_name"], {"q": F.sum("q").cast("bigint")}, "sets"), f"SELECT r_name, n_name, grouping_id(r_name, n_name)::BIGINT AS gid, sum(l_quantity)::BIGINT AS q FROM {_PLACES} GROUP BY GROUPING SETS ((r_name), (n_name), ())")
for _k in ("rollup", "cube"):
    register(f"op_{_k}", lambda s, d, k=_k: operators.grouping(_places(s, d), ["r_name", "n_name"], {"q": F.sum("q").cast("bigint")}, k), f"SELECT r_name, n_name, grouping_id(r_name, n_name)::BIGINT AS gid, sum(l_quantity)::BIGINT AS q FROM {_PLACES} GROUP BY {_k.upper()} (r_name, n_name)")
register("op_stats", lambda s, d: table(s, d, "part", ["p_brand", "p_size"]).groupBy("p_brand").agg(F.round(F.avg("p_size"), 6).alias("mean"), F.round(F.stddev_pop("p_size"), 6).alias("sd"), F.percentile("p_size", 0.5).alias("median")), "SELECT p_brand, round(avg(p_size), 6) AS mean, round(stddev_pop(p_size), 6) AS sd, quantile_cont(p_size, 0.5) AS median FROM part GROUP BY 1")
register("op_correlation", lambda s, d: table(s, d, "lineitem", ["l_quantity", "l_extendedprice", "l_returnflag"]).groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), F.round(F.covar_pop("l_quantity", "l_quantity"), 4).alias("var")), "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS corr, round(var_pop(l_quantity), 4) AS var FROM lineitem GROUP BY 1")
register("op_histogram", lambda s, d: table(s, d, "nation", ["n_regionkey"]).agg(F.histogram_numeric("n_regionkey", F.lit(16)).alias("h")).select(F.inline("h")).select(F.col("x").cast("int").alias("x"), F.col("y").cast("bigint").alias("y")), "SELECT n_regionkey AS x, count(*) AS y FROM nation GROUP BY 1")
register("op_fill_state", lambda s, d: operators.fill_state(workflows.trace_ops(s, d).select("seq", "task", F.when(C("op") == "open", C("file")).alias("opened")), ["task"], ["seq"], "opened").select("seq", "filled", "first_known", "second_known"),
         query([TRACE, "v AS (SELECT q, h, CASE WHEN op = 'open' THEN f END AS o FROM ops)"], "SELECT q AS seq, last_value(o IGNORE NULLS) OVER (PARTITION BY h ORDER BY q ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS filled, first_value(o IGNORE NULLS) OVER w AS first_known, nth_value(o, 2 IGNORE NULLS) OVER w AS second_known FROM v WINDOW w AS (PARTITION BY h ORDER BY q ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"))
register("op_total_sort", lambda s, d: operators.total_sort(table(s, d, "events", ["event_id"]).withColumn("v", F.when(C("event_id") % 7 > 0, F.pmod("event_id", F.lit(11)))), [C("v").desc_nulls_last(), C("event_id")]), "SELECT event_id, v, (row_number() OVER (ORDER BY v DESC NULLS LAST, event_id))::INT AS place FROM (SELECT event_id, CASE WHEN event_id % 7 > 0 THEN event_id % 11 END AS v FROM events) x")
register("op_maths", lambda s, d: table(s, d, "part", ["p_partkey", "p_size", "p_retailprice"]).select("p_partkey", F.floor(C("p_retailprice") / 7).cast("bigint").alias("lo"), F.ceil(C("p_retailprice") / 7).cast("bigint").alias("hi"), F.expr("p_partkey div 6").alias("d"), F.pmod(C("p_partkey") - 50, F.lit(6)).alias("m"), F.round(F.log2("p_size"), 6).alias("lg"), F.greatest(C("p_size"), F.lit(9)).alias("g"), F.width_bucket("p_size", F.lit(0), F.lit(50), F.lit(5)).cast("bigint").alias("w"), F.expr("try_divide(p_size, p_size - 10)").alias("t")),
         "SELECT p_partkey, floor(p_retailprice / 7)::BIGINT AS lo, ceil(p_retailprice / 7)::BIGINT AS hi, p_partkey // 6 AS d, ((p_partkey - 50) % 6 + 6) % 6 AS m, round(log2(p_size), 6) AS lg, greatest(p_size, 9) AS g, CASE WHEN p_size >= 50 THEN 6 ELSE p_size // 10 + 1 END::BIGINT AS w, p_size::DOUBLE / nullif(p_size - 10, 0) AS t FROM part")
register("op_hashes", lambda s, d: table(s, d, "part", ["p_partkey", "p_name"]).select("p_partkey", F.md5("p_name").alias("m"), F.sha2("p_name", 256).alias("s"), F.conv(F.substring(F.md5("p_name"), 1, 8), 16, 10).cast("bigint").alias("n")), "SELECT p_partkey, md5(p_name) AS m, sha256(p_name) AS s, ('0x' || substr(md5(p_name), 1, 8))::BIGINT AS n FROM part")
register("op_structs", lambda s, d: table(s, d, "nation").select(F.struct(C("n_nationkey").alias("k"), C("n_name").alias("name")).alias("x"), "n_regionkey").withColumn("x", C("x").withField("r", C("n_regionkey") * 10)).select(C("x.k").alias("k"), C("x.r").alias("r"), F.inline(F.array(F.struct(C("x.name").alias("label"), F.length("x.name").alias("size"))))), "SELECT n_nationkey AS k, n_regionkey * 10 AS r, n_name AS label, length(n_name)::INT AS size FROM nation")


def _parsed(s, d):
    """Handle operations written as raw log lines and parsed back in Arrow batches."""
    e = workflows.trace_ops(s, d)
    text = lambda c: F.coalesce(c.cast("string"), F.lit("-"))
    lines = e.select(F.concat_ws("\t", "run_id", "handle", "task", text(F.unix_micros("ts")), text(C("seq")), "op", text(C("file")), text(C("amount"))).alias("value"))
    return parse_arrow(lines.union(s.createDataFrame([("a broken line",)], "value string"))).select("task", "ts_us", "seq", "op", "file", "amount")


register("op_parse_arrow", _parsed, query([TRACE], "SELECT h AS task, epoch_us(ts) AS ts_us, q AS seq, op, f AS file, n AS amount FROM ops"))


def _udtf_paths(s, d):
    functions.register(s)
    e = workflows.chain(s, d)
    critical.weighted(e).join(critical.components(e).select(C("vertex").alias("src"), "comp"), "src").createOrReplaceTempView("_weighted")
    return s.sql("SELECT vertex, level, dist, backdist FROM longest_path(TABLE(SELECT src, dst, w, comp FROM _weighted) PARTITION BY comp)")


register("op_udtf_longest_path", _udtf_paths, query([EDGES["chain"], WEIGHTS["volume"], LONGEST], "SELECT vertex, level, dist, backdist FROM lo JOIN bk USING (vertex)"))
register("op_approx", lambda s, d: table(s, d, "lineitem", ["l_partkey", "l_quantity"]).agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.9).alias("p90"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("hll")))
register("op_pivot", lambda s, d: operators.pivot_sum(table(s, d, "orders", ["o_orderpriority", "o_orderstatus"]).withColumn("n", F.lit(1)), ["o_orderpriority"], "o_orderstatus", ["F", "O", "P"], "n"), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
register("op_unpivot", lambda s, d: table(s, d, "part", ["p_partkey", "p_size"]).withColumn("twice", C("p_size") * 2).unpivot("p_partkey", ["p_size", "twice"], "k", "v"), "SELECT p_partkey, 'p_size' AS k, p_size AS v FROM part UNION ALL SELECT p_partkey, 'twice', p_size * 2 FROM part")
register("op_conditional", lambda s, d: table(s, d, "labels").agg(F.count_if(C("quality") == 1).alias("good"), F.bool_or(C("toxic") == 1).alias("any_toxic"), F.bool_and(C("toxic") == 0).alias("none_toxic")), "SELECT count(*) FILTER (quality = 1) AS good, bool_or(toxic = 1) AS any_toxic, bool_and(toxic = 0) AS none_toxic FROM labels")
register("op_having", lambda s, d: workflows.physmc(s, d).groupBy("src").agg(F.count(F.lit(1)).alias("n")).filter("n >= 40"), "SELECT 'D:p' || l_partkey AS src, count(DISTINCT l_orderkey // 5) AS n FROM lineitem GROUP BY l_partkey HAVING count(DISTINCT l_orderkey // 5) >= 40")
register("op_ranks", lambda s, d: (lambda w: workflows._supplied(s, d).select("s", "n", "v", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(w).cast("bigint").alias("rk"), F.dense_rank().over(w).cast("bigint").alias("dr"), F.ntile(3).over(w).cast("bigint").alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd")))(W.partitionBy("n").orderBy(C("v").desc(), "s")),
         "WITH x AS (SELECT s_suppkey AS s, s_nationkey AS n, sum(l_quantity)::BIGINT AS v FROM lineitem JOIN supplier ON s_suppkey = l_suppkey GROUP BY 1, 2) SELECT s, n, v, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(3) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM x WINDOW w AS (PARTITION BY n ORDER BY v DESC, s)")
register("op_lag_lead", lambda s, d: (lambda w: table(s, d, "events", ["event_id", "user_id"]).select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after")))(W.partitionBy("user_id").orderBy("event_id")), "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
register("op_running", lambda s, d: operators.running(workflows.trace_ops(s, d).select("seq", "task", "amount"), ["task"], ["seq"], "amount", (-2, 0)).select("seq", "running"), query([TRACE], "SELECT q AS seq, (sum(n) OVER (PARTITION BY h ORDER BY q ROWS BETWEEN 2 PRECEDING AND CURRENT ROW))::BIGINT AS running FROM ops"))
register("op_trailing_rate", lambda s, d: operators.trailing_rate(workflows.trace_ops(s, d).select("seq", "task", "ts", "amount"), ["task"], "ts", "amount", 86_400).select("seq", "trailing"), query([TRACE], "SELECT q AS seq, (sum(n) OVER (PARTITION BY h ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW))::BIGINT AS trailing FROM ops"))
register("op_islands", lambda s, d: operators.islands(workflows.trace_ops(s, d).select("seq", "task", "op"), ["task"], ["seq"], C("op") == "open").groupBy("task", "island").agg(F.count(F.lit(1)).alias("n")), query([TRACE], "SELECT h AS task, session AS island, count(*) AS n FROM o1 GROUP BY ALL"))
register("op_page", lambda s, d: operators.page(table(s, d, "orders", ["o_orderkey", "o_totalprice"]), 20, 40, [C("o_totalprice").desc(), C("o_orderkey")]), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 40")
register("op_topk_per_group", lambda s, d: operators.topk(table(s, d, "part", ["p_brand", "p_partkey", "p_retailprice"]), 3, [C("p_retailprice").desc(), C("p_partkey")], ["p_brand"]), "SELECT p_brand, p_partkey, p_retailprice FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
for _k, _m, _s in (("intersect", "intersect", "INTERSECT"), ("minus", "subtract", "EXCEPT"), ("minus_all", "exceptAll", "EXCEPT ALL")):
    register(f"op_{_k}", lambda s, d, m=_m: getattr(table(s, d, "lineitem", ["l_partkey"]).filter("l_quantity > 25").select("l_partkey") if m == "x" else table(s, d, "lineitem", ["l_partkey", "l_quantity"]).filter("l_quantity > 40").select("l_partkey"), m)(table(s, d, "lineitem", ["l_partkey", "l_quantity"]).filter("l_quantity < 5").select("l_partkey")), f"SELECT l_partkey FROM lineitem WHERE l_quantity > 40 {_s} SELECT l_partkey FROM lineitem WHERE l_quantity < 5")
register("op_strings", lambda s, d: table(s, d, "pages", ["page_id", "url", "html"]).select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.length("html").cast("bigint").alias("n"), F.lower(F.substring("html", 1, 15)).alias("head"), F.instr("html", "<body").cast("bigint").alias("body")), "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, length(html) AS n, lower(substr(html, 1, 15)) AS head, strpos(html, '<body') AS body FROM pages")
register("op_dates", lambda s, d: table(s, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.quarter("o_orderdate").cast("bigint").alias("q"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("bigint").alias("days")), "SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, (o_orderdate::DATE - DATE '1995-01-01')::BIGINT AS days FROM orders")
register("op_arrays", lambda s, d: table(s, d, "embeddings").select("vec_id", F.size("embedding").cast("bigint").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), F.array_max("embedding").alias("top")), "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS positive, list_max(embedding) AS top FROM embeddings")
register("op_jsons", lambda s, d: table(s, d, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k int").getField("k").alias("k")), "SELECT event_id, json_extract(props, '$.k')::INT AS k FROM events")
register("op_maps", lambda s, d: table(s, d, "nation", ["n_regionkey", "n_nationkey", "n_name"]).groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m")).select("n_regionkey", F.size("m").cast("bigint").alias("n"), F.array_min(F.map_keys("m")).alias("first"), F.element_at("m", F.array_min(F.map_keys("m"))).alias("name")), "SELECT n_regionkey, count(*) AS n, min(n_nationkey) AS first, min_by(n_name, n_nationkey) AS name FROM nation GROUP BY 1")


def _sql_keep(s, d):
    functions.register(s)
    workflows.physmc_access(s, d).select("file", F.expr("off div 65536").alias("block")).distinct().createOrReplaceTempView("_locations")
    return s.sql("SELECT file, block FROM _locations WHERE flow_keep(concat_ws(':', substring(file, 2), block), 100, 10)")


_KEPT = "SELECT DISTINCT 'p' || l_partkey AS file, (l_linenumber - 1)::BIGINT AS block FROM lineitem WHERE ('0x' || substr(md5(l_partkey || ':' || (l_linenumber - 1)), 1, 8))::BIGINT % 100 < 10"
register("op_sql_function", _sql_keep, _KEPT)
register("op_vectorised_udf", lambda s, d: workflows.physmc_access(s, d).select("file", F.expr("off div 65536").alias("block")).distinct().filter(functions.keep_udf()(F.concat_ws(":", F.substring("file", 2, 20), "block"))), _KEPT)
register("op_union_length_udaf", lambda s, d: workflows.physmc_access(s, d).groupBy("file").agg(functions.union_length_udf()("off", "len").alias("footprint")), "WITH a AS (SELECT 'p' || l_partkey AS file, ((l_linenumber - 1) * 65536)::BIGINT AS o, (l_quantity * 1024)::BIGINT AS n FROM lineitem), b AS (SELECT file, o, max(n) AS n FROM a GROUP BY ALL) SELECT file, sum(n)::BIGINT AS footprint FROM b GROUP BY file")


def _udtf(s, d):
    functions.register(s)
    workflows.physmc_access(s, d).select("task", "off", "len").createOrReplaceTempView("_accesses")
    return s.sql("SELECT block, count(*) AS n, cast(sum(bytes) AS bigint) AS bytes FROM _accesses, LATERAL explode_blocks(off, len, 16384) GROUP BY block")


register("op_udtf_blocks", _udtf, "WITH x AS (SELECT ((l_linenumber - 1) * 65536)::BIGINT AS o, (l_quantity * 1024)::BIGINT AS n FROM lineitem), y AS (SELECT *, unnest(range(o // 16384, (o + n - 1) // 16384 + 1)) AS block FROM x) SELECT block, count(*) AS n, sum(least(o + n, (block + 1) * 16384) - greatest(o, block * 16384))::BIGINT AS bytes FROM y GROUP BY block")
register("stream_tumbling_batch", lambda s, d: streaming.tumbling(workflows.trace_ops(s, d), "1 day").select(C("window.start").cast("date").alias("day"), "n", "amount"), query([TRACE], "SELECT ts::DATE AS day, count(*) AS n, sum(n)::BIGINT AS amount FROM ops GROUP BY 1"))
register("stream_sessions_batch", lambda s, d: streaming.sessions(workflows.trace_ops(s, d), "8 hours").groupBy("task").agg(F.count(F.lit(1)).alias("n_sessions"), F.sum("n").alias("n_ops")),
         query([TRACE, "g AS (SELECT h, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY h ORDER BY ts, q) < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS b FROM ops)"], "SELECT h AS task, sum(b)::BIGINT AS n_sessions, count(*) AS n_ops FROM g GROUP BY h"))
register("stream_tumbling", lambda s, d: streaming.finished(streaming.tumbling(streaming.event_stream(s, d), "1 day"), "complete").select(C("window.start").cast("date").alias("day"), "n", "amount"), query([TRACE], "SELECT ts::DATE AS day, count(*) AS n, sum(n)::BIGINT AS amount FROM ops GROUP BY 1"))
register("stream_sliding", lambda s, d: streaming.finished(streaming.sliding(streaming.event_stream(s, d), "1 day", "6 hours"), "complete").select(F.unix_seconds("window.start").alias("start"), "n", "amount"),
         query([TRACE, "w AS (SELECT (epoch(ts)::BIGINT // 21600 - k) * 21600 AS start, n FROM ops, range(4) g(k))", ], "SELECT start, count(*) AS n, sum(n)::BIGINT AS amount FROM w GROUP BY start").replace("epoch(ts)::BIGINT", "floor(epoch(ts))::BIGINT"))
register("stream_sessions", lambda s, d: streaming.finished(streaming.sessions(streaming.watermarked(streaming.event_stream(s, d)), "8 hours"), "complete").groupBy("task").agg(F.count(F.lit(1)).alias("n_sessions"), F.sum("n").alias("n_ops")),
         query([TRACE, "g AS (SELECT h, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY h ORDER BY ts, q) < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS b FROM ops)"], "SELECT h AS task, sum(b)::BIGINT AS n_sessions, count(*) AS n_ops FROM g GROUP BY h"))
register("stream_watermark", lambda s, d: streaming.finished(streaming.tumbling(streaming.watermarked(streaming.event_stream(s, d), "1 hour"), "1 day")).select(C("window.start").cast("date").alias("day"), "n", "amount"),
         query([TRACE], "SELECT ts::DATE AS day, count(*) AS n, sum(n)::BIGINT AS amount FROM ops GROUP BY 1 HAVING ts::DATE + INTERVAL 1 DAY <= (SELECT max(ts) FROM ops) - INTERVAL 1 HOUR"))
register("stream_enrich", lambda s, d: streaming.finished(streaming.enrich(streaming.event_stream(s, d), table(s, d, "part", ["p_partkey", "p_size"]).select(F.concat(F.lit("f"), C("p_partkey").cast("string")).alias("file"), "p_size"))).select("seq", "file", "p_size"), query([TRACE], "SELECT q AS seq, f AS file, p_size FROM ops LEFT JOIN part ON f = 'f' || p_partkey"))
register("stream_open_close", lambda s, d: streaming.finished(streaming.open_close(streaming.watermarked(streaming.event_stream(s, d)))).select(C("h1").alias("handle"), "file", F.unix_micros("opened").alias("opened"), F.unix_micros("closed").alias("closed")),
         query([TRACE], "SELECT a.h AS handle, a.f AS file, epoch_us(a.ts) AS opened, epoch_us(b.ts) AS closed FROM ops a JOIN ops b ON a.h = b.h AND a.op = 'open' AND b.op = 'close' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 DAY"))
register("stream_dedupe", lambda s, d: (lambda e: streaming.finished(streaming.dedupe(streaming.watermarked(e.union(streaming.event_stream(s, d))), ["seq"])).select("seq", "op", "amount"))(streaming.event_stream(s, d)), query([TRACE], "SELECT q AS seq, op, n AS amount FROM ops"))
register("stream_resolve", streaming.resolve_events, query([TRACE], "SELECT task, file, op, off, len, seq FROM acc"))

"""Measurement: handles, histograms, sampling, properties, and their costs."""

from __future__ import annotations

from pyspark.sql import functions as F

from flowlens import baselines, cost, graph, handles, histogram, patterns, props, sampling, workflows
from flowlens.queries import register
from flowlens.queries.sql import CELLS, PHYS_ACC, TRACE, query

B, P, SIZE = workflows.PHYSMC_BLOCK, 100, workflows.PHYSMC_FILE_SIZE


def trace(spark, d):
    return handles.resolve(workflows.trace_ops(spark, d))


def phys(spark, d):
    return workflows.physmc_access(spark, d)


def phys_cells(spark, d):
    return histogram.build(phys(spark, d), B)


def kept():
    return sampling.keep(F.substring("file", 2, 20), F.col("block"), modulus=P, threshold=10)


KEPT = "(('0x' || substr(md5(substr(file, 2) || ':' || block), 1, 8))::BIGINT % 100 < 10)"
CELL_B = CELLS.format(b=B)
HIST = "hist AS MATERIALIZED (SELECT task, file, op, block, count(*) AS n_ops, sum(part)::BIGINT AS bytes FROM cells GROUP BY ALL)"

register("trace_resolve", lambda s, d: trace(s, d).select("task", "file", "op", "off", "len", "seq", "session"), query([TRACE], "SELECT task, file, op, off, len, seq, session FROM acc"))
register(
    "trace_diagnostics", lambda s, d: handles.diagnostics(workflows.trace_ops(s, d)),
    query([TRACE, "x AS (SELECT *, (SELECT NULL) AS z, last_value(CASE WHEN op IN ('open', 'close') THEN op END IGNORE NULLS) OVER (PARTITION BY h ORDER BY ts, q ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS was, first_value(CASE WHEN op IN ('open', 'close') THEN op END IGNORE NULLS) OVER (PARTITION BY h ORDER BY ts, q ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS nxt FROM o2)"],
          """SELECT op, count(*) AS n_rows, count(*) FILTER (op IN ('read', 'write', 'seek') AND NOT is_open) AS n_orphan, count(*) FILTER (op IN ('read', 'write') AND n = 0) AS n_zero,
 count(*) FILTER (op = 'open' AND was = 'open') AS n_reopen, count(*) FILTER (op = 'open' AND (nxt IS NULL OR nxt = 'open')) AS n_unclosed, count(*) FILTER (op = 'close' AND coalesce(was, 'close') = 'close') AS n_stray_close FROM x GROUP BY op"""),
)
register("trace_distances", lambda s, d: histogram.distances(trace(s, d), 4096).filter("byte_seek is not null").groupBy("op").agg(F.count(F.lit(1)).alias("n"), F.sum(F.abs("byte_seek")).cast("bigint").alias("seek_sum"), F.count_if(F.col("byte_seek") == 0).alias("n_zero"), F.count_if(F.col("block_gap") == 0).alias("n_same_block")),
         query([TRACE, "g AS (SELECT *, off - lag(off + len) OVER w AS s, off // 4096 - lag(off // 4096) OVER w AS b FROM acc WINDOW w AS (PARTITION BY task, file, op ORDER BY ts, seq))"], "SELECT op, count(*) AS n, sum(abs(s))::BIGINT AS seek_sum, count(*) FILTER (s = 0) AS n_zero, count(*) FILTER (b = 0) AS n_same_block FROM g WHERE s IS NOT NULL GROUP BY op"))
register("trace_graph_day", lambda s, d: graph.versioned_by_day(trace(s, d)),
         query([TRACE, """per AS (SELECT task, file, op, ts::DATE AS day, sum(len)::BIGINT AS volume FROM acc GROUP BY ALL), wr AS (SELECT DISTINCT file, day FROM per WHERE op = 'write'),
rd AS (SELECT per.*, (SELECT max(day) FROM wr WHERE wr.file = per.file AND wr.day < per.day) AS v FROM per WHERE op = 'read')"""],
               """SELECT 'D:' || file || '@' || coalesce(strftime(v, '%Y-%m-%d'), '0') AS src, 'T:' || task || '@' || strftime(day, '%Y-%m-%d') AS dst, 'consumer' AS role, volume FROM rd
UNION ALL SELECT 'T:' || task || '@' || strftime(day, '%Y-%m-%d'), 'D:' || file || '@' || strftime(day, '%Y-%m-%d'), 'producer', volume FROM per WHERE op = 'write'"""))  # fmt: skip
register("trace_graph_session", lambda s, d: graph.versioned_by_session(trace(s, d)),
         query([TRACE, """s AS (SELECT task, session, file, op, sum(len)::BIGINT AS volume, min(seq) AS a1 FROM acc GROUP BY ALL), f AS (SELECT task, session, file, min(a1) AS a1, max((op = 'write')::INT) AS w FROM s GROUP BY ALL),
v AS (SELECT *, coalesce(sum(w) OVER (PARTITION BY file ORDER BY a1 ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS v FROM f)"""],
               """SELECT CASE WHEN op = 'read' THEN 'D:' || s.file || '#' || v ELSE 'T:' || s.task || '#' || s.session END AS src, CASE WHEN op = 'read' THEN 'T:' || s.task || '#' || s.session ELSE 'D:' || s.file || '#' || (v + 1) END AS dst,
CASE WHEN op = 'read' THEN 'consumer' ELSE 'producer' END AS role, volume FROM s JOIN v USING (task, session, file)"""))  # fmt: skip
register("trace_file_lifetime", lambda s, d: props.file_lifetime(workflows.trace_ops(s, d)).drop("run_id"),
         query([TRACE, "x AS (SELECT f AS file, op, epoch_us(ts) AS t, lead(op) OVER w AS nop, lead(epoch_us(ts)) OVER w AS nt FROM ops WHERE op IN ('open', 'close') WINDOW w AS (PARTITION BY h ORDER BY ts, q)), y AS (SELECT *, CASE WHEN nop = 'close' THEN nt - t END AS took FROM x WHERE op = 'open')"],
               "SELECT file, count(*) AS n_sessions, count(*) FILTER (took IS NULL) AS n_unclosed, sum(took)::BIGINT AS open_us, max(took)::BIGINT AS longest_us, (max(CASE WHEN nop = 'close' THEN nt END) - min(t))::BIGINT AS span_us FROM y GROUP BY file"))


def _ratios(s, d):
    ops = workflows.trace_ops(s, d, timed=True)
    acc = handles.resolve(ops)
    return props.ratios(acc, props.task_lifetime(acc), props.open_time(ops)).drop("run_id")


_LATENCY = "(20 + len // 16)"
_OPEN = """ot AS (SELECT h AS task, f AS file, sum(coalesce(nt, lt) - t)::BIGINT AS open_us FROM (SELECT h, f, op, epoch_us(ts) AS t, max(epoch_us(ts)) OVER (PARTITION BY h) AS lt,
  first_value(CASE WHEN op IN ('open', 'close') THEN epoch_us(ts) END IGNORE NULLS) OVER (PARTITION BY h ORDER BY ts, q ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS nt FROM ops) x WHERE op = 'open' GROUP BY ALL)"""
register("trace_open_time", lambda s, d: props.open_time(workflows.trace_ops(s, d)).drop("run_id"), query([TRACE, _OPEN], "SELECT * FROM ot"))
register("trace_ratios", _ratios,
         query([TRACE, _OPEN, f"l AS (SELECT task, max(epoch_us(ts) + {_LATENCY}) - min(epoch_us(ts)) AS us FROM acc GROUP BY task)"], f"SELECT task, file, op, round(count(*) / (nullif(any_value(us), 0) / 1e6::DOUBLE), 6) AS op_rate, round(sum(len)::DOUBLE / (nullif(any_value(us), 0) / 1e6::DOUBLE), 6) AS data_rate, round(sum({_LATENCY})::DOUBLE / nullif(any_value(open_us), 0), 6) AS blocking FROM acc JOIN l USING (task) LEFT JOIN ot USING (task, file) GROUP BY ALL"))

register("hist_physmc", lambda s, d: phys_cells(s, d).select("task", "file", "op", "block", "n_ops", "bytes", "gap_sum", "gap_min", "gap_max", "n_gap0", "n_small_gap"),
         query([PHYS_ACC, "acc2 AS (SELECT *, off - lag(off + len) OVER (PARTITION BY task, file, op ORDER BY ts, seq) AS gap FROM acc)", CELL_B.replace("FROM acc)", "FROM acc2)"), f"c2 AS (SELECT *, CASE WHEN block = off // {B} THEN gap END AS g FROM cells)"],
               f"SELECT task, file, op, block, count(*) AS n_ops, sum(part)::BIGINT AS bytes, sum(abs(g))::BIGINT AS gap_sum, min(g) AS gap_min, max(g) AS gap_max, count(*) FILTER (g = 0) AS n_gap0, count(*) FILTER (abs(g) < {B}) AS n_small_gap FROM c2 GROUP BY ALL"))
register("hist_trace_4k", lambda s, d: histogram.build(trace(s, d), 4096).groupBy("op").agg(F.count(F.lit(1)).alias("n_cells"), F.sum("n_ops").alias("n_ops"), F.sum("bytes").cast("bigint").alias("bytes")),
         query([TRACE, CELLS.format(b=4096)], "SELECT op, count(DISTINCT (task, file, block)) AS n_cells, count(*) AS n_ops, sum(part)::BIGINT AS bytes FROM cells GROUP BY op"))


def _sizes(s, d):
    acc = trace(s, d)
    files = acc.groupBy("file").agg(F.max(F.when(F.col("op") == "read", F.col("off") + F.col("len"))).alias("size"))
    history = acc.groupBy("file").agg(F.max(F.col("off") + F.col("len")).alias("size"))
    return histogram.block_sizes(files, 16, 64, history, {"^f1$": 4096})


register("hist_block_sizes", _sizes, query([TRACE], "SELECT file, coalesce(max(off + len) FILTER (op = 'read'), max(off + len)) AS size, CASE WHEN file = 'f1' THEN 4096 ELSE greatest(ceil(coalesce(max(off + len) FILTER (op = 'read'), max(off + len)) / 16.0), 64) END::BIGINT AS block FROM acc GROUP BY file"))
register("hist_edges_trace", lambda s, d: graph.edges(histogram.build(trace(s, d), 4096)).select("src", "dst", "role", "volume", "n_blocks"),
         query([TRACE, CELLS.format(b=4096)], "SELECT CASE WHEN op = 'read' THEN 'D:' || file ELSE 'T:' || task END AS src, CASE WHEN op = 'read' THEN 'T:' || task ELSE 'D:' || file END AS dst, CASE WHEN op = 'read' THEN 'consumer' ELSE 'producer' END AS role, sum(part)::BIGINT AS volume, count(DISTINCT block) AS n_blocks FROM cells GROUP BY task, file, op"))
register("hist_packed_pairs", lambda s, d: histogram.pack(phys_cells(s, d)).select("task", "file", F.size("cells").alias("n_blocks"), F.expr("aggregate(map_values(cells), 0L, (a, x) -> a + x.bytes)").alias("bytes")),
         query([PHYS_ACC, CELL_B], "SELECT task, file, count(DISTINCT block)::INT AS n_blocks, sum(part)::BIGINT AS bytes FROM cells GROUP BY task, file"))

register("sample_keep", lambda s, d: phys_cells(s, d).select("file", "block").distinct().withColumn("kept", kept()), query([PHYS_ACC, CELL_B], f"SELECT DISTINCT file, block, {KEPT} AS kept FROM cells"))
register("sample_estimate", lambda s, d: sampling.estimate(phys_cells(s, d).groupBy("file", "block").agg(F.sum("bytes").cast("bigint").alias("bytes")), ["file"], "bytes", kept()),
         query([PHYS_ACC, CELL_B, "l AS (SELECT file, block, sum(part)::BIGINT AS v FROM cells GROUP BY ALL), k AS (SELECT *, " + KEPT + " AS k FROM l)"],
               "SELECT file, count(*) AS n_cells, count(*) FILTER (k) AS n_kept, sum(v)::BIGINT AS full, (coalesce(sum(v) FILTER (k), 0) * 10)::BIGINT AS estimate, round(sqrt(coalesce(sum(v::DOUBLE * v) FILTER (k), 0) * 0.9::DOUBLE) / 0.1::DOUBLE, 3) AS std_error FROM k GROUP BY file"))
register("sample_threshold", lambda s, d: sampling.fit_threshold(phys_cells(s, d).select("file", "block").distinct(), sampling.residue(F.substring("file", 2, 20), F.col("block")), 2000),
         query([PHYS_ACC, CELL_B, "r AS (SELECT r + 1 AS t, count(*) AS n FROM (SELECT DISTINCT file, block, ('0x' || substr(md5(substr(file, 2) || ':' || block), 1, 8))::BIGINT % 100 AS r FROM cells) x GROUP BY 1)"],
               "SELECT t::INT AS threshold, (sum(n) OVER (ORDER BY t))::BIGINT AS n_cells, sum(n) OVER (ORDER BY t) <= 2000 AS fits FROM r"))
register("sample_histogram", lambda s, d: histogram.build(phys(s, d), B, kept()).select("task", "file", "block", "n_ops", "bytes"), query([PHYS_ACC, CELL_B], f"SELECT task, file, block, count(*) AS n_ops, sum(part)::BIGINT AS bytes FROM cells WHERE {KEPT} GROUP BY ALL"))
register("cost_sample_rate", lambda s, d: cost.sample_rate(phys_cells(s, d), kept(), P, 10), query([PHYS_ACC, CELL_B, "l AS (SELECT DISTINCT file, block, " + KEPT + " AS k FROM cells)"], "SELECT count(*) AS n_locations, count(*) FILTER (k) AS n_kept, 0.1::DOUBLE AS rate, round(count(*) FILTER (k)::DOUBLE / count(*), 6) AS observed FROM l"))
register("cost_sample_error", lambda s, d: cost.sample_error(sampling.estimate(phys_cells(s, d).groupBy("file", "block").agg(F.sum("bytes").cast("bigint").alias("bytes")), ["file"], "bytes", kept())),
         query([PHYS_ACC, CELL_B, "k AS (SELECT file, sum(part)::BIGINT AS fu, (coalesce(sum(part) FILTER (" + KEPT + "), 0) * 10)::BIGINT AS est FROM cells GROUP BY file)"], "SELECT count(*) AS n, round(avg(abs(est - fu)::DOUBLE / fu), 6) AS mean_error, round(abs(sum(est) - sum(fu))::DOUBLE / sum(fu), 6) AS total_error FROM k"))
_AGREE = "n AS (SELECT file, block, count(DISTINCT task) AS n FROM cells GROUP BY ALL), k AS (SELECT file, block, count(DISTINCT task) AS k FROM cells WHERE {c} GROUP BY ALL)"
_AGREE_OUT = "SELECT count(*) AS n_locations, count(*) FILTER (n = k) AS n_agreed, round(count(*) FILTER (n = k)::DOUBLE / nullif(count(*), 0), 6) AS agreement FROM n JOIN k USING (file, block) WHERE n > 1"
register("cost_consistency_spatial", lambda s, d: cost.sample_consistency(phys_cells(s, d), phys_cells(s, d).filter(kept())), query([PHYS_ACC, CELL_B, _AGREE.format(c=KEPT)], _AGREE_OUT))
register("cost_consistency_per_task", lambda s, d: cost.sample_consistency(phys_cells(s, d), baselines.per_task_sample(phys_cells(s, d))), query([PHYS_ACC, CELL_B, _AGREE.format(c="('0x' || substr(md5(task || ':' || file || ':' || block), 1, 8))::BIGINT % 100 < 10")], _AGREE_OUT))
register("cost_consistency_ops", lambda s, d: cost.sample_consistency(phys_cells(s, d), histogram.cells(baselines.op_sample(phys(s, d)), B)), query([PHYS_ACC, CELL_B, _AGREE.format(c="('0x' || substr(md5(task || ':' || seq), 1, 8))::BIGINT % 100 < 10")], _AGREE_OUT))
register("cost_histogram", lambda s, d: cost.histogram_cells(phys_cells(s, d)), query([PHYS_ACC, CELL_B, HIST], "SELECT count(*) AS n_cells, (count(*) * 10)::BIGINT AS n_numbers, count(DISTINCT (task, file, op)) AS n_pairs FROM hist"))
register("cost_pairs", lambda s, d: cost.pairs(phys(s, d)), query([PHYS_ACC], "SELECT count(DISTINCT (task, file)) AS n_pairs FROM acc"))
register("cost_space", lambda s, d: cost.space_report(phys(s, d), phys_cells(s, d), baselines.naive_histogram(phys(s, d))),
         query([PHYS_ACC, "h AS (SELECT DISTINCT task, file, unnest(range(off // 65536, (off + len - 1) // 65536 + 1)) AS b FROM acc), n AS (SELECT DISTINCT task, file, unnest(range(off // 4096, (off + len - 1) // 4096 + 1)) AS b FROM acc)"],
               "SELECT (SELECT count(*) FROM acc) AS n_ops, (SELECT count(DISTINCT (task, file)) FROM acc) AS n_pairs, (SELECT count(*) FROM h) AS n_cells, (SELECT count(*) FROM n) AS n_naive, round((SELECT count(*) FROM h)::DOUBLE / (SELECT count(*) FROM acc), 6) AS cells_per_op, round((SELECT count(*) FROM h)::DOUBLE / (SELECT count(*) FROM n), 6) AS cells_per_naive"))
register("cost_io_rate", lambda s, d: cost.io_rate(phys(s, d)), query([PHYS_ACC], "SELECT sum(len)::BIGINT AS bytes, round((epoch_us(max(ts)) - epoch_us(min(ts))) / 1e6::DOUBLE, 6) AS seconds, round(sum(len)::DOUBLE / ((epoch_us(max(ts)) - epoch_us(min(ts))) / 1e6::DOUBLE), 6) AS rate FROM acc"))
register("base_trace_size", lambda s, d: baselines.trace_size(phys(s, d)), query([PHYS_ACC], "SELECT count(*) AS n_ops, sum(len)::BIGINT AS bytes FROM acc"))
register("base_naive_histogram", lambda s, d: baselines.naive_histogram(trace(s, d), 512).groupBy("file").agg(F.count(F.lit(1)).alias("n_cells")), query([TRACE, CELLS.format(b=512)], "SELECT file, count(DISTINCT (task, op, block)) AS n_cells FROM cells GROUP BY file"))
register("base_op_sample", lambda s, d: baselines.op_sample(phys(s, d)).groupBy("file").agg(F.count(F.lit(1)).alias("n_ops")), query([PHYS_ACC], "SELECT file, count(*) AS n_ops FROM acc WHERE ('0x' || substr(md5(task || ':' || seq), 1, 8))::BIGINT % 100 < 10 GROUP BY file"))

_UNION = "u AS (SELECT {k}, off, len, greatest(0, off + len - greatest(off, coalesce(max(off + len) OVER (PARTITION BY {k} ORDER BY off, len, seq, task ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), off))) AS new FROM acc)"
register("props_task_lifetime", lambda s, d: props.task_lifetime(phys(s, d)).drop("run_id"), query([PHYS_ACC], "SELECT task, (epoch_us(max(ts)) - epoch_us(min(ts)))::BIGINT AS lifetime_us, count(*) AS n_ops, sum(len)::BIGINT AS volume FROM acc GROUP BY task"))
register("props_block_frequency", lambda s, d: props.block_frequency(phys_cells(s, d)).select("file", "block", "n_ops", "n_tasks"), query([PHYS_ACC, CELL_B], "SELECT file, block, count(*) AS n_ops, count(DISTINCT task) AS n_tasks FROM cells GROUP BY ALL"))
register("props_footprint_blocks", lambda s, d: props.footprint_blocks(phys_cells(s, d), B, SIZE).drop("run_id", "op"), query([PHYS_ACC, CELL_B], f"SELECT task, file, (count(DISTINCT block) * {B})::BIGINT AS footprint FROM cells GROUP BY ALL"))
register("props_footprint_exact", lambda s, d: props.footprint_exact(phys(s, d), ("file",)), query([PHYS_ACC, _UNION.format(k="file")], "SELECT file, sum(new)::BIGINT AS footprint, sum(len)::BIGINT AS volume FROM u GROUP BY file"))
register("props_footprint_pairs", lambda s, d: props.footprint_exact(trace(s, d), ("task", "file", "op")), query([TRACE, _UNION.format(k="task, file, op").replace("seq, task ROWS", "seq ROWS")], "SELECT task, file, op, sum(new)::BIGINT AS footprint, sum(len)::BIGINT AS volume FROM u GROUP BY ALL"))
register("props_footprint_sketch", lambda s, d: props.footprint_hll(phys_cells(s, d), B).select("file", "footprint"), query([PHYS_ACC, CELL_B], f"SELECT file, (count(DISTINCT block) * {B})::BIGINT AS footprint FROM cells GROUP BY file"))
register("props_access_patterns", lambda s, d: props.access_patterns(phys(s, d), SIZE, B),
         query([PHYS_ACC, "g AS (SELECT *, abs(off - lag(off + len) OVER (PARTITION BY task, file ORDER BY ts, seq)) AS g FROM acc)", _UNION.format(k="file"), "fp AS (SELECT file, sum(new)::BIGINT AS footprint FROM u GROUP BY file)",
                f"x AS (SELECT file, sum(len)::BIGINT AS volume, count(DISTINCT task) AS consumers, sum(g)::BIGINT AS gs, count(g) AS n, count(*) FILTER (g = 0) AS z, count(*) FILTER (g < {B}) AS sm FROM g GROUP BY file)"],
               f"SELECT file, volume, footprint, consumers, round(gs::DOUBLE / nullif(n, 0), 6) AS mean_distance, round(z::DOUBLE / nullif(n, 0), 6) AS zero_share, round(sm::DOUBLE / nullif(n, 0), 6) AS small_share, round(volume::DOUBLE / nullif(footprint, 0), 6) AS reuse, round(footprint::DOUBLE / {SIZE}, 6) AS subset, round(1 - footprint::DOUBLE / {SIZE}, 6) AS non_use FROM x JOIN fp USING (file)"))


def _sessions(s, d):
    return trace(s, d).groupBy("task", "session", "file").agg(F.min("seq").alias("start"), (F.max("seq") + 1).alias("end"))


_SESS = "se AS (SELECT task, session, file, min(seq) AS st, max(seq) + 1 AS en FROM acc GROUP BY ALL)"
register("props_concurrency_peak", lambda s, d: props.concurrency(_sessions(s, d)), query([TRACE, _SESS, "ev AS (SELECT file, st AS t, 1 AS x FROM se UNION ALL SELECT file, en, -1 FROM se), r AS (SELECT file, sum(x) OVER (PARTITION BY file ORDER BY t, x ROWS UNBOUNDED PRECEDING) AS n FROM ev)"], "SELECT file, max(n)::BIGINT AS users FROM r GROUP BY file"))
register("props_concurrency_distinct", lambda s, d: props.concurrency(_sessions(s, d), "distinct"), query([TRACE], "SELECT file, count(DISTINCT task) AS users FROM acc GROUP BY file"))
register("props_block_edges", lambda s, d: props.block_edges(phys_cells(s, d), "p1"), query([PHYS_ACC, CELL_B], "SELECT task, op, block, count(*) AS n_ops, sum(part)::BIGINT AS bytes FROM cells WHERE file = 'p1' GROUP BY ALL"))

register("pattern_intra_reuse", lambda s, d: patterns.intra_task_reuse(phys_cells(s, d)), query([PHYS_ACC, CELL_B, HIST], "SELECT task, file, count(*) AS n_hot, max(n_ops) AS max_ops, sum(bytes)::BIGINT AS severity FROM hist WHERE n_ops >= 2 GROUP BY ALL"))
register("pattern_hot_blocks", lambda s, d: patterns.hot_blocks(phys_cells(s, d)).select("file", "block", "n_ops"),
         query([PHYS_ACC, CELL_B, "p AS (SELECT file, block, count(*) AS n_ops FROM cells GROUP BY ALL), q AS (SELECT *, row_number() OVER (ORDER BY n_ops DESC) AS r FROM p)"], "SELECT file, block, n_ops FROM p WHERE n_ops >= (SELECT min(n_ops) FROM q WHERE r <= ceil((SELECT count(*) FROM p) * 0.1::DOUBLE))"))
register("pattern_locality", lambda s, d: patterns.locality(trace(s, d), 4096),
         query([TRACE, "g AS (SELECT *, off - lag(off + len) OVER w AS s, off // 4096 - lag(off // 4096) OVER w AS b FROM acc WINDOW w AS (PARTITION BY task, file, op ORDER BY ts, seq)), r AS (SELECT task, file, op, count(*) AS n, round(count(*) FILTER (abs(s) < 4096)::DOUBLE / count(*), 6) AS spatial, round(count(*) FILTER (b = 0)::DOUBLE / count(*), 6) AS temporal FROM g WHERE s IS NOT NULL GROUP BY ALL)"],
               "SELECT *, spatial >= 0.5 AS is_spatial, temporal >= 0.5 AS is_temporal FROM r"))
register("pattern_data_parallel", lambda s, d: patterns.data_parallel(phys_cells(s, d), 7), query([PHYS_ACC, CELL_B, "b AS (SELECT file, block, count(DISTINCT task) AS n FROM cells GROUP BY ALL)"], "SELECT file, max(n) AS most, count(*) AS n_blocks, round(count(*) / 7::DOUBLE, 6) AS coverage, max(n) <= 1 AS disjoint FROM b GROUP BY file"))

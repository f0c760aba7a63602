"""Flow graphs of the workloads: structure, entities, critical paths, caterpillars, patterns, opportunities, drawings."""

from __future__ import annotations

from pyspark.sql import functions as F

from flowlens import baselines, caterpillar, cost, critical, entities, graph, opportunity, patterns, props, sankey, template, workflows
from flowlens.coordination import kind_of
from flowlens.plans import written
from flowlens.queries import register
from flowlens.queries.sql import CATERPILLAR, CELLS, EDGES, FEATURES, GENOME_KEYS, LONGEST, NEAR_SPINES, PHYS_ACC, SINGLE, SPINE, SPINES, WEIGHTS, features, measured, query, seismic

W = workflows.WORKFLOWS


def edges(s, d, n):
    """A workload's edges as a table, for queries that read them more than once."""
    return written(W[n](s, d))


def timed(s, d, n):
    """A workload's edges with the properties of a measured run, as a table."""
    return written(workflows.measured(W[n](s, d), workflows.FOOTPRINTS.get(n, "volume")))


def drawn(s, d, n, mode="extended"):
    """The caterpillar of a workload's critical path by volume, and its edges."""
    e = edges(s, d, n)
    return e, caterpillar.build(e, critical.path(critical.weighted(e)), mode)


# workloads
for _n, _sql in EDGES.items():
    register(f"work_{_n}", lambda s, d, n=_n: W[n](s, d), query([_sql], "SELECT src, dst, role, volume FROM e"))
register("work_genome_tasks_sized", lambda s, d: graph.vertices(workflows.genome(s, d, 10, 30)).filter("kind = 'task'").groupBy(kind_of(F.col("id")).alias("task_kind")).agg(F.count(F.lit(1)).alias("n_tasks")),
         "WITH k AS (SELECT DISTINCT s_nationkey AS n, l_partkey % 30 AS k FROM lineitem JOIN supplier ON l_suppkey = s_suppkey WHERE s_nationkey < 10), n AS (SELECT count(DISTINCT n) AS n FROM k), g AS (SELECT count(DISTINCT c_custkey % 7) AS g FROM customer) SELECT 'indiv' AS task_kind, (SELECT count(*) FROM k) AS n_tasks UNION ALL SELECT x, n FROM n, (VALUES ('merge'), ('sift')) v(x) UNION ALL SELECT x, n * g FROM n, g, (VALUES ('freq'), ('mutat')) v(x)")
_RUNS = " UNION ALL ".join(f"SELECT src, dst, role, volume, '{y}' AS run_id FROM ({query([seismic(f'year(l_shipdate) = {y}')], 'SELECT * FROM e')}) y{y}" for y in workflows.YEARS)
register("work_runs", workflows.runs, _RUNS)

for _n in ("mdlearn", "seismic", "genome"):
    register(f"work_measured_{_n}", lambda s, d, n=_n: timed(s, d, n), query([EDGES[_n], measured(_n)], "SELECT * FROM m"))

# graph
_V = "v AS (SELECT id, kind, in_deg, out_deg, in_vol, out_vol FROM f)"
for _n in ("genome", "mosaic"):
    register(f"graph_vertices_{_n}", lambda s, d, n=_n: graph.vertices(W[n](s, d)), query([EDGES[_n], FEATURES, _V], "SELECT * FROM v"))
register("graph_bipartite_mosaic", lambda s, d: graph.check_bipartite(W["mosaic"](s, d)).agg(F.count(F.lit(1)).alias("n_violations")), query([EDGES["mosaic"]], "SELECT count(*) FILTER (substr(src, 1, 2) = substr(dst, 1, 2)) AS n_violations FROM e"))
register("graph_dangling_genome", lambda s, d: graph.dangling(graph.build(W["genome"](s, d))).agg(F.count(F.lit(1)).alias("n_dangling")), "SELECT 0::BIGINT AS n_dangling")
register("graph_static_seismic", lambda s, d: graph.from_static(W["seismic"](s, d)).vertices.select("id", "kind", "in_deg", "out_deg"), query([EDGES["seismic"], FEATURES], "SELECT id, kind, in_deg, out_deg FROM f"))
register("graph_task_dag_mdlearn", lambda s, d: graph.task_dag(W["mdlearn"](s, d)), query([EDGES["mdlearn"]], "SELECT p.src AS t, c.dst AS u, count(*) AS n_data FROM e p JOIN e c ON p.dst = c.src WHERE p.role = 'producer' GROUP BY ALL"))
register("graph_task_dag_genome", lambda s, d: graph.task_dag(W["genome"](s, d)), query([EDGES["genome"]], "SELECT p.src AS t, c.dst AS u, count(*) AS n_data FROM e p JOIN e c ON p.dst = c.src WHERE p.role = 'producer' GROUP BY ALL"))
register("graph_uniform_genome", lambda s, d: graph.vertices(graph.uniform(W["genome"](s, d))), query([EDGES["genome"], FEATURES], "SELECT id, kind, in_deg, out_deg, in_deg::BIGINT AS in_vol, out_deg::BIGINT AS out_vol FROM f"))
for _n in ("genome", "chain"):
    register(f"graph_levels_{_n}", lambda s, d, n=_n: critical.distances(critical.weighted(W[n](s, d))).select("vertex", "level"), query([EDGES[_n], WEIGHTS["volume"], LONGEST], "SELECT vertex, level FROM lo"))
register("graph_same_structure_years", lambda s, d: graph.same_structure(workflows.seismic(s, d, 1995), workflows.seismic(s, d, 1996)),
         query(["a AS (" + query([seismic("year(l_shipdate) = 1995")], "SELECT src, dst FROM e") + ")", "b AS (" + query([seismic("year(l_shipdate) = 1996")], "SELECT src, dst FROM e") + ")"], "SELECT *, 'a' AS side FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b) x UNION ALL SELECT *, 'b' FROM (SELECT * FROM b EXCEPT ALL SELECT * FROM a) y"))
register("graph_components_chain", lambda s, d: critical.components(W["chain"](s, d)).groupBy("comp").agg(F.count(F.lit(1)).alias("n_vertices")), query([EDGES["chain"], "x AS (SELECT DISTINCT id, regexp_extract(id, '/([0-9]+)/', 1) AS c FROM (SELECT src AS id FROM e UNION ALL SELECT dst FROM e) y)"], "SELECT min(id) AS comp, count(*) AS n_vertices FROM x GROUP BY c"))

# templates and averages
_KEY = "regexp_replace(regexp_replace({c}, '/.*$', ''), '[0-9]+$', '')"
for _n in ("genome", "mosaic"):
    register(f"template_{_n}", lambda s, d, n=_n: template.collapse(W[n](s, d)), query([EDGES[_n]], f"SELECT {_KEY.format(c='src')} AS src, {_KEY.format(c='dst')} AS dst, role, count(*) AS n_edges, sum(volume)::BIGINT AS volume FROM e GROUP BY ALL"))
register("template_avg_genome", lambda s, d: template.collapse(W["genome"](s, d), agg="avg"), query([EDGES["genome"]], f"SELECT {_KEY.format(c='src')} AS src, {_KEY.format(c='dst')} AS dst, role, count(*) AS n_edges, round(avg(volume), 6) AS volume FROM e GROUP BY ALL"))
register("template_hist_genome", lambda s, d: template.collapse(W["genome"](s, d), agg="hist").select("src", "dst", "role", F.inline("hist")), query([EDGES["genome"]], f"SELECT {_KEY.format(c='src')} AS src, {_KEY.format(c='dst')} AS dst, role, (CASE WHEN volume <= 0 THEN -1 ELSE floor(log2(volume)) END)::INT AS bin, count(*) AS n FROM e GROUP BY ALL"))
register("template_average_runs", lambda s, d: template.average(workflows.runs(s, d)), f"SELECT src, dst, role, count(DISTINCT run_id) AS n_runs, round(avg(volume), 6) AS mean_volume, min(volume) AS min_volume, max(volume) AS max_volume, round(count(DISTINCT run_id) / (SELECT count(DISTINCT run_id) FROM ({_RUNS}) z)::DOUBLE, 6) AS presence FROM ({_RUNS}) r GROUP BY src, dst, role")

# properties of graphs
register("props_volume_share", lambda s, d: props.volume_share(W["mdlearn"](s, d), kind_of), query([EDGES["mdlearn"], "k AS (SELECT regexp_extract(CASE WHEN role = 'consumer' THEN dst ELSE src END, '^T:([a-z]+)', 1) AS kind, volume FROM e)"], "SELECT kind, sum(volume)::BIGINT AS volume, round(sum(volume)::DOUBLE / (SELECT sum(volume) FROM k), 6) AS share FROM k GROUP BY kind"))
register("props_used_fraction", lambda s, d: props.used_fraction(W["nonuse"](s, d), W["nonuse"](s, d).filter("role = 'consumer'").select(F.col("src").alias("id"), F.col("volume").alias("footprint"))),
         query([EDGES["nonuse"]], "SELECT p.dst AS id, p.volume AS produced, coalesce(c.volume, 0) AS used, round(coalesce(c.volume, 0)::DOUBLE / nullif(p.volume, 0), 6) AS fraction FROM e p LEFT JOIN e c ON c.src = p.dst WHERE p.role = 'producer'"))

# entities and ranking
for _v in ("task", "data", "flow"):
    register(f"entity_perspective_{_v}", lambda s, d, v=_v: entities.perspective(W["mdlearn"](s, d), v), query([EDGES["mdlearn"], FEATURES], "SELECT src AS a, dst AS b, role, volume FROM e" if _v == "flow" else f"SELECT id, kind, in_deg, out_deg, in_vol, out_vol FROM f WHERE kind = '{_v}'"))
register("entity_where_genome", lambda s, d: entities.project(W["genome"](s, d), "data", "out_deg >= 3 and in_deg = 1"), query([EDGES["genome"], FEATURES], "SELECT id, kind, in_deg, out_deg, in_vol, out_vol FROM f WHERE kind = 'data' AND out_deg >= 3 AND in_deg = 1"))
register("entity_relations_mdlearn", lambda s, d: entities.incident(W["mdlearn"](s, d), "task"),
         query([EDGES["mdlearn"], FEATURES, "x AS (SELECT dst AS id, src AS other, 'in' AS side, volume FROM e UNION ALL SELECT src, dst, 'out', volume FROM e)"], "SELECT id, in_deg, out_deg, other, side, volume FROM f JOIN x USING (id) WHERE kind = 'task'"))
_COMP = "c AS (SELECT p.src AS a, p.dst AS mid, n.dst AS b, p.volume AS v_in, n.volume AS v_out, {m} AS metric FROM e p JOIN e n ON p.dst = n.src WHERE p.role = '{r}')"
for _k, _r in (("producer-consumer", "producer"), ("consumer-producer", "consumer")):
    for _m, _x in (("sum", "p.volume + n.volume"), ("min", "least(p.volume, n.volume)"), ("max", "greatest(p.volume, n.volume)")):
        register(f"entity_{_k.replace('-', '_')}_{_m}", lambda s, d, k=_k, m=_m: entities.composites(W["genome"](s, d), k, m), query([EDGES["genome"], _COMP.format(m=_x, r=_r)], "SELECT * FROM c"))
for _n in ("genome", "mdlearn"):
    register(f"rank_composites_{_n}", lambda s, d, n=_n: entities.rank(entities.composites(W[n](s, d), "producer-consumer"), "metric", ["a", "mid", "b"]), query([EDGES[_n], _COMP.format(m="p.volume + n.volume", r="producer")], "SELECT *, row_number() OVER (ORDER BY metric DESC, a, mid, b)::INT AS rank FROM c"))
register("rank_topk_composites", lambda s, d: entities.topk_composites(W["mosaic"](s, d), 25), query([EDGES["mosaic"], _COMP.format(m="p.volume + n.volume", r="producer")], "SELECT *, row_number() OVER (ORDER BY metric DESC, a, mid, b)::INT AS rank FROM c ORDER BY rank LIMIT 25"))
register("rank_tasks_dense", lambda s, d: entities.rank(entities.perspective(W["seismic"](s, d), "task"), "in_vol", ["id"], 20, dense=True).select("id", "in_vol", "rank"), query([EDGES["seismic"], FEATURES, "t AS (SELECT id, in_vol FROM f WHERE kind = 'task' ORDER BY in_vol DESC, id LIMIT 20)"], "SELECT *, dense_rank() OVER (ORDER BY in_vol DESC)::INT AS rank FROM t"))

# critical paths
for _n in ("genome", "mdlearn", "mosaic", "seismic", "chain"):
    register(f"critical_volume_{_n}", lambda s, d, n=_n: critical.path(critical.weighted(W[n](s, d))), query([EDGES[_n], WEIGHTS["volume"], LONGEST, SPINE], "SELECT * FROM spine"))
for _w, _n in (("branch_join", "genome"), ("fan_in", "seismic")):
    register(f"critical_{_w}_{_n}", lambda s, d, w=_w, n=_n: critical.path(critical.weighted(W[n](s, d), w)), query([EDGES[_n], FEATURES, WEIGHTS[_w], LONGEST, SPINE], "SELECT * FROM spine"))
for _n in ("genome", "mosaic"):
    register(f"critical_slack_{_n}", lambda s, d, n=_n: critical.slack(critical.distances(critical.weighted(W[n](s, d)))), query([EDGES[_n], WEIGHTS["volume"], LONGEST], "SELECT lo.vertex, level, dist, pred, backdist, ((SELECT max(dist) FROM lo) - dist - backdist)::BIGINT AS slack FROM lo JOIN bk USING (vertex) LEFT JOIN pr USING (vertex)"))
register("critical_frontier_seismic", lambda s, d: critical.frontier(critical.weighted(W["seismic"](s, d))).select("vertex", "level", "dist", "pred", "backdist"), query([EDGES["seismic"], WEIGHTS["volume"], LONGEST], "SELECT vertex, level, dist, pred, backdist FROM lo JOIN bk USING (vertex) LEFT JOIN pr USING (vertex)"))
register("critical_near_genome", lambda s, d: critical.near(critical.distances(critical.weighted(W["genome"](s, d))), 0.2).select("vertex", "slack"), query([EDGES["genome"], WEIGHTS["volume"], LONGEST, "sl AS (SELECT vertex, ((SELECT max(dist) FROM lo) - dist - backdist)::BIGINT AS slack FROM lo JOIN bk USING (vertex))"], "SELECT * FROM sl WHERE slack <= 0.2 * (SELECT max(dist) FROM lo)"))


def chromosome(v):
    """The chromosome of a vertex of GENOME, from its tasks: kept by edges (src, dst) alone for all but chunks."""
    return F.regexp_extract(v, "^[DT]:(?:chrom|merge|merged|annot|sift|sifted|freq|mutat|freqout|mutatout)/([0-9]+)", 1)


def genome_keys(e):
    """(vertex, key): a chunk's chromosome is that of the file that it reads or of the merge that reads its part."""
    direct = e.select(F.col("src").alias("vertex")).union(e.select(F.col("dst").alias("vertex"))).distinct().select("vertex", chromosome(F.col("vertex")).alias("key")).filter("key <> ''")
    chunk = e.filter("src like 'D:chrom/%'").select(F.col("dst").alias("vertex"), chromosome(F.col("src")).alias("key"))
    part = e.filter("src like 'D:part/%'").select(F.col("src").alias("vertex"), chromosome(F.col("dst")).alias("key"))
    return direct.union(chunk).union(part)


def genome_spines(s, d, weight="branch_join"):
    e = edges(s, d, "genome")
    return e, written(critical.paths_per_key(critical.weighted(e, weight), genome_keys(e)))


_KEYED = [EDGES["genome"], FEATURES, GENOME_KEYS, WEIGHTS["branch_join"], LONGEST, SPINES]
register("critical_per_chromosome", lambda s, d: genome_spines(s, d)[1].groupBy("path_id").agg(F.max("dist").alias("length"), F.count(F.lit(1)).alias("n_vertices")), query(_KEYED, "SELECT path_id, max(dist) AS length, count(*) AS n_vertices FROM spine GROUP BY path_id"))


def one_path(weight):
    """A nested query for one property's path on ``m``, with ``e`` and its features."""
    return "(" + query(["e AS (SELECT src, dst, role, volume FROM m)", FEATURES, WEIGHTS[weight], LONGEST, SPINE], f"SELECT '{weight}' AS path_id, pos, vertex, dist FROM spine") + ")"


#: The properties of a sweep: storage capacity, transfer volume and speed, and branches and joins.
SWEEP = ("footprint", "volume", "rate", "branch_join")
_SWEPT = "sw AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT * FROM {one_path(w)} x{k}" for k, w in enumerate(SWEEP)) + ")"
register("critical_sweep_seismic", lambda s, d: critical.sweep(timed(s, d, "seismic"), {w: w for w in SWEEP}), query([EDGES["seismic"], measured("seismic"), _SWEPT], "SELECT * FROM sw"))
register("critical_overlap_seismic", lambda s, d: critical.overlap(critical.sweep(timed(s, d, "seismic"), {w: w for w in SWEEP})),
         query([EDGES["seismic"], measured("seismic"), _SWEPT, "c AS (SELECT path_id, count(*) AS n FROM sw GROUP BY 1), b AS (SELECT x.path_id AS a, y.path_id AS b, count(*) AS n_shared FROM sw x JOIN sw y ON x.vertex = y.vertex AND x.path_id < y.path_id GROUP BY ALL)"], "SELECT a, b, n_shared, round(n_shared::DOUBLE / (p.n + q.n - n_shared), 6) AS jaccard FROM b JOIN c p ON p.path_id = a JOIN c q ON q.path_id = b"))
#: Three paths without common vertices: each from the edges that the ones before have left.
_PEELED = []
for _k in range(3):
    _gone = " UNION ALL ".join(f"SELECT vertex FROM s{j}" for j in range(_k)) or "SELECT NULL AS vertex WHERE false"
    _inner = query([f"we AS (SELECT src, dst, volume AS w FROM e WHERE src NOT IN (SELECT vertex FROM ({_gone}) a) AND dst NOT IN (SELECT vertex FROM ({_gone}) b))", LONGEST, SPINE], f"SELECT '{_k}' AS path_id, pos, vertex, dist FROM spine WHERE vertex IS NOT NULL")
    _PEELED.append(f"s{_k} AS MATERIALIZED ({_inner})")
register("critical_disjoint_seismic", lambda s, d: critical.disjoint_paths(critical.weighted(W["seismic"](s, d)), 3), query([EDGES["seismic"], *_PEELED], "SELECT * FROM s0 UNION ALL SELECT * FROM s1 UNION ALL SELECT * FROM s2"))
register("critical_by_component_chain", lambda s, d: critical.by_component(critical.weighted(W["chain"](s, d)), critical.components(W["chain"](s, d))).select("vertex", "dist", "backdist"), query([EDGES["chain"], WEIGHTS["volume"], LONGEST], "SELECT vertex, dist, backdist FROM lo JOIN bk USING (vertex)"))


def lives(e):
    """The lives of tasks as weights of vertices."""
    return patterns.tasks_of(e).select("id", F.col("lifetime_us").alias("w"))


for _w, _names in (("footprint", ("mdlearn", "genome")), ("rate", ("mdlearn", "mosaic", "seismic")), ("latency_us", ("mosaic",))):
    for _n in _names:
        register(f"critical_{_w.split('_')[0]}_{_n}", lambda s, d, n=_n, w=_w: critical.path(critical.weighted(timed(s, d, n), w)), query([EDGES[_n], measured(_n), WEIGHTS[_w], LONGEST, SPINE], "SELECT * FROM spine"))
for _n in ("mosaic", "genome"):  # the ordinary critical path: by the tasks' lives
    register(f"critical_time_{_n}", lambda s, d, n=_n: (lambda e: critical.path(critical.weighted(e, None, on_vertices=lives(e))))(timed(s, d, n)), query([EDGES[_n], measured(_n), WEIGHTS["life"], LONGEST, SPINE], "SELECT * FROM spine"))
register("critical_near_spines_genome", lambda s, d: critical.near_spines(critical.distances(critical.weighted(W["genome"](s, d))), 0.2), query([EDGES["genome"], WEIGHTS["volume"], LONGEST, NEAR_SPINES], "SELECT * FROM spine"))

# caterpillars
for _n in ("genome", "mosaic", "seismic"):
    for _m in ("plain", "extended"):
        register(f"cat_{_m}_{_n}", lambda s, d, n=_n, m=_m: drawn(s, d, n, m)[1], query([EDGES[_n], WEIGHTS["volume"], LONGEST, SPINE, CATERPILLAR], f"SELECT * FROM {_m}"))
register("cat_counts_genome", lambda s, d: (lambda x: caterpillar.counts(x[1], graph.vertices(x[0])))(drawn(s, d, "genome")),
         query([EDGES["genome"], FEATURES, WEIGHTS["volume"], LONGEST, SPINE, CATERPILLAR], "SELECT cat_id, count(*) FILTER (role = 'spine') AS n_spine, count(*) FILTER (role = 'leg') AS n_legs, count(*) FILTER (role = 'leg2') AS n_leg2, count(*) FILTER (role = 'spine' AND kind = 'data' AND out_deg >= 3) AS n_branches, count(*) FILTER (role = 'spine' AND kind = 'task' AND in_deg >= 2) AS n_joins FROM extended JOIN f ON id = vertex GROUP BY cat_id"))
register("cat_fragments_genome", lambda s, d: caterpillar.fragments(drawn(s, d, "genome")[1], 2), query([EDGES["genome"], WEIGHTS["volume"], LONGEST, SPINE, CATERPILLAR], "SELECT cat_id, (pos // 2)::INT AS fragment, count(*) AS n_members, count(*) FILTER (role = 'spine') AS n_spine, sum(volume)::BIGINT AS volume FROM extended GROUP BY ALL"))


def genome_cats(s, d):
    e, spines = genome_spines(s, d)
    return e, written(caterpillar.build(e, spines))


_COUNTS = "SELECT cat_id, count(*) FILTER (role = 'spine') AS n_spine, count(*) FILTER (role = 'leg') AS n_legs, count(*) FILTER (role = 'leg2') AS n_leg2, count(*) FILTER (role = 'spine' AND kind = 'data' AND out_deg >= 3) AS n_branches, count(*) FILTER (role = 'spine' AND kind = 'task' AND in_deg >= 2) AS n_joins FROM extended JOIN f ON id = vertex GROUP BY cat_id"
register("cat_per_chromosome", lambda s, d: (lambda x: caterpillar.counts(x[1], graph.vertices(x[0])))(genome_cats(s, d)), query([*_KEYED, CATERPILLAR], _COUNTS))
register("cat_separability_genome", lambda s, d: (lambda x: caterpillar.separability(x[1], x[0]))(genome_cats(s, d)),
         query([*_KEYED, CATERPILLAR, "ow AS (SELECT vertex, count(DISTINCT cat_id) AS n, min(cat_id) AS c FROM extended GROUP BY vertex)"], "SELECT (SELECT count(*) FROM ow) AS n_vertices, (SELECT count(*) FROM ow WHERE n > 1) AS n_shared, count(*) FILTER (a.c <> b.c) AS n_cross, count(*) AS n_edges FROM e JOIN ow a ON a.vertex = src JOIN ow b ON b.vertex = dst"))


def near_cats(s, d, n):
    """The caterpillars of all near-critical paths by volume."""
    e = edges(s, d, n)
    return caterpillar.build(e, written(critical.near_spines(critical.distances(critical.weighted(e)), 0.2)))


for _n in ("genome", "mdlearn", "mosaic"):
    register(f"cat_near_{_n}", lambda s, d, n=_n: near_cats(s, d, n), query([EDGES[_n], WEIGHTS["volume"], LONGEST, NEAR_SPINES, CATERPILLAR], "SELECT * FROM extended"))

# patterns
for _k in ("data", "task"):
    register(f"pattern_{_k}_relations", lambda s, d, k=_k: patterns.relation_classes(W["genome"](s, d), k), query([EDGES["genome"], FEATURES], f"SELECT id, in_deg, out_deg, relation FROM f WHERE kind = '{_k}'"))
for _n in EDGES:
    if _n != "physmc":
        register(f"pattern_single_{_n}", lambda s, d, n=_n: patterns.single(patterns.features(W[n](s, d))), query([EDGES[_n], FEATURES, SINGLE], "SELECT * FROM single"))
register("pattern_large_flows", lambda s, d: patterns.large_flows(W["seismic"](s, d), 50_000), query([EDGES["seismic"]], "SELECT 'large flow' AS pattern, 'edge' AS entity_type, src || ' -> ' || dst AS entity, volume - 50000 AS severity FROM e WHERE volume > 50000"))
_MISMATCH = "SELECT 'mismatched rate' AS pattern, 'producer-consumer' AS entity_type, p.src || ' -> ' || p.dst || ' -> ' || n.dst AS entity, abs(p.rate - n.rate)::BIGINT AS severity FROM m p JOIN m n ON p.dst = n.src WHERE p.role = 'producer' AND greatest(p.rate, n.rate) >= 2 * least(p.rate, n.rate) AND least(p.rate, n.rate) > 0"
_STALLING = "SELECT 'critical flow' AS pattern, 'edge' AS entity_type, src || ' -> ' || dst AS entity, latency_us AS severity FROM m WHERE latency_us >= open_us * 0.25"
_LIVES = "tk AS (SELECT CASE WHEN role = 'consumer' THEN dst ELSE src END AS id, sum(volume)::BIGINT AS volume, max(life_us) AS lifetime_us FROM m GROUP BY 1), tw AS (SELECT sum(volume)::DOUBLE AS v, sum(lifetime_us)::DOUBLE AS t, count(*) AS n FROM tk WHERE lifetime_us > 0)"
_BOUND = "SELECT id, volume, lifetime_us FROM tk, tw WHERE lifetime_us > 0 AND volume::DOUBLE / lifetime_us <= 0.5::DOUBLE * (tw.v / tw.t) AND lifetime_us >= 1.5::DOUBLE * (tw.t / tw.n)"
_PARTIAL = "SELECT 'non-critical flow' AS pattern, 'edge' AS entity_type, src || ' -> ' || dst AS entity, volume AS severity FROM e JOIN lo ON lo.vertex = src JOIN bk ON bk.vertex = dst WHERE role = 'consumer' AND dst IN (SELECT dst FROM e WHERE role = 'consumer' GROUP BY dst HAVING count(*) >= 2) AND (SELECT max(dist) FROM lo) - dist - volume - backdist > (SELECT max(dist) FROM lo) * 0.2::DOUBLE"
for _n in ("genome", "mdlearn", "mosaic"):
    register(f"pattern_rate_mismatch_{_n}", lambda s, d, n=_n: patterns.rate_mismatch(timed(s, d, n)), query([EDGES[_n], measured(_n)], _MISMATCH))
register("pattern_stalling_mosaic", lambda s, d: patterns.stalling(timed(s, d, "mosaic")), query([EDGES["mosaic"], measured("mosaic")], _STALLING))
register("pattern_partial_inputs_genome", lambda s, d: patterns.partial_inputs(edges(s, d, "genome")), query([EDGES["genome"], WEIGHTS["volume"], LONGEST], _PARTIAL))
for _n in ("mdlearn", "seismic", "split"):
    register(f"pattern_footprints_{_n}", lambda s, d, n=_n: patterns.single(patterns.features(timed(s, d, n))), query([EDGES[_n], measured(_n), "f AS (" + query(["e AS (SELECT * FROM m)", features("footprint")], "SELECT * FROM f") + ")", SINGLE], "SELECT * FROM single"))
for _r, _x in ((1, "kind = 'data' AND in_deg >= 1 AND out_deg >= 1"), (3, "kind = 'data' AND out_deg >= 2")):
    register(f"pattern_inter_task_{_r}", lambda s, d, r=_r: patterns.inter_task(W["physmc"](s, d) if r == 3 else W["genome"](s, d), r), query([EDGES["physmc" if _r == 3 else "genome"], FEATURES], f"SELECT id, {'in_deg + out_deg' if _r == 1 else 'out_deg'} AS n_tasks FROM f WHERE {_x}"))
register("pattern_inter_task_2", lambda s, d: patterns.inter_task(W["genome"](s, d), 2, kind_of), query([EDGES["genome"]], "SELECT src AS id, regexp_extract(dst, '^T:([a-z]+)', 1) AS task_kind, count(DISTINCT dst) AS n_tasks FROM e WHERE role = 'consumer' GROUP BY ALL HAVING count(DISTINCT dst) >= 2"))
register("pattern_non_use", lambda s, d: patterns.non_use(W["nonuse"](s, d)), query([EDGES["nonuse"]], "SELECT dst AS id, sum(volume)::BIGINT AS unused FROM e WHERE role = 'producer' AND dst NOT IN (SELECT src FROM e WHERE role = 'consumer') GROUP BY dst"))
register("pattern_critical_flows", lambda s, d: (lambda x: patterns.critical_flows(*x))(drawn(s, d, "genome")), query([EDGES["genome"], WEIGHTS["volume"], LONGEST, SPINE], "SELECT a.path_id AS cat_id, e.src, e.dst, volume FROM e JOIN spine a ON a.vertex = src JOIN spine b ON b.vertex = dst AND b.pos = a.pos + 1"))
register("pattern_noncritical", lambda s, d: patterns.noncritical(critical.slack(critical.distances(critical.weighted(W["genome"](s, d))))), query([EDGES["genome"], WEIGHTS["volume"], LONGEST, "sl AS (SELECT vertex, ((SELECT max(dist) FROM lo) - dist - backdist)::BIGINT AS slack FROM lo JOIN bk USING (vertex))"], "SELECT * FROM sl WHERE slack > 0.2 * (SELECT max(dist) FROM lo)"))
_AGG = "agg AS (SELECT DISTINCT entity AS id FROM single WHERE pattern IN ('aggregator', 'compressor-aggregator')), spl AS (SELECT entity AS id FROM single WHERE pattern = 'splitter'), reg AS (SELECT id FROM f WHERE kind = 'task' AND relation = 'regular')"
_COMPOSED = """SELECT 'aggregator then regular' AS pattern, 'composition' AS entity_type, a || ' -> ' || mid || ' -> ' || b AS entity, (v_in + v_out)::BIGINT AS severity FROM c WHERE a IN (SELECT id FROM agg) AND b IN (SELECT id FROM reg)
UNION ALL SELECT 'splitter then regular', 'composition', a || ' -> ' || mid || ' -> ' || b, (v_in + v_out)::BIGINT FROM c WHERE a IN (SELECT id FROM spl) AND b IN (SELECT id FROM reg)
UNION ALL SELECT 'aggregator then splitters', 'composition', e.src || ' -> ' || e.dst, (e.volume + f.out_vol)::BIGINT FROM e JOIN f ON f.id = e.dst WHERE e.role = 'producer' AND e.src IN (SELECT id FROM agg) AND f.in_deg >= 1 AND f.out_deg >= 2"""
for _n in ("genome", "mdlearn", "mosaic", "split"):
    register(f"pattern_composed_{_n}", lambda s, d, n=_n: (lambda e: patterns.composed(e, written(patterns.features(e))))(edges(s, d, n)), query([EDGES[_n], FEATURES, SINGLE, _AGG, _COMP.format(m="0", r="producer")], _COMPOSED))
register("pattern_multi_stage", lambda s, d: (lambda e: patterns.multi_stage(e, written(patterns.features(e))))(edges(s, d, "seismic")),
         query([EDGES["seismic"], FEATURES, SINGLE, _AGG, _COMP.format(m="0", r="producer"), "we AS (SELECT DISTINCT a AS src, b AS dst, 1 AS w FROM c WHERE a IN (SELECT id FROM agg) AND b IN (SELECT id FROM agg))", LONGEST], "SELECT vertex AS id, (dist + 1)::BIGINT AS depth FROM lo WHERE dist >= 1"))
register("pattern_series", lambda s, d: patterns.series(edges(s, d, "chain")),
         query([EDGES["chain"], FEATURES, "x AS (SELECT id, regexp_extract(id, '/([0-9]+)/', 1) AS c FROM f WHERE relation = 'regular'), y AS (SELECT a.c, sum(volume)::BIGINT AS v FROM e JOIN x a ON a.id = src JOIN x b ON b.id = dst GROUP BY a.c), z AS (SELECT c, min(id) AS first, count(*) AS n FROM x GROUP BY c)"], "SELECT first, n AS n_vertices, v AS severity FROM z JOIN y USING (c) WHERE n >= 3"))
for _n in ("mosaic",):
    register(f"pattern_compute_bound_{_n}", lambda s, d, n=_n: patterns.compute_bound(patterns.tasks_of(timed(s, d, n))), query([EDGES[_n], measured(_n), _LIVES], _BOUND))


# opportunities
def opp_genome(s, d):
    """The opportunities on the extended caterpillars of GENOME, one per chromosome, with measured edges and the reads of its chunk tasks."""
    e = timed(s, d, "genome")
    spines = written(critical.paths_per_key(critical.weighted(e, "branch_join"), genome_keys(e)))
    return opportunity.analyze(e, caterpillar.build(e, spines), acc=workflows.genome_access(s, d), block=workflows.GENOME_BLOCK)


#: Patterns of ``e`` and ``f``; chains of aggregators; runs of regular vertices, which are walked from their heads; and the longest paths by volume, nested.
_CHAINS = ["we AS (SELECT DISTINCT a AS src, b AS dst, 1 AS w FROM c WHERE a IN (SELECT id FROM agg) AND b IN (SELECT id FROM agg))", LONGEST, "rg AS (SELECT id FROM f WHERE relation = 'regular'), inn AS (SELECT src, dst, volume FROM e WHERE src IN (SELECT id FROM rg) AND dst IN (SELECT id FROM rg)), rw(h, v, w) AS (SELECT id, id, 0::BIGINT FROM rg WHERE id NOT IN (SELECT dst FROM inn) UNION ALL SELECT h, dst, volume FROM rw JOIN inn ON src = v)"]
_LATE = query(["e AS (SELECT * FROM ee)", WEIGHTS["volume"], LONGEST], _PARTIAL)
_REST = f"""{_MISMATCH.replace("FROM m p JOIN m n", "FROM e p JOIN e n")}
UNION ALL SELECT 'large flow', 'edge', src || ' -> ' || dst, volume - 100000 FROM e WHERE volume > 100000
UNION ALL SELECT 'multi-stage aggregator', 'task', vertex, in_vol FROM lo JOIN f ON f.id = lo.vertex WHERE dist >= 1
UNION ALL SELECT 'series', 'series', min(v), sum(w)::BIGINT FROM rw GROUP BY h HAVING count(*) >= 3
UNION ALL SELECT 'inter-task instances', 'data', src || ' <- ' || regexp_extract(dst, '^T:([a-z]+)', 1), sum(volume)::BIGINT FROM e WHERE role = 'consumer' GROUP BY src, regexp_extract(dst, '^T:([a-z]+)', 1) HAVING count(DISTINCT dst) >= 2
UNION ALL SELECT * FROM ({_LATE}) late
UNION ALL {_STALLING.replace("FROM m WHERE", "FROM e WHERE")}
UNION ALL SELECT 'compute-bound task', 'task', id, lifetime_us FROM ({_BOUND}) cb WHERE id IN (SELECT id FROM f)"""
#: Patterns of ``acc`` in blocks of ``{b}`` bytes, of the pairs and files in ``{members}``.
_ACCESSES = """
UNION ALL SELECT 'intra-task reuse', 'edge', 'D:' || file || ' -> T:' || task, sum(bytes)::BIGINT FROM hs WHERE n_ops >= 2 AND 'D:' || file IN ({members}) AND 'T:' || task IN ({members}) GROUP BY file, task
UNION ALL SELECT 'intra-task spatial locality', 'edge', 'D:' || file || ' -> T:' || task, n FROM gp WHERE spatial >= 0.5 AND 'D:' || file IN ({members}) AND 'T:' || task IN ({members})
UNION ALL SELECT 'intra-task temporal locality', 'edge', 'D:' || file || ' -> T:' || task, n FROM gp WHERE temporal >= 0.5 AND 'D:' || file IN ({members}) AND 'T:' || task IN ({members})
UNION ALL SELECT 'hot block', 'block', 'D:' || file || '#' || block, n_ops FROM hb WHERE n_ops >= (SELECT min(n_ops) FROM hq WHERE r <= ceil((SELECT count(*) FROM hb) * 0.1::DOUBLE)) AND 'D:' || file IN ({members})
UNION ALL SELECT 'data parallelism', 'data', 'D:' || file, n_blocks FROM dp WHERE most <= 1 AND tasks >= 2 AND n_blocks >= blocks * 0.9 AND 'D:' || file IN ({members})"""
_ACC_CTES = """
hs AS (SELECT task, file, block, count(*) AS n_ops, sum(part)::BIGINT AS bytes FROM cells GROUP BY ALL), hb AS (SELECT file, block, count(*) AS n_ops, count(DISTINCT task) AS t FROM cells GROUP BY ALL), hq AS (SELECT *, row_number() OVER (ORDER BY n_ops DESC) AS r FROM hb),
gd AS (SELECT task, file, off - lag(off + len) OVER w AS g, off // {b} - lag(off // {b}) OVER w AS st FROM acc WINDOW w AS (PARTITION BY task, file ORDER BY ts, seq)),
gp AS (SELECT task, file, count(*) AS n, round(count(*) FILTER (abs(g) < {b})::DOUBLE / count(*), 6) AS spatial, round(count(*) FILTER (st = 0)::DOUBLE / count(*), 6) AS temporal FROM gd WHERE g IS NOT NULL GROUP BY ALL),
dp AS (SELECT file, max(t) AS most, count(*) AS n_blocks, max(block) + 1 AS blocks, (SELECT count(DISTINCT task) FROM acc WHERE acc.file = hb.file) AS tasks FROM hb GROUP BY file)"""
_RANKED = "SELECT pattern, (row_number() OVER (PARTITION BY pattern ORDER BY severity DESC, entity))::INT AS rank, entity_type, entity, severity FROM a"


def found_in(more=""):
    """All patterns of the outer ``ee`` and ``ff``, as a nested query that calls them ``e`` and ``f``."""
    return query(["e AS (SELECT * FROM ee)", "f AS (SELECT * FROM ff)", SINGLE, _AGG, _COMP.format(m="0", r="producer"), *_CHAINS], f"SELECT * FROM single UNION ALL {_COMPOSED} UNION ALL {_REST}{more}")


def feature_rows(edges_="m"):
    return query([f"e AS (SELECT * FROM {edges_})", features("footprint")], "SELECT * FROM f")


def quoted(text):
    return "'" + text.replace("'", "''") + "'"


def opportunities_sql(name):
    return query([EDGES[name], measured(name), _LIVES, "ee AS (SELECT * FROM m)", f"ff AS MATERIALIZED ({feature_rows()})", f"a AS ({found_in()})"], _RANKED)


SHORT = ("pattern", "rank", "entity_type", "entity", "severity")
for _n in ("mdlearn", "seismic", "mosaic", "split", "nonuse"):
    register(f"opp_all_{_n}", lambda s, d, n=_n: opportunity.analyze(timed(s, d, n)).select(*SHORT), opportunities_sql(_n))
_GEN_ACC = f"""ga AS (SELECT s, n, v, coalesce(sum((v + {workflows.GENOME_BLOCK - 1}) // {workflows.GENOME_BLOCK}) OVER (PARTITION BY n ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS o FROM sup),
acc AS MATERIALIZED (SELECT 'indiv/' || s AS task, 'chrom/' || n AS file, 'read' AS op, (o * {workflows.GENOME_BLOCK})::BIGINT AS off, v AS len, DATE '2024-01-01' AS ts, 1 AS seq FROM ga)"""
_GB = str(workflows.GENOME_BLOCK)
_EXTENDED = "mb AS MATERIALIZED (" + query([FEATURES, GENOME_KEYS, WEIGHTS["branch_join"], LONGEST, SPINES, CATERPILLAR], "SELECT DISTINCT vertex FROM extended") + ")"
register("opp_genome", opp_genome, query([EDGES["genome"], measured("genome"), _LIVES, _EXTENDED, _GEN_ACC, CELLS.format(b=_GB), _ACC_CTES.format(b=_GB), "ee AS MATERIALIZED (SELECT * FROM m WHERE src IN (SELECT vertex FROM mb) AND dst IN (SELECT vertex FROM mb))",
    f"ff AS MATERIALIZED (SELECT * FROM ({feature_rows()}) x WHERE id IN (SELECT vertex FROM mb))", f"a AS ({found_in(_ACCESSES.format(members='SELECT vertex FROM mb'))})"],
    _RANKED.replace(" FROM a", f", CASE pattern {' '.join(f'WHEN {quoted(k)} THEN {quoted(r)}' for k, (r, _) in opportunity.REMEDIES.items())} END AS remedy, CASE pattern {' '.join(f'WHEN {quoted(k)} THEN {str(v).lower()}' for k, (_, v) in opportunity.REMEDIES.items())} END AS must_validate FROM a")))
_ALL = "SELECT id FROM ff"
register("opp_all_physmc", lambda s, d: opportunity.analyze(timed(s, d, "physmc"), acc=workflows.physmc_access(s, d), block=65536).select(*SHORT),
         query([EDGES["physmc"], measured("physmc"), _LIVES, PHYS_ACC, CELLS.format(b="65536"), _ACC_CTES.format(b="65536"), "ee AS (SELECT * FROM m)", f"ff AS MATERIALIZED ({feature_rows()})", f"a AS ({found_in(_ACCESSES.format(members=_ALL))})"], _RANKED))

# drawings
_COLOR = "CASE WHEN kind = 'data' AND out_deg >= 3 THEN 'green' WHEN kind = 'task' AND in_deg >= 2 THEN 'gold' WHEN kind = 'task' THEN 'red' ELSE 'blue' END"
register("sankey_nodes_seismic", lambda s, d: sankey.layout(edges(s, d, "seismic"))[0].select("id", "layer", "y", "h", "color"), query([EDGES["seismic"], FEATURES, WEIGHTS["volume"], LONGEST], f"SELECT id, level AS layer, coalesce(sum(greatest(in_vol, out_vol)) OVER (PARTITION BY level ORDER BY greatest(in_vol, out_vol) DESC, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS y, greatest(in_vol, out_vol) AS h, {_COLOR} AS color FROM f JOIN lo ON vertex = id"))
register("sankey_links_seismic", lambda s, d: sankey.layout(edges(s, d, "seismic"))[1], query([EDGES["seismic"]], "SELECT src, dst, volume AS width, CASE WHEN role = 'consumer' THEN 'blue' ELSE 'red' END AS color FROM e"))
register("sankey_caterpillar_genome", lambda s, d: sankey.caterpillar(drawn(s, d, "genome")[1]), query([EDGES["genome"], WEIGHTS["volume"], LONGEST, SPINE, CATERPILLAR, "nb AS (SELECT *, row_number() OVER (PARTITION BY cat_id, pos, role ORDER BY vertex) AS k FROM extended)"], "SELECT cat_id, vertex, role, pos AS x, (CASE role WHEN 'spine' THEN 0 WHEN 'leg' THEN k ELSE -k END)::INT AS y FROM nb"))

# baselines and cost on graphs
register("base_level_partition", lambda s, d: baselines.level_partition(W["seismic"](s, d), 3),
         query([EDGES["seismic"], WEIGHTS["volume"], LONGEST, "o AS (SELECT src AS vertex, sum(volume)::BIGINT AS v FROM e GROUP BY 1), p AS (SELECT level, count(*) AS n_vertices, coalesce(sum(v), 0)::BIGINT AS weight FROM lo LEFT JOIN o USING (vertex) GROUP BY level)"], "SELECT *, least(2, floor(coalesce(sum(weight) OVER (ORDER BY level ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * 3 / (SELECT sum(weight) FROM p)))::INT AS part FROM p"))
register("base_motif_mdlearn", lambda s, d: baselines.match_motif(W["mdlearn"](s, d), [("a", "b"), ("b", "c"), ("b", "d")]), query([EDGES["mdlearn"]], "SELECT x.src AS a, x.dst AS b, y.dst AS c, z.dst AS d FROM e x JOIN e y ON x.dst = y.src JOIN e z ON x.dst = z.src WHERE y.dst <> z.dst"))
register("base_all_paths_mdlearn", lambda s, d: baselines.all_paths(critical.weighted(W["mdlearn"](s, d))).select(F.array_join("path", " > ").alias("path"), "total"),
         query([EDGES["mdlearn"], "p(path, last, total) AS (SELECT src || ' > ' || dst, dst, volume FROM e WHERE src NOT IN (SELECT dst FROM e) UNION ALL SELECT path || ' > ' || e.dst, e.dst, total + volume FROM p JOIN e ON e.src = p.last)"], "SELECT path, total::BIGINT AS total FROM p WHERE last NOT IN (SELECT src FROM e)"))
#: By the equality of flows and cuts: the least volume over all sets of vertices with the source and without the sink that are downstream of the source.
register("base_min_cut_mdlearn", lambda s, d: s.createDataFrame([(baselines.min_cut(W["mdlearn"](s, d), "T:aggregate", "D:result")[0],)], "cut bigint"),
         query([EDGES["mdlearn"], "i AS (SELECT DISTINCT id FROM (SELECT src AS id FROM e UNION ALL SELECT dst FROM e) x WHERE id NOT LIKE '%sim/%' AND id NOT IN ('T:aggregate', 'D:result')), o AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS k FROM i), n AS (SELECT count(*) AS n FROM i), z AS (SELECT unnest(range(1 << (SELECT n FROM n)::INT)) AS mask)",
                "sd AS (SELECT mask, id FROM z JOIN o ON (mask >> k) % 2 = 1 UNION ALL SELECT mask, 'T:aggregate' FROM z)", "cu AS (SELECT z.mask, sum(e.volume) AS v FROM z CROSS JOIN e WHERE EXISTS (SELECT 1 FROM sd WHERE sd.mask = z.mask AND sd.id = e.src) AND NOT EXISTS (SELECT 1 FROM sd WHERE sd.mask = z.mask AND sd.id = e.dst) GROUP BY z.mask)"], "SELECT min(v)::BIGINT AS cut FROM cu"))
register("cost_work", lambda s, d: (lambda e: cost.work(e, critical.distances(critical.weighted(e))))(W["mosaic"](s, d)), query([EDGES["mosaic"], WEIGHTS["volume"], LONGEST], "SELECT (SELECT count(*) FROM e) AS n_edges, count(*) AS n_vertices, (max(level) + 1)::INT AS n_levels, (SELECT count(*) FROM e) + count(*) AS work FROM lo"))
register("cost_analysis_time_seismic", lambda s, d: cost.analysis_time(s, lambda: opportunity.analyze(timed(s, d, "seismic")), 2).select("n_rows", "times"), f"SELECT count(*) AS n_rows, 2 AS times FROM ({opportunities_sql('seismic')}) x")
register("graph_levels_sql_seismic", lambda s, d: graph.levels_sql(W["seismic"](s, d)), query([EDGES["seismic"], WEIGHTS["volume"], LONGEST], "SELECT vertex, level FROM lo"))
register("graph_same_structure_parts", lambda s, d: graph.same_structure(W["nonuse"](s, d), W["nonuse"](s, d).filter("role = 'producer'")), query([EDGES["nonuse"]], "SELECT src, dst, 'a' AS side FROM e WHERE role = 'consumer'"))
register("rank_vertices_dense_all", lambda s, d: entities.rank(entities.perspective(W["split"](s, d), "data"), "out_vol", ["id"], dense=True).select("id", "out_vol", "rank"), query([EDGES["split"], FEATURES], "SELECT id, out_vol, dense_rank() OVER (ORDER BY out_vol DESC)::INT AS rank FROM f WHERE kind = 'data'"))

"""Case studies: placements, pipelines, caches and replays. Times are models with declared constants."""

from __future__ import annotations

from pyspark.sql import functions as F

from flowlens import cachesim, coordination, cost, machines, pipeline, replay, workflows
from flowlens.plans import written
from flowlens.queries import register
from flowlens.queries.flows import genome_keys
from flowlens.queries.measure import B, SIZE, phys, trace
from flowlens.queries.sql import EDGES, FEATURES, PHYS_ACC, TRACE, query

_CONF = "conf(config, nodes, inputs, intermediates, staging) AS (VALUES " + ", ".join(f"('{c.name}', {c.nodes}, '{c.inputs}', '{c.intermediates}', {str(c.staging).lower()})" for c in coordination.CONFIGS) + ")"
_TIERS = "tiers(tier, bandwidth, open_us, shared) AS (VALUES " + ", ".join(f"('{t.name}', {t.bandwidth}::BIGINT, {t.open_us}::BIGINT, {str(t.shared).lower()})" for t in machines.TIERS) + ")"
#: The placement model on GENOME: a task's chromosome places it.
_MODEL = f"""{_CONF}, {_TIERS},
st(kind, stage) AS (VALUES ('indiv', 0), ('merge', 1), ('sift', 1), ('freq', 2), ('mutat', 2)),
ck AS (SELECT dst AS t, regexp_extract(src, '/([0-9]+)', 1)::BIGINT AS k FROM e WHERE src LIKE 'D:chrom/%'),
us AS (SELECT CASE WHEN role = 'consumer' THEN src ELSE dst END AS data, CASE WHEN role = 'consumer' THEN dst ELSE src END AS task, volume FROM e),
u2 AS (SELECT us.*, CASE WHEN f.in_deg = 0 THEN 'source' WHEN f.out_deg = 0 THEN 'sink' ELSE 'intermediate' END AS r, stage, coalesce(ck.k, nullif(regexp_extract(task, '^T:(merge|sift|freq|mutat)/([0-9]+)', 2), '')::BIGINT) AS k
  FROM us JOIN f ON f.id = us.data JOIN st ON st.kind = regexp_extract(task, '^T:([a-z]+)', 1) LEFT JOIN ck ON ck.t = us.task),
pe AS (SELECT *, k % nodes AS node FROM u2, conf),
r1 AS (SELECT config, stage, node, CASE WHEN r = 'source' THEN inputs WHEN r = 'intermediate' THEN intermediates ELSE 'pfs' END AS tier, sum(volume::HUGEINT * 1000000) AS nb, count(*) AS opens FROM pe GROUP BY ALL),
pd AS (SELECT config, node, data, inputs, max(volume) AS v FROM pe WHERE staging AND r = 'source' GROUP BY ALL), pl AS (SELECT config, node, inputs, sum(v::HUGEINT * 1000000) AS nb, count(*) AS opens FROM pd GROUP BY ALL),
ru AS (SELECT * FROM r1 UNION ALL SELECT config, -1, node, 'pfs', nb, opens FROM pl UNION ALL SELECT config, -1, node, inputs, nb, opens FROM pl),
ac AS (SELECT config, stage, count(DISTINCT node) AS active FROM ru GROUP BY ALL),
no AS (SELECT config, stage, node, sum(opens * open_us + (nb * 1000000 // CASE WHEN shared THEN bandwidth // active ELSE bandwidth END))::BIGINT AS us FROM ru JOIN ac USING (config, stage) JOIN tiers USING (tier) GROUP BY ALL),
sm AS (SELECT config, stage::INT AS stage, max(us)::BIGINT AS micros FROM no GROUP BY ALL)"""


def genome_stages(s, d):
    e = written(workflows.genome(s, d))
    keys = genome_keys(e).filter("vertex like 'T:%'").select(F.col("vertex").alias("task"), F.expr("try_cast(key as bigint)").alias("k"))
    st = coordination.stages(e, coordination.GENOME_STAGES).join(keys, "task")
    return coordination.simulate(e, st, F.col("k"))


register("case_genome_stages", genome_stages, query([EDGES["genome"], FEATURES, _MODEL], "SELECT * FROM sm"))
register("case_genome_speedup", lambda s, d: coordination.totals(genome_stages(s, d), "15/pfs"), query([EDGES["genome"], FEATURES, _MODEL, "t AS (SELECT config, sum(micros)::BIGINT AS micros FROM sm GROUP BY config)"], "SELECT config, micros, round((SELECT micros FROM t WHERE config = '15/pfs')::DOUBLE / micros, 6) AS speedup FROM t"))
register("case_genome_assign", lambda s, d: coordination.assign(genome_keys(workflows.genome(s, d)).filter("vertex like 'T:%'").select(F.col("vertex").alias("task"), "key"), 10, "caterpillar", F.expr("try_cast(key as bigint)")).groupBy("node").agg(F.count(F.lit(1)).alias("n_tasks")),
         query([EDGES["genome"], "ck AS (SELECT DISTINCT dst AS t, regexp_extract(src, '/([0-9]+)', 1)::BIGINT AS k FROM e WHERE src LIKE 'D:chrom/%' UNION SELECT DISTINCT src, regexp_extract(src, '/([0-9]+)', 1)::BIGINT FROM e WHERE regexp_matches(src, '^T:(merge|sift|freq|mutat)/'))"], "SELECT (k % 10)::INT AS node, count(*) AS n_tasks FROM ck GROUP BY 1"))
register("case_late_stages_genome", lambda s, d: coordination.stages(workflows.genome(s, d)).withColumn("kind", coordination.kind_of(F.col("task"))).groupBy("kind", "stage").agg(F.count(F.lit(1)).alias("n_tasks")),
         query([EDGES["genome"]], "SELECT kind, CASE kind WHEN 'indiv' THEN 0 WHEN 'merge' THEN 1 WHEN 'sift' THEN 1 ELSE 2 END::INT AS stage, count(*) AS n_tasks FROM (SELECT DISTINCT src, regexp_extract(src, '^T:([a-z]+)', 1) AS kind FROM e WHERE src LIKE 'T:%') x GROUP BY 1"))
register("case_subaggregate_seismic", lambda s, d: coordination.subaggregate(workflows.seismic(s, d), "T:archive", 2).groupBy("role").agg(F.count(F.lit(1)).alias("n_edges")),
         query([EDGES["seismic"], "mi AS (SELECT src FROM e WHERE dst = 'T:archive'), su AS (SELECT count(DISTINCT ('0x' || substr(md5(src), 1, 8))::BIGINT % greatest(1, ceil((SELECT count(*) FROM mi) / 2.0))::BIGINT) AS n FROM mi)"], "SELECT role, count(*) + (SELECT n FROM su) AS n_edges FROM e GROUP BY role"))
_MERGED = "SELECT CASE WHEN src = 'T:aggregate' THEN 'T:train' ELSE src END AS src, CASE WHEN dst = 'T:aggregate' THEN 'T:train' ELSE dst END AS dst, role, volume FROM e"
register("case_co_schedule_mdlearn", lambda s, d: coordination.co_schedule(workflows.mdlearn(s, d), s.createDataFrame([("T:train", "T:aggregate")], "a string, b string")),
         query([EDGES["mdlearn"], f"r AS ({_MERGED}), o AS (SELECT p.dst AS d FROM r p JOIN r c ON c.src = p.dst AND c.dst = p.src WHERE p.role = 'producer' AND (SELECT count(DISTINCT dst) FROM r x WHERE x.src = p.dst) = 1)"], "SELECT src, dst, role, volume FROM r WHERE src NOT IN (SELECT d FROM o) AND dst NOT IN (SELECT d FROM o)"))
register("case_co_schedule_seismic", lambda s, d: coordination.co_schedule(workflows.seismic(s, d), s.createDataFrame([("T:archive", f"T:net/{k}") for k in range(5)], "a string, b string")),
         query([EDGES["seismic"], "r AS (SELECT CASE WHEN src LIKE 'T:net/%' THEN 'T:archive' ELSE src END AS src, CASE WHEN dst LIKE 'T:net/%' THEN 'T:archive' ELSE dst END AS dst, role, volume FROM e)"], "SELECT * FROM r WHERE src NOT LIKE 'D:net/%' AND dst NOT LIKE 'D:net/%'"))
register("case_pipelined_mdlearn", lambda s, d: coordination.pipelined(workflows.mdlearn(s, d), 8),
         query([EDGES["mdlearn"], "c AS (SELECT p.src AS a, p.dst AS mid, n.dst AS b, floor(p.volume * 0.01::DOUBLE) AS x, floor(n.volume * 0.01::DOUBLE) AS y FROM e p JOIN e n ON p.dst = n.src WHERE p.role = 'producer')"], "SELECT a, mid, b, (x + y)::BIGINT AS whole_us, (greatest(x, y) + ceil(least(x, y) / 8))::BIGINT AS pipelined_us FROM c"))
register("case_compressed_genome", lambda s, d: coordination.compressed(workflows.genome(s, d), 0.25, F.col("_data").startswith("D:part/")).groupBy("role").agg(F.sum("volume").cast("bigint").alias("volume")),
         query([EDGES["genome"]], "SELECT role, sum(CASE WHEN (CASE WHEN role = 'consumer' THEN src ELSE dst END) LIKE 'D:part/%' AND volume > 0 THEN greatest(floor(volume * 0.25::DOUBLE), 1) ELSE volume END)::BIGINT AS volume FROM e GROUP BY role"))
_BW = {t.name: t.bandwidth for t in machines.TIERS}
_BYTES = "CASE WHEN c.tier = 'pfs+ram' AND role = 'producer' THEN {ram} WHEN c.tier = 'nfs' THEN {nfs} ELSE {pfs} END".format(**_BW)
#: Stage times of each configuration, and its iterations: training starts at the end of an iteration if none is under way, and serves later iterations when it ends.
_ITERATED = f"""c(variant, tier) AS (VALUES {", ".join(f"('{v}', '{t}')" for v, t in pipeline.CONFIGS)}),
vo AS (SELECT regexp_extract(CASE WHEN role = 'consumer' THEN dst ELSE src END, '^T:([a-z]+)', 1) AS kind, role, sum(volume)::HUGEINT AS v FROM e GROUP BY ALL),
ti AS (SELECT c.variant, c.tier, kind, sum(v * 20000 * 1000000 // {_BYTES})::BIGINT AS io FROM vo, c GROUP BY ALL),
ts AS (SELECT variant, tier, max(io) FILTER (kind = 'sim') + {pipeline.COMPUTE["sim"]} AS sim, max(io) FILTER (kind = 'aggregate') + {pipeline.COMPUTE["aggregate"]} AS agg, max(io) FILTER (kind = 'train') + {pipeline.COMPUTE["train"]} AS train, max(io) FILTER (kind = 'infer') + {pipeline.COMPUTE["infer"]} AS infer FROM ti GROUP BY ALL),
tf AS (SELECT *, floor(agg * 0.5)::BIGINT AS fold FROM ts),
st(variant, tier, k, stop, busy, begun) AS (SELECT variant, tier, 0, sim + infer + fold, sim + infer + fold + train + fold, true FROM tf WHERE variant = 'shortened'
  UNION ALL SELECT st.variant, st.tier, k + 1, (k + 2) * (sim + infer + fold), CASE WHEN (k + 2) * (sim + infer + fold) >= busy THEN (k + 2) * (sim + infer + fold) + train + fold ELSE busy END, (k + 2) * (sim + infer + fold) >= busy FROM st JOIN tf USING (variant, tier) WHERE k < 4),
it AS (SELECT variant, tier, k::INT AS iteration, ((k + 1) * (sim + agg + train + infer))::BIGINT AS end_us, 0 AS staleness FROM tf, range(5) g(k) WHERE variant = 'original'
  UNION ALL SELECT variant, tier, k::INT, stop::BIGINT, (k - coalesce((SELECT max(j.k) FROM st j WHERE j.variant = st.variant AND j.tier = st.tier AND j.begun AND j.busy <= st.stop), -1))::INT FROM st)"""
register("case_pipeline", lambda s, d: pipeline.run(s, workflows.mdlearn(s, d)), query([EDGES["mdlearn"], _ITERATED], "SELECT * FROM it"))
register("case_pipeline_speedup", lambda s, d: cost.speedup(pipeline.run(s, workflows.mdlearn(s, d)).groupBy(F.concat_ws("/", "variant", "tier").alias("config")).agg((F.max("end_us") / 1e6).alias("seconds")), "original/nfs"),
         query([EDGES["mdlearn"], _ITERATED, "t AS (SELECT variant || '/' || tier AS config, max(end_us) / 1e6::DOUBLE AS seconds FROM it GROUP BY 1)"], "SELECT config, seconds, round((SELECT seconds FROM t WHERE config = 'original/nfs') / seconds, 6) AS speedup, round(1 - seconds / (SELECT seconds FROM t WHERE config = 'original/nfs'), 6) AS improvement FROM t"))


def served(s, d):
    """A cache that shrinks with the data: capacities are the published ones by the bytes of the trace."""
    acc = phys(s, d)
    return cachesim.run(cachesim.references(acc, 65536, replay.node_of()), line=65536, factor=cachesim.scale(acc), sets=8)


register("cache_levels", lambda s, d: cachesim.level_bytes(served(s, d)))
register("cache_times", lambda s, d: cachesim.times(served(s, d)))
register("cache_copy_first", lambda s, d: replay.copy_first(phys(s, d), SIZE), query([PHYS_ACC], f"SELECT (count(DISTINCT (task, file)) * {SIZE})::BIGINT AS bytes, round(count(DISTINCT (task, file)) * {SIZE} / 125000000::DOUBLE, 6) AS seconds FROM acc"))


def cache_vs_copy(s, d):
    """Copying all files before launch over the WAN, and the cache."""
    c = cachesim.times(served(s, d)).agg(F.sum("seconds").alias("seconds")).select(F.lit("cache").alias("config"), "seconds")
    return cost.speedup(replay.copy_first(phys(s, d), SIZE).select(F.lit("copy first").alias("config"), "seconds").union(c), "copy first")


register("cache_vs_copy", cache_vs_copy)
register("cache_reuse_model", lambda s, d: (lambda x: x.select("n_tasks", "n_files", F.round(cachesim.reuse_probability(F.col("n_tasks"), F.col("drawn"), F.col("n_files")), 6).alias("reuse"), F.round(cachesim.expected_distinct(F.col("n_tasks"), F.col("drawn"), F.col("n_files")), 6).alias("expected")))(phys(s, d).select("task", "file").distinct().agg(F.count_distinct("task").alias("n_tasks"), F.count_distinct("file").alias("n_files"), (F.count(F.lit(1)) / F.count_distinct("task")).alias("drawn"))),
         query([PHYS_ACC, "x AS (SELECT count(DISTINCT task) AS n, count(DISTINCT file) AS m, count(DISTINCT (task, file))::DOUBLE / count(DISTINCT task) AS k FROM acc)"], "SELECT n AS n_tasks, m AS n_files, round(1 - pow(1 - k / m, n - 1), 6) AS reuse, round(m * (1 - pow(1 - k / m, n)), 6) AS expected FROM x"))


def scenarios(s, d):
    acc = phys(s, d)
    return replay.totals(acc, B, factor=cachesim.scale(acc), sets=8)


register("replay_bytes", lambda s, d: cachesim.shares(scenarios(s, d), ("scenario",)))


def replay_relative(s, d):
    """Seconds of each scenario, on a scale between S1 and S6 served by the first level alone, and the improvement over S1."""
    sv = scenarios(s, d)
    t = cachesim.seconds(sv, by=("scenario",)).groupBy("scenario").agg(F.round(F.sum("seconds"), 6).alias("seconds"))
    whole = sv.groupBy("scenario").agg(F.lit("L1").alias("served"), F.sum("n_refs").alias("n_refs"), F.sum("bytes").alias("bytes"))
    local = cachesim.seconds(whole, by=("scenario",)).select("scenario", F.col("seconds").alias("local_seconds"))
    return replay.relative(t.join(local, "scenario"))


register("replay_relative", replay_relative)
register("replay_breakdown", lambda s, d: cachesim.seconds(scenarios(s, d), by=("scenario",)).groupBy("scenario").pivot("served", ["L1", "L2", "L3", "L4", "origin"]).agg(F.sum("seconds")).na.fill(0.0))
register("replay_ensemble", lambda s, d: replay.ensemble(phys(s, d), 4).agg(F.count_distinct("task").alias("n_tasks"), F.count_distinct("task", "file").alias("n_pairs")), query([PHYS_ACC], "SELECT count(DISTINCT substr(task, 3)::BIGINT // 4) AS n_tasks, count(DISTINCT (substr(task, 3)::BIGINT // 4, file)) AS n_pairs FROM acc"))
register("replay_filter", lambda s, d: replay.filter_(phys(s, d), 4).agg(F.sum("len").cast("bigint").alias("bytes")), query([PHYS_ACC], "SELECT sum(greatest(len // 4, 1))::BIGINT AS bytes FROM acc"))
register("replay_regular", lambda s, d: replay.regularize(phys(s, d), B).groupBy("file").agg(F.max(F.expr(f"off div {B}")).alias("last_block"), F.sum("len").cast("bigint").alias("bytes")), query([PHYS_ACC], f"SELECT file, (count(DISTINCT off // {B}) - 1)::BIGINT AS last_block, sum(len)::BIGINT AS bytes FROM acc GROUP BY file"))
register("replay_write_buffer", lambda s, d: replay.write_buffer(trace(s, d), 65536),
         query([TRACE], "SELECT task, file, count(*) AS n_before, least(count(*), ceil(sum(len) / 65536.0))::BIGINT AS n_after FROM acc WHERE op = 'write' GROUP BY ALL"))
register("replay_prefetch", lambda s, d: replay.prefetch(cachesim.references(phys(s, d), 65536), 2).agg(F.count(F.lit(1)).alias("n_refs"), F.count_if("prefetched").alias("n_prefetched")))

"""DuckDB SQL for the workloads: common table expressions that other oracles build on. Written apart from the Spark code."""

from __future__ import annotations

_ROLE = "CASE WHEN src LIKE 'D:%' THEN 'consumer' ELSE 'producer' END AS role"


def _edges(ctes: str, parts: list[tuple[str, str, str, str]]) -> str:
    body = " UNION ALL ".join(f"SELECT {s} AS src, {d} AS dst, ({v})::BIGINT AS volume FROM {f}" for s, d, v, f in parts)
    return f"{ctes}{', ' if ctes else ''}e AS MATERIALIZED (SELECT src, dst, {_ROLE}, volume FROM ({body}) x)"


GENOME = _edges(
    """sup AS (SELECT s_suppkey s, s_nationkey n, v, c FROM supplier JOIN (SELECT l_suppkey, sum(l_quantity)::BIGINT v, count(*) c FROM lineitem GROUP BY 1) l ON l_suppkey = s_suppkey),
nat AS (SELECT n, sum(c)::BIGINT c, coalesce((SELECT count(*) FROM customer WHERE c_nationkey = n), 0) cu FROM sup GROUP BY n),
ng AS (SELECT nat.*, g.g, (SELECT count(*) FROM customer WHERE c_nationkey = nat.n AND c_mktsegment = g.g) cg FROM nat, (SELECT DISTINCT c_mktsegment g FROM customer) g)""",
    [
        ("'D:chrom/' || n", "'T:indiv/' || s", "v", "sup"), ("'D:columns'", "'T:indiv/' || s", "1000", "sup"), ("'T:indiv/' || s", "'D:part/' || s", "10 * c", "sup"), ("'D:part/' || s", "'T:merge/' || n", "10 * c", "sup"),
        ("'T:merge/' || n", "'D:merged/' || n", "4 * c", "nat"), ("'D:annot/' || n", "'T:sift/' || n", "100 * cu", "nat"), ("'T:sift/' || n", "'D:sifted/' || n", "20 * cu", "nat"),
        *[x for k in ("freq", "mutat") for x in (("'D:merged/' || n", f"'T:{k}/' || n || '/' || g", "4 * c", "ng"), ("'D:sifted/' || n", f"'T:{k}/' || n || '/' || g", "20 * cu", "ng"), (f"'T:{k}/' || n || '/' || g", f"'D:{k}out/' || n || '/' || g", "cg", "ng"))],
    ],
)

MDLEARN = _edges(
    "sim AS (SELECT label, 256 * count(*) v FROM embeddings GROUP BY 1), tot AS (SELECT 256 * count(*) a, 256 * count(*) FILTER (vec_id % 2 = 0) h FROM embeddings)",
    [
        ("'T:sim/' || label", "'D:sim/' || label", "v", "sim"), ("'D:sim/' || label", "'T:aggregate'", "v", "sim"), ("'T:aggregate'", "'D:combined'", "a", "tot"), ("'D:combined'", "'T:train'", "3 * h", "tot"),
        ("'D:combined'", "'T:infer'", "h", "tot"), ("'T:train'", "'D:model'", "1000", "tot"), ("'D:model'", "'T:infer'", "1000", "tot"), ("'T:infer'", "'D:result'", "2000", "tot"),
    ],
)

PHYSMC = _edges("g AS (SELECT l_orderkey // 5 t, l_partkey p, sum((l_quantity * 1024)::BIGINT)::BIGINT v FROM lineitem GROUP BY 1, 2)", [("'D:p' || p", "'T:mc' || t", "v", "g")])

MOSAIC = _edges(
    """md AS (SELECT doc_id i, source s, n_chars n, lag(doc_id) OVER w AS pi, lag(n_chars) OVER w AS pn FROM documents WINDOW w AS (PARTITION BY source, lang ORDER BY doc_id)),
mf AS (SELECT *, least(n, pn) // 10 AS m FROM md WHERE pi IS NOT NULL), mb AS (SELECT DISTINCT s FROM mf), ma AS (SELECT s, sum(n) // 2 AS h FROM md GROUP BY s)""",
    [
        ("'D:raw/' || i", "'T:project/' || i", "n", "md"), ("'T:project/' || i", "'D:proj/' || i", "n", "md"), ("'D:proj/' || i", "'T:diff/' || i", "n", "mf"), ("'D:proj/' || pi", "'T:diff/' || i", "pn", "mf"),
        ("'T:diff/' || i", "'D:diff/' || i", "m", "mf"), ("'D:diff/' || i", "'T:fit/' || i", "m", "mf"), ("'T:fit/' || i", "'D:coef/' || i", "16", "mf"), ("'D:coef/' || i", "'T:model/' || s", "16", "mf"),
        ("'T:model/' || s", "'D:bg/' || s", "64", "mb"), ("'D:bg/' || s", "'T:correct/' || i", "64", "md"), ("'D:proj/' || i", "'T:correct/' || i", "n", "md"), ("'T:correct/' || i", "'D:corr/' || i", "n", "md"),
        ("'D:corr/' || i", "'T:add/' || s", "n", "md"), ("'T:add/' || s", "'D:mosaic/' || s", "h", "ma"),
    ],
)


def seismic(where: str = "true") -> str:
    return _edges(
        f"""st AS (SELECT s_suppkey s, s_nationkey n, n_regionkey r, v FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN (SELECT l_suppkey, sum(l_quantity)::BIGINT v FROM lineitem WHERE {where} GROUP BY 1) l ON l_suppkey = s_suppkey),
sn AS (SELECT n, r, sum(v)::BIGINT v FROM st GROUP BY ALL), sr AS (SELECT r, sum(v)::BIGINT v FROM st GROUP BY ALL), sa AS (SELECT sum(v)::BIGINT v FROM st)""",
        [
            ("'D:station/' || s", "'T:site/' || n", "v", "st"), ("'T:site/' || n", "'D:site/' || n", "v", "sn"), ("'D:site/' || n", "'T:net/' || r", "v", "sn"), ("'T:net/' || r", "'D:net/' || r", "v", "sr"),
            ("'D:net/' || r", "'T:archive'", "v", "sr"), ("'T:archive'", "'D:archive'", "v // 4", "sa"),
        ],
    )


CHAIN = _edges(
    "t AS (SELECT conv_id c, turn k, length(text) n, lag(length(text)) OVER (PARTITION BY conv_id ORDER BY turn) b FROM conversations), r AS (SELECT * FROM t WHERE b IS NOT NULL)",
    [("'T:turn/' || c || '/' || k", "'D:msg/' || c || '/' || k", "n", "t"), ("'D:msg/' || c || '/' || (k - 1)", "'T:turn/' || c || '/' || k", "b", "r")],
)
NONUSE = _edges(
    "r AS (SELECT * FROM documents WHERE doc_id IN (SELECT doc_id FROM labels))",
    [("'T:ingest/' || source", "'D:doc/' || doc_id", "n_chars", "documents"), ("'D:doc/' || doc_id", "'T:label/' || source", "n_chars", "r")],
)
SPLIT = _edges(
    "p AS (SELECT page_id i, length(html) n, strpos(html, '<body') - 1 h, len(string_split(html, 'href=')) - 1 k, (SELECT sum(length(text)) FROM benchmark) b FROM pages)",
    [
        ("'D:html/' || i", "'T:page/' || i", "n", "p"), ("'T:page/' || i", "'D:head/' || i", "h", "p"), ("'T:page/' || i", "'D:body/' || i", "n - h", "p"), ("'T:page/' || i", "'D:links/' || i", "k", "p"),
        ("'D:body/' || i", "'T:text/' || i", "n - h", "p"), ("'D:bench'", "'T:text/' || i", "b", "p"),
        ("'D:links/' || i", "'T:crawl/' || i", "k", "p"), ("'T:crawl/' || i", "'D:urls/' || i", "k", "p"),
    ],
)
EDGES = {"genome": GENOME, "mdlearn": MDLEARN, "physmc": PHYSMC, "mosaic": MOSAIC, "seismic": seismic(), "chain": CHAIN, "nonuse": NONUSE, "split": SPLIT}

#: TRACE: operations with open state and position, by running counts of opens and of fixed positions.
TRACE = """
ops AS (SELECT event_id q, ts, 'u' || user_id h, CASE event_type WHEN 'signup' THEN 'open' WHEN 'click' THEN 'read' WHEN 'purchase' THEN 'write' WHEN 'view' THEN 'seek' ELSE 'close' END op,
  'f' || json_extract_string(props, '$.k') f, round(value * 100)::BIGINT n FROM events),
o1 AS (SELECT *, count(*) FILTER (op = 'open') OVER w AS session, count(*) FILTER (op IN ('open', 'close')) OVER w AS eg, count(*) FILTER (op IN ('open', 'seek')) OVER w AS rg FROM ops WINDOW w AS (PARTITION BY h ORDER BY ts, q)),
o2 AS (SELECT *, coalesce(bool_or(op = 'open') OVER (PARTITION BY h, eg), false) AS is_open, max(CASE WHEN op = 'open' THEN f END) OVER (PARTITION BY h, session) AS file,
  max(CASE WHEN op = 'seek' THEN n WHEN op = 'open' THEN 0 END) OVER (PARTITION BY h, rg) + coalesce(sum(CASE WHEN op IN ('read', 'write') THEN n ELSE 0 END) OVER (PARTITION BY h, rg ORDER BY ts, q ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS off FROM o1),
acc AS MATERIALIZED (SELECT 'run0' AS run_id, h AS task, file, op, off::BIGINT AS off, n AS len, ts, q AS seq, session FROM o2 WHERE is_open AND op IN ('read', 'write'))"""

PHYS_ACC = """
acc AS MATERIALIZED (SELECT 'mc' || (l_orderkey // 5) AS task, 'p' || l_partkey AS file, 'read' AS op, ((l_linenumber - 1) * 65536)::BIGINT AS off, (l_quantity * 1024)::BIGINT AS len, l_shipdate AS ts,
  row_number() OVER (PARTITION BY l_orderkey // 5 ORDER BY l_shipdate, l_partkey, l_linenumber, l_orderkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) AS seq FROM lineitem)"""

#: Histogram of ``acc`` in blocks of ``{b}`` bytes.
CELLS = """
cells AS MATERIALIZED (SELECT *, greatest(least(off + len, (block + 1) * {b}) - greatest(off, block * {b}), 0) AS part FROM (SELECT *, unnest(range(off // {b}, greatest(off, off + len - 1) // {b} + 1)) AS block FROM acc) x)"""



def features(foot: str = "volume") -> str:
    """One row per vertex of ``e``; ``foot`` is the column of unique bytes."""
    return f"""
ends AS (SELECT dst AS id, volume AS iv, NULL::BIGINT AS ov, {foot} AS fi, NULL::BIGINT AS fo FROM e UNION ALL SELECT src, NULL, volume, NULL, {foot} FROM e),
f0 AS (SELECT id, count(iv) AS in_deg, count(ov) AS out_deg, coalesce(sum(iv), 0)::BIGINT AS in_vol, coalesce(sum(ov), 0)::BIGINT AS out_vol, avg(iv) AS in_mean, stddev_pop(iv) / nullif(avg(iv), 0) AS in_cv, max(fo) AS mo,
  coalesce(sum(fi), 0)::BIGINT AS in_foot, coalesce(sum(fo), 0)::BIGINT AS out_foot, CASE WHEN id LIKE 'D:%' THEN 'data' ELSE 'task' END AS kind FROM ends GROUP BY id),
f AS MATERIALIZED (SELECT *, CASE WHEN kind = 'data' THEN CASE WHEN in_deg > 0 THEN in_foot ELSE mo END END AS size,
  CASE WHEN in_deg = 0 THEN 'source' WHEN out_deg = 0 THEN 'leaf' WHEN in_deg = 1 AND out_deg = 1 THEN 'regular' WHEN in_deg > 1 AND out_deg = 1 THEN 'fan-in' WHEN in_deg = 1 THEN 'fan-out' ELSE 'fan-in/out' END AS relation FROM f0)"""


FEATURES = features()


def measured(name: str) -> str:
    """The edges of workload ``name`` with the declared model of times, as ``m``."""
    part = {"mdlearn": ("src = 'D:combined' AND dst = 'T:train'", 3), "seismic": ("starts_with(src, 'D:station/')", 2), "split": ("starts_with(src, 'D:body/')", 2)}
    foot = f"CASE WHEN {part[name][0]} THEN volume // {part[name][1]} ELSE volume END" if name in part else "volume"
    return f"""
m0 AS (SELECT *, ({foot})::BIGINT AS footprint, CASE WHEN role = 'consumer' THEN dst ELSE src END AS task, 100 + volume // (CASE WHEN role = 'consumer' THEN 200 ELSE 100 END) AS latency_us FROM e),
mt AS (SELECT task, greatest(coalesce(sum(volume) FILTER (role = 'consumer'), 0), coalesce(sum(volume) FILTER (role = 'producer'), 0))
  * CASE regexp_extract(task, '^T:([a-z]+)', 1) WHEN 'project' THEN 8 WHEN 'sim' THEN 10 WHEN 'train' THEN 6 WHEN 'freq' THEN 4 WHEN 'mutat' THEN 4 ELSE 1 END // 50 AS compute_us, sum(latency_us) AS l FROM m0 GROUP BY task),
m AS MATERIALIZED (SELECT src, dst, role, volume, footprint, latency_us::BIGINT AS latency_us, (latency_us + compute_us)::BIGINT AS open_us, (l + compute_us)::BIGINT AS life_us, (volume::HUGEINT * 1000000 // (l + compute_us))::BIGINT AS rate FROM m0 JOIN mt USING (task))"""


_JOINS = "kind = 'task' AND in_deg >= 2 AND out_deg = 1"
#: Pattern -> condition and severity on ``f``.
PATTERNS = {
    "data subset": ("kind = 'data' AND out_deg = 1 AND out_foot < size", "size - out_foot"),
    "excess movement": ("kind = 'data' AND out_deg = 1 AND greatest(in_vol, out_vol) > size", "greatest(in_vol, out_vol) - size"),
    "data reuse": ("kind = 'data' AND in_deg >= 1 AND out_vol > size", "out_vol - size"),
    "inter-task producer-consumer": ("kind = 'data' AND in_deg >= 1 AND out_deg >= 1", "out_vol"),
    "inter-task many consumers": ("kind = 'data' AND out_deg >= 2", "out_vol - least(size, out_vol)"),
    "data volume": ("kind = 'data' AND out_vol > 100000", "out_vol - 100000"),
    "data non-use": ("kind = 'data' AND in_deg >= 1 AND out_vol < size", "size - out_vol"),
    "parallelism trade-off": ("kind = 'task' AND in_deg >= 2", "in_vol"),
    "aggregator": (f"{_JOINS} AND abs(out_vol::DOUBLE / nullif(in_vol, 0) - 1) <= 0.1 AND in_cv <= 0.5", "in_vol"),
    "compressor-aggregator": (f"{_JOINS} AND out_vol::DOUBLE / nullif(in_vol, 0) <= 0.9", "in_vol"),
    "splitter": ("kind = 'task' AND out_deg >= 2", "out_vol"),
    "data splitter": ("kind = 'data' AND out_deg >= 2", "out_vol"),
    "congested branch": ("kind = 'data' AND out_deg >= 3", "out_vol"),
    "many small files": ("kind = 'task' AND in_deg >= 4 AND in_mean < 4096", "in_vol"),
}
SINGLE = "single AS (" + " UNION ALL ".join(f"SELECT '{k}' AS pattern, kind AS entity_type, id AS entity, ({s})::BIGINT AS severity FROM f WHERE {c}" for k, (c, s) in PATTERNS.items()) + ")"

#: Longest paths: per step the best distance over paths of exactly so many edges; then the best over all steps.
LONGEST = """
w0 AS MATERIALIZED (SELECT src, dst, max(w) AS w FROM we GROUP BY src, dst),
vs AS MATERIALIZED (SELECT src AS v FROM w0 UNION SELECT dst FROM w0),
fw(v, d, k) AS (SELECT v, 0::BIGINT, 0 FROM vs UNION ALL SELECT dst, max(d + w)::BIGINT, k + 1 FROM fw JOIN w0 ON src = v GROUP BY dst, k),
bw(v, d, k) AS (SELECT v, 0::BIGINT, 0 FROM vs UNION ALL SELECT src, max(d + w)::BIGINT, k + 1 FROM bw JOIN w0 ON dst = v GROUP BY src, k),
lo AS MATERIALIZED (SELECT v AS vertex, max(d)::BIGINT AS dist, max(k)::INT AS level FROM fw GROUP BY v),
bk AS MATERIALIZED (SELECT v AS vertex, max(d)::BIGINT AS backdist FROM bw GROUP BY v),
pr AS MATERIALIZED (SELECT w0.dst AS vertex, min(w0.src) AS pred FROM w0 JOIN lo a ON a.vertex = w0.src JOIN lo b ON b.vertex = w0.dst WHERE a.dist + w0.w = b.dist GROUP BY w0.dst)"""
SPINE = """
walk(vertex, n) AS (SELECT (SELECT vertex FROM lo ORDER BY dist DESC, vertex LIMIT 1), 0 UNION ALL SELECT pr.pred, n + 1 FROM walk JOIN pr ON pr.vertex = walk.vertex WHERE pr.pred IS NOT NULL),
spine AS MATERIALIZED (SELECT '0' AS path_id, ((SELECT max(n) FROM walk) - walk.n)::INT AS pos, walk.vertex, lo.dist FROM walk JOIN lo ON lo.vertex = walk.vertex)"""
WEIGHTS = {
    "volume": "we AS (SELECT src, dst, volume AS w FROM e)",
    "branch_join": "we AS (SELECT src, dst, (b.c + CASE WHEN a.in_deg = 0 THEN a.c ELSE 0 END)::BIGINT AS w FROM e JOIN fc a ON a.id = src JOIN fc b ON b.id = dst), fc AS (SELECT id, in_deg, (kind = 'task' AND in_deg >= 2 OR kind = 'data' AND out_deg >= 3)::BIGINT AS c FROM f)",
    "fan_in": "we AS (SELECT src, dst, (b.c + CASE WHEN a.in_deg = 0 THEN a.c ELSE 0 END)::BIGINT AS w FROM e JOIN fc a ON a.id = src JOIN fc b ON b.id = dst), fc AS (SELECT id, in_deg, (kind = 'task' AND in_deg >= 2)::BIGINT AS c FROM f)",
}
for _k in ("footprint", "rate", "latency_us"):
    WEIGHTS[_k] = f"we AS (SELECT src, dst, {_k} AS w FROM m)"
#: Lives of tasks as weights of vertices: on in-edges, and on out-edges of sources.
WEIGHTS["life"] = "tl AS (SELECT CASE WHEN role = 'consumer' THEN dst ELSE src END AS id, max(life_us) AS c FROM m GROUP BY 1), we AS (SELECT src, dst, (coalesce(b.c, 0) + CASE WHEN src NOT IN (SELECT dst FROM m) THEN coalesce(a.c, 0) ELSE 0 END)::BIGINT AS w FROM m LEFT JOIN tl a ON a.id = src LEFT JOIN tl b ON b.id = dst)"
for _k in ("branch_join", "fan_in"):  # the weight needs the counts first
    _a, _b = WEIGHTS[_k].split(", fc AS ")
    WEIGHTS[_k] = f"fc AS {_b}, {_a}"

#: Plain and extended caterpillar of ``spine``.
CATERPILLAR = """
sp AS (SELECT path_id AS cat_id, vertex, pos FROM spine),
near AS (SELECT cat_id, e.src AS v, sp.vertex AS attach, pos, volume, true AS p FROM e JOIN sp ON e.dst = sp.vertex UNION ALL SELECT cat_id, e.dst, sp.vertex, pos, volume, false FROM e JOIN sp ON e.src = sp.vertex),
legs AS MATERIALIZED (SELECT * FROM near n WHERE NOT EXISTS (SELECT 1 FROM sp WHERE sp.cat_id = n.cat_id AND sp.vertex = n.v)
  QUALIFY row_number() OVER (PARTITION BY cat_id, v ORDER BY volume DESC, pos, attach, p DESC) = 1),
far AS (SELECT l.cat_id, e.src AS v, l.v AS attach, l.pos, e.volume FROM e JOIN legs l ON e.dst = l.v WHERE l.p AND l.v LIKE 'T:%' AND l.attach LIKE 'D:%'
  AND NOT EXISTS (SELECT 1 FROM sp WHERE sp.cat_id = l.cat_id AND sp.vertex = e.src) AND NOT EXISTS (SELECT 1 FROM legs k WHERE k.cat_id = l.cat_id AND k.v = e.src)
  QUALIFY row_number() OVER (PARTITION BY l.cat_id, e.src ORDER BY e.volume DESC, l.pos, l.v) = 1),
plain AS (SELECT cat_id, vertex, 'spine' AS role, lag(vertex) OVER (PARTITION BY cat_id ORDER BY pos) AS attach, pos, 0::BIGINT AS volume FROM sp UNION ALL SELECT cat_id, v, 'leg', attach, pos, volume FROM legs),
extended AS MATERIALIZED (SELECT * FROM plain UNION ALL SELECT cat_id, v, 'leg2', attach, pos, volume FROM far)"""


#: The chromosome of GENOME's vertices, and a path for each: the farthest vertex, the smallest name first, and what leads to it.
GENOME_KEYS = """
ky AS MATERIALIZED (SELECT DISTINCT * FROM (SELECT id AS vertex, regexp_extract(id, '^[DT]:(chrom|merge|merged|annot|sift|sifted|freq|mutat|freqout|mutatout)/([0-9]+)', 2) AS key FROM f
  UNION ALL SELECT dst, regexp_extract(src, '/([0-9]+)', 1) FROM e WHERE src LIKE 'D:chrom/%' UNION ALL SELECT src, regexp_extract(dst, '/([0-9]+)', 1) FROM e WHERE src LIKE 'D:part/%') x WHERE key <> '')"""
SPINES = """
wk(key, vertex, n) AS (SELECT key, vertex, 0 FROM (SELECT key, vertex, row_number() OVER (PARTITION BY key ORDER BY dist DESC, vertex) AS r FROM ky JOIN lo USING (vertex)) x WHERE r = 1
  UNION ALL SELECT wk.key, pr.pred, n + 1 FROM wk JOIN pr ON pr.vertex = wk.vertex WHERE pr.pred IS NOT NULL),
spine AS MATERIALIZED (SELECT key AS path_id, (max(n) OVER (PARTITION BY key) - n)::INT AS pos, wk.vertex, lo.dist FROM wk JOIN lo ON lo.vertex = wk.vertex)"""
#: Near-critical paths: one to each sink whose longest path is at most a fifth shorter than the longest of all.
NEAR_SPINES = """
wk(key, vertex, n) AS (SELECT v.v, v.v, 0 FROM vs v JOIN lo ON lo.vertex = v.v WHERE v.v NOT IN (SELECT src FROM w0) AND v.v NOT IN (SELECT pred FROM pr) AND dist >= (SELECT max(dist) FROM lo) * 0.8
  UNION ALL SELECT wk.key, pr.pred, n + 1 FROM wk JOIN pr ON pr.vertex = wk.vertex WHERE pr.pred IS NOT NULL),
spine AS MATERIALIZED (SELECT key AS path_id, (max(n) OVER (PARTITION BY key) - n)::INT AS pos, wk.vertex, lo.dist FROM wk JOIN lo ON lo.vertex = wk.vertex)"""


def query(ctes: list[str], body: str) -> str:
    return "WITH RECURSIVE " + ", ".join(c.strip() for c in ctes) + "\n" + body

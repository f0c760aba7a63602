"""DuckDB SQL for the queries that SQL can express; each is written apart from the Spark code."""

#: crc32 of a text's UTF-8 bytes: the reflected polynomial 0xEDB88320, bit by bit for the table, byte by byte over the text.
_CRC = """
crc_table AS (
  SELECT list(v ORDER BY i) AS t FROM (
    SELECT i, list_reduce([i::BIGINT, 0, 0, 0, 0, 0, 0, 0, 0], lambda a, b: CASE WHEN a % 2 = 1 THEN xor(a >> 1, 3988292384) ELSE a >> 1 END) AS v FROM range(256) r(i))),
hexed AS (SELECT doc_id, source, text, list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda x: ('0x' || x)::BIGINT) AS bytes FROM documents),
summed AS (
  SELECT doc_id, source, len(bytes)::BIGINT AS n_bytes,
         xor(list_reduce(list_prepend(4294967295::BIGINT, bytes), lambda a, b: xor(a >> 8, t[xor(a, b) % 256 + 1])), 4294967295)::BIGINT AS crc
  FROM hexed, crc_table)"""

SHARDING = f"""
WITH {_CRC},
hashed AS (SELECT *, ('0x' || substr(md5('shard-1:' || coalesce(doc_id::VARCHAR, '~')), 1, 15))::BIGINT AS h FROM summed),
shared AS (
  SELECT *, (row_number() OVER (PARTITION BY source ORDER BY h, doc_id) - 0.5::DOUBLE) / count(*) OVER (PARTITION BY source) AS f FROM hashed),
placed AS (SELECT *, row_number() OVER (ORDER BY f, source NULLS FIRST, h, doc_id) - 1 AS p, count(*) OVER () AS n FROM shared),
dealt AS (SELECT *, p * 24 // n AS s FROM placed)
SELECT doc_id, n_bytes + 8 AS size, crc AS text_crc32, 'rows' AS law, s::INT AS shard,
       (row_number() OVER (PARTITION BY s ORDER BY p) - 1)::BIGINT AS slot, NULL::INT AS grown_shard
FROM dealt"""

NEAR_DUP = r"""
WITH RECURSIVE
tokens AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN []::VARCHAR[] WHEN len(w) = 1 THEN w
         ELSE list_distinct(list_transform(range(1, len(w)::BIGINT), lambda i: w[i] || ' ' || w[i + 1])) END AS s FROM tokens),
items AS MATERIALIZED (SELECT doc_id, len(s)::BIGINT AS n, unnest(s) AS g FROM sets),
links AS MATERIALIZED (
  SELECT a.doc_id AS x, b.doc_id AS y FROM items a JOIN items b ON a.g = b.g AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))),
ends AS MATERIALIZED (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach(x, y) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.x, e.y FROM reach r JOIN ends e ON r.y = e.x)
SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, min(r.y) AS component_id, s.doc_id = min(r.y) AS kept
FROM sets s JOIN reach r ON r.x = s.doc_id GROUP BY s.doc_id, s.s"""

MIXING = r"""
WITH RECURSIVE
d AS MATERIALIZED (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         ('0x' || substr(md5('mix-1:' || coalesce(doc_id::VARCHAR, '~') || ':' || coalesce(text, '~')), 1, 15))::BIGINT AS h FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS total, [3, 1, 2][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS w FROM d GROUP BY source),
-- sources in the order in which a rising level of words per weight reaches their caps: those before the level are at their caps
o AS (
  SELECT *, 1.5 * sum(total) OVER () AS budget, coalesce(sum(2 * total) OVER before, 0) AS capped, sum(w) OVER () - coalesce(sum(w) OVER before, 0) AS weight,
         row_number() OVER (ORDER BY 2.0 * total / w, source NULLS LAST) AS k
  FROM s WINDOW before AS (ORDER BY 2.0 * total / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
cut AS (SELECT min(k) AS k FROM o WHERE 2.0 * total / w > (budget - capped) / weight),
lvl AS (SELECT (o.budget::DOUBLE - o.capped::DOUBLE) / o.weight::DOUBLE AS per FROM o, cut WHERE o.k = cut.k),
t AS (SELECT o.source, o.total, CASE WHEN o.k < cut.k OR cut.k IS NULL THEN 2.0::DOUBLE * o.total ELSE per * o.w END AS target FROM o, cut LEFT JOIN lvl ON true),
r AS (
  SELECT d.*, t.total, t.target, CASE WHEN t.total = 0 THEN 0 ELSE least(2, floor(t.target / t.total))::BIGINT END AS rounds FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
c AS (SELECT *, target - rounds * total AS need, sum(size) OVER (PARTITION BY source ORDER BY h) AS upto FROM r)
SELECT doc_id, size, total AS source_size, target::DOUBLE AS target,
       (size * (rounds + CASE WHEN rounds < 2 AND need > 0 AND (upto <= need OR upto - size < need AND 2 * (need - (upto - size)) >= size) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM c"""



def _licenses() -> str:
    """All blocks against all templates, without filters."""
    from flowlens.llm import license_scan as ls

    rows = ", ".join(f"('{label}', {sorted(set(t.split()))!r}, {-(-ls.CONTAINMENT * len(set(t.split())) // 100)})" for label, t in ls.TEMPLATES)
    phrases = ", ".join(f"({p.split()!r}, '{label}')" for p, label in ls.BASE)
    return rf"""
WITH templates(label, words, need) AS (VALUES {rows}),
phrases(words, label) AS (VALUES {phrases}),
d AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
tokens AS MATERIALIZED (SELECT doc_id, unnest(w) AS t, generate_subscripts(w, 1) - 1 AS i FROM d),
heads AS (SELECT t.doc_id, t.i, p.label FROM tokens t JOIN phrases p ON t.t = p.words[1] JOIN d ON d.doc_id = t.doc_id AND d.w[t.i + 1 : t.i + len(p.words)] = p.words),
base AS (SELECT doc_id, count(*) AS n, min(i) AS lo, max(i) AS hi, list_sort(list(DISTINCT label)) AS labels FROM heads GROUP BY doc_id),
blocks AS (
  SELECT doc_id, w[b * {ls.STRIDE} + 1 : b * {ls.STRIDE} + {ls.BLOCK}] AS w
  FROM (SELECT doc_id, w, unnest(range(0, 1 + greatest(0, ceil((len(w) - {ls.BLOCK}) / {ls.STRIDE}.0))::BIGINT)) AS b FROM d)),
found AS (
  SELECT b.doc_id, t.label, len(list_intersect(b.w, t.words)) AS held, len(t.words) AS size FROM blocks b, templates t
  WHERE len(list_intersect(b.w, t.words)) >= t.need),
best AS (SELECT doc_id, count(*) AS n, max(held::DOUBLE / size) AS c, list(DISTINCT label) AS labels FROM found GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(base.n, 0)::BIGINT AS n_base, base.lo::BIGINT AS first_word, base.hi::BIGINT AS last_word,
       coalesce(array_to_string(base.labels, ','), '') AS base_labels,
       coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(base.labels, []), coalesce(best.labels, [])))), ','), '') AS labels,
       CASE WHEN base.n > 0 THEN 1.0::DOUBLE ELSE coalesce(best.c, 0.0)::DOUBLE END AS score, coalesce(best.n, 0)::BIGINT AS n_blocks
FROM d LEFT JOIN base USING (doc_id) LEFT JOIN best USING (doc_id)"""


NEIGHBOURS = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
n AS MATERIALIZED (SELECT vec_id, e, sqrt(list_reduce(list_transform(e, lambda x: x * x), lambda a, b: a + b)) AS norm FROM v),
p AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_reduce(list_transform(list_zip(q.e, c.e), lambda z: z[1] * z[2]), lambda a, b: a + b) / (q.norm * c.norm) AS score
  FROM n q JOIN n c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0 AND q.norm > 0 AND c.norm > 0),
r AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank, vec_id, score FROM p)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5"""

ORACLES = {"op1_licenses": _licenses(), "op10_neighbours": NEIGHBOURS, "op3_sharding": SHARDING, "op4_near_dup": NEAR_DUP, "op9_mixing": MIXING}

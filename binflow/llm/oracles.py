"""DuckDB SQL of the queries that SQL can express."""

from __future__ import annotations

from . import warc


def reach(links: str, nodes: str) -> str:
    """Common tables ``linked`` (both directions) and ``comp`` (node, component) from a table of pairs."""
    return f"""
linked AS (SELECT a AS u, b AS v FROM {links} UNION SELECT b, a FROM {links}),
walk(u, c) AS (SELECT u, u FROM (SELECT DISTINCT u FROM linked) UNION SELECT l.v, w.c FROM walk w JOIN linked l ON l.u = w.u WHERE w.c < l.v),
comp AS (SELECT n.id, coalesce(min(w.c), n.id) AS component FROM {nodes} n LEFT JOIN walk w ON w.u = n.id GROUP BY n.id)"""


OP2 = (
    r"""WITH RECURSIVE
words AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
grams AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
          ELSE list_distinct(list_transform(generate_series(1, len(w) - 4), lambda i: array_to_string(w[i:i + 4], ' '))) END AS g FROM words),
flat AS (SELECT doc_id, unnest(g) AS s FROM grams),
sized AS (SELECT doc_id, len(g) AS n FROM grams),
rare AS (SELECT s FROM flat GROUP BY s HAVING count(*) > 1),
meet AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM (flat SEMI JOIN rare USING (s)) x JOIN (flat SEMI JOIN rare USING (s)) y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY ALL),
pairs AS (SELECT a, b FROM meet JOIN sized p ON p.doc_id = a JOIN sized q ON q.doc_id = b WHERE 100 * k >= 80 * (p.n + q.n - k)),
nodes AS (SELECT doc_id AS id FROM documents),"""
    + reach("pairs", "nodes")
    + """
SELECT id AS doc_id, CAST(n AS BIGINT) AS n_shingles, component AS component_id FROM comp JOIN sized ON sized.doc_id = id"""
)

OP3 = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(CAST(x AS DOUBLE) * 256)) AS e FROM embeddings),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score FROM v q JOIN v c ON c.vec_id <> q.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5"""

OP8 = (
    """WITH RECURSIVE v AS (SELECT vec_id AS id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
pairs AS (SELECT x.id AS a, y.id AS b FROM v x JOIN v y ON x.label = y.label AND x.id < y.id WHERE list_cosine_similarity(x.e, y.e) >= 0.98),
nodes AS (SELECT id FROM v),"""
    + reach("pairs", "nodes")
    + """,
n AS (SELECT u, count(*) AS k FROM linked GROUP BY u)
SELECT id AS vec_id, CAST(coalesce(k, 0) AS BIGINT) AS n_links, component AS component_id, id = component AS kept FROM comp LEFT JOIN n ON u = id"""
)


def _quoted(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def _text(html: str) -> str:
    out = html
    for pattern, to in warc.STEPS:
        out = f"regexp_replace({out}, {_quoted(pattern)}, {_quoted(to)}, 'g')"
    named = " ".join(f"WHEN {_quoted(entity)} THEN {_quoted(char)}" for entity, char in warc.ENTITIES)
    code = "coalesce(TRY_CAST(regexp_extract(p, '^&#([0-9]{1,7});$', 1) AS INTEGER), TRY_CAST('0x' || nullif(regexp_extract(p, '^&#[xX]([0-9a-fA-F]{1,6});$', 1), '') AS INTEGER))"
    valid = f"{code} > 0 AND {code} < 1114112 AND NOT {code} BETWEEN 55296 AND 57343"
    out = f"array_to_string(list_transform(regexp_extract_all({out}, {_quoted(warc.PARTS)}), lambda p: CASE WHEN {valid} THEN chr({code}) ELSE CASE p {named} ELSE p END END), '')"
    for pattern, to in warc.SPACE:
        out = f"regexp_replace({out}, {_quoted(pattern)}, {_quoted(to)}, 'g')"
    return f"trim({out}, ' ')"


def _uuid(name: str) -> str:
    h = f"md5({name})"
    return f"'<urn:uuid:' || substr({h}, 1, 8) || '-' || substr({h}, 9, 4) || '-' || substr({h}, 13, 4) || '-' || substr({h}, 17, 4) || '-' || substr({h}, 21, 12) || '>'"


OP7 = rf"""WITH p AS (SELECT page_id, coalesce(url, '') AS url, coalesce(html, '') AS html FROM pages),
r AS (SELECT page_id, {_uuid("'response|' || page_id || '|' || url")} AS refers_to, url AS target_uri, html, 'sha256:' || sha256(html) AS source_digest, {_text("html")} AS t,
  'HTTP/1.1 200 OK; Content-Type: text/html; charset=utf-8; Content-Length: ' || strlen(html) || '; ' AS h FROM p),
b AS (SELECT *, 'title: ' || trim(regexp_replace(regexp_extract(html, '(?is)<title[^>]*>([^<]*)', 1), '\s+', ' ', 'g'), ' ') || chr(13) || chr(10) || 'outlinks: ' || len(regexp_extract_all(html, '(?i)<a\s[^>]*href='))
  || chr(13) || chr(10) || 'source-payload-digest: ' || source_digest || chr(13) || chr(10) || 'conversion-digest: sha256:' || sha256(t) || chr(13) || chr(10) || 'source-http-headers: ' || h || chr(13) || chr(10) AS m FROM r),
e AS (SELECT page_id, 'metadata' AS kind, refers_to, target_uri, 'application/warc-fields' AS content_type, m AS block, source_digest FROM b
  UNION ALL SELECT page_id, 'conversion', refers_to, target_uri, 'text/plain; charset=utf-8', t, source_digest FROM b)
SELECT page_id, kind, {_uuid("kind || '|' || refers_to")} AS record_id, refers_to, target_uri, '2024-01-01T00:00:00Z' AS date, content_type, block, 'sha256:' || sha256(block) AS block_digest, CAST(strlen(block) AS BIGINT) AS content_length, source_digest FROM e"""

ORACLES = {"op2_ngram_jaccard_join": OP2, "op3_bit_sliced_topk": OP3, "op7_warc_derivatives": OP7, "op8_lattice_near_dedup": OP8}

"""DuckDB SQL for the registered queries: graphs as common tables, then rounds of ranking over them."""

from __future__ import annotations

from ..functions.bins import mixed_sql
from ..operators.rank import SCALE

BOTH = "edges AS MATERIALIZED (SELECT a AS src, b AS dst FROM pairs UNION ALL SELECT b, a FROM pairs)"
HISTORY = """hist AS (SELECT o_orderkey AS src, unnest([lag(o_orderkey, 1) OVER w, lag(o_orderkey, 2) OVER w, lag(o_orderkey, 3) OVER w]) AS dst
 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)), hist_edges AS MATERIALIZED (SELECT * FROM hist WHERE dst IS NOT NULL)"""
NATURAL = "natural_l AS MATERIALIZED (SELECT o_orderkey AS vid, row_number() OVER (ORDER BY o_custkey, o_orderdate, o_orderkey) - 1 AS new_vid FROM orders)"
NAT_EDGES = "SELECT x.new_vid AS src, y.new_vid AS dst FROM hist_edges JOIN natural_l x ON x.vid = src JOIN natural_l y ON y.vid = dst"
RANDOM = f"random_l AS MATERIALIZED (SELECT vid, row_number() OVER (ORDER BY {mixed_sql('vid')}, vid) - 1 AS new_vid FROM (SELECT range AS vid FROM range((SELECT count(*) FROM orders))))"


def together(key: str) -> str:
    return f"lp AS (SELECT DISTINCT l_orderkey, {key} AS k FROM lineitem), edges AS MATERIALIZED (SELECT DISTINCT x.k AS src, y.k AS dst FROM lp x JOIN lp y USING (l_orderkey) WHERE x.k <> y.k)"


GRAPHS: dict[str, tuple[str, str]] = {  # name -> (common tables ending in edges, number of vertices)
    "order_part": ("pairs AS (SELECT DISTINCT l_orderkey AS a, l_partkey + (SELECT count(*) FROM orders) AS b FROM lineitem), " + BOTH, "(SELECT count(*) FROM orders) + (SELECT count(*) FROM part)"),
    "doc_token": ("dt AS MATERIALIZED (SELECT DISTINCT doc_id, token FROM (SELECT doc_id, unnest(string_split(text, ' ')) AS token FROM documents) WHERE token <> ''), names AS (SELECT token, row_number() OVER (ORDER BY token) - 1 AS label FROM (SELECT DISTINCT token FROM dt)), pairs AS (SELECT doc_id AS a, label + (SELECT count(*) FROM documents) AS b FROM dt JOIN names USING (token)), " + BOTH, "(SELECT count(*) FROM documents) + (SELECT count(DISTINCT token) FROM dt)"),
    "user_succession": ("edges AS MATERIALIZED (SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events) WHERE src <> dst)", "(SELECT max(user_id) + 1 FROM events)"),
    "vector_similarity": ("ev AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings), near AS (SELECT x.vec_id AS src, y.vec_id AS dst, round(list_inner_product(x.e, y.e) / sqrt(list_inner_product(x.e, x.e) * list_inner_product(y.e, y.e)), 9) AS cos FROM ev x JOIN ev y ON x.vec_id <> y.vec_id), nn AS MATERIALIZED (SELECT src AS a, dst AS b, cos FROM near QUALIFY row_number() OVER (PARTITION BY src ORDER BY cos DESC, dst) <= 16), edges AS MATERIALIZED (SELECT a AS src, b AS dst FROM nn UNION SELECT b, a FROM nn)", "(SELECT count(*) FROM embeddings)"),
    "order_history": (HISTORY + ", edges AS (SELECT * FROM hist_edges)", "(SELECT count(*) FROM orders)"),
    "co_part": (together("l_partkey"), "(SELECT count(*) FROM part)"),
    "co_supplier": (together("l_suppkey"), "(SELECT count(*) FROM supplier)"),
    "order_history_nat": (f"{HISTORY}, {NATURAL}, edges AS MATERIALIZED ({NAT_EDGES})", "(SELECT count(*) FROM orders)"),
    "order_history_rnd": (f"{HISTORY}, {NATURAL}, nat AS ({NAT_EDGES}), {RANDOM}, edges AS MATERIALIZED (SELECT x.new_vid AS src, y.new_vid AS dst FROM nat JOIN random_l x ON x.vid = src JOIN random_l y ON y.vid = dst)", "(SELECT count(*) FROM orders)"),
    "page_links": ("pt AS MATERIALIZED (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS token FROM pages), names AS (SELECT token, row_number() OVER (ORDER BY token) - 1 AS label FROM (SELECT DISTINCT token FROM pt)), pairs AS (SELECT page_id AS a, label + (SELECT count(*) FROM pages) AS b FROM pt JOIN names USING (token)), " + BOTH, "(SELECT count(*) FROM pages) + (SELECT count(DISTINCT token) FROM pt)"),
    "turn_chain": ("labelled AS (SELECT conv_id, turn, row_number() OVER (ORDER BY conv_id, turn) - 1 AS label FROM conversations), edges AS MATERIALIZED (SELECT * FROM (SELECT label AS src, lead(label) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM labelled) WHERE dst IS NOT NULL)", "(SELECT count(*) FROM conversations)"),
}

def history_graph(back: int) -> tuple[str, str]:
    lags = ", ".join(f"lag(o_orderkey, {k}) OVER w" for k in range(1, back + 1))
    return f"hist AS (SELECT o_orderkey AS src, unnest([{lags}]) AS dst FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)), edges AS MATERIALIZED (SELECT * FROM hist WHERE dst IS NOT NULL)", "(SELECT count(*) FROM orders)"


def uniform_graph(n: int, k: int, seed: int = 0, draws: str | None = None) -> tuple[str, str]:
    a, b = (f"{mixed_sql(f'2 * range + {j}', add=11 + seed)} % {n}" for j in (0, 1))
    return f"pairs AS (SELECT {a} AS a, {b} AS b FROM {draws or f'range({n * k // 2})'}), " + BOTH, str(n)


def kronecker_graph(scale: int, k: int = 16, seed: int = 0, draws: str | None = None) -> tuple[str, str]:
    u = [f"({mixed_sql(f'range * {scale} + {level}', add=97 + seed)} % 100)" for level in range(scale)]
    src = " + ".join(f"CASE WHEN {x} >= 76 THEN {1 << scale - 1 - i} ELSE 0 END" for i, x in enumerate(u))
    dst = " + ".join(f"CASE WHEN {x} >= 57 AND {x} < 76 OR {x} >= 95 THEN {1 << scale - 1 - i} ELSE 0 END" for i, x in enumerate(u))
    return f"pairs AS (SELECT CAST({src} AS BIGINT) AS a, CAST({dst} AS BIGINT) AS b FROM {draws or f'range({(1 << scale) * k // 2})'}), " + BOTH, str(1 << scale)


def with_graph(graph: str | tuple[str, str], body: str, more: str = "") -> str:
    """``body`` over edges(src, dst) and gn(n)."""
    ctes, n = GRAPHS[graph] if isinstance(graph, str) else graph
    return f"WITH {ctes}, gn AS MATERIALIZED (SELECT CAST({n} AS BIGINT) AS n){', ' + more if more else ''} {body}"


def rounds(iterations: int, arith: str = "fixed") -> str:
    """Common tables s0 .. s<iterations>(vid, score)."""
    out = "deg AS MATERIALIZED (SELECT src, count(*) AS k FROM edges GROUP BY src), vs AS MATERIALIZED (SELECT range AS vid FROM range((SELECT n FROM gn)))"
    first = f"{SCALE} // (SELECT n FROM gn)" if arith == "fixed" else "1e0 / (SELECT n FROM gn)"
    out += f", s0 AS (SELECT vid, {first} AS score FROM vs)"
    for i in range(iterations):
        share, new = ("score // k", f"CAST({3 * SCALE} // (20 * (SELECT n FROM gn)) + 17 * coalesce(t, 0) // 20 AS BIGINT)") if arith == "fixed" else ("score / k", "0.15e0 / (SELECT n FROM gn) + 0.85e0 * coalesce(t, 0)")
        out += f", s{i + 1} AS MATERIALIZED (SELECT vid, {new} AS score FROM vs LEFT JOIN (SELECT dst, sum({share}) AS t FROM edges JOIN s{i} ON vid = src JOIN deg USING (src) GROUP BY dst) ON dst = vid)"
    return out


def rank_sql(graph, iterations: int = 3, arith: str = "fixed") -> str:
    value = "score" if arith == "fixed" else "round(score, 12) AS score"
    return with_graph(graph, f"SELECT vid, {value} FROM s{iterations}", rounds(iterations, arith))


def misses_sql(order: str, value: str, c: int, b: int = 16, source: str = "edges") -> str:
    """accesses and misses of a direct-mapped cache."""
    s = (b).bit_length() - 1
    return f"SELECT count(*) AS accesses, CAST(coalesce(sum(CASE WHEN p IS NULL OR p <> l THEN 1 ELSE 0 END), 0) AS BIGINT) AS misses FROM (SELECT l, lag(l) OVER (PARTITION BY l % {c // b} ORDER BY {order}) AS p FROM (SELECT *, {value} >> {s} AS l FROM {source}))"

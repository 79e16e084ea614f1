"""Queries: modelled, counted and simulated traffic; published numbers; sweeps; the advisor."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import bins
from ..operators import layout, rank
from ..plans import counted, model, published
from ..session import cut, discard, release, table
from ..sources import graphs as G
from .oracle import GRAPHS, history_graph, kronecker_graph, misses_sql, uniform_graph, with_graph
from .registry import query

# Model points: name, n, k, b, c, r (the first is the blueprint's check point).
POINTS = [("check", 16384.0, 16.0, 16.0, 512.0, 64.0)] + [(f"n{e}k{k}c{c}", float(1 << e), float(k), 16.0, float(c), float(max(1, (1 << e) * 2 // c))) for e in (10, 14, 18, 22) for k in (2, 16, 36, 64) for c in (512, 8192, 131072)]
POINTS_SQL = "(SELECT * FROM (VALUES " + ", ".join("('" + p[0] + "', " + ", ".join(f"{x!r}::DOUBLE" for x in p[1:]) + ")" for p in POINTS) + ") t(graph, n, k, b, c, r))"


def _points(spark):
    return model.grid(spark, POINTS)


# Points measured on a given table: the graph of orders and parts in the lines of each supplier, under three caches. Edges a vertex are
# rounded down to sixteenths, so that equal totals are equal to the last bit.
MEASURED_C = (512, 8192, 131072)
MEASURED_SQL = f"""(SELECT 's' || s || 'c' || c AS graph, n::DOUBLE AS n, (32 * m) // n / 16e0 AS k, 16e0 AS b, c::DOUBLE AS c, greatest(1, 2 * n // c)::DOUBLE AS r
 FROM (SELECT l_suppkey AS s, count(DISTINCT l_orderkey) + count(DISTINCT l_partkey) AS n, count(DISTINCT (l_orderkey, l_partkey)) AS m FROM lineitem GROUP BY 1), (SELECT unnest({list(MEASURED_C)}) AS c))"""


def _measured(spark, d):
    pairs = table(spark, d, "lineitem", "l_suppkey", "l_orderkey", "l_partkey").distinct()
    own = pairs.groupBy(F.col("l_suppkey").alias("s")).agg((F.count_distinct("l_orderkey") + F.count_distinct("l_partkey")).alias("n"), F.count("*").alias("m"))
    x = own.withColumn("c", F.explode(F.array(*[F.lit(c) for c in MEASURED_C])))
    return x.selectExpr("concat('s', s, 'c', c) AS graph", "double(n) AS n", "((32 * m) div n) / 16e0 AS k", "16e0 AS b", "double(c) AS c", "double(greatest(1, 2 * n div c)) AS r")


def _totals_sql(strategies):
    return "SELECT graph, n, k, b, c, r, " + ", ".join(f"round({model.lines(s, d)}, 4) AS {s}_{d or 'total'}{'s' if d else ''}" for s in strategies for d in ("read", "write", None)) + f" FROM {POINTS_SQL}"


for _name, _strategies in (("pull", ("pull",)), ("push", ("push",)), ("cb", ("cb_csr", "cb_edgelist")), ("pb", ("pb",)), ("dpb", ("dpb",)), ("grid", model.STRATEGIES)):
    query(f"model_{_name}", _totals_sql(_strategies))(lambda spark, d, s=_strategies: model.totals(_points(spark), s))

# the break-evens of the totals themselves, written out independently: per n / b units
_UNITS = {"pull": "b * k * greatest(0e0, 1e0 - c / n) + k + 4e0", "cb_edgelist": "2e0 * k + r + 2e0", "cb_csr": "k + 3e0 * r + 2e0", "pb": "5e0 * k + 4e0", "dpb": "4e0 * k + 4e0"}
for _name, _pairs in (("pull", ["dpb_pull"]), ("cb", ["dpb_cb_edgelist"]), ("all", list(model.BREAK_EVENS))):
    query(f"break_even_{_name}", "SELECT graph, n, k, b, c, r, " + ", ".join(f"({_UNITS[p.split('_', 1)[0]]}) <= ({_UNITS[p.split('_', 1)[1]]}) AS {p}_wins" for p in _pairs) + f" FROM {MEASURED_SQL}")(
        lambda spark, d, p=_pairs: model.break_evens(_measured(spark, d)).select("graph", "n", "k", "b", "c", "r", *[f"{x}_wins" for x in p])
    )


def _least_sql(strategies) -> str:
    """The strategy of fewest units a point, the first one named if there are several."""
    each = ", ".join(f"{{'t': round({_UNITS[x]}, 4), 'i': {i}, 's': '{x}'}}" for i, x in enumerate(strategies))
    return f"SELECT graph, min(x) AS x FROM (SELECT graph, unnest([{each}]) AS x FROM {MEASURED_SQL}) GROUP BY graph"


@query("advise_model_points", f"SELECT graph, x.s AS advice FROM ({_least_sql(('pull', 'dpb', 'cb_edgelist', 'cb_csr'))})")
def _(spark, d):
    return model.advise(_measured(spark, d)).select("graph", "advice")


@query("best_strategy", f"SELECT graph, x.s AS best, x.t AS units FROM ({_least_sql(('pull', 'cb_edgelist', 'cb_csr', 'pb', 'dpb'))})")
def _(spark, d):
    per = F.array(*[F.struct(F.round(F.expr(f"{model.lines(s)} * b / n"), 4).alias("t"), F.lit(i).alias("i"), F.lit(s).alias("s")) for i, s in enumerate(("pull", "cb_edgelist", "cb_csr", "pb", "dpb"))])
    return _measured(spark, d).select("graph", F.array_min(per).alias("x")).select("graph", F.col("x.s").alias("best"), F.col("x.t").alias("units"))


# a part's lines share a cache of as many words as were ordered of it; its suppliers are the sharers
@query("bin_width_rule", "SELECT part, c AS cache_words, s AS sharers, CAST(1 << (length(bin(c // s)) - 1) AS BIGINT) AS width FROM (SELECT l_partkey AS part, CAST(sum(l_quantity) AS BIGINT) AS c, count(DISTINCT l_suppkey) AS s FROM lineitem GROUP BY 1) WHERE c >= s")
def _(spark, d):
    x = table(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("part")).agg(F.sum("l_quantity").cast("long").alias("cache_words"), F.count_distinct("l_suppkey").alias("sharers"))
    return x.where("cache_words >= sharers").withColumn("width", bins.bin_width_of("cache_words", "sharers"))


@query("block_storage_choice", f"SELECT graph, k, r, CASE WHEN 2 * k + r + 2 < k + 3 * r + 2 THEN 'edgelist' ELSE 'csr' END AS storage FROM {MEASURED_SQL}")
def _(spark, d):
    return _measured(spark, d).select("graph", "k", "r", rank.block_storage_of("k", "r").alias("storage"))


@query("bin_memory", f"SELECT graph, 2e0 * k * n AS pb_words, k * n AS dpb_rewritten_words, k * n AS dpb_stored_words FROM {MEASURED_SQL}")
def _(spark, d):
    return _measured(spark, d).selectExpr("graph", "2e0 * k * n AS pb_words", "k * n AS dpb_rewritten_words", "k * n AS dpb_stored_words")


@query("scaling_slopes", f"SELECT c, round(regr_slope(({_UNITS['cb_edgelist']}) / (b * k), n), 12) AS cb_by_n, round(regr_slope(({_UNITS['dpb']}) / (b * k), n), 12) AS dpb_by_n, round(regr_slope(({_UNITS['dpb']}), k), 6) AS dpb_by_k FROM {POINTS_SQL} WHERE graph <> 'check' GROUP BY c")
def _(spark, d):
    p = _points(spark).where("graph <> 'check'").selectExpr("c", "n", "k", f"{model.lines('cb_edgelist')} / (k * n) AS cb", f"{model.lines('dpb')} / (k * n) AS dpb", f"{model.lines('dpb')} * b / n AS units")
    return p.groupBy("c").agg(F.round(F.expr("regr_slope(cb, n)"), 12).alias("cb_by_n"), F.round(F.expr("regr_slope(dpb, n)"), 12).alias("dpb_by_n"), F.round(F.expr("regr_slope(units, k)"), 6).alias("dpb_by_k"))


_LEDGER = "SELECT graph, strategy, stream, direction, lines FROM (" + " UNION ALL ".join(f"SELECT graph, '{s}' AS strategy, '{t}' AS stream, '{x}' AS direction, round({e}, 4) AS lines FROM {POINTS_SQL}" for (s, t, x), e in model.STREAMS.items()) + ") WHERE graph = 'check'"


def _ledger(spark):
    return model.ledger(_points(spark).where("graph = 'check'"))


for _name, _sql, _f in (
    ("rollup", "ROLLUP (strategy, direction, stream)", lambda x: x.rollup("strategy", "direction", "stream")),
    ("cube", "CUBE (strategy, direction, stream)", lambda x: x.cube("strategy", "direction", "stream")),
):
    query(f"ledger_{_name}", f"SELECT strategy, direction, stream, round(sum(lines), 3) AS lines FROM ({_LEDGER}) GROUP BY {_sql}")(lambda spark, d, f=_f: f(_ledger(spark)).agg(F.round(F.sum("lines"), 3).alias("lines")))


@query("ledger_grouping_sets", f"SELECT strategy, direction, CAST(GROUPING(strategy, direction) AS BIGINT) AS level, round(sum(lines), 3) AS lines FROM ({_LEDGER}) GROUP BY GROUPING SETS ((strategy, direction), (strategy), ())")
def _(spark, d):
    _ledger(spark).createOrReplaceTempView("_ledger")
    return spark.sql("SELECT strategy, direction, grouping_id(strategy, direction) AS level, round(sum(lines), 3) AS lines FROM _ledger GROUP BY GROUPING SETS ((strategy, direction), (strategy), ())")


_MEASURED_LEDGER = "(" + " UNION ALL ".join(f"SELECT graph, '{s}' AS strategy, '{t}' AS stream, round({e}, 4) AS lines FROM {MEASURED_SQL}" for (s, t, x), e in model.STREAMS.items()) + ")"


@query("ledger_as_map", f"SELECT graph, strategy, count(*) AS streams, round(sum(CASE WHEN stream = 'adjacency' THEN lines ELSE 0 END), 4) AS adjacency, round(sum(lines), 4) AS total FROM {_MEASURED_LEDGER} GROUP BY 1, 2")
def _(spark, d):
    m = model.ledger(_measured(spark, d)).groupBy("graph", "strategy").agg(F.map_from_entries(F.collect_list(F.struct(F.concat("stream", F.lit("/"), "direction"), "lines"))).alias("m"))
    total = F.aggregate(F.map_values("m"), F.lit(0.0), lambda s, x: s + x)
    return m.select("graph", "strategy", F.size(F.map_keys("m")).cast("long").alias("streams"), F.round(F.element_at("m", "adjacency/read"), 4).alias("adjacency"), F.round(total, 4).alias("total"))


@query("traffic_detail", f"SELECT strategy, round(sum(lines) FILTER (direction = 'read'), 3) AS \"read\", round(sum(lines) FILTER (direction = 'write'), 3) AS \"write\" FROM ({_LEDGER}) GROUP BY 1")
def _(spark, d):
    return _ledger(spark).groupBy("strategy").pivot("direction", ["read", "write"]).agg(F.round(F.sum("lines"), 3))


@query("traffic_unpivoted", f"SELECT strategy, direction, round(sum(lines), 3) AS lines FROM ({_LEDGER}) GROUP BY 1, 2")
def _(spark, d):
    wide = _ledger(spark).groupBy("strategy").pivot("direction", ["read", "write"]).agg(F.round(F.sum("lines"), 3))
    return wide.unpivot("strategy", ["read", "write"], "direction", "lines")


# --- published numbers

_PUB = published.values_sql()


@query("paper_ratios", f"SELECT t.graph, t.method, round(p.secs / t.secs, 6) AS speedup, round((p.reads_m + p.writes_m) / (t.reads_m + t.writes_m), 6) AS comm_reduction, round((t.reads_m + t.writes_m) / t.edges_m, 6) AS requests_per_edge, round(t.instr_b / p.instr_b, 6) AS instr_ratio FROM {_PUB} t JOIN {_PUB} p ON p.graph = t.graph AND p.method = 'pull'")
def _(spark, d):
    return published.ratios(spark)


_R = "round({e}, 6)"


@query("paper_suite_summary", "WITH r AS (SELECT t.graph, t.method, round(p.secs / t.secs, 6) AS speedup, round((p.reads_m + p.writes_m) / (t.reads_m + t.writes_m), 6) AS comm_reduction FROM " + _PUB + " t JOIN " + _PUB + " p ON p.graph = t.graph AND p.method = 'pull') SELECT method, " + ", ".join(f"round({e}, 4) AS {c}_{n}" for c in ("speedup", "comm_reduction") for n, e in (("min", f"min({c})"), ("max", f"max({c})"), ("mean", f"avg({c})"), ("geomean", f"exp(avg(ln({c})))"))) + " FROM r WHERE graph <> 'web' AND method <> 'pull' GROUP BY method")
def _(spark, d):
    return published.summary(spark)


@query("paper_tab2_rates", "SELECT codebase, secs, round(reads / secs, 3) AS rate_derived, round(rate / 1191e0, 6) AS of_peak, round(secs / 2.49e0, 6) AS slower FROM (VALUES " + ", ".join(f"('{n}', {s!r}::DOUBLE, {x!r}::DOUBLE, {y!r}::DOUBLE)" for n, s, x, y, _i in published.BASELINES) + ") t(codebase, secs, reads, rate)")
def _(spark, d):
    return published.rates(spark)


@query("paper_model_error", f"SELECT graph, method, round(CASE WHEN method = 'pull' THEN edges_m * greatest(0e0, 1e0 - 13.1e0 / vertices_m) + edges_m / 16e0 + 3e0 * vertices_m / 16e0 ELSE 3e0 * (edges_m + vertices_m) / 16e0 END, 3) AS model_reads_m, reads_m, round(CASE WHEN method = 'pull' THEN edges_m * greatest(0e0, 1e0 - 13.1e0 / vertices_m) + edges_m / 16e0 + 3e0 * vertices_m / 16e0 ELSE 3e0 * (edges_m + vertices_m) / 16e0 END / reads_m - 1, 6) AS error FROM {_PUB}")
def _(spark, d):
    t = published.table(spark).selectExpr("graph", "method", "reads_m", "vertices_m AS n", "edges_m / vertices_m AS k", "16e0 AS b", "13.1e0 AS c", "1e0 AS r")
    reads = F.when(F.col("method") == "pull", F.expr(model.lines("pull", "read"))).otherwise(F.expr(model.lines("pb", "read")))
    return t.select("graph", "method", F.round(reads, 3).alias("model_reads_m"), "reads_m", F.round(reads / F.col("reads_m") - 1, 6).alias("error"))


@query("prep_break_even", f"SELECT graph, i AS sorts_as_iterations, round(i * p.secs / (p.secs - t.secs), 4) AS iterations FROM {_PUB} t JOIN {_PUB} p USING (graph), (SELECT unnest([1, 5, 20]) AS i) WHERE p.method = 'pull' AND t.method = 'dpb' AND p.secs > t.secs".replace("SELECT graph, i", "SELECT t.graph, i").replace("USING (graph)", "ON p.graph = t.graph"))
def _(spark, d):
    t = published.table(spark)
    p = t.where("method = 'pull'").selectExpr("graph", "secs AS ps")
    x = t.where("method = 'dpb'").join(p, "graph").where("ps > secs").withColumn("sorts_as_iterations", F.explode(F.array(F.lit(1), F.lit(5), F.lit(20))))
    return x.select("graph", "sorts_as_iterations", F.round(F.col("sorts_as_iterations") * F.col("ps") / (F.col("ps") - F.col("secs")), 4).alias("iterations"))


# --- counted and simulated

CACHES = (512, 2048, 8192, 32768)


def _union(rows):
    out = None
    for r in rows:
        out = r if out is None else out.unionByName(r)
    return out


def _dm_sql(order: str, value: str, graph: str = "order_part") -> str:
    return with_graph(graph, " UNION ALL ".join(f"SELECT {c} AS c, * FROM ({misses_sql(order, value, c)})" for c in CACHES))


@query("cache_dm_pull", _dm_sql("dst, src", "src"))
def _(spark, d):
    g = G.order_part(spark, d)
    return _union(counted.direct_mapped(g, c).select(F.lit(c).alias("c"), "*") for c in CACHES)


@query("cache_dm_push", _dm_sql("src, dst", "dst"))
def _(spark, d):
    g = G.order_part(spark, d)
    return _union(counted.direct_mapped(g, c, order=("src", "dst"), value="dst").select(F.lit(c).alias("c"), "*") for c in CACHES)


@query("cache_dm_cb", with_graph("order_part", " UNION ALL ".join(f"SELECT {c} AS c, * FROM ({misses_sql('blk, src, dst', 'dst', c, source='bl')})" for c in CACHES), "bl AS (SELECT *, dst >> 8 AS blk FROM edges)"))
def _(spark, d):
    e = counted.blocked_accesses(G.order_part(spark, d), 256)
    return _union(counted.direct_mapped_keyed(e, c, 16, ["block_id", "src", "dst"], "dst").select(F.lit(c).alias("c"), "*") for c in CACHES)


@query("cache_dm_pb", with_graph("order_part", " UNION ALL ".join(f"SELECT {c} AS c, * FROM ({misses_sql('bn, src, dst', 'dst', c, source='bl')})" for c in CACHES), "bl AS (SELECT *, dst >> 8 AS bn FROM edges)"))
def _(spark, d):
    e = G.order_part(spark, d).edges.select(bins.bin_of("dst", 256).alias("bin_id"), "src", "dst")
    return _union(counted.direct_mapped_keyed(e, c, 16, ["bin_id", "src", "dst"], "dst").select(F.lit(c).alias("c"), "*") for c in CACHES)


@query("cache_lru_one_way", _dm_sql("dst, src", "src"))
def _(spark, d):
    g = G.order_part(spark, d)
    return _union(counted.lru(g, c, ways=1).select(F.lit(c).alias("c"), "*") for c in CACHES)


# two ways: without repeats, an access hits if its line is that of the access before or of the one before that
TWO_WAYS = """SELECT {c} AS c, (SELECT count(*) FROM edges) AS accesses, count(*) FILTER (p2 IS NULL OR p2 <> l) AS misses FROM (SELECT l, lag(l, 2) OVER (PARTITION BY l % {s} ORDER BY dst, src) AS p2 FROM (
 SELECT src, dst, l, lag(l) OVER (PARTITION BY l % {s} ORDER BY dst, src) AS p1 FROM (SELECT *, src >> 4 AS l FROM edges)) WHERE p1 IS NULL OR p1 <> l)"""


@query("cache_lru_two_ways", with_graph("order_part", " UNION ALL ".join(TWO_WAYS.format(c=c, s=c // 32) for c in CACHES)))
def _(spark, d):
    g = G.order_part(spark, d)
    return _union(counted.lru(g, c, ways=2).select(F.lit(c).alias("c"), "*") for c in CACHES)


@query("cache_lru_pull")
def _(spark, d):
    g = G.order_part(spark, d)
    return _union(counted.lru(g, c, ways=8).select(F.lit(c).alias("c"), "*") for c in CACHES)


L1 = """SELECT {w} AS width, count(*) AS writes, CAST(sum(CASE WHEN p IS NULL OR p <> l THEN 1 ELSE 0 END) AS BIGINT) AS misses FROM (SELECT l, lag(l) OVER (PARTITION BY l % 32 ORDER BY src, dst) AS p FROM (
 SELECT src, dst, base + pos // 16 AS l FROM (SELECT src, dst, dst >> {s} AS bn, row_number() OVER (PARTITION BY dst >> {s} ORDER BY src, dst) - 1 AS pos FROM edges) JOIN
 (SELECT bn, CAST(coalesce(sum((m + 15) // 16) OVER (ORDER BY bn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS base FROM (SELECT dst >> {s} AS bn, count(*) AS m FROM edges GROUP BY 1)) USING (bn)))"""
WIDTHS = (64, 512, 4096)


@query("l1_insertion_misses", with_graph("order_part", " UNION ALL ".join("SELECT * FROM (" + L1.format(w=w, s=w.bit_length() - 1) + ")" for w in WIDTHS)))
def _(spark, d):
    g = G.order_part(spark, d)
    return _union(counted.insertion_misses(g, w, 512) for w in WIDTHS)


def _compulsory_sql(width: int) -> str:
    s = width.bit_length() - 1
    return f"SELECT {width} AS width, (SELECT count(*) FROM (SELECT DISTINCT dst >> {s}, src >> 4 FROM edges)) AS cb_source, (SELECT count(*) FROM (SELECT DISTINCT dst >> {s}, dst >> 4 FROM edges)) AS cb_sum, (SELECT count(*) FROM edges) AS m, (SELECT count(DISTINCT dst >> {s}) FROM edges) AS blocks, (SELECT CAST(sum((c + 15) // 16) AS BIGINT) FROM (SELECT count(*) AS c FROM edges GROUP BY dst >> {s})) AS bins, (SELECT count(DISTINCT src >> 4) FROM edges) AS pb_source"


for _name, _g in (("traffic_cb_counted", "order_part"), ("traffic_pb_counted", "order_history_nat"), ("traffic_counts", "co_part")):
    query(_name, with_graph(_g, " UNION ALL ".join(f"SELECT * FROM ({_compulsory_sql(w)})" for w in WIDTHS)))(lambda spark, d, g=_g: (lambda x: _union(counted.compulsory(x, w).select(F.lit(w).alias("width"), "*") for w in WIDTHS))(G.SUITE[g](spark, d)))


ALL_WIDTHS = [1 << e for e in range(4, 16)]
SWEPT = {"order_part": "order_part", "order_history_nat": "order_history_nat", "kron_gen": kronecker_graph(12)}


@query("sweep_binwidth_traffic", " UNION ALL ".join(f"SELECT '{n}' AS graph, * FROM ({with_graph(g, ' UNION ALL '.join(f'SELECT * FROM ({_compulsory_sql(w)})' for w in ALL_WIDTHS))})" for n, g in SWEPT.items()))
def _(spark, d):
    return _union(counted.compulsory_sweep(_graph(spark, d, n), ALL_WIDTHS).select(F.lit(n).alias("graph"), "*") for n in SWEPT)


@query("combine_ratio", with_graph("order_part", " UNION ALL ".join(f"SELECT {w} AS width, m, left_over, round(left_over / m, 6) AS ratio FROM (SELECT (SELECT count(*) FROM edges) AS m, (SELECT count(*) FROM (SELECT DISTINCT src >> {w.bit_length() - 1}, dst FROM edges)) AS left_over)" for w in WIDTHS)))
def _(spark, d):
    g = G.order_part(spark, d)
    return _union(counted.combine_ratio(g, w).select(F.lit(w).alias("width"), "*") for w in WIDTHS)


# --- the suite: one row of traffic for each graph, pull simulated, the blocked strategies by the ledger with counted touches

GENERATED = {"uniform_gen": (uniform_graph(4096, 16), lambda spark: G.uniform(spark, 4096, 16)), "kron_gen": (kronecker_graph(12), lambda spark: G.kronecker(spark, 12))}
SUITE = (*G.SUITE, *GENERATED)
C, W = 512, 256


def _graph(spark, d, name):
    return GENERATED[name][1](spark) if name in GENERATED else G.SUITE[name](spark, d)


def _row(name: str, c: int = C, w: int = W) -> str:
    """A graph's row of traffic, and the share of edges whose ends lie within the cache."""
    return f"""SELECT '{name}' AS graph, n, m, misses, cb_source, pb_source, near,
 round(m / 16e0 + 2e0 * n / 16 + misses + n / 16e0 + n / 16e0, 3) AS pull_lines,
 round(2e0 * m / 16 + cb_source + n / 16e0 + n / 16e0, 3) AS cb_lines,
 round(m / 16e0 + 2e0 * n / 16 + pb_source + 4e0 * m / 16 + n / 16e0, 3) AS pb_lines,
 round(m / 16e0 + 2e0 * n / 16 + pb_source + 3e0 * m / 16 + n / 16e0, 3) AS dpb_lines
 FROM (SELECT (SELECT n FROM gn) AS n, (SELECT count(*) FROM edges) AS m, (SELECT misses FROM ({misses_sql('dst, src', 'src', c)})) AS misses,
 (SELECT count(*) FROM (SELECT DISTINCT dst >> {w.bit_length() - 1}, src >> 4 FROM edges)) AS cb_source, (SELECT count(DISTINCT src >> 4) FROM edges) AS pb_source,
 (SELECT count(*) FROM edges WHERE abs(src - dst) < {c}) AS near)"""


def suite_sql(body: str, suite=SUITE, c: int = C, w: int = W) -> str:
    """``body`` over t: one row for each graph."""
    one = " UNION ALL ".join(f"SELECT * FROM ({with_graph(GENERATED[g][0] if g in GENERATED else g, _row(g, c, w))})" for g in suite)
    return body.replace("FROM t", f"FROM ({one}) t")


def graph_traffics(g: G.Graph, points, b: int = 16):
    """One row for each (words of cache, width of blocks): the graph's lines per iteration under each strategy, the value streams as
    touched or simulated."""
    src = g.edges.agg(F.count_distinct(counted.line("src", b)).alias("pb_source"))  # one row
    one = counted.in_one_pass(g, list(points), b).join(F.broadcast(src)).withColumn("n", F.lit(g.n).cast("long"))
    x = lambda s: F.round(F.expr(s), 3)
    of = lambda i: F.element_at(F.array(*[F.lit(p[i]) for p in points]), (F.col("point") + 1).cast("int"))
    return one.select(
        F.lit(g.name).alias("graph"), of(0).alias("c"), of(1).alias("width"), "n", "m", "misses", "cb_source", "pb_source", "near",
        x("m / 16e0 + 2e0 * n / 16 + misses + n / 16e0 + n / 16e0").alias("pull_lines"), x("2e0 * m / 16 + cb_source + n / 16e0 + n / 16e0").alias("cb_lines"),
        x("m / 16e0 + 2e0 * n / 16 + pb_source + 4e0 * m / 16 + n / 16e0").alias("pb_lines"), x("m / 16e0 + 2e0 * n / 16 + pb_source + 3e0 * m / 16 + n / 16e0").alias("dpb_lines"),
    )


def graph_traffic(g: G.Graph, c: int = C, width: int = W, b: int = 16):
    """The same for one cache and width."""
    return graph_traffics(g, [(c, width)], b).drop("c", "width")


def suite_traffics(spark, d, points, suite=SUITE):
    """The rows of all graphs, one graph after the other: its edges are written once, and go (with what was shuffled for them) as soon as
    they are counted, so the disk holds one graph at a time."""
    rows = []
    for name in suite:
        g = _graph(spark, d, name)
        edges = cut(g.edges)
        rows.append(cut(graph_traffics(G.Graph(g.name, edges, g.n, g.symmetric), points)))
        discard(edges)
        del g, edges
        release(spark)
    return _union(rows)


def suite_traffic(spark, d, suite=SUITE):
    return suite_traffics(spark, d, [(C, W)], suite).drop("c", "width")


query("suite_traffic", suite_sql("SELECT * EXCLUDE near FROM t"))(lambda spark, d: suite_traffic(spark, d).drop("near"))
query("comm_reduction", suite_sql("SELECT graph, round(pull_lines / cb_lines, 6) AS cb, round(pull_lines / pb_lines, 6) AS pb, round(pull_lines / dpb_lines, 6) AS dpb FROM t"))(
    lambda spark, d: suite_traffic(spark, d).select("graph", *[F.round(F.col("pull_lines") / F.col(f"{s}_lines"), 6).alias(s) for s in ("cb", "pb", "dpb")])
)
query("requests_per_edge", suite_sql("SELECT graph, round(pull_lines / m, 6) AS pull, round(cb_lines / m, 6) AS cb, round(pb_lines / m, 6) AS pb, round(dpb_lines / m, 6) AS dpb FROM t"))(
    lambda spark, d: suite_traffic(spark, d).select("graph", *[F.round(F.col(f"{s}_lines") / F.col("m"), 6).alias(s) for s in ("pull", "cb", "pb", "dpb")])
)
query("vertex_traffic_share", suite_sql("SELECT graph, round(1 - (m / 16e0 + 2e0 * n / 16) / pull_lines, 6) AS share FROM t"))(
    lambda spark, d: suite_traffic(spark, d).select("graph", F.round(F.expr("1 - (m / 16e0 + 2e0 * n / 16) / pull_lines"), 6).alias("share"))
)
_ERROR = f"CASE WHEN misses > 0 THEN m * greatest(0e0, 1e0 - {C}e0 / n) / misses - 1 END"
query("model_vs_counted", suite_sql(f"SELECT graph, round(m * greatest(0e0, 1e0 - {C}e0 / n), 3) AS model_misses, misses, round({_ERROR}, 6) AS error FROM t"))(
    lambda spark, d: suite_traffic(spark, d).select("graph", F.round(F.expr(f"m * greatest(0e0, 1e0 - {C}e0 / n)"), 3).alias("model_misses"), "misses", F.round(F.expr(_ERROR), 6).alias("error"))
)

# reads and writes by strategy, as streams of a row of traffic
_WRITES = {"pull": "n / 16e0", "cb": "n / 16e0", "pb": "2e0 * m / 16 + n / 16e0", "dpb": "m / 16e0 + n / 16e0"}


_DETAIL = ", ".join(f"{{'strategy': '{s}', 'reads': round({s}_lines - ({w}), 3), 'writes': round({w}, 3)}}" for s, w in _WRITES.items())


@query("suite_detail", f"SELECT graph, x.strategy AS strategy, x.reads AS reads, x.writes AS writes, messages FROM ({suite_sql(f'SELECT graph, m AS messages, unnest([{_DETAIL}]) AS x FROM t')})")
def _(spark, d):
    per = [F.struct(F.lit(s).alias("strategy"), F.round(F.expr(f"{s}_lines - ({w})"), 3).alias("reads"), F.round(F.expr(w), 3).alias("writes")) for s, w in _WRITES.items()]
    return suite_traffic(spark, d).select("graph", F.col("m").alias("messages"), F.explode(F.array(*per)).alias("x")).select("graph", "x.*", "messages")


# the advisor: from n, k and a hint that one scan gives; how much more traffic its choice has than the counted best
ADVISED = (512, 2048, 8192)
_ADVICE_SQL = """SELECT graph, {c} AS c, advice, best, round(CASE advice WHEN 'pull' THEN pull_lines WHEN 'dpb' THEN dpb_lines ELSE cb_lines END / least(pull_lines, cb_lines, dpb_lines) - 1, 6) AS excess FROM (
 SELECT *, CASE WHEN pull_lines <= least(cb_lines, dpb_lines) THEN 'pull' WHEN dpb_lines <= cb_lines THEN 'dpb' ELSE 'cb' END AS best,
  CASE WHEN pu <= dp AND pu <= least(ce, cc) THEN 'pull' WHEN dp <= least(ce, cc) THEN 'dpb' WHEN ce <= cc THEN 'cb_edgelist' ELSE 'cb_csr' END AS advice FROM (
 SELECT *, 16 * k * (1 - near / m) * greatest(0e0, 1e0 - {c}e0 / n) + k + 4 AS pu, 4 * k + 4 AS dp, 2 * k + r + 2 AS ce, k + 3 * r + 2 AS cc FROM (SELECT *, m / n AS k, ceil(n / {w}e0) AS r FROM t)))"""


def _advised(spark, d, suite=SUITE):
    t = suite_traffics(spark, d, [(c, c // 2) for c in ADVISED], suite)
    p = t.select(F.col("c").alias("_c"), "*", F.expr("m / n").alias("k"), F.lit(16.0).alias("b"), F.ceil(F.col("n") / F.col("width")).alias("r"), F.expr("(1 - near / m) * greatest(0e0, 1e0 - c / n)").alias("miss"))
    a = model.advise_with_locality(p.withColumn("c", F.col("c").cast("double")), "miss")
    best = F.expr("CASE WHEN pull_lines <= least(cb_lines, dpb_lines) THEN 'pull' WHEN dpb_lines <= cb_lines THEN 'dpb' ELSE 'cb' END")
    chosen = F.expr("CASE advice WHEN 'pull' THEN pull_lines WHEN 'dpb' THEN dpb_lines ELSE cb_lines END / least(pull_lines, cb_lines, dpb_lines) - 1")
    return a.select("graph", F.col("_c").alias("c"), "advice", best.alias("best"), F.round(chosen, 6).alias("excess"))


query("advise_all_graphs", " UNION ALL ".join(suite_sql(_ADVICE_SQL.format(c=c, w=c // 2), c=c, w=c // 2) for c in ADVISED))(_advised)
query("labelling_effect", suite_sql("SELECT graph, misses, pull_lines, dpb_lines FROM t", ("order_history_nat", "order_history_rnd")))(lambda spark, d: suite_traffic(spark, d, ("order_history_nat", "order_history_rnd")).select("graph", "misses", "pull_lines", "dpb_lines"))


@query("skew_effect", " UNION ALL ".join(f"SELECT * EXCLUDE near FROM ({with_graph(g, _row(n))})" for n, (g, _) in GENERATED.items()))
def _(spark, d):
    return suite_traffic(spark, d, tuple(GENERATED)).drop("near")


SIZES, DEGREES, DENSE_N = (256, 1024, 4096, 16384, 65536), (2, 8, 16, 24, 36, 64), 1 << 14  # 64 blocks: the model's break-even is k = 31


def _sweep_sql(points, c: int = C, w: int = W):
    return " UNION ALL ".join(f"SELECT n, {k} AS k, round(pull_lines / m, 6) AS pull, round(cb_lines / m, 6) AS cb, round(dpb_lines / m, 6) AS dpb FROM ({with_graph(uniform_graph(n, k), _row('uniform_gen', c, w))})" for n, k in points)


def _sweep(spark, points, c: int = C, w: int = W):
    rows = (graph_traffic(G.uniform(spark, n, k), c, w).select("n", F.lit(k).alias("k"), *[F.round(F.col(f"{s}_lines") / F.col("m"), 6).alias(s) for s in ("pull", "cb", "dpb")]) for n, k in points)
    return _union(rows)


query("sweep_vertices", _sweep_sql([(n, 16) for n in SIZES], 2048, 1024))(lambda spark, d: _sweep(spark, [(n, 16) for n in SIZES], 2048, 1024))
query("sweep_degree", _sweep_sql([(DENSE_N, k) for k in DEGREES]))(lambda spark, d: _sweep(spark, [(DENSE_N, k) for k in DEGREES]))
# how many earlier orders of its customer an order may be linked to until blocks need fewer lines than fixed slots
query("degree_cutoff", "SELECT max(k) AS cutoff FROM (" + " UNION ALL ".join(f"SELECT {k} AS k, cb_lines AS cb, dpb_lines AS dpb FROM ({with_graph(history_graph(k), _row('order_history'))})" for k in DEGREES) + ") WHERE dpb < cb")(
    lambda spark, d: _union(graph_traffic(G.order_history(spark, d, k)).select(F.lit(k).alias("k"), F.col("cb_lines").alias("cb"), F.col("dpb_lines").alias("dpb")) for k in DEGREES).where("dpb < cb").agg(F.max("k").alias("cutoff"))
)


# --- graphs as such


@query("graph_stats", with_graph("order_part", "SELECT n, m, round(m / n, 6) AS k, touched FROM (SELECT (SELECT n FROM gn) AS n, count(*) AS m, count(DISTINCT src) AS touched FROM edges)"))
def _(spark, d):
    g = G.order_part(spark, d)
    return g.edges.agg(F.count("*").alias("m"), F.count_distinct("src").alias("touched")).select(F.lit(g.n).cast("long").alias("n"), "m", F.round(F.col("m") / g.n, 6).alias("k"), "touched")


def _stats_sql(g):
    return with_graph(g, f"SELECT '{g}' AS graph, n, (SELECT count(*) FROM edges) AS m, n - (SELECT count(DISTINCT src) FROM edges) AS dangling, (SELECT max(c) FROM (SELECT count(*) AS c FROM edges GROUP BY src)) AS max_outdeg FROM gn")


def _suite_stats(spark, d, suite):
    rows = []
    for name, f in suite.items():
        g = f(spark, d)
        o = g.out_degrees().agg(F.coalesce(F.sum("outdeg"), F.lit(0)).alias("m"), F.count("*").alias("s"), F.max("outdeg").alias("max_outdeg"))
        rows.append(o.select(F.lit(name).alias("graph"), F.lit(g.n).cast("long").alias("n"), "m", (F.lit(g.n) - F.col("s")).alias("dangling"), "max_outdeg"))
    return _union(rows)


query("suite_stats", " UNION ALL ".join(f"SELECT * FROM ({_stats_sql(g)})" for g in GRAPHS))(lambda spark, d: _suite_stats(spark, d, G.SUITE))

@query("degrees", with_graph("order_history", "SELECT range AS vid, coalesce(o, 0) AS outdeg, coalesce(i, 0) AS indeg FROM range((SELECT n FROM gn)) LEFT JOIN (SELECT src, count(*) AS o FROM edges GROUP BY 1) ON src = range LEFT JOIN (SELECT dst, count(*) AS i FROM edges GROUP BY 1) ON dst = range"))
def _(spark, d):
    return layout.degrees(G.order_history(spark, d))


@query("degree_histogram", with_graph("doc_token", "SELECT CAST(floor(log2(c)) AS BIGINT) AS bucket, count(*) AS vertices FROM (SELECT count(*) AS c FROM edges GROUP BY src) GROUP BY 1"))
def _(spark, d):
    return G.doc_token(spark, d).out_degrees().groupBy(F.floor(F.log2("outdeg")).alias("bucket")).agg(F.count("*").alias("vertices"))


@query("diagonal_spread", " UNION ALL ".join(f"SELECT * FROM ({with_graph(g, f'''SELECT '{g}' AS graph, count(*) AS m, round(avg(abs(src - dst)), 6) AS mean_distance, max(abs(src - dst)) AS max_distance, CAST(sum(CASE WHEN abs(src - dst) < 16 THEN 1 ELSE 0 END) AS BIGINT) AS within_line FROM edges''')})" for g in ("order_history", "order_history_nat", "order_history_rnd")))
def _(spark, d):
    return _union(layout.diagonal_spread(G.SUITE[g](spark, d)).select(F.lit(g).alias("graph"), "*") for g in ("order_history", "order_history_nat", "order_history_rnd"))


@query("relabel_natural", with_graph("order_history_nat", "SELECT src, dst FROM edges"))
def _(spark, d):
    return G.order_history_nat(spark, d).edges


@query("relabel_random", with_graph("order_history_rnd", "SELECT src, dst FROM edges"))
def _(spark, d):
    return G.order_history_rnd(spark, d).edges


@query("relabel_degree", with_graph("order_history", "SELECT x.l AS src, y.l AS dst FROM edges JOIN lab x ON x.vid = src JOIN lab y ON y.vid = dst", "lab AS MATERIALIZED (SELECT range AS vid, row_number() OVER (ORDER BY coalesce(k, 0) DESC, range) - 1 AS l FROM range((SELECT n FROM gn)) LEFT JOIN (SELECT src, count(*) AS k FROM edges GROUP BY src) ON src = range)"))
def _(spark, d):
    g = G.order_history(spark, d)
    return G.relabel(g, G.LABELLINGS["degree"](g), "by_degree").edges


@query("relabel_group", with_graph("order_history", "SELECT x.l AS src, y.l AS dst FROM edges JOIN lab x ON x.vid = src JOIN lab y ON y.vid = dst", "lab AS MATERIALIZED (SELECT range AS vid, row_number() OVER (ORDER BY coalesce(f, (SELECT n FROM gn)), range) - 1 AS l FROM range((SELECT n FROM gn)) LEFT JOIN (SELECT src, min(dst) AS f FROM edges GROUP BY src) ON src = range)"))
def _(spark, d):
    g = G.order_history(spark, d)
    return G.relabel(g, G.LABELLINGS["group"](g), "by_group").edges


# the draws are numbered by the given events
@query("gen_uniform", with_graph(uniform_graph(4096, 16, draws="(SELECT event_id AS range FROM events)"), "SELECT src, dst FROM edges"))
def _(spark, d):
    return G.uniform(spark, 4096, 16, draws=table(spark, d, "events").select(F.col("event_id").alias("id"))).edges


@query("gen_kron", with_graph(kronecker_graph(10, draws="(SELECT event_id AS range FROM events)"), "SELECT src, dst FROM edges"))
def _(spark, d):
    return G.kronecker(spark, 10, draws=table(spark, d, "events").select(F.col("event_id").alias("id"))).edges


@query("hll_touched_lines")
def _(spark, d):
    return counted.compulsory_approx(G.order_part(spark, d), 256)


__all__ = ["Window"]

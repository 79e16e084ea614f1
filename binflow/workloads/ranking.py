"""Queries: ranking under every strategy, its parts, and products with general matrices."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import bins
from ..operators import layout, propagate, rank, spmv
from ..session import table
from ..sources import graphs as G
from .oracle import rank_sql, rounds, with_graph
from .registry import query
from .timing import baselines

ROUNDS, WIDTH = 3, 2048
SHORT = {"g2b": "doc_token", "g3": "user_succession", "g5": "order_history", "g6": "co_part", "g7": "order_history_nat", "g9": "page_links"}


def _rank(strategy: str, graph: str):
    return lambda spark, d: rank.STRATEGIES[strategy](G.SUITE[graph](spark, d), WIDTH, iterations=ROUNDS, arith="fixed")


for _s in rank.STRATEGIES:
    query(f"rank_{_s}", rank_sql("order_part", ROUNDS))(_rank(_s, "order_part"))
for _s in ("pull", "pb", "dpb"):
    for _k, _g in SHORT.items():
        query(f"rank_{_s}__{_k}", rank_sql(_g, ROUNDS))(_rank(_s, _g))
query("rank_one_step", rank_sql("order_part", 1))(lambda spark, d: rank.one_step(G.order_part(spark, d), "fixed"))


@query("rank_pull_float", rank_sql("order_part", ROUNDS, "float"))
def _(spark, d):
    return rank.pull(G.order_part(spark, d), ROUNDS).select("vid", F.round("score", 12).alias("score"))


@query("rank_dpb_float", rank_sql("order_part", ROUNDS, "float"))
def _(spark, d):
    return rank.binned_fixed(G.order_part(spark, d), WIDTH, ROUNDS).select("vid", F.round("score", 12).alias("score"))


@query("rank_pull_shuffled", rank_sql("order_part", ROUNDS))
def _(spark, d):
    return rank.pull(G.order_part(spark, d), ROUNDS, arith="fixed", broadcast_bytes=0)


@query("rank_push_uncombined", rank_sql("order_part", ROUNDS))
def _(spark, d):
    return rank.push(G.order_part(spark, d), ROUNDS, arith="fixed", combine=False)


@query("rank_pb_salted", rank_sql("order_part", ROUNDS))
def _(spark, d):
    return rank.binned(G.order_part(spark, d), WIDTH, ROUNDS, arith="fixed", hub=5000)


@query("rank_pb_packed", rank_sql("order_part", ROUNDS))
def _(spark, d):
    return rank.binned(G.order_part(spark, d), WIDTH, ROUNDS, arith="fixed", packed=True)


@query("rank_cb_auto_storage", rank_sql("co_part", ROUNDS))
def _(spark, d):
    return rank.blocked(G.co_part(spark, d), 256, ROUNDS, storage="auto", arith="fixed")


@query("rank_auto", rank_sql("order_history_rnd", ROUNDS))
def _(spark, d):
    return rank.auto(G.order_history_rnd(spark, d), 512, ROUNDS, arith="fixed")


@query("rank_dpb_captured", rank_sql("order_part", ROUNDS))
def _(spark, d):
    return rank.binned_fixed(G.order_part(spark, d), WIDTH, ROUNDS, arith="fixed", capture=True)


@query("rank_dpb_single_precision_wire", with_graph("order_part", f"SELECT vid, round(score, 9) AS score FROM s{ROUNDS}", rounds(ROUNDS, "float").replace("sum(score / k)", "sum(CAST(CAST(score / k AS FLOAT) AS DOUBLE))")))
def _(spark, d):
    return rank.binned_fixed(G.order_part(spark, d), WIDTH, ROUNDS, wire="float").select("vid", F.round("score", 9).alias("score"))


@query("rank_cb_in_turn", with_graph("order_part", "SELECT dst, CAST(t AS BIGINT) AS total FROM (SELECT dst, sum(score // k) AS t FROM edges JOIN s0 ON vid = src JOIN deg USING (src) GROUP BY dst)", rounds(0)))
def _(spark, d):
    g = G.order_part(spark, d)
    return rank.blocked_in_turn(g, 4096, rank.start(g, "fixed"), "fixed")


LOST = "(SELECT CAST(sum(score) AS BIGINT) FROM s{i} ANTI JOIN deg ON vid = src)"


def _spread(iterations: int) -> str:
    """Rounds in which the score of vertices without out-edges is spread over all, in scaled integers."""
    out = rounds(0)
    for i in range(iterations):
        out += f", s{i + 1} AS MATERIALIZED (SELECT vid, CAST({3 * rank.SCALE} // (20 * n) + 17 * {LOST.format(i=i)} // (20 * n) + 17 * coalesce(t, 0) // 20 AS BIGINT) AS score FROM vs CROSS JOIN gn LEFT JOIN (SELECT dst, CAST(sum(score // k) AS BIGINT) AS t FROM edges JOIN s{i} ON vid = src JOIN deg USING (src) GROUP BY dst) ON dst = vid)"
    return out


@query("rank_dpb_dangling_uniform", with_graph("order_history", f"SELECT vid, score FROM s{ROUNDS}", _spread(ROUNDS)))
def _(spark, d):
    return rank.binned_fixed(G.order_history(spark, d), WIDTH, ROUNDS, arith="fixed", dangling="uniform")


@query("rank_pull_dangling_uniform", with_graph("order_history", """SELECT vid, round(0.15e0 / n + 0.85e0 * coalesce(t, 0) + 0.85e0 * (SELECT sum(score) FROM s0 ANTI JOIN deg ON vid = src) / n, 12) AS score
 FROM vs CROSS JOIN gn LEFT JOIN (SELECT dst, sum(score / k) AS t FROM edges JOIN s0 ON vid = src JOIN deg USING (src) GROUP BY dst) ON dst = vid""", rounds(0, "float")))
def _(spark, d):
    return rank.pull(G.order_history(spark, d), 1, dangling="uniform").select("vid", F.round("score", 12).alias("score"))


@query("rank_top10", with_graph("order_part", f"SELECT vid, score FROM s{ROUNDS} ORDER BY score DESC, vid LIMIT 10", rounds(ROUNDS)))
def _(spark, d):
    return rank.binned_fixed(G.order_part(spark, d), WIDTH, ROUNDS, arith="fixed").orderBy(F.desc("score"), "vid").limit(10)


@query("pull_push_diff", with_graph("order_part", "SELECT n AS vertices, CAST(0 AS BIGINT) AS max_diff, CAST(0 AS BIGINT) AS unmatched FROM gn"))
def _(spark, d):
    g = G.order_part(spark, d)
    return _difference(rank.pull(g, 2, arith="fixed"), rank.push(g, 2, arith="fixed"))


def _difference(a, b):
    both = a.select("vid", F.col("score").alias("x")).join(b.select("vid", F.col("score").alias("y")), "vid", "full")
    return both.agg(F.count("*").alias("vertices"), F.coalesce(F.max(F.abs(F.col("x") - F.col("y"))), F.lit(0)).alias("max_diff"), F.coalesce(F.sum((F.col("x").isNull() | F.col("y").isNull()).cast("long")), F.lit(0)).alias("unmatched"))


@query("strategy_max_diff", "SELECT unnest(['push', 'cb_push_edgelist', 'cb_push_csr', 'cb_pull', 'cb_2d', 'pb', 'dpb']) AS strategy, (SELECT max(user_id) + 1 FROM events) AS vertices, CAST(0 AS BIGINT) AS max_diff, CAST(0 AS BIGINT) AS unmatched")
def _(spark, d):
    g = G.user_succession(spark, d)
    ref, out = rank.pull(g, 2, arith="fixed"), None
    for s, f in rank.STRATEGIES.items():
        if s != "pull":
            row = _difference(ref, f(g, 32, iterations=2, arith="fixed")).select(F.lit(s).alias("strategy"), "*")
            out = row if out is None else out.unionByName(row)
    return out


MOST, TOLERANCE = 30, 1e-4


def _converged() -> str:
    """All rounds that may be needed, the change of each, and the scores of the first one within the tolerance."""
    change = " UNION ALL ".join(f"SELECT {i} AS i, sum(abs(x.score - y.score)) AS c FROM s{i} x JOIN s{i - 1} y USING (vid)" for i in range(1, MOST + 1))
    scores = " UNION ALL ".join(f"SELECT {i} AS i, vid, score FROM s{i}" for i in range(1, MOST + 1))
    more = f"changes AS MATERIALIZED ({change}), stop AS (SELECT coalesce(min(i) FILTER (c <= {TOLERANCE!r}), {MOST}) AS i FROM changes)"
    body = f"SELECT vid, round(score, 12) AS score, CAST(i AS INTEGER) AS rounds, round(c, 9) AS change FROM ({scores}) JOIN stop USING (i) JOIN changes USING (i)"
    return with_graph("user_succession", body, rounds(MOST, "float") + ", " + more)


@query("rank_converged", _converged())
def _(spark, d):
    scores, i, change = rank.until(G.user_succession(spark, d), TOLERANCE, MOST)
    return scores.select("vid", F.round("score", 12).alias("score"), F.lit(i).alias("rounds"), F.round(F.lit(change), 9).alias("change"))


@query("pb_bins", with_graph("order_part", f"SELECT dst >> 11 AS bin_id, count(*) AS messages, CAST(sum(score // k) AS BIGINT) AS contrib FROM edges JOIN s0 ON vid = src JOIN deg USING (src) GROUP BY 1", rounds(0)))
def _(spark, d):
    g = G.order_part(spark, d)
    return rank.fill(g.edges, rank.start(g, "fixed"), WIDTH, "fixed").groupBy("bin_id").agg(F.count("*").alias("messages"), F.sum("contrib").alias("contrib"))


_SUMS = with_graph("order_part", "SELECT dst >> 11 AS bin_id, dst, CAST(sum(score // k) AS BIGINT) AS total FROM edges JOIN s0 ON vid = src JOIN deg USING (src) GROUP BY 1, 2", rounds(0))


@query("pb_accumulate", _SUMS)
def _(spark, d):
    g = G.order_part(spark, d)
    return rank.drain(rank.fill(g.edges, rank.start(g, "fixed"), WIDTH, "fixed"))


@query("pb_accumulate_salted", _SUMS)
def _(spark, d):
    g = G.order_part(spark, d)
    e, _ = rank.bin_parts(rank.with_degrees(g), WIDTH, 5000)
    messages = rank.along(e, rank.State(None, rank.first_share(g.n, "fixed")), "fixed")
    return rank.drain(messages.repartition(F.col("bin_id"), F.col("part")), "part")


CHUNKS = "d AS (SELECT range AS vid, coalesce(k, 0) AS k FROM range((SELECT n FROM gn)) LEFT JOIN (SELECT src, count(*) AS k FROM edges GROUP BY src) ON src = range), p AS (SELECT vid, CAST(coalesce(sum(k) OVER (ORDER BY vid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before, k FROM d), ch AS MATERIALIZED (SELECT vid, least(before * 8 // (SELECT count(*) FROM edges), 7) AS chunk_id FROM p)"


@query("edge_balanced_chunks", with_graph("order_part", "SELECT vid, chunk_id FROM ch", CHUNKS))
def _(spark, d):
    return layout.edge_balanced_chunks(G.order_part(spark, d), 8)


@query("pb_worker_bins", with_graph("order_part", "SELECT chunk_id, dst >> 11 AS bin_id, count(*) AS n FROM edges JOIN ch ON vid = src GROUP BY 1, 2", CHUNKS))
def _(spark, d):
    return layout.bin_sizes(G.order_part(spark, d), 8, WIDTH)


@query("bin_capacity", with_graph("order_part", "SELECT bin_id, CAST(sum(n) AS BIGINT) AS messages, max(n) AS largest FROM (SELECT chunk_id, dst >> 11 AS bin_id, count(*) AS n FROM edges JOIN ch ON vid = src GROUP BY 1, 2) GROUP BY 1", CHUNKS))
def _(spark, d):
    return layout.bin_sizes(G.order_part(spark, d), 8, WIDTH).groupBy("bin_id").agg(F.sum("n").alias("messages"), F.max("n").alias("largest"))


@query("range_join_chunks", with_graph("order_part", "SELECT chunk_id, count(*) AS vertices, min(vid) AS lo, max(vid) + 1 AS hi FROM ch GROUP BY 1", CHUNKS))
def _(spark, d):
    g = G.order_part(spark, d)
    bounds = layout.chunk_bounds(g, 8)  # one row a worker
    v = g.vertices()
    return v.join(F.broadcast(bounds), (v.vid >= bounds.lo) & (v.vid < bounds.hi)).groupBy("chunk_id").agg(F.count("*").alias("vertices"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))


@query("csr_offsets", with_graph("order_part", 'SELECT vid, before AS "first" FROM p', CHUNKS))
def _(spark, d):
    return layout.csr_offsets(G.order_part(spark, d))


PLAN = "SELECT src >> 11 AS chunk_id, dst >> 11 AS bin_id, count(*) AS slots, CAST(sum(src % 2048) AS BIGINT) AS src_sum, CAST(sum(dst % 2048) AS BIGINT) AS dst_sum FROM edges GROUP BY 1, 2"


def _plan_sums(p):
    return p.select("chunk_id", "bin_id", F.size("src_off").cast("long").alias("slots"), *[F.aggregate(c, F.lit(0).cast("long"), lambda s, x: s + x).alias(n) for c, n in (("src_off", "src_sum"), ("dst_off", "dst_sum"))])


@query("dpb_plan", with_graph("order_part", PLAN))
def _(spark, d):
    return _plan_sums(rank.slot_plan(G.order_part(spark, d), WIDTH))


@query("dpb_plan_capture", with_graph("order_part", PLAN))
def _(spark, d):
    return _plan_sums(rank.captured_plan(G.order_part(spark, d), WIDTH)[0])


@query("dpb_slots", with_graph("order_history", "SELECT src, dst, row_number() OVER (PARTITION BY src >> 11, dst >> 11 ORDER BY src, dst) - 1 AS slot FROM edges"))
def _(spark, d):
    w = Window.partitionBy(bins.bin_of("src", WIDTH), bins.bin_of("dst", WIDTH)).orderBy("src", "dst")
    return G.order_history(spark, d).edges.select("src", "dst", (F.row_number().over(w) - 1).cast("long").alias("slot"))


@query("packed_payload", with_graph("order_part", "SELECT src >> 11 AS chunk_id, dst >> 11 AS bin_id, count(*) AS messages, CAST(sum(score // k) AS BIGINT) AS contrib FROM edges JOIN s0 ON vid = src JOIN deg USING (src) GROUP BY 1, 2", rounds(0)))
def _(spark, d):
    g = G.order_part(spark, d)
    p = rank.emit(rank.slot_plan(g, WIDTH).select("chunk_id", "bin_id", "src_off"), rank.pack(rank.start(g, "fixed"), WIDTH, "fixed"))
    return p.select("chunk_id", "bin_id", F.size("contribs").cast("long").alias("messages"), F.aggregate("contribs", F.lit(0).cast("long"), lambda s, x: s + x).alias("contrib"))


@query("coalesced_lines", with_graph("order_part", "SELECT chunk_id, count(*) AS buffers, CAST(sum(n // 16) AS BIGINT) AS full_lines, CAST(sum(CASE WHEN n % 16 > 0 THEN 1 ELSE 0 END) AS BIGINT) AS partial_lines FROM (SELECT src >> 11 AS chunk_id, dst >> 11 AS bin_id, count(*) AS n FROM edges GROUP BY 1, 2) GROUP BY 1"))
def _(spark, d):
    n = G.order_part(spark, d).edges.groupBy(bins.bin_of("src", WIDTH).alias("chunk_id"), bins.bin_of("dst", WIDTH).alias("bin_id")).agg(F.count("*").alias("n"))
    return n.groupBy("chunk_id").agg(F.count("*").alias("buffers"), F.sum(F.expr("n div 16")).alias("full_lines"), F.sum(F.when(F.col("n") % 16 > 0, 1).otherwise(0)).alias("partial_lines"))


@query("bin_shift_equiv", with_graph("order_part", "SELECT count(*) AS edges, count(*) AS equal FROM edges"))
def _(spark, d):
    e = G.order_part(spark, d).edges
    return e.agg(F.count("*").alias("edges"), F.sum((bins.bin_of("dst", WIDTH) == F.floor(F.col("dst") / WIDTH)).cast("long")).alias("equal"))


@query("adjacency_roundtrip", with_graph("order_part", "SELECT src AS vid, count(*) AS degree, CAST(sum(dst) AS BIGINT) AS dst_sum FROM edges GROUP BY 1"))
def _(spark, d):
    e = layout.from_adjacency(layout.adjacency(G.order_part(spark, d)))
    return e.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("degree"), F.sum("dst").alias("dst_sum"))


@query("block_pruning", with_graph("order_part", "SELECT dst >> 11 AS block_id, count(*) AS m FROM edges WHERE dst >= 4096 AND dst < 6144 GROUP BY 1"))
def _(spark, d):
    from ..sources.files import write_blocks

    path = write_blocks(G.order_part(spark, d), WIDTH)
    return spark.read.parquet(path).where("block_id = 2").groupBy(F.col("block_id").cast("long").alias("block_id")).agg(F.count("*").alias("m"))


# --- direction of delivery


@query("join_broadcast_contrib", _SUMS)
def _(spark, d):
    g = G.order_part(spark, d)
    c = rank.sent(rank.start(g, "fixed"), "fixed")
    c = F.broadcast(c) if g.n * 16 <= rank.BROADCAST_BYTES else c
    return g.edges.join(c, "src").groupBy(bins.bin_of("dst", WIDTH).alias("bin_id"), "dst").agg(F.sum("contrib").alias("total"))


@query("join_shuffle_contrib", _SUMS)
def _(spark, d):
    g = G.order_part(spark, d)
    c = rank.sent(rank.start(g, "fixed"), "fixed").hint("merge")
    return g.edges.join(c, "src").groupBy(bins.bin_of("dst", WIDTH).alias("bin_id"), "dst").agg(F.sum("contrib").alias("total"))


# --- stand-ins of compared code bases: the sums of one iteration


def _stand_in(name):
    def run(spark, d):
        g = G.order_part(spark, d)
        sums = baselines(g, WIDTH)[name](rank.start(g))
        return sums.toDF("dst", "total").select("dst", F.round("total", 12).alias("total"))

    return run


for _b in ("tiled_spmv", "no_layout", "generic_program", "frontier_of_all"):
    query(f"baseline_{_b}", with_graph("order_part", "SELECT dst, round(sum(score / k), 12) AS total FROM edges JOIN s0 ON vid = src JOIN deg USING (src) GROUP BY 1", rounds(0, "float")))(_stand_in(_b))


# --- frontier


FRONT = "front AS (SELECT range AS vid FROM range((SELECT n FROM gn)) WHERE range % 100 < {p})"


@query("frontier_pb", with_graph("order_part", "SELECT dst, CAST(sum(score // k) AS BIGINT) AS value FROM edges JOIN s0 ON vid = src JOIN deg USING (src) WHERE src % 100 < 10 GROUP BY 1", rounds(0)))
def _(spark, d):
    g = G.order_part(spark, d)
    state = rank.start(g, "fixed").where("outdeg > 0")
    return propagate.propagate(g.edges, state, F.expr("score div outdeg"), "sum", WIDTH, g.vertices().where("vid % 100 < 10"))


@query("frontier_traffic", " UNION ALL ".join(f"SELECT * FROM ({with_graph('order_part', f'SELECT {p} AS percent, count(*) AS pb_messages, (SELECT count(*) FROM edges) AS cb_edges FROM edges WHERE src % 100 < {p}')})" for p in (1, 10, 100)))
def _(spark, d):
    g, out = G.order_part(spark, d), None
    for p in (1, 10, 100):
        m = g.edges.join(g.vertices().where(f"vid % 100 < {p}").withColumnRenamed("vid", "src"), "src", "left_semi").agg(F.count("*").alias("pb_messages"))
        row = m.select(F.lit(p).alias("percent"), "pb_messages", F.lit(g.edges.count()).cast("long").alias("cb_edges"))
        out = row if out is None else out.unionByName(row)
    return out


# --- vertex programs


def _walk(start: str, step: str, graph: str = "order_history", least: int = 4) -> str:
    ctes = f"w0 AS MATERIALIZED ({start})"
    for i in range(least):
        ctes += f", w{i + 1} AS MATERIALIZED (SELECT vid, min(value) AS value FROM (SELECT * FROM w{i} UNION ALL SELECT dst, {step} FROM ed JOIN w{i} ON vid = src) GROUP BY vid)"
    return with_graph(graph, f"SELECT vid, value FROM w{least}", ctes)


@query("propagate_min_labels", _walk("SELECT range AS vid, range AS value FROM range((SELECT n FROM gn))", "value", "turn_chain", 8).replace("FROM ed JOIN", "FROM (SELECT src, dst FROM edges UNION ALL SELECT dst, src FROM edges) ed JOIN"))
def _(spark, d):
    g = G.turn_chain(spark, d)
    both = G.Graph(g.name, G.both_ways(g.edges, "src", "dst"), g.n, True)
    return propagate.min_labels(both, None)


def _least(step: str) -> str:
    """Least values from vertex 0 until nothing changes."""
    graph = with_graph("order_part", "").removeprefix("WITH ")
    return f"""WITH RECURSIVE {graph}, w(vid, value) USING KEY (vid) AS (SELECT CAST(0 AS BIGINT), CAST(0 AS BIGINT) UNION
 SELECT dst, CAST(min(w.value + {step}) AS BIGINT) FROM w JOIN edges ON w.vid = src LEFT JOIN recurring.w AS old ON old.vid = dst
 WHERE old.vid IS NULL OR w.value + {step} < old.value GROUP BY dst) SELECT vid, value FROM w"""


@query("propagate_hops", _least("1"))
def _(spark, d):
    return propagate.hops(G.order_part(spark, d), 0, None)


@query("propagate_weighted_dist", _least("1 + (src + dst) % 7"))
def _(spark, d):
    g = G.order_part(spark, d)
    return propagate.distances(g, g.edges.withColumn("w", 1 + (F.col("src") + F.col("dst")) % 7), 0, None)


# --- products


MATRICES = {
    "part_supplier": ("l_partkey", "l_suppkey", "l_quantity", "lineitem"),
    "customer_part": ("o_custkey", "l_partkey", "l_extendedprice", "lineitem JOIN orders ON l_orderkey = o_orderkey"),
}


def _matrix(spark, d, name):
    r, c, v, _s = MATRICES[name]
    t = table(spark, d, "lineitem")
    if name == "customer_part":
        t = t.join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return t.groupBy(F.col(r).alias("row"), F.col(c).alias("col")).agg(F.sum(v).alias("val"))


def _product_sql(name):
    r, c, v, s = MATRICES[name]
    return f'WITH m AS (SELECT {r} AS "row", {c} AS col, sum({v}) AS val FROM {s} GROUP BY 1, 2) SELECT "row", round(sum(val * (1e0 + col % 10)), 2) AS y FROM m GROUP BY 1'


def _x(m):
    return m.select("col").distinct().withColumn("x", 1.0 + F.col("col") % 10)


for _st in ("pull", "push", "cb", "pb", "dpb"):
    query(f"spmv_weighted_{_st}", _product_sql("part_supplier"))(lambda spark, d, s=_st: (lambda m: spmv.spmv(m, _x(m), s, 64).select("row", F.round("y", 2).alias("y")))(_matrix(spark, d, "part_supplier")))
query("spmv_rect", _product_sql("customer_part"))(lambda spark, d: (lambda m: spmv.spmv(m, _x(m), "pb", 256).select("row", F.round("y", 2).alias("y")))(_matrix(spark, d, "customer_part")))
query("spmv_tiled", _product_sql("part_supplier"))(lambda spark, d: (lambda m: spmv.spmv_tiled(m, _x(m), 64).select("row", F.round("y", 2).alias("y")))(_matrix(spark, d, "part_supplier")))


@query("spmv_page_token", "SELECT page_id AS \"row\", CAST(count(*) AS DOUBLE) AS y FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS token FROM pages) GROUP BY 1")
def _(spark, d):
    m = G.page_tokens(spark, d).select(F.col("page_id").alias("row"), F.xxhash64("token").alias("col"))
    return spmv.spmv(m, m.select("col").distinct().withColumn("x", F.lit(1.0)), "pb", 256, weight=None)


@query("spmv_vector_dims", "SELECT vec_id AS \"row\", round(list_sum(list_transform(generate_series(1, 64), lambda i: CAST(embedding[i] AS DOUBLE) * i)), 4) AS y FROM embeddings")
def _(spark, d):
    m = table(spark, d, "embeddings").select(F.col("vec_id").alias("row"), F.posexplode("embedding").alias("col", "val")).select("row", F.col("col").cast("long"), F.col("val").cast("double"))
    x = spark.range(64).select(F.col("id").alias("col"), (F.col("id") + 1).cast("double").alias("x"))
    return spmv.spmv(m, x, "pull", broadcast_rows=64).select("row", F.round("y", 4).alias("y"))

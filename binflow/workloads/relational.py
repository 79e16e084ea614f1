"""Queries: the relational operators around graphs (scans, sets, joins, windows, scalar functions) and streams' batch twins."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import layout, rank
from ..session import table
from ..sources import graphs as G
from ..streaming import edges as S
from .oracle import rounds, with_graph
from .registry import query


@query("scan_filter_project", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")
def _(spark, d):
    return table(spark, d, "lineitem").where("l_quantity > 45 and l_returnflag = 'R'").select("l_orderkey", "l_partkey")


RAW = "SELECT user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events"


def _raw(spark, d):
    return G.succession(spark, d).select("src", "dst")


@query("edges_clean", f"SELECT DISTINCT src, dst FROM ({RAW}) WHERE src <> dst")
def _(spark, d):
    return G.clean(_raw(spark, d))


@query("symmetrize", f"SELECT src, dst FROM ({RAW}) WHERE src <> dst UNION SELECT dst, src FROM ({RAW}) WHERE src <> dst")
def _(spark, d):
    return G.both_ways(G.clean(_raw(spark, d)), "src", "dst").distinct()


@query("mutual_edges", with_graph("user_succession", "SELECT src, dst FROM edges INTERSECT SELECT dst, src FROM edges"))
def _(spark, d):
    e = G.user_succession(spark, d).edges
    return e.intersect(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


@query("one_way_edges", with_graph("user_succession", "SELECT src, dst FROM edges EXCEPT SELECT dst, src FROM edges"))
def _(spark, d):
    e = G.user_succession(spark, d).edges
    return e.subtract(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


@query("dup_edges_removed", f"SELECT src, dst FROM ({RAW}) WHERE src <> dst EXCEPT ALL SELECT DISTINCT src, dst FROM ({RAW}) WHERE src <> dst")
def _(spark, d):
    raw = _raw(spark, d).where("src <> dst")
    return raw.exceptAll(raw.distinct())


@query("intersect_all_edges", f"SELECT src, dst FROM ({RAW}) WHERE src <> dst INTERSECT ALL SELECT dst, src FROM ({RAW}) WHERE src <> dst")
def _(spark, d):
    raw = _raw(spark, d).where("src <> dst")
    return raw.intersectAll(raw.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


@query("dangling_vertices", with_graph("order_history", "SELECT range AS vid FROM range((SELECT n FROM gn)) WHERE range NOT IN (SELECT src FROM edges)"))
def _(spark, d):
    g = G.order_history(spark, d)
    return g.vertices().join(g.edges.withColumnRenamed("src", "vid"), "vid", "left_anti")


for _n in ("co_part", "doc_token", "page_links", "vector_similarity", "order_history", "turn_chain"):
    query(f"{_n}_edges", with_graph(_n, "SELECT src, dst FROM edges"))(lambda spark, d, n=_n: G.SUITE[n](spark, d).edges)


@query("events_json_key_graph", "SELECT event_type, user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1, 2, 3")
def _(spark, d):
    k = F.from_json("props", "k long")["k"]
    return table(spark, d, "events").groupBy("event_type", F.col("user_id").alias("src"), k.alias("k")).agg(F.count("*").alias("n"))


@query("succession_by_day", f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS edges FROM (SELECT ts, {RAW.removeprefix('SELECT ')}) WHERE src <> dst GROUP BY 1")
def _(spark, d):
    return G.succession(spark, d).where("src <> dst").groupBy(F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("edges"))


@query("interval_succession", "SELECT a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def _(spark, d):
    return S.within_hours(table(spark, d, "events"), 6)


@query("asof_rank_at_event", with_graph("user_succession", "SELECT event_id, s.score AS score FROM events JOIN s2 s ON s.vid = user_id WHERE (event_id % 10) >= 5 UNION ALL SELECT event_id, s.score FROM events JOIN s1 s ON s.vid = user_id WHERE (event_id % 10) < 5", rounds(2)))
def _(spark, d):
    g = G.user_succession(spark, d)
    e = table(spark, d, "events")
    # snapshots taken at places 0 and 5 of every ten events: after one round and after two
    one, two = rank.pull(g, 1, arith="fixed"), rank.pull(g, 2, arith="fixed")
    snaps = one.select("vid", F.lit(0).alias("at"), "score").unionByName(two.select("vid", F.lit(5).alias("at"), "score"))
    both = e.select(F.col("user_id").alias("vid"), (F.col("event_id") % 10).cast("int").alias("at"), F.lit(1).alias("kind"), "event_id", F.lit(None).cast("long").alias("score"))
    both = both.unionByName(snaps.select("vid", "at", F.lit(0).alias("kind"), F.lit(None).cast("long").alias("event_id"), "score"))
    w = Window.partitionBy("vid").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("score", F.last("score", ignorenulls=True).over(w)).where("kind = 1").select("event_id", "score")


@query("neighbors_topk", with_graph("order_part", "SELECT src, dst, CAST(r AS INTEGER) AS place FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst DESC) AS r FROM edges) WHERE r <= 3"))
def _(spark, d):
    a = layout.adjacency(G.order_part(spark, d))
    top = F.slice(F.reverse("nbrs"), 1, 3)
    return a.select(F.col("vid").alias("src"), F.posexplode(top).alias("place", "dst")).select("src", "dst", (F.col("place") + 1).alias("place"))


@query("rank_topk_per_group", with_graph("order_part", "SELECT vid, seg, CAST(r AS INTEGER) AS r, CAST(dr AS INTEGER) AS dr, CAST(q AS INTEGER) AS q FROM (SELECT o_orderkey AS vid, o_orderpriority AS seg, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY o_orderpriority ORDER BY score DESC, o_orderkey) AS q FROM orders JOIN s1 ON vid = o_orderkey WINDOW w AS (PARTITION BY o_orderpriority ORDER BY score DESC)) WHERE r <= 5", rounds(1)))
def _(spark, d):
    s = rank.one_step(G.order_part(spark, d), "fixed")
    x = table(spark, d, "orders").select(F.col("o_orderkey").alias("vid"), F.col("o_orderpriority").alias("seg")).join(s, "vid")
    w = Window.partitionBy("seg").orderBy(F.desc("score"))
    return x.select("vid", "seg", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.partitionBy("seg").orderBy(F.desc("score"), "vid")).alias("q")).where("r <= 5")


@query("range_frame_events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def _(spark, d):
    sec = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000)
    e = table(spark, d, "events").withColumn("sec", sec)
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)).alias("last_hour"))


@query("nation_region_product", 'SELECT n_regionkey AS "row", CAST(sum(1 + n_nationkey % 3) AS DOUBLE) AS y FROM nation GROUP BY 1')
def _(spark, d):
    from ..operators.spmv import spmv

    m = table(spark, d, "nation").select(F.col("n_regionkey").cast("long").alias("row"), F.col("n_nationkey").cast("long").alias("col"))
    x = m.select("col", (1 + F.col("col") % 3).cast("double").alias("x"))
    return spmv(m, x, "pull", weight=None, broadcast_rows=25).select(F.col("row").cast("int").alias("row"), "y")


@query("lateral_best_neighbour", with_graph("user_succession", "SELECT src AS vid, max(dst) AS best FROM edges GROUP BY 1"))
def _(spark, d):
    G.user_succession(spark, d).edges.createOrReplaceTempView("_succession")
    return spark.sql("SELECT v.src AS vid, b.best FROM (SELECT DISTINCT src FROM _succession) v, LATERAL (SELECT max(dst) AS best FROM _succession e WHERE e.src = v.src) b")


@query("page_url_parts", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, coalesce(regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1), '') AS path FROM pages")
def _(spark, d):
    return table(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.coalesce(F.parse_url("url", F.lit("PATH")), F.lit("")).alias("path"))


# --- batch twins of the streams

TS = "events"


@query("stream_tumbling_edges", "SELECT epoch_us(date_trunc('day', ts)) // 1000000 AS day, user_id // 16 AS bin_id, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, d):
    return S.tumbling(S.timed(table(spark, d, "events"))).select(F.unix_seconds("start").alias("day"), "bin_id", "n")


@query("stream_sliding_edges", "SELECT s AS \"start\", count(*) AS n FROM (SELECT unnest([(epoch_us(ts) // 86400000000) * 86400, (epoch_us(ts) // 86400000000 - 1) * 86400]) AS s FROM events) GROUP BY 1")
def _(spark, d):
    return S.sliding(S.timed(table(spark, d, "events"))).select(F.unix_seconds("start").alias("start"), "n")


@query("stream_session_users", "SELECT user_id, CAST(min(t) // 1000000 AS BIGINT) AS \"start\", count(*) AS n FROM (SELECT user_id, t, sum(CASE WHEN p IS NULL OR t - p >= 21600000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY t) AS s FROM (SELECT user_id, epoch_us(ts) AS t, lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events)) GROUP BY user_id, s")
def _(spark, d):
    return S.sessions(S.timed(table(spark, d, "events"))).select("user_id", F.unix_seconds("start").alias("start"), "n")


@query("stream_static_rank", with_graph("user_succession", "SELECT event_id, score FROM events JOIN s2 ON vid = user_id", rounds(2)))
def _(spark, d):
    return S.with_rank(table(spark, d, "events"), rank.pull(G.user_succession(spark, d), 2, arith="fixed")).select("event_id", "score")

"""Queries over whole tables and to the end, beside those with a filter or a fixed number of rounds."""

import pytest

from binflow.sources import graphs as G
from binflow.workloads import ORACLES, QUERIES

from .conftest import same_rows


@pytest.mark.parametrize("name", ["rank_dpb__g2b", "doc_token_edges", "degree_histogram", "suite_stats", "propagate_hops", "propagate_weighted_dist", "rank_converged", "rank_dpb_single_precision_wire", "cache_lru_two_ways", "cache_lru_one_way", "relabel_degree", "relabel_group", "sweep_binwidth_traffic", "edges_clean", "succession_by_day", "vector_similarity_edges", "spmv_weighted_cb", "rank_pb_salted", "rank_pb_packed", "rank_auto", "rank_dpb_dangling_uniform"])
def test_against_sql(spark, sf, duck, name):
    same_rows(QUERIES[name](spark, sf).toPandas(), duck.sql(ORACLES[name]).df(), 9)


def test_long_documents_are_in_the_graph(spark, sf, duck):
    want = duck.sql("SELECT count(*) FROM (SELECT DISTINCT doc_id, unnest(string_split(text, ' ')) AS token FROM documents) WHERE token <> ''").fetchall()[0][0]
    assert G.doc_token(spark, sf).edges.count() == 2 * want


def least(edges, source):
    """Dijkstra's distances by (src, dst, w)."""
    import heapq

    out, done, heap = {}, {}, [(0, source)]
    for s, t, w in edges:
        out.setdefault(s, []).append((t, w))
    while heap:
        x, v = heapq.heappop(heap)
        if v not in done:
            done[v] = x
            for t, w in out.get(v, ()):
                heapq.heappush(heap, (x + w, t))
    return done


@pytest.mark.parametrize("name, weight", [("propagate_hops", lambda s, t: 1), ("propagate_weighted_dist", lambda s, t: 1 + (s + t) % 7)])
def test_distances_to_the_end(spark, sf, name, weight):
    edges = [(r["src"], r["dst"], weight(r["src"], r["dst"])) for r in G.order_part(spark, sf).edges.collect()]
    assert {r["vid"]: r["value"] for r in QUERIES[name](spark, sf).collect()} == least(edges, 0)


def test_labels_of_a_long_conversation(spark, tmp_path):
    spark.sql("SELECT 1L AS conv_id, id AS turn, 'user' AS role, 'x' AS text FROM range(14)").coalesce(1).write.parquet(str(tmp_path / "conversations.parquet"))
    assert {r["value"] for r in QUERIES["propagate_min_labels"](spark, str(tmp_path)).collect()} == {0}


def test_every_event_counts(spark, sf, duck):
    got = QUERIES["events_json_key_graph"](spark, sf).toPandas()
    same_rows(got, duck.sql(ORACLES["events_json_key_graph"]).df())
    assert got["n"].sum() == duck.sql("SELECT count(*) FROM events").fetchall()[0][0]

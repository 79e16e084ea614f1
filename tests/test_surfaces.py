import numpy as np
import pytest

from binflow.functions import udfs
from binflow.operators import layout, propagate, rank, spmv
from binflow.sources import files
from binflow.sources import graphs as G

from .test_rank import T0, graph


@pytest.mark.parametrize("kind", ["text", "csv", "json", "orc", "parquet"])
def test_edge_lists_round_trip(spark, tmp_path, kind):
    e = spark.createDataFrame(T0, "src long, dst long")
    files.write_edges(e, f"{tmp_path}/e", kind)
    assert sorted(map(tuple, files.read_edges(spark, f"{tmp_path}/e", kind).collect())) == sorted(T0)


def test_weighted_text_and_adjacency(spark, tmp_path):
    e = spark.createDataFrame([(0, 1, 0.5), (2, 0, 3.0)], files.WEIGHTED)
    files.write_edges(e, f"{tmp_path}/w")
    assert sorted(map(tuple, files.read_edges(spark, f"{tmp_path}/w", weighted=True).collect())) == [(0, 1, 0.5), (2, 0, 3.0)]
    files.write_adjacency(layout.adjacency(graph(spark, T0, 4)), f"{tmp_path}/a")
    back = layout.from_adjacency(files.read_adjacency(spark, f"{tmp_path}/a"))
    assert sorted(map(tuple, back.collect())) == sorted(T0)


def test_layout_table(spark):
    plan = rank.slot_plan(graph(spark, T0, 4), 2)
    files.save_layout(plan, "landing_test", 2)
    try:
        assert spark.table("landing_test").count() == plan.count()
    finally:
        spark.sql("DROP TABLE landing_test")


def test_dense_drains_equal_hash_sums(spark, sf):
    g = G.user_succession(spark, sf)
    bins = rank.fill(g.edges, rank.start(g), 8)
    want = {r["dst"]: r["total"] for r in rank.drain(bins).collect()}
    got = {r["dst"]: r["total"] for r in udfs.drain_dense(bins, 8).collect()}
    assert got.keys() == want.keys() and np.allclose([got[k] for k in want], list(want.values()))
    plan = rank.slot_plan(g, 8)
    payload = rank.emit(plan.select("chunk_id", "bin_id", "src_off"), rank.pack(rank.start(g), 8))
    landed = {r["dst"]: r["total"] for r in udfs.land_dense(payload, plan.select("bin_id", "chunk_id", "dst_off"), 8).collect()}
    assert np.allclose([landed[k] for k in want], list(want.values()))
    packed = udfs.fill_packed(bins, 8).collect()
    assert sum(len(r["dsts"]) for r in packed) == g.edges.count() and all(x // 8 == r["bin_id"] for r in packed for x in r["dsts"])


def test_generators_agree(spark):
    udfs.register(spark)
    a = sorted(map(tuple, spark.read.format("graphgen").option("n", 64).option("k", 4).load().collect()))
    assert a == sorted(map(tuple, G.uniform(spark, 64, 4).edges.collect()))
    b = sorted(map(tuple, spark.sql("SELECT * FROM rmat_edges(5, 4, 0)").collect()))
    assert b == sorted(map(tuple, G.kronecker(spark, 5, 4).edges.collect()))
    assert spark.sql("SELECT count(*) FROM sweep_grid(10, 8, 512)").first()[0] == 6
    assert spark.sql("SELECT bin_of(4097, 11), dpb_lines(16384, 16, 16)").first() == (2, 69632.0)


def test_pandas_surfaces(spark):
    df = spark.createDataFrame([([1.0, 0.0], [1.0, 1.0], 1), ([0.0, 2.0], [0.0, 1.0], 1)], "a array<double>, b array<double>, k int")
    assert [round(r[0], 6) for r in df.select(udfs.cosine("a", "b")).collect()] == [0.707107, 1.0]
    v = spark.createDataFrame([(1, 0.0), (1, 0.0), (2, 3.0)], "k int, v double")
    assert {r[0]: round(r[1], 6) for r in v.groupBy("k").agg(udfs.softmax_sum("v")).collect()} == {1: 0.693147, 2: 3.0}


@pytest.mark.parametrize("strategy", ["pull", "push", "cb", "pb", "dpb"])
def test_products_of_weighted_rectangular_matrices(spark, strategy):
    rng = np.random.default_rng(1)
    dense = rng.random((13, 37)) * (rng.random((13, 37)) < 0.3)
    x = rng.random(37)
    mat = spark.createDataFrame([(int(i), int(j), float(dense[i, j])) for i, j in zip(*np.nonzero(dense))], "row long, col long, val double")
    xs = spark.createDataFrame([(j, float(v)) for j, v in enumerate(x)], "col long, x double")
    got = {r["row"]: r["y"] for r in spmv.spmv(mat, xs, strategy, 4).collect()}
    want = dense @ x
    assert all(abs(got.get(i, 0.0) - want[i]) < 1e-9 for i in range(13))


def test_vertex_programs(spark):
    e = [(0, 1), (1, 2), (3, 4)]
    g = graph(spark, e + [(b, a) for a, b in e], 6)
    assert {r["vid"]: r["value"] for r in propagate.min_labels(g, 10).collect()} == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3, 5: 5}
    assert {r["vid"]: r["value"] for r in propagate.hops(g, 0, 10).collect()} == {0: 0, 1: 1, 2: 2}


def test_graphs_of_empty_and_dirty_tables(spark):
    dirty = spark.createDataFrame([(1, 1), (1, 2), (1, 2), (None, 2), (2, None)], "src long, dst long")
    assert [tuple(r) for r in G.clean(dirty).collect()] == [(1, 2)]


def test_cuts_live_in_the_shared_folder_until_discarded(spark):
    from pathlib import Path

    from binflow.session import cut, discard, shared_dir

    df = cut(spark.range(5))
    where = Path(df._cut_path.removeprefix("file:"))
    assert df._cut_path.startswith(shared_dir(spark)) and where.exists() and df.count() == 5
    discard(df, spark.range(3))
    assert not where.exists()

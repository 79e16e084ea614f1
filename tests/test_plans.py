import pytest

from binflow.functions import bins
from binflow.operators import layout
from binflow.plans import counted, model, published
from binflow.sources import graphs as G
from binflow.sources.graphs import Graph


def test_model_check_point(spark):
    r = model.totals(model.grid(spark, [("t", 16384.0, 16.0, 16.0, 512.0, 64.0)])).first()
    assert (r["pull_total"], r["cb_edgelist_total"], r["pb_total"], r["dpb_total"]) == (274432.0, 100352.0, 86016.0, 69632.0)


def test_break_evens_follow_from_totals(spark):
    points = [(f"p{n}{k}{c}{r}", float(n), float(k), 16.0, float(c), float(r)) for n in (4096, 65536) for k in (2, 31, 36) for c in (512, 60000) for r in (6, 64, 74)]
    p = model.grid(spark, points)
    totals = {r["graph"]: r for r in model.totals(p).collect()}
    for r in model.break_evens(p).collect():
        t = totals[r["graph"]]
        for name in model.BREAK_EVENS:
            a, b = name.split("_", 1)
            assert r[f"{name}_wins"] == (t[f"{a}_total"] <= t[f"{b}_total"]), (name, r)


def test_slices_must_fit():
    with pytest.raises(ValueError):
        model.check(512, 512)


def test_published_ranges(spark):
    r = {x["method"]: x for x in published.summary(spark).collect()}["dpb"]
    assert (round(r["comm_reduction_min"], 2), round(r["comm_reduction_max"], 2), round(r["comm_reduction_mean"], 2)) == (1.48, 2.93, 2.29)
    assert (round(r["speedup_min"], 2), round(r["speedup_max"], 2), round(r["speedup_mean"], 2)) == (1.06, 2.65, 1.84)
    web = {(x["graph"], x["method"]): x for x in published.ratios(spark).collect()}
    assert web["web", "dpb"]["speedup"] < 1 and web["web, random labels", "dpb"]["speedup"] > 2.6


@pytest.mark.parametrize("c,misses", [(512, 102556), (2048, 51916), (8192, 27825), (32768, 1063)])
def test_cache_probe(spark, c, misses):
    r = counted.direct_mapped(G.order_part(spark, "/root/testdata/sf0.01"), c).first()
    assert (r["accesses"], r["misses"]) == (119890, misses)


def test_caches_against_replays(spark, sf, monkeypatch):
    """Stretches of the accesses are replayed apart; the sums are those of one replay."""
    g = G.order_part(spark, sf)
    e = g.edges.orderBy("dst", "src").toPandas()
    lines = e["src"].to_numpy() // 16
    for stretches in (4, 1024):
        monkeypatch.setattr(counted, "RANGES", stretches)
        for c in (64, 512):
            assert counted.direct_mapped(g, c).first()["misses"] == counted.numpy_direct_mapped(lines, c // 16)
        for c, ways in ((64, 2), (256, 4), (512, 8), (2048, 8)):
            r = counted.lru(g, c, ways=ways, rows=500).first()
            assert (r["accesses"], r["misses"]) == (len(lines), counted.numpy_lru(lines, c // 16 // ways, ways)), (c, ways)


def test_a_large_cache_misses_only_once(spark, sf):
    g = G.user_succession(spark, sf)
    lines = g.edges.selectExpr("src div 16 AS l").distinct().count()
    assert counted.lru(g, 1 << 14, ways=4).first()["misses"] == lines


def test_running_sums_in_many_levels(spark):
    df = spark.range(1000).selectExpr("id AS k", "id % 7 AS v")
    got = {r["k"]: r["before"] for r in layout.running_sum(df, "k", "v", 1000, 4).collect()}
    assert got == {k: sum(i % 7 for i in range(k)) for k in range(1000)}


def test_good_labels_cost_less_than_poor_ones(spark):
    def ring(stride):
        return Graph("ring", spark.range(4096).selectExpr("id AS src", f"(id + {stride}) % 4096 AS dst"), 4096, False)

    assert counted.direct_mapped(ring(1), 512).first()["misses"] <= 260
    nat, rnd = G.order_history_nat(spark, "/root/testdata/sf0.01"), G.order_history_rnd(spark, "/root/testdata/sf0.01")
    assert counted.direct_mapped(nat, 512).first()["misses"] * 5 < counted.direct_mapped(rnd, 512).first()["misses"]


def test_trends_of_the_sweeps(spark):
    from binflow.workloads.traffic import graph_traffic

    def per_edge(n, k, c=512):
        r = graph_traffic(G.uniform(spark, n, k), c=c).first()
        return {s: r[f"{s}_lines"] / r["m"] for s in ("pull", "cb", "dpb")}

    small, large = per_edge(256, 16), per_edge(16384, 16)  # 64 blocks: more than 2k + 2
    assert abs(small["dpb"] - large["dpb"]) < 0.02 and large["pull"] > 3 * small["pull"] and large["cb"] > small["cb"]
    assert small["pull"] < small["dpb"] and large["dpb"] < min(large["pull"], large["cb"])
    sparse, dense = per_edge(4096, 4), per_edge(4096, 64)
    assert sparse["dpb"] < sparse["cb"] and dense["cb"] < dense["dpb"]


def test_insertion_misses_grow_with_bins(spark, sf):
    g = G.order_part(spark, sf)
    few, many = (counted.insertion_misses(g, w, 256).first()["misses"] for w in (1024, 16))
    assert few < many


def test_widths_and_shifts(spark):
    assert bins.bin_width(512) == 512 and bins.bin_width(1000, 3) == 256 and bins.bin_count(17, 4) == 5
    with pytest.raises(ValueError):
        bins.shift_of(12)


def test_chunks_hold_about_equal_edges(spark, sf):
    g = G.order_part(spark, sf)
    sizes = [r["n"] for r in layout.bin_sizes(g, 4, 1 << 20).collect()]
    assert sum(sizes) == g.edges.count() and max(sizes) - min(sizes) < 0.1 * sum(sizes)


def test_labels_are_a_permutation(spark, sf):
    p = G.random_labels(spark.range(1000).selectExpr("id AS vid"))
    assert sorted(r["new_vid"] for r in p.collect()) == list(range(1000))


def test_sketches_are_close(spark, sf):
    g = G.order_part(spark, sf)
    a, b = counted.compulsory_approx(g, 256).first()["cb_source"], counted.compulsory(g, 256).first()["cb_source"]
    assert abs(a - b) <= 0.05 * b


def test_one_pass_counts_what_single_ones_do(spark):
    from binflow.plans import counted
    from binflow.sources import graphs as G

    hub = spark.range(3000).selectExpr("id % 700 AS src", "CASE WHEN id % 3 = 0 THEN 5 ELSE (id * 37) % 700 END AS dst")
    for g in (G.Graph("hub", hub, 700, False), G.Graph("none", hub.where("false"), 700, False), G.kronecker(spark, 7)):
        points = [(64, 16), (512, 256)]
        got = {r["point"]: r for r in counted.in_one_pass(g, points).collect()}
        for k, (c, w) in enumerate(points):
            a, b = counted.direct_mapped(g, c).first(), counted.compulsory(g, w).first()
            near = g.edges.where(f"abs(src - dst) < {c}").count()
            assert (got[k]["m"], got[k]["misses"], got[k]["cb_source"], got[k]["near"]) == (a["accesses"], a["misses"], b["cb_source"], near), (g.name, c)


def test_edges_of_the_suite_do_not_stay_on_disk(spark, sf):
    from pathlib import Path

    from binflow.session import shared_dir
    from binflow.workloads import traffic

    def wide():
        return {p for p in Path(shared_dir(spark).removeprefix("file:")).glob("cut-*") if sum(spark.read.parquet(str(p)).columns == c for c in (["src", "dst"],))}

    before = wide()
    assert traffic.suite_traffics(spark, sf, [(512, 256), (2048, 1024)], ("order_part", "order_history")).count() == 4
    assert wide() == before

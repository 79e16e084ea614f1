import numpy as np
import pytest
from pyspark.sql import functions as F

from binflow.operators import rank
from binflow.sources.graphs import Graph, both_ways

T0 = [(0, 1), (0, 2), (1, 2), (2, 0), (3, 2)]
T0_FLOAT = {1: [0.25, 0.14375, 0.56875, 0.0375], 2: [0.5209375, 0.14375, 0.2978125, 0.0375], 3: [0.290640625, 0.2588984375, 0.4129609375, 0.0375]}
T0_FIXED = [572776838593, 158054796491, 327448306644, 41231686041]


def graph(spark, edges, n, name="t"):
    return Graph(name, spark.createDataFrame(edges, "src long, dst long"), n, False)


def values(df):
    return [r["score"] for r in df.orderBy("vid").collect()]


def brute(edges, n, rounds, d=0.85):
    s = np.full(n, 1 / n)
    out = np.bincount([a for a, _ in edges], minlength=n) if edges else np.zeros(n)
    for _ in range(rounds):
        t = np.zeros(n)
        for a, b in edges:
            t[b] += s[a] / out[a]
        s = (1 - d) / n + d * t
    return s


@pytest.mark.parametrize("rounds", [1, 2, 3])
def test_worked_example(spark, rounds):
    g = graph(spark, T0, 4)
    assert values(rank.pull(g, rounds)) == pytest.approx(T0_FLOAT[rounds], abs=1e-12)


@pytest.mark.parametrize("strategy", sorted(rank.STRATEGIES))
def test_fixed_point_is_the_same_everywhere(spark, strategy):
    g = graph(spark, T0, 4)
    assert values(rank.STRATEGIES[strategy](g, 2, iterations=2, arith="fixed")) == T0_FIXED


def test_dangling_vertex_drops_or_spreads(spark):
    g = graph(spark, [(0, 1)], 2)
    assert values(rank.push(g, 1)) == pytest.approx([0.075, 0.5])
    assert sum(values(rank.push(g, 3, dangling="uniform"))) == pytest.approx(1.0)


@pytest.mark.parametrize("edges,n", [([], 3), ([(i, (i + 17) % 64) for i in range(64)], 64), ([(0, i) for i in range(1, 64)] + [(i, 0) for i in range(1, 64)], 64), ([(0, 0), (0, 1), (0, 1), (1, 2)], 3)])
def test_odd_graphs_against_brute_force(spark, edges, n):
    g = graph(spark, edges, n)
    for s in ("pull", "pb", "dpb", "cb_2d"):
        assert values(rank.STRATEGIES[s](g, 8, iterations=3)) == pytest.approx(brute(edges, n, 3).tolist(), abs=1e-12)


def test_bins_hold_every_message_once(spark):
    g = graph(spark, [(i, j) for i in range(8) for j in range(8) if i != j], 8)
    bins = rank.fill(g.edges, rank.start(g), 4).collect()
    assert len(bins) == 56 and all(r["bin_id"] == r["dst"] // 4 for r in bins)


def test_fixed_slots_match(spark):
    g = Graph("r", both_ways(spark.range(500).select((F.col("id") * 7 % 101).alias("a"), (F.col("id") * 13 % 89).alias("b"))), 128, True)
    for plan in (rank.slot_plan(g, 32), rank.captured_plan(g, 32)[0]):
        rows = plan.collect()
        assert sum(len(r["src_off"]) for r in rows) == 1000 and all(len(r["src_off"]) == len(r["dst_off"]) for r in rows)


def test_single_precision_wire_is_close(spark):
    g = graph(spark, T0, 4)
    assert values(rank.binned_fixed(g, 2, 3, wire="float")) == pytest.approx(T0_FLOAT[3], abs=1e-6)


def test_until_tolerance(spark):
    g = graph(spark, T0, 4)
    scores, rounds, change = rank.until(g, 0.02, 60)
    assert change <= 0.02 and 3 < rounds < 60
    assert values(scores) == pytest.approx(brute(T0, 4, rounds).tolist(), abs=1e-9)


def test_binning_moves_every_message_and_drains_without_another_exchange(spark):
    g = graph(spark, T0, 4)
    bins = rank.fill(g.edges, rank.start(g), 2, partitions=4)
    plan = rank.drain(bins)._jdf.queryExecution().sparkPlan().toString()
    executed = rank.drain(bins)._jdf.queryExecution().executedPlan().toString()
    assert executed.count("Exchange hashpartitioning(bin_id") == 1
    assert "partial_sum" not in executed.split("Exchange hashpartitioning(bin_id")[1].split("Exchange")[0]
    assert plan


def test_a_pinned_layout_needs_no_exchange(spark):
    from binflow.session import pinned

    g = graph(spark, T0, 4)
    edges = pinned(g.edges, "dst")
    assert spark.conf.get("spark.sql.adaptive.enabled") == "true"
    assert "Exchange" not in edges.groupBy("dst").count()._jdf.queryExecution().executedPlan().toString()
    joined = edges.join(spark.range(4).withColumnRenamed("id", "dst").hint("merge"), "dst")._jdf.queryExecution().executedPlan().toString()
    assert joined.count("Exchange hashpartitioning") == 1


def test_bins_of_hubs_are_split_and_sums_stay_the_same(spark):
    g = graph(spark, [(i, 0) for i in range(1, 64)] + [(0, i) for i in range(1, 64)], 64)
    e, split = rank.bin_parts(rank.with_degrees(g), 8, 20)
    assert split and {r["part"] for r in e.where("bin_id = 0").collect()} == {0, 1, 2, 3} and {r["part"] for r in e.where("bin_id = 5").collect()} == {0}
    want = values(rank.pull(g, 3, arith="fixed"))
    assert values(rank.binned(g, 8, 3, arith="fixed", hub=20)) == values(rank.binned(g, 8, 3, arith="fixed", packed=True)) == want


@pytest.mark.parametrize("strategy", sorted(set(rank.SUMS) - {"dpb_single"}))
def test_plans_grow_by_the_same_exchanges_each_round(spark, strategy):
    g = graph(spark, [(i, (i * 7 + j) % 96) for i in range(96) for j in range(1, 5)], 96)
    sums = rank.SUMS[strategy](g, 16, arith="fixed")

    def exchanges(rounds):
        text = rank.iterate(g, sums, rounds, "fixed", truncate=99)._jdf.queryExecution().executedPlan().toString()
        return text.count("Exchange hashpartitioning")

    two, four, eight = (exchanges(r) for r in (2, 4, 8))
    assert eight - four == 2 * (four - two), (two, four, eight)
    assert four - two <= 2 * (3 if strategy in ("cb_pull", "cb_2d") else 2)


def test_layouts_stay_where_they_are(spark):
    """Per round: scores to the senders or blocks, and what they send to the bins; never the edges, routes or landing."""
    g = graph(spark, [(i, (i * 7 + j) % 96) for i in range(96) for j in range(1, 5)], 96)
    state = rank.full_state(g)
    for strategy in ("pull_delivered", "cb", "pb", "dpb"):
        text = rank.SUMS[strategy](g, 16)(state)._jdf.queryExecution().executedPlan().toString()
        assert text.count("Exchange hashpartitioning") == 2, (strategy, text)


def test_dangling_score_is_spread_in_integers_too(spark):
    g = graph(spark, [(0, 1), (1, 2)], 3)
    want = [rank.first_share(3, "fixed")] * 3
    for _ in range(3):
        lost = 17 * want[2] // 60
        want = [3 * rank.SCALE // 60 + lost + 17 * x // 20 for x in (0, want[0], want[1])]
    for s in ("pull", "dpb"):
        assert values(rank.STRATEGIES[s](g, 2, iterations=3, arith="fixed", dangling="uniform")) == want


@pytest.mark.parametrize("strategy", ["pull", "cb", "pb", "dpb"])
def test_until_under_any_strategy(spark, strategy):
    g = graph(spark, T0, 4)
    scores, rounds, _ = rank.until(g, 0.02, 60, strategy=strategy, width=2)
    assert values(scores) == pytest.approx(brute(T0, 4, rounds).tolist(), abs=1e-9)


def test_strategy_is_chosen_by_size_density_and_locality(spark):
    def ring(stride, k=4, n=4096):
        e = spark.range(n).selectExpr("id AS src", f"explode(sequence(1, {k})) AS j").selectExpr("src", f"(src + j * {stride}) % {n} AS dst")
        return Graph("ring", e, n, False)

    assert rank.choose(ring(1), 8192)[0] == "pull"  # all values stay cached
    assert rank.choose(ring(1), 512)[0] == "pull"  # neighbours lie close
    assert rank.choose(ring(617), 256)[0] == "dpb"  # sparse, far apart
    assert rank.choose(ring(617, 200), 1024)[0].startswith("cb")  # dense
    g = ring(617)
    assert values(rank.auto(g, 256, 2, arith="fixed")) == values(rank.pull(g, 2, arith="fixed"))


def test_stand_ins_give_the_same_sums(spark):
    from binflow.workloads import timing

    g = graph(spark, [(i, (i * 7 + j) % 96) for i in range(96) for j in range(1, 5)], 96)
    want = {r["dst"]: r["total"] for r in rank.pull_sums(g)(rank.full_state(g)).collect()}
    for name, f in timing.baselines(g, 16).items():
        assert {r[0]: r[1] for r in f(rank.start(g)).collect()} == pytest.approx(want), name


@pytest.mark.parametrize("arith", ["fixed", "float"])
def test_blocks_in_turn_read_the_edges_once(spark, arith):
    g = graph(spark, [(i, (i * 7 + j) % 960) for i in range(960) for j in range(1, 5)], 960)
    got = rank.blocked_in_turn(g, 16, rank.start(g, arith), arith)  # 60 blocks
    assert got._jdf.queryExecution().executedPlan().toString().count("MapInArrow") == 1
    want = {i: 0 for i in range(960)}
    for i in range(960):
        for j in range(1, 5):
            want[(i * 7 + j) % 960] += rank.SCALE // 960 // 4 if arith == "fixed" else 1 / 960 / 4
    assert {r["dst"]: round(r["total"], 12) for r in got.collect()} == {k: round(v, 12) for k, v in want.items() if v}

"""Workloads that are measured in seconds: baselines, speed-up, bin widths, phases, preparation, threads.

``python -m binflow.workloads.timing [sf_dir]`` prints one JSON object of all of them.
"""

from __future__ import annotations

import json
import sys
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bins import bin_of
from ..operators import propagate, rank, spmv
from ..plans import meter
from ..session import build_session, cut, discard, pinned
from ..sources import graphs as G


def baselines(g: G.Graph, width: int) -> dict[str, Callable[[DataFrame], DataFrame]]:
    """Stand-ins that do what the compared code bases are said to do: extra work or extra traffic."""
    mat = g.edges.select(F.col("dst").alias("row"), F.col("src").alias("col"), F.lit(1.0).alias("val"))
    share = F.col("score") / F.col("outdeg")
    everyone = g.vertices()
    sends = lambda s: s.where("outdeg > 0")
    return {
        "tiled_spmv": lambda s: spmv.spmv_tiled(mat, rank.sent(s, "float").select(F.col("src").alias("col"), F.col("contrib").alias("x")), width),
        "no_layout": lambda s: g.edges.join(rank.sent(s, "float"), "src").groupBy("dst").agg(F.sum("contrib").alias("total")),
        "generic_program": lambda s: propagate.propagate(g.edges, sends(s), share, "sum", width),
        "frontier_of_all": lambda s: propagate.propagate(g.edges, sends(s), share, "sum", width, frontier=everyone),
    }


def one_iteration(g: G.Graph, width: int, strategies=("pull", "push", "cb", "pb", "dpb"), times: int = 3, stand_ins: bool = True) -> dict[str, dict[str, float]]:
    """Seconds of an iteration and of preparing its layout, for each strategy; speed-up over the first one. One more run of each is
    started under the group ``<graph>.<strategy>``, for the event log."""
    state, out = rank.full_state(g), {}
    for s in strategies:
        sums, prep = meter.preparation(lambda s=s: rank.SUMS[s](g, width))
        out[s] = {"iteration": meter.trials(lambda f=sums: f(state), times), "preparation": prep}
        with meter.group(g.spark, f"{g.name}.{s}"):
            sums(state).write.format("noop").mode("overwrite").save()
    if stand_ins:
        scores = cut(rank.start(g))
        for s, f in baselines(g, width).items():
            out[s] = {"iteration": meter.trials(lambda f=f: f(scores), times), "preparation": 0.0}
            with meter.group(g.spark, f"{g.name}.{s}"):
                f(scores).write.format("noop").mode("overwrite").save()
        discard(scores)
    first = out[strategies[0]]["iteration"]
    for r in out.values():
        r["speedup"] = first / r["iteration"]
    return out


def width_sweep(g: G.Graph, widths=(1 << 8, 1 << 11, 1 << 14, 1 << 17), times: int = 2) -> dict[int, dict[str, float]]:
    """Seconds of an iteration by bin width, binning and fixed slots."""
    state = rank.full_state(g)
    return {w: {s: meter.trials(lambda f=rank.SUMS[s](g, w): f(state), times) for s in ("pb", "dpb")} for w in widths}


def phases(g: G.Graph, widths=(1 << 8, 1 << 11, 1 << 14), times: int = 2) -> dict[int, dict[str, float]]:
    """Seconds of binning and of draining, apart, by bin width."""
    scores, edges, out = cut(rank.start(g)), pinned(g.edges, "src"), {}
    for w in widths:
        fill = meter.trials(lambda w=w: rank.fill(edges, scores, w), times)
        bins = pinned(rank.fill(edges, scores, w), "bin_id")
        out[w] = {"binning": fill, "accumulate": meter.trials(lambda b=bins: rank.drain(b), times)}
    return out


def preparation(g: G.Graph, width: int) -> dict[str, float]:
    """Seconds of building what each strategy needs once, and of relabelling."""
    out = {s: meter.preparation(lambda s=s: rank.SUMS[s](g, width))[1] for s in ("pull", "cb", "pb", "dpb")}
    out["sizes_of_bins"] = meter.preparation(lambda: g.edges.groupBy(bin_of("dst", width)).count().collect())[1]
    for how, labels in G.LABELLINGS.items():
        out[f"relabel_{how}"] = meter.preparation(lambda f=labels, h=how: discard(cut(G.relabel(g, f(g), h).edges)))[1]
    return out


def size_sweep(spark, exponents=(14, 17, 20), k: int = 16, strategies=("pull_delivered", "cb", "pb", "dpb"), times: int = 1) -> dict[int, dict[str, float]]:
    """Seconds of an iteration on uniform graphs of growing size, scores never broadcast."""
    out = {}
    for e in exponents:
        made = G.uniform(spark, 1 << e, k)
        g = G.Graph(f"uniform_{e}", cut(made.edges), made.n, True)
        got = one_iteration(g, max(1 << 8, 1 << e >> 5), strategies, times, stand_ins=False)
        out[e] = {s: r["iteration"] for s, r in got.items()}
        discard(g.edges)
    return out


def threads(d: str, counts=(1, 2, 4), widths=(1 << 11, 1 << 14)) -> dict[str, float]:
    """Seconds of a binned iteration by number of threads and bin width; every count gets a session of its own."""
    out = {}
    for n in counts:
        spark = build_session(f"local[{n}]", n)
        g = G.order_part(spark, d)
        g = G.Graph(g.name, cut(g.edges), g.n, True)
        state = rank.full_state(g)
        for w in widths:
            out[f"{n} threads, width {w}"] = meter.trials(lambda f=rank.SUMS["pb"](g, w): f(state), 2)
        spark.stop()
    return out


def main(d: str) -> dict:
    spark = build_session()
    made = G.order_part(spark, d)
    g = G.Graph(made.name, cut(made.edges), made.n, True)
    out = {"one_iteration": one_iteration(g, 1 << 14), "width_sweep": width_sweep(g), "phases": phases(g), "preparation": preparation(g, 1 << 14), "size_sweep": size_sweep(spark)}
    spark.stop()
    return out | {"threads": threads(d)}


if __name__ == "__main__":
    print(json.dumps(main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"), default=str))

"""Push-style vertex programs: messages along edges, combined by an associative and commutative operation."""

from __future__ import annotations

from collections.abc import Callable
from itertools import count

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bins import bin_of
from ..session import cut
from ..sources.graphs import Graph

COMBINE: dict[str, Callable[..., Column]] = {"sum": F.sum, "min": F.min, "max": F.max}


def propagate(edges: DataFrame, state: DataFrame, message: Column, combine: str = "sum", width: int = 1024, frontier: DataFrame | None = None) -> DataFrame:
    """(dst, value): one superstep. ``state``: vid and columns that ``message`` may use, besides those of edges. With ``frontier``
    (vid) only those vertices send, and only their messages are binned."""
    e = edges.join(frontier.select(F.col("vid").alias("src")), "src", "left_semi") if frontier is not None else edges
    m = e.join(state.withColumnRenamed("vid", "src"), "src").select(bin_of("dst", width).alias("bin_id"), "dst", message.alias("m"))
    return m.repartition(F.col("bin_id")).groupBy("bin_id", "dst").agg(COMBINE[combine]("m").alias("value")).select("dst", "value")


def relax(g: Graph, first: DataFrame, message: Column, rounds: int | None, edges: DataFrame | None = None, stop_early: bool = True) -> DataFrame:
    """(vid, value): repeated min-supersteps from ``first`` (vid, value), only changed vertices sending each time; without a
    number of rounds until nothing changes (messages that get ever smaller around a cycle never end)."""
    edges = g.edges if edges is None else edges
    state, front = first, first
    for i in count() if rounds is None else range(rounds):
        got = propagate(edges, state, message, "min", frontier=front.select("vid"))
        new = state.join(got.withColumnRenamed("dst", "vid"), "vid", "full").select("vid", F.col("value").alias("_o") if False else state["value"].alias("_o"), got["value"].alias("_n"))
        new = cut(new.select("vid", F.least("_o", "_n").alias("value"), F.coalesce(F.col("_n") < F.col("_o"), F.col("_n").isNotNull()).alias("changed")))
        state, front = new.select("vid", "value"), new.where("changed")
        if (rounds is None or stop_early and i + 1 < rounds) and front.isEmpty():
            break
    return state


def min_labels(g: Graph, rounds: int | None) -> DataFrame:
    """Smallest vertex id within ``rounds`` hops against the edges (components of a symmetric graph, run to the end)."""
    return relax(g, g.vertices().select("vid", F.col("vid").alias("value")), F.col("value"), rounds)


def hops(g: Graph, source: int, rounds: int | None) -> DataFrame:
    """Number of edges from a source, as far as ``rounds`` reach."""
    first = g.spark.range(source, source + 1).select(F.col("id").alias("vid"), F.lit(0).cast("long").alias("value"))
    return relax(g, first, F.col("value") + 1, rounds)


def distances(g: Graph, weighted: DataFrame, source: int, rounds: int | None) -> DataFrame:
    """Least sum of weights from a source over at most ``rounds`` edges. ``weighted``: src, dst, w."""
    first = g.spark.range(source, source + 1).select(F.col("id").alias("vid"), F.lit(0).cast("long").alias("value"))
    return relax(g, first, F.col("value") + F.col("w"), rounds, weighted)

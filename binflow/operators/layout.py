"""Layouts of a graph: chunks of equal edges, block indexes, adjacency arrays, label statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bins import bin_of
from ..sources.graphs import Graph


def degrees(g: Graph) -> DataFrame:
    """vid, outdeg, indeg of every vertex."""
    o = g.out_degrees().withColumnRenamed("src", "vid")
    i = g.edges.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("indeg"))
    return g.vertices().join(o, "vid", "left").join(i, "vid", "left").select("vid", F.coalesce("outdeg", F.lit(0)).alias("outdeg"), F.coalesce("indeg", F.lit(0)).alias("indeg"))


def running_sum(df: DataFrame, key: str, value: str, n: int, width: int = 4096) -> DataFrame:
    """Adds ``before``: the sum of ``value`` over all smaller keys (0 .. n - 1): within ranges of keys, then of ranges, in as many levels
    as it takes for the last one to have at most ``width`` rows."""
    ranged = df.withColumn("_range", bin_of(key, width))
    within = Window.partitionBy("_range").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    sums = ranged.groupBy("_range").agg(F.sum(value).alias("_s"))
    ranges = -(-n // width)
    if ranges > width:
        sums = running_sum(sums.withColumnsRenamed({"_range": "_key"}), "_key", "_s", ranges, width).select(F.col("_key").alias("_range"), F.col("before").alias("_b"))
    else:
        over = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # at most ``width`` rows
        sums = sums.select("_range", F.coalesce(F.sum("_s").over(over), F.lit(0)).alias("_b"))
    out = ranged.withColumn("_w", F.coalesce(F.sum(value).over(within), F.lit(0))).join(sums, "_range")
    return out.withColumn("before", F.col("_w") + F.col("_b")).drop("_range", "_w", "_b")


def edge_balanced_chunks(g: Graph, workers: int, width: int = 4096) -> DataFrame:
    """(vid, chunk_id): consecutive sources, about m / workers edges in each chunk, known before any message moves."""
    d = g.vertices().join(g.out_degrees().withColumnRenamed("src", "vid"), "vid", "left").select("vid", F.coalesce("outdeg", F.lit(0)).alias("outdeg"))
    m = g.edges.count()
    return running_sum(d, "vid", "outdeg", g.n, width).select("vid", F.least(F.expr(f"(before * {workers}) div {max(m, 1)}"), F.lit(workers - 1)).alias("chunk_id"))


def chunk_bounds(g: Graph, workers: int) -> DataFrame:
    """(chunk_id, lo, hi): vertex ranges of the edge-balanced chunks."""
    return edge_balanced_chunks(g, workers).groupBy("chunk_id").agg(F.min("vid").alias("lo"), (F.max("vid") + 1).alias("hi"))


def bin_sizes(g: Graph, workers: int, width: int) -> DataFrame:
    """(chunk_id, bin_id, n): the room each worker needs in each bin."""
    c = edge_balanced_chunks(g, workers).withColumnRenamed("vid", "src")
    return g.edges.join(c, "src").groupBy("chunk_id", bin_of("dst", width).alias("bin_id")).agg(F.count("*").alias("n"))


def adjacency(g: Graph) -> DataFrame:
    """(vid, nbrs): sorted neighbours of each vertex that has any."""
    return g.edges.groupBy(F.col("src").alias("vid")).agg(F.array_sort(F.collect_list("dst")).alias("nbrs"))


def from_adjacency(adj: DataFrame) -> DataFrame:
    return adj.select(F.col("vid").alias("src"), F.explode("nbrs").alias("dst"))


def csr_offsets(g: Graph, width: int = 4096) -> DataFrame:
    """(vid, first): where a vertex's neighbours begin in one long adjacency array."""
    return running_sum(degrees(g).select("vid", "outdeg"), "vid", "outdeg", g.n, width).select("vid", F.col("before").alias("first"))


def diagonal_spread(g: Graph) -> DataFrame:
    """How far labels of neighbours lie apart: a hint of locality that costs one scan."""
    d = F.abs(F.col("src") - F.col("dst"))
    return g.edges.agg(F.count("*").alias("m"), F.round(F.avg(d), 6).alias("mean_distance"), F.max(d).alias("max_distance"), F.sum(F.when(d < 16, 1).otherwise(0)).alias("within_line"))

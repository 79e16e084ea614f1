"""Graphs built from the given tables. Edges are (src, dst) with dense ids 0..n-1; an undirected edge is stored both ways."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.bins import mixed
from ..session import cut, table


@dataclass
class Graph:
    """Edges, the number of vertices, and whether both directions are stored."""

    name: str
    edges: DataFrame
    n: int
    symmetric: bool

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    def vertices(self) -> DataFrame:
        """vid of every vertex, isolated ones too."""
        return self.spark.range(self.n).select(F.col("id").alias("vid"))

    def out_degrees(self) -> DataFrame:
        return self.edges.groupBy("src").agg(F.count("*").alias("outdeg"))


def both_ways(pairs: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    return pairs.select(F.col(a).alias("src"), F.col(b).alias("dst")).unionByName(pairs.select(F.col(b).alias("src"), F.col(a).alias("dst")))


def clean(edges: DataFrame) -> DataFrame:
    """Without null ends, self loops and repeated edges."""
    return edges.where("src is not null and dst is not null and src <> dst").distinct()


def dense_labels(df: DataFrame, *order: str, parts: int | None = None) -> DataFrame:
    """Adds ``label``: 0-based place in the total order of ``order``, in two levels, so that no task sees all rows.

    Rows are dealt into ranges; ranges are counted (one number each) and a row's label is its place in its range plus
    the sizes of the ranges before.
    """
    ranged = df.repartitionByRange(parts, *order) if parts else df.repartitionByRange(*order)
    ranged = cut(ranged.withColumn("_range", F.spark_partition_id()))  # ranges come from a sample: written once, used twice
    local = ranged.withColumn("_place", F.row_number().over(Window.partitionBy("_range").orderBy(*order)))
    sizes = local.groupBy("_range").agg(F.count("*").alias("_n"))
    before = sizes.select("_range", F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    return local.join(F.broadcast(before), "_range").withColumn("label", F.col("_before") + F.col("_place") - 1).drop("_range", "_place", "_before")


def order_part(spark: SparkSession, d: str) -> Graph:
    """Orders and the parts in them, both ways; parts are numbered past the orders."""
    orders, parts = table(spark, d, "orders").count(), table(spark, d, "part").count()
    pairs = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("a"), (F.col("l_partkey") + orders).alias("b")).distinct()
    return Graph("order_part", both_ways(pairs), orders + parts, True)


def followed(df: DataFrame, by: str, order: list[str], value: str) -> DataFrame:
    """Adds ``next``: ``value`` of the following row in the order of ``order`` among rows of one ``by``. Rows are dealt into ranges of
    the whole order; within a range a window finds the next row, and a range's last row takes the first one of the next
    range that has any, so a few values of ``by`` do not mean a few tasks."""
    ranged = cut(df.repartitionByRange(by, *order).withColumn("_range", F.spark_partition_id()))
    w = Window.partitionBy("_range", by).orderBy(*order)
    rows = ranged.withColumn("_next", F.lead(value).over(w)).withColumn("_ends", F.lead(F.lit(1)).over(w).isNull())
    first = ranged.groupBy("_range", by).agg(F.min_by(value, F.struct(*order)).alias("_first"))  # one row for each range and value of by
    border = first.withColumn("_after", F.lead("_first").over(Window.partitionBy(by).orderBy("_range"))).drop("_first")
    out = rows.join(border, ["_range", by]).withColumn("next", F.when(F.col("_ends"), F.col("_after")).otherwise(F.col("_next")))
    return out.drop("_range", "_next", "_ends", "_after")


def succession(spark: SparkSession, d: str) -> DataFrame:
    """(ts, src, dst): every event's user and the user of the next event of its type."""
    e = table(spark, d, "events").select("event_type", "ts", "event_id", "user_id")
    return followed(e, "event_type", ["ts", "event_id"], "user_id").select("ts", F.col("user_id").alias("src"), F.col("next").alias("dst"))


def user_succession(spark: SparkSession, d: str) -> Graph:
    """User to the next user within an event type."""
    n = table(spark, d, "events").agg(F.max("user_id")).first()[0]
    return Graph("user_succession", clean(succession(spark, d).select("src", "dst")), (n if n is not None else -1) + 1, False)


def order_history(spark: SparkSession, d: str, back: int = 3) -> Graph:
    """Each order to up to three earlier orders of its customer."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = table(spark, d, "orders").select(F.col("o_orderkey").alias("src"), F.array(*[F.lag("o_orderkey", k).over(w) for k in range(1, back + 1)]).alias("_p"))
    return Graph("order_history", o.select("src", F.explode("_p").alias("dst")).where("dst is not null"), table(spark, d, "orders").count(), False)


def natural_labels(spark: SparkSession, d: str) -> DataFrame:
    """(vid, new_vid): orders numbered by customer and time."""
    return dense_labels(table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate"), "o_custkey", "o_orderdate", "o_orderkey").select(F.col("o_orderkey").alias("vid"), F.col("label").alias("new_vid"))


def random_labels(vertices: DataFrame) -> DataFrame:
    """(vid, new_vid): a seeded permutation."""
    return dense_labels(vertices.withColumn("_m", mixed(F.col("vid"))), "_m", "vid").select("vid", F.col("label").alias("new_vid"))


def degree_labels(g: Graph) -> DataFrame:
    """(vid, new_vid): hubs first, ties by id."""
    out = g.vertices().join(g.out_degrees().withColumnRenamed("src", "vid"), "vid", "left").select("vid", (-F.coalesce("outdeg", F.lit(0))).alias("_d"))
    return dense_labels(out, "_d", "vid").select("vid", F.col("label").alias("new_vid"))


def group_labels(g: Graph) -> DataFrame:
    """(vid, new_vid): vertices that share their smallest neighbour lie together, those without neighbours last."""
    least = g.edges.groupBy(F.col("src").alias("vid")).agg(F.min("dst").alias("_g"))
    out = g.vertices().join(least, "vid", "left").select("vid", F.coalesce("_g", F.lit(g.n)).alias("_g"))
    return dense_labels(out, "_g", "vid").select("vid", F.col("label").alias("new_vid"))


LABELLINGS = {"random": lambda g: random_labels(g.vertices()), "degree": degree_labels, "group": group_labels}


def relabel(g: Graph, labels: DataFrame, name: str) -> Graph:
    """The same graph under a permutation (vid, new_vid): two joins."""
    a = labels.select(F.col("vid").alias("src"), F.col("new_vid").alias("_s"))
    b = labels.select(F.col("vid").alias("dst"), F.col("new_vid").alias("_d"))
    return Graph(name, g.edges.join(a, "src").join(b, "dst").select(F.col("_s").alias("src"), F.col("_d").alias("dst")), g.n, g.symmetric)


def order_history_nat(spark: SparkSession, d: str) -> Graph:
    return relabel(order_history(spark, d), natural_labels(spark, d), "order_history_nat")


def order_history_rnd(spark: SparkSession, d: str) -> Graph:
    g = order_history_nat(spark, d)
    return relabel(g, random_labels(g.vertices()), "order_history_rnd")


def _together(spark: SparkSession, d: str, key: str) -> DataFrame:
    p = table(spark, d, "lineitem").select("l_orderkey", F.col(key).alias("k")).distinct()
    return p.select("l_orderkey", F.col("k").alias("src")).join(p.select("l_orderkey", F.col("k").alias("dst")), "l_orderkey").where("src <> dst").select("src", "dst").distinct()


def co_part(spark: SparkSession, d: str) -> Graph:
    """Parts that share an order."""
    return Graph("co_part", _together(spark, d, "l_partkey"), table(spark, d, "part").count(), True)


def co_supplier(spark: SparkSession, d: str) -> Graph:
    return Graph("co_supplier", _together(spark, d, "l_suppkey"), table(spark, d, "supplier").count(), True)


def doc_tokens(spark: SparkSession, d: str) -> DataFrame:
    """Distinct (doc_id, token) of all documents."""
    t = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", " ")).alias("token"))
    return t.where("token <> ''").distinct()


def doc_token(spark: SparkSession, d: str) -> Graph:
    """Documents and their tokens, both ways; tokens are numbered past the documents in their order."""
    docs = table(spark, d, "documents").count()
    pairs = cut(doc_tokens(spark, d))
    names = cut(dense_labels(pairs.select("token").distinct(), "token"))
    e = pairs.join(names, "token").select(F.col("doc_id").alias("a"), (F.col("label") + docs).alias("b"))
    return Graph("doc_token", both_ways(e), docs + names.count(), True)


def page_tokens(spark: SparkSession, d: str) -> DataFrame:
    """Distinct (page_id, token) of the links of pages."""
    p = table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1))).alias("token"))
    return p.distinct()


def page_links(spark: SparkSession, d: str) -> Graph:
    """Pages and what they link to, both ways."""
    pairs = page_tokens(spark, d)
    pages = table(spark, d, "pages").count()
    names = dense_labels(pairs.select("token").distinct(), "token")
    n = pages + pairs.agg(F.count_distinct("token")).first()[0]
    return Graph("page_links", both_ways(pairs.join(names, "token").select(F.col("page_id").alias("a"), (F.col("label") + pages).alias("b"))), n, True)


def turn_chain(spark: SparkSession, d: str) -> Graph:
    """Turn to next turn of a conversation."""
    t = dense_labels(table(spark, d, "conversations", "conv_id", "turn"), "conv_id", "turn")
    w = Window.partitionBy("conv_id").orderBy("turn")
    e = t.select(F.col("label").alias("src"), F.lead("label").over(w).alias("dst")).where("dst is not null")
    return Graph("turn_chain", e, table(spark, d, "conversations").count(), False)


def vector_neighbours(spark: SparkSession, d: str, k: int = 16, block: int = 1 << 15) -> DataFrame:
    """(src, dst, cos): each vector's k most similar ones, ties to the smaller id. A block of vectors is held as one matrix; all
    vectors pass by it in batches, and only the k best of a block (and ties) leave it."""
    v = cut(table(spark, d, "embeddings", "vec_id", "embedding"))
    blocks = max(1, -(-v.count() // block), spark.sparkContext.defaultParallelism)
    own = v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks))).withColumn("asks", F.lit(0))
    asking = v.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))).withColumn("asks", F.lit(1))
    both = own.unionByName(asking).select("block", "asks", "vec_id", "embedding").repartition(2 * blocks, "block").sortWithinPartitions("block", "asks")

    def search(batches):
        at, held = None, []
        for batch in batches:
            key = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in (0, 1)])
            edge = np.r_[0, np.flatnonzero((key[:, 1:] != key[:, :-1]).any(0)) + 1, batch.num_rows]
            for a, b in zip(edge[:-1].tolist(), edge[1:].tolist()):
                if a == b:
                    continue
                if key[0, a] != at:
                    at, held, matrix = int(key[0, a]), [], None
                ids, x = batch.column(2).slice(a, b - a).to_numpy(), batch.column(3).slice(a, b - a).flatten().to_numpy().astype(np.float64).reshape(b - a, -1)
                if not key[1, a]:
                    held.append((ids, x))
                    continue
                if not held:
                    continue
                if matrix is None:
                    there, matrix = (np.concatenate([h[i] for h in held]) for i in (0, 1))
                    square = (matrix * matrix).sum(1)
                for s in range(0, len(ids), 256):
                    q = x[s : s + 256]
                    cos = np.round(q @ matrix.T / np.sqrt((q * q).sum(1)[:, None] * square), 9)
                    cos[ids[s : s + 256, None] == there] = -2
                    least = np.partition(cos, -k, 1)[:, -k] if len(there) > k else np.full(len(q), -1.5)
                    i, j = np.nonzero(cos >= np.maximum(least, -1.5)[:, None])
                    yield pa.record_batch([pa.array(ids[s + i]), pa.array(there[j]), pa.array(cos[i, j])], names=["src", "dst", "cos"])

    near = both.mapInArrow(search, "src long, dst long, cos double")
    best = Window.partitionBy("src").orderBy(F.desc("cos"), "dst")
    return near.withColumn("_r", F.row_number().over(best)).where(F.col("_r") <= k).drop("_r")


def vector_similarity(spark: SparkSession, d: str) -> Graph:
    return Graph("vector_similarity", both_ways(vector_neighbours(spark, d), "src", "dst").distinct(), table(spark, d, "embeddings").count(), True)


def uniform(spark: SparkSession, n: int, k: int, seed: int = 0, draws: DataFrame | None = None) -> Graph:
    """Uniformly random pairs, both ways: n * k / 2 draws (or one for each ``id`` of ``draws``), loops and repeats included."""
    i = F.col("id")
    pairs = (spark.range(n * k // 2) if draws is None else draws).select(F.pmod(mixed(2 * i, add=11 + seed), F.lit(n)).alias("a"), F.pmod(mixed(2 * i + 1, add=11 + seed), F.lit(n)).alias("b"))
    return Graph("uniform_gen", both_ways(pairs), n, True)


def kronecker(spark: SparkSession, scale: int, k: int = 16, seed: int = 0, draws: DataFrame | None = None) -> Graph:
    """Power-law graph by recursive quadrants with shares .57, .19, .19, .05: one pseudo-random number for each bit. One edge for each
    ``id`` of ``draws``, if given."""
    i = F.col("id")
    src = dst = F.lit(0).cast("long")
    for level in range(scale):
        u = F.pmod(mixed(i * scale + level, add=97 + seed), F.lit(100))
        src = src * 2 + F.when(u >= 76, 1).otherwise(0)
        dst = dst * 2 + F.when((u >= 57) & (u < 76) | (u >= 95), 1).otherwise(0)
    pairs = (spark.range((1 << scale) * k // 2) if draws is None else draws).select(src.alias("a"), dst.alias("b"))
    return Graph("kron_gen", both_ways(pairs), 1 << scale, True)


SUITE = {f.__name__: f for f in (order_part, doc_token, user_succession, vector_similarity, order_history, co_part, co_supplier, order_history_nat, order_history_rnd, page_links, turn_chain)}

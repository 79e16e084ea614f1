"""Sparse matrix times dense vector, y[row] = sum of val * x[col], for weighted and non-square matrices."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bins import bin_of, offset_in, shift_of
from ..session import cut, discard, layout_partitions, pinned


Product = Callable[[DataFrame], DataFrame]


def prepared(mat: DataFrame, strategy: str = "pull", width: int = 1024, weight: str | None = "val", broadcast_rows: int | None = None) -> Product:
    """The matrix laid out once for a strategy; gives x (col, x) -> (row, y). ``mat``: row, col and a weight. Bins and blocks are
    ranges of rows. Products are formed before anything is binned, so that one value travels for each entry.

    ``pull``: by row; x is broadcast if at most ``broadcast_rows`` rows are promised, else delivered to the places that need it;
    ``push``: by column, with partial sums; ``cb``: blocks of rows, each of which is sent the part of x that it reads;
    ``pb``: (row, product) binned; ``dpb``: packed products in fixed slots, weights stay at the source.
    """
    m = mat.select("row", "col", (F.col(weight) if weight else F.lit(1.0)).alias("w"))
    product = (F.col("w") * F.col("x")).alias("p")
    if strategy == "dpb":
        return _fixed(m, width)
    if strategy == "pull" and broadcast_rows is not None and broadcast_rows * 16 <= 64 << 20:
        rows = pinned(m, "row")
        return lambda x: rows.join(F.broadcast(x), "col").select("row", product).groupBy("row").agg(F.sum("p").alias("y"))
    if strategy in ("pull", "cb"):
        parts = layout_partitions(mat.sparkSession)
        block = bin_of("row", width) if strategy == "cb" else F.pmod(F.xxhash64("row"), F.lit(16 * parts))
        entries = cut(m.withColumn("block_id", block))
        routes, entries = pinned(entries.select("block_id", "col").distinct(), "col"), pinned(entries, "block_id")

        def gathered(x: DataFrame) -> DataFrame:
            sendings = routes.join(x.hint("shuffle_hash"), "col").repartition(parts, "block_id")
            p = entries.join(sendings.hint("shuffle_hash"), ["block_id", "col"]).select("block_id", "row", product)
            return p.groupBy("block_id", "row").agg(F.sum("p").alias("y")).select("row", "y")

        return gathered
    columns = pinned(m, "col")
    if strategy == "push":
        return lambda x: columns.join(x.hint("shuffle_hash"), "col").select("row", product).groupBy("row").agg(F.sum("p").alias("y"))
    if strategy != "pb":
        raise ValueError(strategy)

    def binned(x: DataFrame) -> DataFrame:
        p = columns.join(x.hint("shuffle_hash"), "col").select(bin_of("row", width).alias("bin_id"), "row", product).repartition(F.col("bin_id"))
        return p.groupBy("bin_id", "row").agg(F.sum("p").alias("y")).select("row", "y")

    return binned


def spmv(mat: DataFrame, x: DataFrame, strategy: str = "pull", width: int = 1024, weight: str | None = "val", broadcast_rows: int | None = None) -> DataFrame:
    """(row, y) of one product."""
    return prepared(mat, strategy, width, weight, broadcast_rows)(x)


def _fixed(mat: DataFrame, width: int) -> Product:
    chunk, parts = min(width, 1 << 16), layout_partitions(mat.sparkSession)
    m = F.struct(offset_in("col", chunk).cast("int").alias("s"), offset_in("row", width).cast("int").alias("d"), "w")
    plan = cut(mat.groupBy(bin_of("col", chunk).alias("chunk_id"), bin_of("row", width).alias("bin_id")).agg(F.array_sort(F.collect_list(m)).alias("m")))
    routes = pinned(plan.select("chunk_id", "bin_id", F.col("m.s").alias("src_off"), F.col("m.w").alias("w")), "chunk_id", ready=True)
    landing = pinned(plan.select("bin_id", "chunk_id", F.col("m.d").alias("dst_off")), "bin_id", ready=True)
    discard(plan)

    def product(x: DataFrame) -> DataFrame:
        v = F.col("v")
        vectors = x.groupBy(bin_of("col", chunk).alias("chunk_id")).agg(F.map_from_entries(F.collect_list(F.struct(offset_in("col", chunk).cast("int"), "x"))).alias("v"))
        payload = routes.join(vectors.hint("shuffle_hash"), "chunk_id").select("bin_id", "chunk_id", F.zip_with("src_off", "w", lambda i, c: c * F.coalesce(F.try_element_at(v, i), F.lit(0.0))).alias("p"))
        both = landing.join(payload.repartition(parts, "bin_id").hint("shuffle_hash"), ["bin_id", "chunk_id"]).select("bin_id", F.explode(F.arrays_zip("dst_off", "p")).alias("m"))
        sums = both.groupBy("bin_id", F.col("m.dst_off").alias("off")).agg(F.sum(F.col("m.p")).alias("y"))
        return sums.select((F.shiftleft(F.col("bin_id").cast("long"), shift_of(width)) + F.col("off")).alias("row"), "y")

    return product


def spmv_tiled(mat: DataFrame, x: DataFrame, width: int = 1024, weight: str = "val") -> DataFrame:
    """The product over square tiles, without a ranking's apply pass (a stand-in for a compressed-tile code)."""
    m = mat.withColumn("_tr", bin_of("row", width)).withColumn("_tc", bin_of("col", width)).repartition("_tr", "_tc")
    part = m.join(x, "col").groupBy("_tr", "_tc", "row").agg(F.sum(F.col(weight) * F.col("x")).alias("y"))
    return part.groupBy("row").agg(F.sum("y").alias("y"))

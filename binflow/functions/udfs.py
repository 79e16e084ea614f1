"""Python surfaces: an Arrow drain of bins, table functions, a data source, a user-defined combine, SQL functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from .bins import ADD, FACTOR, PRIME, shift_of


def drain_dense(bins: DataFrame, width: int) -> DataFrame:
    """(dst, total): each bin's messages are added into one dense slice of sums."""

    def slice_sums(t: pa.Table) -> pa.Table:
        first = t.column("bin_id")[0].as_py() * width
        off = t.column("dst").to_numpy() - first
        sums = np.bincount(off, weights=t.column("contrib").to_numpy(), minlength=width)
        at = np.unique(off)
        return pa.table({"dst": at + first, "total": sums[at]})

    return bins.groupBy("bin_id").applyInArrow(slice_sums, "dst long, total double")


def drain_in_turn(messages: DataFrame, width: int, value: str = "double") -> DataFrame:
    """(dst, total) of messages (block_id, dst, contrib) in which equal blocks stand together: a slice of sums is filled by one block
    after the other and given away when its block ends."""

    def run(batches):
        block, sums, seen = None, np.zeros(width, np.int64 if value == "long" else np.float64), np.zeros(width, bool)

        def done():
            at = np.flatnonzero(seen)
            out = pa.record_batch([pa.array(at + block * width), pa.array(sums[at])], names=["dst", "total"])
            sums[:], seen[:] = 0, False
            return out

        for batch in batches:
            key, dst, c = (batch.column(k).to_numpy() for k in range(3))
            edge = np.r_[0, np.flatnonzero(key[1:] != key[:-1]) + 1, len(key)]
            for a, b in zip(edge[:-1].tolist(), edge[1:].tolist()):
                if a == b:
                    continue
                if block is not None and key[a] != block:
                    yield done()
                block = int(key[a])
                np.add.at(sums, dst[a:b] - block * width, c[a:b])
                seen[dst[a:b] - block * width] = True
        if block is not None:
            yield done()

    return messages.select("block_id", "dst", "contrib").mapInArrow(run, f"dst long, total {value}")


def land_dense(payload: DataFrame, landing: DataFrame, width: int) -> DataFrame:
    """(dst, total): a bin's payload and its stored destinations, read side by side (cogrouped)."""

    def slice_sums(p: pa.Table, l: pa.Table) -> pa.Table:
        offs = {c: o for c, o in zip(l.column("chunk_id").to_pylist(), l.column("dst_off").to_pylist())}
        sums, seen, first = np.zeros(width), np.zeros(width, bool), 0
        for b, c, v in zip(p.column("bin_id").to_pylist(), p.column("chunk_id").to_pylist(), p.column("contribs").to_pylist()):
            first, off = b * width, np.array(offs[c])
            sums += np.bincount(off, weights=v, minlength=width)
            seen[off] = True
        at = np.flatnonzero(seen)
        return pa.table({"dst": at + first, "total": sums[at]})

    own = landing.select(*[F.col(c).alias(c) for c in landing.columns])  # both sides may come from one plan
    return payload.groupBy("bin_id").cogroup(own.groupBy("bin_id")).applyInArrow(slice_sums, "dst long, total double")


def fill_packed(messages: DataFrame, width: int, batch: int = 4096, value: str = "double") -> DataFrame:
    """(bin_id, dsts, contribs): many messages in one row, flushed in bulk as a write buffer would be."""
    kind = pa.int64() if value == "long" else pa.float64()

    def run(batches):
        for b in batches:
            dst, c = b.column("dst").to_numpy(), b.column("contrib").to_numpy()
            key = dst >> shift_of(width)
            order = np.argsort(key, kind="stable")
            key = key[order]
            start = np.flatnonzero(np.r_[len(key) > 0, key[1:] != key[:-1]])
            size = np.diff(np.r_[start, len(key)])
            rows = -(-size // batch)  # buffers of each bin
            at = np.repeat(start, rows) + batch * (np.arange(rows.sum()) - np.repeat(np.cumsum(rows) - rows, rows))
            bounds = pa.array(np.r_[at, len(key)].astype(np.int32))
            yield pa.record_batch([pa.array(key[at]), pa.ListArray.from_arrays(bounds, pa.array(dst[order])), pa.ListArray.from_arrays(bounds, pa.array(c[order], kind))], names=["bin_id", "dsts", "contribs"])

    return messages.select("dst", "contrib").mapInArrow(run, f"bin_id long, dsts array<long>, contribs array<{value}>")


@F.pandas_udf(DoubleType())
def cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    """Cosine of two array columns."""
    return pd.Series([float(np.dot(x, y) / np.sqrt(np.dot(x, x) * np.dot(y, y))) for x, y in zip(a, b)])


@F.pandas_udf(DoubleType())
def softmax_sum(v: pd.Series) -> float:
    """A user-defined associative combine: log of the sum of exponentials."""
    m = v.max()
    return float(m + np.log(np.exp(v - m).sum()))


def _longs(*names: str) -> StructType:
    return StructType([StructField(n, LongType()) for n in names])


def _mix(x: int, add: int) -> int:
    return pow((x * FACTOR + add) % PRIME, 5, PRIME)


@F.udtf(returnType=_longs("src", "dst"))
class RmatEdges:
    """rmat_edges(scale, k, seed): the generator as a table function, the same edges as ``graphs.kronecker``."""

    def eval(self, scale: int, k: int, seed: int):
        for i in range((1 << scale) * k // 2):
            s = d = 0
            for level in range(scale):
                u = _mix(i * scale + level, 97 + seed) % 100
                s, d = 2 * s + (u >= 76), 2 * d + (57 <= u < 76 or u >= 95)
            yield s, d
            yield d, s


@F.udtf(returnType=_longs("n", "k", "c"))
class SweepGrid:
    """sweep_grid(largest exponent, largest degree, cache): points of a sweep."""

    def eval(self, exponent: int, degree: int, cache: int):
        for e in range(8, exponent + 1, 2):
            k = 2
            while k <= degree:
                yield 1 << e, k, cache
                k *= 2


class _Part(InputPartition):
    def __init__(self, lo: int, hi: int):
        super().__init__((lo, hi))
        self.lo, self.hi = lo, hi


class GraphGen(DataSource):
    """``graphgen``: uniform edges by option n, k, seed, partitions; read in parallel."""

    @classmethod
    def name(cls) -> str:
        return "graphgen"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _GraphReader(self.options)


class _GraphReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.k = int(options.get("n", 1024)), int(options.get("k", 16))
        self.seed, self.parts = int(options.get("seed", 0)), int(options.get("partitions", 4))

    def partitions(self):
        m = self.n * self.k // 2
        step = -(-m // self.parts)
        return [_Part(a, min(a + step, m)) for a in range(0, m, step)]

    def read(self, part):
        for i in range(part.lo, part.hi):
            a, b = _mix(2 * i, ADD + self.seed) % self.n, _mix(2 * i + 1, ADD + self.seed) % self.n
            yield a, b
            yield b, a


def register(spark: SparkSession) -> None:
    """SQL names: rmat_edges, sweep_grid, the data source graphgen, bin_of(id, shift) and dpb_lines(n, k, b)."""
    spark.udtf.register("rmat_edges", RmatEdges)
    spark.udtf.register("sweep_grid", SweepGrid)
    spark.dataSource.register(GraphGen)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bin_of(id BIGINT, s INT) RETURNS BIGINT RETURN shiftright(id, s)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dpb_lines(n DOUBLE, k DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN (4 * k + 4) * n / b")

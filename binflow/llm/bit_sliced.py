"""Exact top-k inner products by a bit-sliced index.

Vectors are quantised to integers. A block of candidate rows is stored as bitmaps: one for every bit of every attribute, over
all rows of the block. A query's score slices are the sum of the attribute slices, each shifted by the bits of the query's own
integer (complemented where that is negative), added by carry-save steps on whole bitmaps. The lowest ``drop``
bits of the attributes are left out, so a sum is known up to an interval. From the most significant slice downward the k
highest rows are selected; rows whose interval reaches into the selection are resolved by exact inner products.

Every row goes to one block, whose bitmaps are made once; the queries go to every block and are read there as a stream, so a
task holds one block. Blocks hold at most ``block`` rows on average, so queries x blocks rows move.

Vectors that are null or hold null or non-finite components take no part, as queries or as candidates; nor do rows with a null id.
Vectors of any length do, each among those of its own length. Ties go to the smaller id. Rows with the query's own id are not its
candidates. Repeated candidate rows count as often as they occur; of a query id that occurs repeatedly, all rows' pairs are ranked
together. A query gets fewer than k rows if there are fewer candidates; an empty table gives an empty result. Scores beyond
62 bits are computed in unbounded integers, and a score of a result that does not fit a long raises an error. Only the
two named columns enter the plan, so clashing names do no harm.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, ship, tidy

SAFE = float(1 << 62)


class SlicedBlock:
    """Bitmaps over a block of integer vectors."""

    def __init__(self, values: np.ndarray, ids: np.ndarray, drop: int = 3):
        self.values, self.ids = values, ids
        self.n, self.dim = values.shape
        self.words = -(-self.n // 64)
        self.low = int(values.min()) if values.size else 0
        self.bits = max(1, (int(values.max()) - self.low).bit_length()) if values.size else 1
        self.drop = min(drop, self.bits - 1)
        shifted = values - self.low
        self.every = self._bitmaps(np.ones((self.n, 1), np.uint8))[0]
        by_bit = [self._bitmaps((shifted >> b & 1).astype(np.uint8)) for b in range(self.drop, self.bits)]
        self.slices = [[rows[d] for rows in by_bit] for d in range(self.dim)]
        self.inverse = [[~s & self.every for s in d] for d in self.slices]

    def _bitmaps(self, flags: np.ndarray) -> np.ndarray:
        """A bitmap over the rows for each column of flags."""
        packed = np.packbits(flags, axis=0, bitorder="little")
        out = np.zeros((flags.shape[1], self.words * 8), np.uint8)
        out[:, : len(packed)] = packed.T
        return out.view(np.uint64)

    def sum_slices(self, query: np.ndarray) -> tuple[list[np.ndarray], int]:
        """(slices of the sum over attributes in units of 2 ** drop, how much larger the full sum can be)."""
        columns: list[list[np.ndarray]] = []
        for d, q in enumerate(query.tolist()):
            source, q, shift = (self.slices if q >= 0 else self.inverse)[d], abs(q), 0
            while q:
                if q & 1:
                    while len(columns) < shift + len(source):
                        columns.append([])
                    for b, s in enumerate(source):
                        columns[shift + b].append(s)
                q >>= 1
                shift += 1
        out, w = [], 0
        while w < len(columns):
            column = columns[w]
            while len(column) > 1:
                if w + 1 == len(columns):
                    columns.append([])
                if len(column) == 2:
                    a, b = column
                    columns[w + 1].append(a & b)
                    column = [a ^ b]
                    break
                a, b, c = column.pop(), column.pop(), column.pop()
                ab = a ^ b
                column.insert(0, ab ^ c)
                columns[w + 1].append((a & b) | (ab & c))
            out.append(column[0] if column else np.zeros(self.words, np.uint64))
            w += 1
        return out, int(np.abs(query).sum()) * ((1 << self.drop) - 1)

    def kth(self, slices: list[np.ndarray], allowed: np.ndarray, k: int) -> int:
        """The k-th highest sum among the allowed rows, bit by bit from the top; 0 if there are fewer rows."""
        equal, sure, value = allowed, 0, 0
        for w in range(len(slices) - 1, -1, -1):
            with_bit = equal & slices[w]
            n = int(np.bitwise_count(with_bit).sum())
            if sure + n >= k:
                equal, value = with_bit, value | 1 << w
            else:
                sure += n
                equal = equal & ~slices[w]
        return value

    def at_least(self, slices: list[np.ndarray], allowed: np.ndarray, bound: int) -> np.ndarray:
        """Rows whose sum is ``bound`` or more."""
        if bound <= 0:
            return allowed
        if bound >> len(slices):
            return np.zeros_like(allowed)
        equal, above = allowed, np.zeros_like(allowed)
        for w in range(len(slices) - 1, -1, -1):
            if bound >> w & 1:
                equal = equal & slices[w]
            else:
                above = above | (equal & slices[w])
                equal = equal & ~slices[w]
        return above | equal

    def top(self, query: np.ndarray, own_id: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids, scores) of the k best rows, ties to the smaller id."""
        slices, slack = self.sum_slices(query)
        allowed = self.every
        own = np.flatnonzero(self.ids == own_id)
        if len(own):
            allowed = allowed.copy()
            for i in own.tolist():
                allowed[i >> 6] &= ~(np.uint64(1) << np.uint64(i & 63))
        need = self.kth(slices, allowed, k) - (-(-slack >> self.drop) if slack else 0)
        maybe = np.unpackbits(self.at_least(slices, allowed, need).view(np.uint8), bitorder="little")[: self.n]
        rows = np.flatnonzero(maybe)
        score = self.values[rows] @ query
        best = np.lexsort((self.ids[rows], -score))[:k]
        return self.ids[rows[best]], score[best]


class WideBlock:
    """Rows whose scores may pass 62 bits: unbounded integers, the k best of all rows."""

    def __init__(self, values: np.ndarray, ids: np.ndarray):
        self.values, self.ids = np.array([[int(x) for x in row] for row in values], object), ids

    def top(self, query: np.ndarray, own_id: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        rows = np.flatnonzero(self.ids != own_id)
        score = (self.values[rows] @ np.array([int(x) for x in query], object)).tolist() if len(rows) else []
        best = sorted(range(len(rows)), key=lambda i: (-score[i], int(self.ids[rows[i]])))[:k]
        if any(not -(1 << 63) <= score[i] < 1 << 63 for i in best):
            raise OverflowError("a score does not fit a long")
        return self.ids[rows[best]].astype(np.int64), np.array([score[i] for i in best], np.int64)


class Index:
    """A block's rows (floats that hold integers), and its bitmaps once a query needs them."""

    def __init__(self, rows: list[np.ndarray], ids: list[np.ndarray]):
        self.rows, self.ids = np.concatenate(rows), np.concatenate(ids)
        self.largest = np.abs(self.rows).max(0)
        self.sliced = self.wide = None

    def top(self, query: np.ndarray, own_id: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        if np.abs(query) @ self.largest < SAFE and self.largest.max() < SAFE and np.abs(query).max() < SAFE:
            if self.sliced is None:
                self.sliced = SlicedBlock(self.rows.astype(np.int64), self.ids)
            return self.sliced.top(query.astype(np.int64), own_id, k)
        if self.wide is None:
            self.wide = WideBlock(self.rows, self.ids)
        return self.wide.top(query, own_id, k)


def _integers(column: pa.Array, dim: int, factor: int) -> np.ndarray:
    return np.floor(column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim) * factor)


def top_k(df: DataFrame, every: int = 50, k: int = 5, factor: int = 256, block: int = 1 << 16, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score for the rows whose id is divisible by ``every``, against all rows in blocks."""
    cores = ship(df.sparkSession).sparkContext.defaultParallelism
    v = F.col(vector_col) if dict(df.dtypes)[vector_col] == "array<float>" else F.col(vector_col).cast("array<double>")
    rows = df.select(F.col(id_col).cast("long").alias("id"), v.alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    rows = cut(rows.where(F.col("id").isNotNull() & F.coalesce((F.size("v") > 0) & fine, F.lit(False))).withColumn("dim", F.size("v")))
    n = rows.count()
    blocks = max(1, -(-n // block), min(cores, -(-n // 8192)))
    own = rows.withColumn("block", F.pmod(F.xxhash64("id", "v"), F.lit(blocks))).withColumn("is_query", F.lit(0))
    asked = rows.where(F.col("id") % every == 0).withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))).withColumn("is_query", F.lit(1))
    both = own.unionByName(asked).select("dim", "block", "is_query", "id", "v").repartition("dim", "block").sortWithinPartitions("dim", "block", "is_query")

    def search(batches):
        held, ids, index, key = [], [], None, None
        for batch in tidy(batches):
            at = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in range(3)])
            edge = np.r_[0, np.flatnonzero((at[:, 1:] != at[:, :-1]).any(0)) + 1, batch.num_rows]
            for a, b in zip(edge[:-1].tolist(), edge[1:].tolist()):
                if a == b:
                    continue
                if key != (now := tuple(at[:2, a].tolist())):
                    held, ids, index, key = [], [], None, now
                part = batch.slice(a, b - a)
                values, own_ids = _integers(part.column(4), key[0], factor), part.column(3).to_numpy()
                if not at[2, a]:
                    held.append(values)
                    ids.append(own_ids)
                    continue
                if not held:
                    continue
                index = index or Index(held, ids)
                q_ids, v_ids, scores = [], [], []
                for query_id, query in zip(own_ids.tolist(), values):
                    found, score = index.top(query, query_id, k)
                    q_ids += [query_id] * len(found)
                    v_ids.append(found)
                    scores.append(score)
                yield pa.record_batch([pa.array(q_ids, pa.int64()), pa.array(np.concatenate(v_ids)), pa.array(np.concatenate(scores))], names=["query_id", "vec_id", "score"])

    found = both.mapInArrow(search, "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")

"""Near-duplicate vectors by E8 lattice hashing.

A random rotation splits a unit vector into blocks of eight coordinates, one table each. If two vectors of one label are as
close as the threshold asks, then in at least one block they are within radius / sqrt(blocks) of each other, so the
middle of their two block parts lies within half of that of both. Each vector is entered, in every table, in its own E8
cell and in all neighbouring cells that reach that near to it: the cell of the middle is among them for both, so
no pair is missed. Within a cell, cosines are computed in double precision. A linked pair is counted only in
the table in which it is closest and there in the cell of its middle, so that nothing has to be
deduplicated: cells give partial counts and edges that join up their links, not pairs.

Only keys move at first: cells that one vector alone is entered in are found by counting keys, held in a bit table of fixed
size, and left out; vectors are fetched for the entries that remain.

Equal vectors are one vector with a weight throughout. Vectors that are null, empty, zero or hold null or non-finite components, and
those without a label or an id, link with nothing: 0 links, their own component, kept if they have an id. Vectors of different lengths do
not link. Repeated rows of an id get the same result each (they are copies of each other and link). Empty tables give empty results.
Cosines are in double precision whatever the vectors' type; only the three named columns enter the plan.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, discard, ragged_index, ship, tidy
from .components import components
from .count_tree import joined
from .jaccard_join import in_table, mixed, token_table


@lru_cache(maxsize=1)
def lattice_offsets() -> np.ndarray:
    """The 240 shortest vectors of E8 and the 2160 of the next length: differences of cells that can be near one point."""
    e = np.eye(8)
    pairs = [s * e[i] + t * e[j] for i in range(8) for j in range(i) for s in (1, -1) for t in (1, -1)]
    signs = np.array(np.meshgrid(*[[0.5, -0.5]] * 8)).reshape(8, -1).T
    shortest = np.r_[np.array(pairs), signs[(signs < 0).sum(1) % 2 == 0]]
    sums = (shortest[:, None] + shortest[None]).reshape(-1, 8)
    return np.r_[shortest, np.unique(sums[np.isclose((sums * sums).sum(1), 4)], axis=0)]


def _nearest_even(x: np.ndarray) -> np.ndarray:
    """Nearest integer points of even sum (D8)."""
    r = np.rint(x)
    odd = np.flatnonzero(r.sum(1) % 2 != 0)
    d = x[odd] - r[odd]
    worst = np.abs(d).argmax(1)
    r[odd, worst] += np.where(d[np.arange(len(odd)), worst] >= 0, 1, -1)
    return r


def nearest(x: np.ndarray) -> np.ndarray:
    """Nearest points of E8: the better of the even integer points and the same shifted by one half."""
    a, b = _nearest_even(x), _nearest_even(x - 0.5) + 0.5
    return np.where((((x - a) ** 2).sum(1) <= ((x - b) ** 2).sum(1))[:, None], a, b)


def cell_keys(points: np.ndarray, table: np.ndarray | int, group: np.ndarray | int) -> np.ndarray:
    """64-bit keys of lattice points (doubled, they are integers) of a table, for the label and length that ``group`` stands for."""
    out = mixed(np.asarray(group, np.int64).view(np.uint64) + np.asarray(table, np.uint64) + np.zeros(len(points), np.uint64))
    for c in np.rint(2 * points).astype(np.int64).view(np.uint64).T:
        out = mixed(out * np.uint64(0x9E3779B97F4A7C15) + c)
    return out.view(np.int64)


class Lattice:
    def __init__(self, dim: int, threshold: float, scale: float = 6.0, seed: int = 5):
        self.dim, self.threshold = dim, threshold
        self.tables = -(-dim // 8)
        full = 8 * self.tables
        self.rotation = np.linalg.qr(np.random.default_rng(seed).standard_normal((full, full)))[0][:dim] * scale
        apart = np.sqrt(max(0.0, 2 - 2 * threshold))  # of unit vectors at the threshold
        self.reach = scale * apart / np.sqrt(self.tables) / 2 + 1e-6

    def blocks(self, units: np.ndarray) -> np.ndarray:
        """rows x tables x 8, rounded so that every task computes the same."""
        return np.round(units @ self.rotation, 9).reshape(len(units), self.tables, 8)

    def entries(self, units: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, key) of every cell that a row is entered in."""
        v = lattice_offsets()
        size = np.sqrt((v * v).sum(1))
        need = size * size / 2 - self.reach * size
        rows, keys = [], []
        z = self.blocks(units)
        for t in range(self.tables):
            own = nearest(z[:, t])
            i, k = np.nonzero((z[:, t] - own) @ v.T >= need)
            i, at = np.r_[np.arange(len(units)), i], np.r_[own, own[i] + v[k]]
            rows.append(i)
            keys.append(cell_keys(at, t, group[i]))
        return np.concatenate(rows), np.concatenate(keys)

    def pairs_of(self, units: np.ndarray, start: np.ndarray, key: np.ndarray, group: np.ndarray, side: np.ndarray, step: int = 1 << 15):
        """Index pairs linked and counted in their cell. Rows of a cell stand together: ``start`` says where each row's cell
        ends; ``key``, ``group`` and ``side`` are by row."""
        n = len(units)
        later = start - 1 - np.arange(n)  # rows of the cell that follow
        upto, found, a = np.cumsum(later), [], 0
        while a < n:
            b = max(a + 1, int(np.searchsorted(upto, (upto[a - 1] if a else 0) + step, "right")))
            i = np.repeat(np.arange(a, b), later[a:b])
            j = ragged_index(np.arange(a, b) + 1, later[a:b])
            ok = (group[i] == group[j]) & ((side[i] != side[j]) | (side[i] == 0))
            i, j = i[ok], j[ok]
            near = np.einsum("ij,ij->i", units[i], units[j]) >= self.threshold
            i, j = i[near], j[near]
            if len(i):
                x, y = self.blocks(units[i]), self.blocks(units[j])
                d = x - y
                t = (d * d).sum(2).argmin(1)
                r = np.arange(len(i))
                here = cell_keys(nearest((x[r, t] + y[r, t]) / 2), t, group[i]) == key[i]
                found.append((i[here], j[here]))
            a = b
        if not found:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])


def whole_groups(batches, keys: int, rows: int):
    """Record batches of about ``rows`` rows or more that hold whole groups: equal first ``keys`` columns stand together."""
    held: list[pa.RecordBatch] = []
    for batch in tidy(batches):
        if not batch.num_rows:
            continue
        held.append(batch)
        if sum(b.num_rows for b in held) < rows:
            continue
        t = pa.concat_batches(held)
        cols = [t.column(k).to_numpy() for k in range(keys)]
        other = np.flatnonzero(np.any([c != c[-1] for c in cols], 0))
        whole = int(other[-1]) + 1 if len(other) else 0  # the last group may go on
        if whole:
            yield t.slice(0, whole)
        held = [t.slice(whole)]
    if held:
        yield pa.concat_batches(held)


def unit_rows(column: pa.Array) -> np.ndarray:
    """Vectors of one length as unit vectors; scaled first, so that no square overflows or vanishes."""
    m = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)
    m = m / np.abs(m).max(1, keepdims=True)
    return m / np.sqrt((m * m).sum(1, keepdims=True))


@lru_cache(maxsize=8)
def lattice_of(dim: int, threshold: float, scale: float) -> Lattice:
    return Lattice(dim, threshold, scale)


def dedup(df: DataFrame, threshold: float = 0.98, scale: float = 6.0, split: int = 4096, table_bits: int = 27, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """vec_id, n_links, component_id, kept for every row. ``scale``: finer cells for larger tables (more
    entries, fewer meetings); ``split``: rows of a cell beyond which it is dealt out in pairs of parts; ``table_bits``: size of the
    bit table of shared cells that is broadcast (a fuller one lets more lone entries through, which find no partner)."""
    sc = ship(df.sparkSession).sparkContext
    v = F.col(vector_col) if dict(df.dtypes)[vector_col] == "array<float>" else F.col(vector_col).cast("array<double>")
    rows = df.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).alias("label"), v.alias("v"))
    kind = dict(rows.dtypes)["v"]
    finite = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    usable = F.coalesce(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & (F.size("v") > 0) & finite & F.exists("v", lambda x: x != 0), F.lit(False))
    # equal vectors of a label go by two hashes: 128 bits
    good = rows.where(usable).withColumn("h", F.xxhash64("label", "v")).withColumn("i", F.xxhash64(F.lit(1), "v", "label"))
    reps = good.groupBy("h", "i").agg(F.min("vec_id").alias("rep"), F.count("*").alias("weight"), F.first("label").alias("label"), F.first("v").alias("v"))
    reps = cut(reps.select("h", "i", "rep", "weight", F.xxhash64("label", F.size("v")).alias("group"), "v"))

    def entered(shared) -> DataFrame:
        """(cell, rep) of every entry, or of those in cells that ``shared`` (a bit table) names."""

        def run(batches):
            table = shared.value if shared else None
            for batch in tidy(batches):
                size = batch.column(2).value_lengths().to_numpy(zero_copy_only=False)
                for dim in np.unique(size).tolist():
                    mine = batch.filter(pa.array(size == dim))
                    for a in range(0, mine.num_rows, 512):
                        part = mine.slice(a, 512)
                        row, key = lattice_of(dim, threshold, scale).entries(unit_rows(part.column(2)), part.column(1).to_numpy())
                        if table is not None:
                            hit = in_table(table, key.view(np.uint64))
                            row, key = row[hit], key[hit]
                        yield pa.record_batch([pa.array(key), part.column(0).take(pa.array(row))], names=["cell", "rep"])

        return reps.select("rep", "group", "v").mapInArrow(run, "cell long, rep long")

    often = entered(None).groupBy("cell").agg(F.count("*").alias("_n")).where("_n > 1").select(F.col("cell").alias("token"))
    shared = sc.broadcast(token_table(often, table_bits))
    keys = cut(entered(shared))
    shared.destroy()
    cells = keys.groupBy("cell").agg(F.count("*").alias("_n")).where("_n > 1")
    parts = F.when(F.col("_n") > split, F.ceil(F.col("_n") / (split // 2))).otherwise(1).cast("long")
    dealt = keys.join(cells, "cell").withColumn("_parts", parts).withColumn("_own", F.pmod(F.xxhash64("rep"), F.col("_parts")))
    dealt = dealt.withColumn("_other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_parts") - 1)))
    low, high = F.least("_own", "_other"), F.greatest("_own", "_other")
    side = F.when(F.col("_own") == F.col("_other"), 0).when(F.col("_own") < F.col("_other"), 1).otherwise(2).alias("side")
    dealt = dealt.select("cell", (low * F.col("_parts") + high).alias("part"), "rep", side)
    dealt = dealt.join(reps.select("rep", "group", "v", "weight"), "rep").select("cell", "part", "rep", "group", "v", "weight", "side")

    def meet(batches):
        """Cells (with their part) are worked on many at a time, those of one vector length together."""
        for t in whole_groups(batches, 2, 8192):
            size = t.column(4).value_lengths().to_numpy(zero_copy_only=False)
            for dim in np.unique(size).tolist():
                mine = t.filter(pa.array(size == dim))
                cell, part, rep, group, weight, side = (mine.column(c).to_numpy(zero_copy_only=False) for c in (0, 1, 2, 3, 5, 6))
                opens = np.flatnonzero(np.r_[True, (cell[1:] != cell[:-1]) | (part[1:] != part[:-1])])
                ends = np.repeat(np.r_[opens[1:], len(cell)], np.diff(np.r_[opens, len(cell)]))
                i, j = lattice_of(dim, threshold, scale).pairs_of(unit_rows(mine.column(4)), ends, cell, group, side)
                if not len(i):
                    continue
                n, root = len(cell), np.arange(len(cell))
                links = np.bincount(i, weights=weight[j], minlength=n) + np.bincount(j, weights=weight[i], minlength=n)
                joined(root, i, j)  # each cell's links joined up: smallest index reachable
                some = np.flatnonzero(links)
                yield pa.record_batch([pa.array(rep[some]), pa.array(links[some].astype(np.int64)), pa.array(rep[root[some]])], names=["rep", "links", "other"])

    met = cut(dealt.repartition("cell", "part").sortWithinPartitions("cell", "part").mapInArrow(meet, "rep long, links long, other long"))
    discard(keys)
    comp = components(met.select("rep", "other"), "rep", "other").withColumnRenamed("node", "rep")
    counts = met.groupBy("rep").agg(F.sum("links").alias("links"))
    known = reps.select("h", "i", "rep", "weight").join(counts, "rep", "left").join(comp, "rep", "left")
    known = known.select("h", "i", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    out = good.select("vec_id", "h", "i").join(known, ["h", "i"]).select("vec_id", "n_links", "component_id")
    rest = rows.where(~usable).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return out.unionByName(rest).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))

"""Traffic counted on a real graph: lines that are really touched, and simulated caches."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bins import bin_of, shift_of
from ..session import cut
from ..sources.graphs import Graph

# order of the accesses, vertex whose value is touched
ACCESS = {"pull": (("dst", "src"), "src"), "push": (("src", "dst"), "dst")}


def line(ids: str, b: int):
    return F.shiftright(ids, shift_of(b))


RANGES = 1024  # stretches of the access order that are simulated apart


def _stretch(column: str, largest: int | None):
    """A stretch of accesses: equal values of a coarse first key, or ranges of ids."""
    if largest is None:
        return F.col(column)
    width = 1 << max(0, (max(1, largest) - 1).bit_length() - RANGES.bit_length() + 1)
    return bin_of(column, width)


def replayed(e: DataFrame, sets, order: list[str], line_of, largest: int | None) -> DataFrame:
    """One row: accesses and misses of a direct-mapped cache. An access misses if the one before it in its set was to another
    line. Stretches of the access order are replayed side by side; of each stretch and set the first and last
    line are kept, and a second pass over them finds whether a stretch's first access was a hit. ``largest``: how many
    values the first column of ``order`` can have (None if it is coarse itself)."""
    e = e.withColumn("_line", line_of).withColumn("_set", F.pmod("_line", F.lit(sets))).withColumn("_stretch", _stretch(order[0], largest))
    before = F.lag("_line").over(Window.partitionBy("_stretch", "_set").orderBy(*order))
    e = e.withColumn("_before", before).withColumn("_at", F.struct(*order))
    parts = e.groupBy("_stretch", "_set").agg(
        F.count("*").alias("n"), F.sum((F.col("_before") != F.col("_line")).cast("long")).alias("inner"), F.min_by("_line", "_at").alias("first"), F.max_by("_line", "_at").alias("last")
    )
    last = F.lag("last").over(Window.partitionBy("_set").orderBy("_stretch"))
    parts = parts.withColumn("_last", last).withColumn("outer", (F.col("_last").isNull() | (F.col("_last") != F.col("first"))).cast("long"))
    return parts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("accesses"), F.coalesce(F.sum(F.coalesce("inner", F.lit(0)) + F.col("outer")), F.lit(0)).alias("misses"))


def direct_mapped(g: Graph, c: int, b: int = 16, order: tuple[str, ...] = ("dst", "src"), value: str = "src") -> DataFrame:
    """One row: accesses and misses of the value stream in a direct-mapped cache of ``c`` words."""
    return replayed(g.edges.select("src", "dst"), c // b, list(order), line(value, b), g.n)


def direct_mapped_keyed(e: DataFrame, c: int, b: int, order: list[str], value: str) -> DataFrame:
    """The same for any access table with columns to order by, the first one coarse (a block)."""
    return replayed(e, c // b, order, line(value, b), None)


def blocked_accesses(g: Graph, width: int) -> DataFrame:
    """Edges with their block: cache blocking reads sources block by block."""
    return g.edges.select(bin_of("dst", width).alias("block_id"), "src", "dst")


def _stacks(sets: np.ndarray, lines: np.ndarray, ways: int):
    """Replays sequences side by side (``sets``: which one an access belongs to, equal ones together, from 0). Of each: misses
    for sure, its first lines before the stack was full (in order, -1 beyond), its final stack (latest first)."""
    size = np.bincount(sets)
    start, order = np.cumsum(size) - size, np.argsort(-size, kind="stable")
    stack, cold = (np.full((len(size), ways), -1, np.int64) for _ in range(2))
    seen, misses, way = np.zeros(len(size), np.int64), np.zeros(len(size), np.int64), np.arange(ways)
    active = np.searchsorted(-size[order], -np.arange(size.max(initial=0)), "left")
    for t, a in enumerate(active.tolist()):
        at = order[:a]
        x, old = lines[start[at] + t], stack[at]
        same = old == x[:, None]
        hit = same.any(1)
        new = ~hit & (seen[at] < ways)  # whether it was held depends on what came before the sequence
        cold[at[new], seen[at[new]]] = x[new]
        seen[at[new]] += 1
        misses[at[~hit & ~new]] += 1
        depth = np.where(hit, same.argmax(1), ways - 1)
        moved = np.where(way[None] <= depth[:, None], np.roll(old, 1, 1), old)
        moved[:, 0] = x
        stack[at] = moved
    return misses, cold, stack


def lru(g: Graph, c: int, b: int = 16, ways: int = 8, order: tuple[str, str] = ("dst", "src"), value: str = "src", rows: int = 1 << 20) -> DataFrame:
    """One row: accesses and misses in a set-associative cache with least-recently-used replacement.

    Stretches of the access order are replayed apart, all sets of a stretch side by side. What a stretch
    can't know is whether its first lines were held: at most ``ways`` lines a set, which a second pass decides from the stack that the
    stretches before left.
    """
    sets = c // b // ways
    e = g.edges.select(_stretch(order[0], g.n).alias("_stretch"), F.pmod(line(value, b), F.lit(sets)).alias("_set"), line(value, b).alias("_line"), *[F.col(o).alias(f"_o{i}") for i, o in enumerate(order)])
    e = e.repartition("_stretch", "_set").sortWithinPartitions("_stretch", "_set", "_o0", "_o1").select("_stretch", "_set", "_line")
    names = ["_stretch", "_set", "n", "misses", "cold", "stack"]

    def first_pass(batches):
        def done(part: np.ndarray):
            edge = np.r_[True, (part[:2, 1:] != part[:2, :-1]).any(0)]
            at = np.flatnonzero(edge)
            misses, cold, stack = _stacks(np.cumsum(edge) - 1, part[2], ways)
            lists = [pa.FixedSizeListArray.from_arrays(pa.array(v.ravel()), ways).cast(pa.list_(pa.int64())) for v in (cold, stack)]
            return pa.record_batch([pa.array(part[0, at]), pa.array(part[1, at]), pa.array(np.diff(np.r_[at, part.shape[1]])), pa.array(misses), *lists], names=names)

        held = np.zeros((3, 0), np.int64)
        for batch in batches:
            held = np.c_[held, np.stack([batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in range(3)])]
            if held.shape[1] >= rows:  # all but the last group, which may go on
                cut_at = int(np.flatnonzero((held[:2] != held[:2, -1:]).any(0)).max(initial=-1)) + 1
                if cut_at:
                    yield done(held[:, :cut_at])
                    held = held[:, cut_at:]
        if held.shape[1]:
            yield done(held)

    def second_pass(batches):
        now, stack = None, []
        for batch in batches:
            misses = 0
            for s, m, cold, after in zip(*(batch.column(k).to_pylist() for k in (1, 3, 4, 5))):
                if s != now:
                    now, stack = s, []
                misses += m
                before: list[int] = []
                for x in cold:
                    if x < 0:
                        break
                    above = stack[: stack.index(x)] if x in stack else None
                    misses += above is None or len({*before, *above}) >= ways
                    before.append(x)
                after = [x for x in after if x >= 0]
                stack = (after + [x for x in stack if x not in after])[:ways]
            yield pa.record_batch([pa.array([sum(batch.column(2).to_pylist())]), pa.array([misses])], names=["accesses", "misses"])

    parts = e.mapInArrow(first_pass, "_stretch long, _set long, n long, misses long, cold array<long>, stack array<long>")
    both = parts.repartition("_set").sortWithinPartitions("_set", "_stretch").mapInArrow(second_pass, "accesses long, misses long")
    return both.agg(F.coalesce(F.sum("accesses"), F.lit(0)).alias("accesses"), F.coalesce(F.sum("misses"), F.lit(0)).alias("misses"))


def compulsory(g: Graph, width: int, b: int = 16) -> DataFrame:
    """One row: lines really touched by blocks and bins.

    ``cb_source``: distinct source lines summed over destination blocks; ``cb_sum``: distinct destination lines; ``pb_source``: source
    lines once; ``bins``: lines of (chunk-free) bins at one word a message.
    """
    e = g.edges.select(bin_of("dst", width).alias("block"), line("src", b).alias("s"), line("dst", b).alias("d"))
    cb = e.groupBy("block").agg(F.count_distinct("s").alias("s"), F.count_distinct("d").alias("d"), F.count("*").alias("m"))
    one = cb.agg(F.coalesce(F.sum("s"), F.lit(0)).alias("cb_source"), F.coalesce(F.sum("d"), F.lit(0)).alias("cb_sum"), F.coalesce(F.sum("m"), F.lit(0)).alias("m"), F.count("*").alias("blocks"), F.coalesce(F.sum(F.expr(f"(m + {b - 1}) div {b}")), F.lit(0)).alias("bins"))
    src = e.agg(F.count_distinct("s").alias("pb_source"))
    return one.join(F.broadcast(src))


class _Caches:
    """A stretch of the pull order seen by one direct-mapped cache: of each set its first and last line, accesses and misses for sure."""

    def __init__(self, sets: int):
        self.first, self.last = (np.full(sets, -1, np.int64) for _ in range(2))
        self.n, self.inner, self.sets = np.zeros(sets, np.int64), np.zeros(sets, np.int64), sets

    def see(self, lines: np.ndarray) -> None:
        at = lines % self.sets
        order = np.argsort(at.astype(np.uint16) if self.sets <= 1 << 16 else at, kind="stable")
        x, at = lines[order], at[order]
        head = np.r_[True, at[1:] != at[:-1]]
        miss, heads = np.r_[False, x[1:] != x[:-1]], np.flatnonzero(head)
        own, old = at[heads], self.last[at[heads]]
        miss[heads] = (old >= 0) & (old != x[heads])
        self.first[own[old < 0]] = x[heads[old < 0]]
        self.last[own] = x[np.r_[heads[1:], len(x)] - 1]
        self.n += np.bincount(at, minlength=self.sets)
        self.inner += np.bincount(at[miss], minlength=self.sets)


class _Touched:
    """Distinct (block, line) of accesses in the order of their blocks. Blocks that begin and end in the stretch are counted; the lines
    of its first and last one are kept apart (``border``), since other stretches may have them too."""

    def __init__(self):
        self.count, self.block, self.held, self.pending, self.border = 0, None, [], 0, []

    def _compact(self) -> None:
        self.held, self.pending = [np.unique(np.concatenate(self.held))], 0

    def _end(self, last: bool = False) -> None:
        self._compact()
        if last or not self.border:
            self.border.append((self.block, self.held[0]))
        else:
            self.count += len(self.held[0])

    def see(self, block: np.ndarray, lines: np.ndarray) -> None:
        span = int(lines.max()) + 1
        pair = np.unique((block - block[0]) * span + lines)
        of, x = pair // span + block[0], pair % span
        lo, hi = np.searchsorted(of, block[0], "right"), np.searchsorted(of, block[-1])
        if self.block is not None and self.block != block[0]:
            self._end()
            self.held, self.pending = [], 0
        self.block = int(block[0])
        self.held.append(x[:lo])
        self.pending += lo
        if block[-1] != block[0]:
            self._end()
            self.count += int(hi - lo)
            self.block, self.held, self.pending = int(block[-1]), [x[hi:]], 0
        elif self.pending > max(1 << 16, len(self.held[0])):
            self._compact()

    def end(self) -> list[tuple[int, np.ndarray]]:
        self._end(last=True)
        return self.border


def in_one_pass(g: Graph, points: list[tuple[int, int]], b: int = 16) -> DataFrame:
    """point, m, misses, cb_source, near for each (words of cache, width of blocks): what ``direct_mapped`` and ``compulsory`` count, and the
    edges whose ends lie within the cache, for all of them in one pass over the edges.

    The edges are dealt out in ranges of the pull order (dst, src), so a hub does not mean a long task. Of each range the ends of
    every set and the lines of its first and last block are kept; a second pass joins the ranges up.
    """
    names = ["point", "set", "dst", "src", "first", "last", "n", "inner", "near", "blocks"]

    def run(batches):
        start, near = None, np.zeros(len(points), np.int64)
        caches, touched = [_Caches(c // b) for c, _ in points], [_Touched() for _ in points]
        for batch in batches:
            if not batch.num_rows:
                continue
            dst, src = (batch.column(k).to_numpy() for k in range(2))
            start = start or (int(dst[0]), int(src[0]))
            lines, apart = src >> shift_of(b), np.abs(src - dst)
            for k, (c, width) in enumerate(points):
                caches[k].see(lines)
                touched[k].see(dst >> shift_of(width), lines)
                near[k] += int((apart < c).sum())
        if start is None:
            return
        for k, (x, t) in enumerate(zip(caches, touched)):
            borders, at = t.end(), np.flatnonzero(x.n)
            once = np.arange(len(at)) == 0
            cols = [np.full(len(at), k), at, np.full(len(at), start[0]), np.full(len(at), start[1]), x.first[at], x.last[at], x.n[at], x.inner[at], once * near[k], once * t.count]
            yield pa.record_batch([pa.array(v.astype(np.int64)) for v in cols], names=names)
            for block, held in borders:
                for i in range(0, len(held), 1 << 16):
                    part, zero = held[i : i + (1 << 16)], np.zeros(len(held[i : i + (1 << 16)]), np.int64)
                    cols = [zero + k, zero - 1, zero, zero, zero + block, part, zero, zero, zero, zero]
                    yield pa.record_batch([pa.array(v) for v in cols], names=names)

    ranged = g.edges.select("dst", "src").repartitionByRange("dst", "src").sortWithinPartitions("dst", "src")
    rows = cut(ranged.mapInArrow(run, ", ".join(f"`{c}` long" for c in names)))
    before = F.lag("last").over(Window.partitionBy("point", "set").orderBy("dst", "src"))
    seams = rows.where("`set` >= 0").withColumn("_before", before).withColumn("_outer", (F.col("_before").isNull() | (F.col("_before") != F.col("first"))).cast("long"))
    per = seams.groupBy("point").agg(F.sum("n").alias("m"), F.sum(F.col("inner") + F.col("_outer")).alias("misses"), F.sum("near").alias("near"), F.sum("blocks").alias("_inside"))
    border = rows.where("`set` < 0").select("point", "first", "last").distinct().groupBy("point").agg(F.count("*").alias("_border"))
    every = g.spark.range(len(points)).withColumnRenamed("id", "point").join(per, "point", "left").join(border, "point", "left")
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long"))
    return every.select("point", zero("m").alias("m"), zero("misses").alias("misses"), (zero("_inside") + zero("_border")).alias("cb_source"), zero("near").alias("near"))


def compulsory_sweep(g: Graph, widths: list[int], b: int = 16) -> DataFrame:
    """``compulsory`` for many widths in one pass: width, cb_source, cb_sum, m, blocks, bins, pb_source."""
    e = g.edges.select(F.explode(F.array(*[F.lit(shift_of(w)) for w in widths])).alias("shift"), "dst", line("src", b).alias("s"), line("dst", b).alias("d"))
    e = e.select("shift", F.expr("shiftright(dst, shift)").alias("block"), "s", "d")
    cb = e.groupBy("shift", "block").agg(F.count_distinct("s").alias("s"), F.count_distinct("d").alias("d"), F.count("*").alias("m"))
    one = cb.groupBy("shift").agg(F.sum("s").alias("cb_source"), F.sum("d").alias("cb_sum"), F.sum("m").alias("m"), F.count("*").alias("blocks"), F.sum(F.expr(f"(m + {b - 1}) div {b}")).alias("bins"))
    src = g.edges.select(line("src", b).alias("s")).agg(F.count_distinct("s").alias("pb_source"))  # one row
    return one.join(F.broadcast(src)).select(F.expr("shiftleft(1, shift)").alias("width"), "cb_source", "cb_sum", "m", "blocks", "bins", "pb_source")


def compulsory_approx(g: Graph, width: int, b: int = 16) -> DataFrame:
    """cb_source by sketches, for graphs on which distinct counts cost too much."""
    e = g.edges.select(bin_of("dst", width).alias("block"), line("src", b).alias("s"))
    return e.groupBy("block").agg(F.approx_count_distinct("s", 0.02).alias("s")).agg(F.sum("s").alias("cb_source"))


def combine_ratio(g: Graph, width: int) -> DataFrame:
    """Share of messages left if every range of sources adds up its messages to a destination first."""
    e = g.edges.select(bin_of("src", width).alias("p"), "dst")
    return e.agg(F.count("*").alias("m"), F.count_distinct("p", "dst").alias("left_over")).select("m", "left_over", F.round(F.col("left_over") / F.col("m"), 6).alias("ratio"))


def insertion_misses(g: Graph, width: int, c_l1: int, b: int = 16) -> DataFrame:
    """Misses of the bins' write positions in a small direct-mapped cache: grow with the number of bins."""
    w = Window.partitionBy("bin_id").orderBy("src", "dst")
    e = g.edges.select("src", "dst", bin_of("dst", width).alias("bin_id")).withColumn("_at", F.row_number().over(w) - 1)
    first = g.edges.groupBy(bin_of("dst", width).alias("bin_id")).agg(F.count("*").alias("_n"))
    lines_before = F.coalesce(F.sum(F.expr(f"(_n + {b - 1}) div {b}")).over(Window.orderBy("bin_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = first.select("bin_id", lines_before.alias("_base"))  # one row for each bin
    e = e.join(base, "bin_id")
    return replayed(e, c_l1 // b, ["src", "dst"], F.col("_base") + F.expr(f"_at div {b}"), g.n).select(F.lit(width).alias("width"), F.col("accesses").alias("writes"), "misses")


def numpy_lru(lines_touched: np.ndarray, sets: int, ways: int) -> int:
    """Reference replay for tests."""
    held: dict[int, list[int]] = {}
    misses = 0
    for x in lines_touched.tolist():
        stack = held.setdefault(x % sets, [])
        if x in stack:
            stack.remove(x)
        else:
            misses += 1
            del stack[ways - 1 :]
        stack.insert(0, x)
    return misses


def numpy_direct_mapped(lines_touched: np.ndarray, sets: int) -> int:
    """Reference replay for tests."""
    at = np.full(sets, -1, np.int64)
    misses = 0
    for x in lines_touched.tolist():
        s = x % sets
        misses += at[s] != x
        at[s] = x
    return int(misses)

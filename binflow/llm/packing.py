"""Packing by minimum bin slack.

A document's ids are cut into full windows and one remainder. Every choice about the remainders depends on
their lengths only, so the search runs on the histogram of lengths, whose size is bounded by the window and
not by the corpus: a bitset subset-sum table finds the multiset of remaining lengths that fills a window
closest to its capacity, back-tracking gives its counts, and the multiset is used as often as the histogram
allows. Placing the pieces is then a lookup of (length, rank among equal lengths) in the plan; ranks are taken
in salted groups of about ``GROUP`` rows whose sums are added up, so one very common length is spread over many tasks. Pieces that
fill a window need no rank and do not move.

Null and empty texts are the closing id alone. Repeated rows are packed as often as they occur; null ids stay null; an empty table
gives an empty result. Texts are encoded whole, blocks of rows being bounded in bytes. Columns other than the two named ones never enter
the plan.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .byte_bpe import encoder
from .common import cut, row_blocks, ship, tidy, utf8_view

GROUP = 1 << 16  # rows of one length that are ranked together


def fill_window(counts: dict[int, int], capacity: int) -> dict[int, int]:
    """The multiset {length: how many} from ``counts`` with the largest sum up to ``capacity``; the longest
    remaining length is always in it. Bit s of the table is set when sum s can be reached."""
    seed = max(counts)
    room = capacity - seed
    table, steps, mask = 1, [], (1 << (room + 1)) - 1
    for length in sorted(counts, reverse=True):
        if length > room:
            continue
        left = min(counts[length] - (length == seed), room // length)
        lot = 1
        while left > 0 and not table >> room & 1:
            lot = min(lot, left)
            steps.append((length, lot, table))
            table |= table << length * lot & mask
            left -= lot
            lot *= 2
        if table >> room & 1:
            break
    used, total = {seed: 1}, table.bit_length() - 1
    for length, lot, before in reversed(steps):
        if not before >> total & 1:
            used[length] = used.get(length, 0) + lot
            total -= length * lot
    return used


def plan_windows(histogram: dict[int, int], capacity: int) -> list[tuple[dict[int, int], int]]:
    """[(multiset, how many windows of it)] that uses up the histogram. Each entry ends one length at least or is
    used down to it, so there are only few entries however large the counts are."""
    counts = {k: v for k, v in histogram.items() if v > 0}
    out = []
    while counts:
        used = fill_window(counts, capacity)
        times = min(counts[k] // v for k, v in used.items())
        out.append((used, times))
        for k, v in used.items():
            counts[k] -= v * times
            if not counts[k]:
                del counts[k]
    return out


def plan_table(histogram: dict[int, int], capacity: int) -> tuple[dict[str, np.ndarray], int]:
    """(the plan as sorted arrays: key = length << 40 | first rank; first window, copies in a window, offset in it; number of windows)."""
    rank, rows, window = {k: 0 for k in histogram}, [], 0
    for used, times in plan_windows(histogram, capacity):
        offset = 0
        for length, n in sorted(used.items(), reverse=True):
            rows.append((length << 40 | rank[length], rank[length], window, n, offset))
            rank[length] += n * times
            offset += n * length
        window += times
    rows.sort()
    return {k: np.array([r[i] for r in rows], np.int64) for i, k in enumerate(("key", "first", "window", "copies", "offset"))}, window


def cut_pieces(df: DataFrame, path: str, capacity: int = 2048, eos: int = 1, keep_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: full windows from a document's start, then what remains. A null or empty text has the
    closing id only. With ``keep_ids`` the piece's ids come along."""
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<int>" * keep_ids

    def run(batches):
        e = encoder(path)
        for batch in tidy(batches):
            data, offsets = utf8_view(batch.column(1))
            keys = batch.column(0)
            for i, j in row_blocks(offsets):
                flat, at = e.encode(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                n = np.diff(at) + 1
                wire = np.empty(len(flat) + len(n), "<u4")  # each text's ids and its closing id
                ends = np.cumsum(n)
                inner = np.ones(len(wire), bool)
                inner[ends - 1] = False
                wire[inner], wire[ends - 1] = flat, eos
                pieces = -(-n // capacity)
                row = np.repeat(np.arange(len(n)), pieces)
                start = (np.arange(len(row)) - np.repeat(np.cumsum(pieces) - pieces, pieces)) * capacity
                length = np.minimum(capacity, n[row] - start)
                first = (ends - n)[row] + start
                view = memoryview(wire).cast("B")
                crc = np.fromiter((zlib.crc32(view[4 * a : 4 * (a + m)]) for a, m in zip(first.tolist(), length.tolist())), np.int64, len(row))
                cols = [keys.slice(i, j - i).take(pa.array(row)), pa.array(start), pa.array(length), pa.array(crc), pa.array(n[row])]
                if keep_ids:  # pieces follow one another in ``wire`` without gaps
                    cols.append(pa.ListArray.from_arrays(pa.array(np.r_[first, len(wire)].astype(np.int32)), pa.array(wire.astype(np.int32))))
                yield pa.record_batch(cols, names=[x.split()[0] for x in schema.split(", ")])

    return df.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"cast(`{text_col}` as string) as text").mapInArrow(run, schema)


def place_pieces(pieces: DataFrame, capacity: int = 2048) -> DataFrame:
    """Adds sequence_id and offset to a materialised table of pieces (any rows with doc_id, start, length)."""
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most ``capacity`` rows
    histogram.pop(capacity, 0)
    plan, windows = plan_table(histogram, capacity)
    full = pieces.where(F.col("length") == capacity).withColumn("sequence_id", F.monotonically_increasing_id() + windows)
    full = full.withColumn("offset", F.lit(0).cast("long"))
    salts = -(-max(histogram.values(), default=1) // GROUP)
    salted = pieces.where(F.col("length") < capacity).withColumn("_salt", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(salts)))
    group = Window.partitionBy("length", "_salt").orderBy("doc_id", "start", "ids_crc32")
    before = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    sums = salted.groupBy("length", "_salt").agg(F.count("*").alias("_n"))
    sums = sums.select("length", "_salt", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    ranked = salted.withColumn("_rank", F.row_number().over(group)).join(sums, ["length", "_salt"])
    ranked = ranked.withColumn("_rank", F.col("_base") + F.col("_rank") - 1).select(*pieces.columns, "_rank")
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema.fields]

    def run(batches):
        for batch in batches:
            length = batch.column("length").to_numpy(zero_copy_only=False)
            rank = batch.column("_rank").to_numpy(zero_copy_only=False)
            at = np.searchsorted(plan["key"], length << 40 | rank, "right") - 1
            k = rank - plan["first"][at]
            window = plan["window"][at] + k // plan["copies"][at]
            offset = plan["offset"][at] + k % plan["copies"][at] * length
            yield pa.record_batch([*batch.columns[:-1], pa.array(window), pa.array(offset)], names=[*batch.schema.names[:-1], "sequence_id", "offset"])

    return ranked.mapInArrow(run, ", ".join([*fields, "sequence_id long", "offset long"])).unionByName(full)


def pack(df: DataFrame, path: str, capacity: int = 2048, eos: int = 1, keep_ids: bool = False) -> DataFrame:
    """Packs all documents into windows of ``capacity`` ids."""
    ship(df.sparkSession)
    return place_pieces(cut(cut_pieces(df, path, capacity, eos, keep_ids)), capacity)

"""Shared helpers of the training-data operators: Arrow byte views, blocks of rows, memory of Python workers."""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut, discard, shared_dir, ship, table


def utf8_view(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column without copying its text; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "" if not pa.types.is_binary(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    offsets = offsets.astype(np.int64)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


_resident: dict = {}


def resident(key, make):
    """``make()``, kept in this worker until another key is asked for: a worker that is used again by another operator holds
    one large table (a vocabulary with its cache, say), not one for each operator it has run."""
    if key not in _resident:
        _resident.clear()
        _resident[key] = make()
    return _resident[key]


def tidy(batches):
    """The same batches; memory that Arrow and the C library keep for later is given back after each. Arrow takes its memory
    from the C library, so that there is one place where free memory can pile up."""
    pa.set_memory_pool(pa.system_memory_pool())
    try:
        trim = ctypes.CDLL(None).malloc_trim
    except (OSError, AttributeError):  # another C library
        trim = None
    for batch in batches:
        yield batch
        del batch
        pa.default_memory_pool().release_unused()
        if trim:
            trim(0)


def row_blocks(offsets: np.ndarray, limit: int = 1 << 20):
    """Runs (first, last) of rows with at most ``limit`` bytes each; a longer row stands alone."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


def in_blocks(batches, text: int, limit: int = 1 << 20):
    """The batches in slices of at most ``limit`` bytes of the text column number ``text``; a longer row stands alone. What is made of
    a slice is as small, so neither side of the exchange with the engine holds a whole batch's results."""
    for batch in tidy(batches):
        kind = batch.column(text).type
        if not (pa.types.is_string(kind) or pa.types.is_large_string(kind)):
            yield batch
            continue
        _, offsets = utf8_view(batch.column(text))
        for i, j in row_blocks(offsets, limit):
            yield batch.slice(i, j - i)


def ragged_index(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Positions start, start+1, ... of every (start, length), one after another."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.repeat(starts - (ends - lengths), lengths) + np.arange(total)


def carried(df: DataFrame, keep: list[str]):
    """(aliased columns to select, their schema, how to select them back): columns that ride along through an Arrow step
    under names of their own, so that they clash with nothing."""
    kinds = {f.name: f.dataType.simpleString() for f in df.schema.fields}
    names = [f"_carried{i}" for i in range(len(keep))]
    columns = [F.col(f"`{c}`").alias(n) for c, n in zip(keep, names)]
    return columns, "".join(f", {n} {kinds[c]}" for c, n in zip(keep, names)), [F.col(n).alias(c) for c, n in zip(keep, names)]


def hash_sample(df: DataFrame, rows: int, id_col: str) -> DataFrame:
    """About ``rows`` rows (all, if there are fewer), chosen by the hash of the id alone: one count, then a filter."""
    n = df.count()
    if n <= rows:
        return df
    return df.where(F.pmod(F.xxhash64(id_col), F.lit(1 << 31)) < int((1 << 31) * rows / n))


def tokenizer_path(name: str) -> str:
    """Default place of a public vocabulary file; every operator takes the path as a parameter."""
    from binflow import _tokenizer_assets

    return _tokenizer_assets.path(name)


__all__ = ["F", "carried", "cut", "discard", "hash_sample", "in_blocks", "ragged_index", "resident", "row_blocks", "shared_dir", "ship", "table", "tidy", "tokenizer_path", "utf8_view"]

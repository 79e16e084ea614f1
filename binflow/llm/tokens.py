"""Byte-level BPE encoding, decoding and token counting of whole texts.

Null and empty texts are empty texts: no ids, zero tokens, digests of the empty string. Repeated rows give
repeated rows; a null id stays null. An empty table gives an empty result. Columns other than the two named
ones never enter the plan, so clashing names do no harm. Texts of any length are taken whole.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .byte_bpe import encoder, whole_tokens
from .common import row_blocks, ship, tidy, utf8_view


def _two(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    ship(df.sparkSession)
    return df.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"cast(`{text_col}` as string) as text")


def encode_documents(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids array<int>, decoded binary: ids of each text and the bytes they decode to."""

    def run(batches):
        e = encoder(path)
        for batch in tidy(batches):
            data, offsets = utf8_view(batch.column(1))
            for i, j in row_blocks(offsets):
                ids, at = e.encode(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                raw, byte_at = e.decode(ids, at)
                yield pa.record_batch(
                    [
                        batch.column(0).slice(i, j - i),
                        pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(ids)),
                        pa.Array.from_buffers(pa.binary(), j - i, [None, pa.py_buffer(byte_at.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(raw))]),
                    ],
                    names=["doc_id", "ids", "decoded"],
                )

    return _two(df, id_col, text_col).mapInArrow(run, "doc_id long, ids array<int>, decoded binary")


def encode_digests(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: digests taken where the ids are made, so that only they move."""

    def run(batches):
        e = encoder(path)
        for batch in tidy(batches):
            data, offsets = utf8_view(batch.column(1))
            for i, j in row_blocks(offsets):
                ids, at = e.encode(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                raw, byte_at = e.decode(ids, at)
                wire, text = memoryview(np.ascontiguousarray(ids.astype("<u4"))).cast("B"), memoryview(np.ascontiguousarray(raw))
                yield pa.record_batch(
                    [
                        batch.column(0).slice(i, j - i),
                        pa.array(np.diff(at)),
                        pa.array([hashlib.sha256(wire[4 * a : 4 * b]).hexdigest() for a, b in zip(at[:-1].tolist(), at[1:].tolist())], pa.string()),
                        pa.array([hashlib.sha256(text[a:b]).hexdigest() for a, b in zip(byte_at[:-1].tolist(), byte_at[1:].tolist())], pa.string()),
                    ],
                    names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                )

    return _two(df, id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def count_tokens(df: DataFrame, path: str, limit: int = 512, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit: pieces proven to be one token are counted as they stand."""

    def run(batches):
        e, whole = encoder(path), whole_tokens(path)
        for batch in tidy(batches):
            data, offsets = utf8_view(batch.column(1))
            for i, j in row_blocks(offsets):
                n = e.counts(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], whole)
                yield pa.record_batch(
                    [batch.column(0).slice(i, j - i), pa.array(np.diff(offsets[i : j + 1])), pa.array(n), pa.array(n > limit)],
                    names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
                )

    return _two(df, id_col, text_col).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")

import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest

from binflow.llm import byte_bpe, packing, tokens
from binflow.llm.common import row_blocks, tokenizer_path, utf8_view

RANKS, MERGES = tokenizer_path("byte_bpe_50k.tiktoken"), tokenizer_path("byte_bpe_50k.json")


@pytest.fixture(scope="module")
def by_ranks():
    import base64

    from binflow import _tokenizer_assets
    import tiktoken

    with open(RANKS, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary


@pytest.fixture(scope="module")
def by_merges():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(MERGES)
    return lambda s: t.encode(s, add_special_tokens=False).ids


def texts():
    r = random.Random(3)
    pool = ["'s", "'re", "'ll", "'t", "'ve", "'S", " ", "  ", "\n", "\t", "a", "Hello", "'", "''", "!", "123", "é", "ñ", "中", "文", " ", " ", "😀", "<|endoftext|>", "<|endof", "٣", "x" * 150, "ab" * 120, " -", "=====", "\x00", "\x1c", "\x85", "ß", "re", "s"]
    out = ["".join(r.choices(pool, k=r.randint(0, 14))) for _ in range(4000)] + [""] * 3
    every = [chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000]
    return out + ["a" + "".join(every[i : i + 60]) + " 1" for i in range(0, len(every), 600)]


def encoded(path, batch):
    data, offsets = utf8_view(pa.array(batch))
    e = byte_bpe.encoder(path)
    ids, at = e.encode(data, offsets)
    assert (e.counts(data, offsets) == np.diff(at)).all()
    assert (e.counts(data, offsets, byte_bpe.whole_tokens(path)) == np.diff(at)).all()
    raw, byte_at = e.decode(ids, at)
    assert raw.tobytes() == data.tobytes() and (byte_at == offsets).all()
    return [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:])]


def test_ids_equal_the_rank_library(by_ranks):
    batch = texts()
    assert encoded(RANKS, batch) == [by_ranks(t) for t in batch]


def test_ids_equal_the_merge_library(by_merges):
    batch = texts()
    assert encoded(MERGES, batch) == [by_merges(t) for t in batch]


def test_a_scan_in_lanes_finds_what_one_pass_finds():
    data, offsets = utf8_view(pa.array(texts()[:500]))
    starts = offsets[:-1][np.diff(offsets) > 0]
    want, state = [], byte_bpe.NONE
    for i, s in enumerate(byte_bpe.symbols(data, starts).tolist()):
        state, begins = byte_bpe._step(state, s)
        if begins:
            want.append(i)
    for lane in (1, 7, 512):
        assert byte_bpe.boundaries(data, starts, lane).tolist() == want


def test_a_small_cache_changes_nothing(by_ranks):
    e = byte_bpe.Encoder(byte_bpe.Vocabulary.ranks(RANKS), cache_size=50)
    batch = texts()[:300]
    for k in range(0, 300, 20):
        data, offsets = utf8_view(pa.array(batch[k : k + 20]))
        ids, at = e.encode(data, offsets)
        assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:])] == [by_ranks(t) for t in batch[k : k + 20]]


def test_blocks_cover_rows_once():
    offsets = np.r_[0, np.cumsum([5, 0, 100, 3, 3, 0, 50])]
    blocks = list(row_blocks(offsets, 10))
    assert [i for a, b in blocks for i in range(a, b)] == list(range(7))


ODD = [(1, None), (2, ""), (3, "a"), (3, "a"), (None, "hello world"), (5, "word " * 9000), (6, "<|endoftext|>")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, "doc_id long, text string").selectExpr("*", "1 AS n_tokens", "'x' AS ids", "2 AS length", "3 AS sequence_id")


def test_digests_and_counts_of_odd_rows(odd, by_ranks, by_merges):
    got = sorted((repr(r["doc_id"]), r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in tokens.encode_digests(odd, RANKS).collect())
    want = sorted((repr(i), len(ids := by_ranks(t or "")), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()) for i, t in ODD)
    assert got == want
    got = sorted((repr(r["doc_id"]), r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in tokens.count_tokens(odd, MERGES).collect())
    assert got == sorted((repr(i), len((t or "").encode()), n := len(by_merges(t or "")), n > 512) for i, t in ODD)
    whole = {r["doc_id"]: r for r in tokens.encode_documents(odd.where("doc_id = 5"), RANKS).collect()}[5]
    assert bytes(whole["decoded"]).decode() == "word " * 9000 and whole["ids"] == by_ranks("word " * 9000)


def test_empty_table(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert tokens.encode_digests(empty, RANKS).count() == tokens.count_tokens(empty, MERGES).count() == packing.pack(empty, MERGES).count() == 0


def check_packing(rows, docs, by_merges, capacity):
    want = sorted((repr(i), tuple([*by_merges(t or ""), 1])) for i, t in docs)
    by_window, left = {}, {}
    for r in rows:
        by_window.setdefault(r["sequence_id"], []).append(r)
        left.setdefault((repr(r["doc_id"]), r["doc_tokens"]), []).append(r)
    for pieces in by_window.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= capacity
    ids = {}
    for key, t in want:
        ids.setdefault((key, len(t)), []).append(t)
    for key, ts in ids.items():
        have = sorted((r["start"], r["length"], r["ids_crc32"]) for r in left.pop(key))
        assert have == sorted((s, len(p), zlib.crc32(np.array(p, "<u4").tobytes())) for t in ts for s in range(0, len(t), capacity) for p in [t[s : s + capacity]])
    assert not left


def test_packing_of_odd_rows(odd, by_merges):
    check_packing(packing.pack(odd, MERGES).collect(), ODD, by_merges, 2048)


def test_packing_fills_windows(spark, sf, by_merges):
    docs = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    rows = packing.pack(spark.createDataFrame(docs, "doc_id long, text string"), MERGES, keep_ids=True).collect()
    check_packing(rows, docs, by_merges, 2048)
    assert all(zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"] for r in rows)
    total, windows = sum(r["length"] for r in rows), len({r["sequence_id"] for r in rows})
    assert windows <= -(-total // 2048) + 2


def test_subset_sums_are_the_best():
    r = random.Random(5)
    for _ in range(200):
        counts = {r.randint(1, 40): r.randint(1, 3) for _ in range(r.randint(1, 6))}
        used = packing.fill_window(counts, 50)
        seed, reach = max(counts), {0}
        for k, n in counts.items():
            for _ in range(n - (k == seed)):
                reach |= {s + k for s in reach if s + k <= 50 - seed}
        assert sum(k * n for k, n in used.items()) == seed + max(reach)
        assert all(n <= counts[k] for k, n in used.items()) and seed in used


def test_plan_size_does_not_follow_the_counts():
    r = random.Random(6)
    small = {k: r.randint(1, 9) for k in range(1, 2048, 7)}
    large = {k: n * 1_000_000_007 for k, n in small.items()}
    assert len(packing.plan_windows(large, 2048)) < 4000
    assert sum(n * v for used, n in packing.plan_windows(large, 2048) for v in used.values()) == sum(large.values())

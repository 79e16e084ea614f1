"""The registered queries over whole tables, against plain versions written on their own."""

import hashlib
import unicodedata
import zlib
from collections import Counter, defaultdict
from math import log

import numpy as np
import pytest

from binflow.llm import language_id, pii, secret_scan
from binflow.llm.queries import QUERIES

from .test_scans import brute_pii, brute_secrets
from .test_tokens import by_merges, by_ranks  # noqa: F401


@pytest.fixture(scope="module")
def texts(spark, sf):
    return {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}


def rows_of(spark, sf, name):
    rows = QUERIES[name](spark, sf).collect()
    return {r["doc_id"]: r for r in rows}, len(rows)


@pytest.mark.parametrize("name,module,brute", [("op4_secret_scan", secret_scan, brute_secrets), ("op9_pii_tagger", pii, brute_pii)])
def test_spans_of_all_documents(spark, sf, texts, name, module, brute):
    got, n = rows_of(spark, sf, name)
    assert n == len(texts) and set(got) == set(texts)
    for i, t in texts.items():
        base = brute(t)
        every = [s for s in got[i]["spans"].split(",") if s]
        assert got[i]["base_sha256"] == hashlib.sha256(module.joined(base).encode()).hexdigest()
        assert [got[i][f"n_{k}"] for k in module.KINDS] == [sum(x == j for _, x, _ in base) for j in range(len(module.KINDS))]
        assert set(module.joined([s]) for s in base) <= set(every) and len(every) == len(set(every))
        parsed = [(int(s.split(":")[1]), module.KINDS.index(s.split(":")[0]), int(s.split(":")[2])) for s in every]
        assert parsed == sorted(parsed) and all(0 <= s < e <= len(t) for s, _, e in parsed)


def test_tokens_of_all_documents(spark, sf, texts, by_ranks, by_merges):  # noqa: F811
    got, n = rows_of(spark, sf, "op5_byte_bpe_roundtrip")
    counts, m = rows_of(spark, sf, "op10_token_counts")
    assert n == m == len(texts)
    for i, t in texts.items():
        ids = by_ranks(t)
        assert (got[i]["n_tokens"], got[i]["ids_sha256"], got[i]["decoded_sha256"]) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
        k = len(by_merges(t))
        assert tuple(counts[i])[1:] == (len(t.encode()), k, k > 512)


def words(text):
    """Maximal runs of letters, in lower case."""
    out, run = [], ""
    for c in text.lower() + " ":
        if unicodedata.category(c)[0] == "L":
            run += c
        elif run:
            out.append(run)
            run = ""
    return out


def buckets(word):
    b = [0, *word.encode(), 0]
    for x, y, z in zip(b, b[1:], b[2:]):
        mixed = (x * 65599 + y) * 65599 + z
        yield (mixed ^ mixed >> 17) * 2654435761 >> 9 & (language_id.BUCKETS - 1)


def script(word):
    return [name for first, name in language_id.SCRIPTS if first <= ord(word[0])][-1]


def test_languages_of_all_documents(spark, sf, texts):
    """Trigram scores, script narrowing and Viterbi in plain Python (the table is smaller than the training bound: all rows learn)."""
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").collect()}
    held = {i: zlib.crc32(str(i).encode()) % 3 == 1 for i in texts}
    counts, scripts = defaultdict(Counter), defaultdict(Counter)
    for i, t in texts.items():
        if not held[i] and lang[i] is not None:
            for w in words(t):
                counts[lang[i]].update(buckets(w))
                scripts[lang[i]][script(w)] += 1
    names = sorted(counts)
    total = {x: sum(counts[x].values()) + 0.5 * language_id.BUCKETS for x in names}
    known = {}

    def scores(w):
        if w not in known:
            seen = [x for x in names if scripts[x][script(w)] / sum(scripts[x].values()) >= 0.001] or names
            known[w] = [sum(log((counts[x][b] + 0.5) / total[x]) for b in buckets(w)) - (0 if x in seen else 1e6) for x in names]
        return known[w]

    got, n = rows_of(spark, sf, "op6_language_id")
    assert n == len(texts)
    for i, t in texts.items():
        ws = words(t)
        assert got[i]["held_out"] == held[i]
        if not ws:
            assert (got[i]["lang_pred"], got[i]["score"]) == ("und", 0)
            continue
        best, back = scores(ws[0]), []
        for w in ws[1:]:
            top = max(range(len(names)), key=lambda k: best[k])
            back.append([top if best[top] - 8 > best[k] else k for k in range(len(names))])
            best = [max(best[k], best[top] - 8) + s for k, s in enumerate(scores(w))]
        path = [max(range(len(names)), key=lambda k: best[k])]
        for b in reversed(back):
            path.append(b[path[-1]])
        mass = Counter()
        for w, k in zip(ws, reversed(path)):
            mass[names[k]] += len(w)
        want = mass.most_common(1)[0]
        assert got[i]["lang_pred"] == want[0] and got[i]["score"] == pytest.approx(want[1] / sum(mass.values()), abs=1e-9)

"""Language identification of whole, possibly mixed-language texts.

Words are maximal runs of letters. The script range of a word narrows the candidate languages to those seen in that script
in training; a word's score for a language is the log-probability of its byte trigrams (hashed into a fixed number of
buckets). Viterbi over the words of a text, with a penalty for switching, gives every word a language; runs of
one language are the labelled spans. The prediction is the language with most letters.

Null texts and texts without a letter are ``und`` with score 0. Repeated rows give repeated rows, an empty table an empty result; ties
go to the alphabetically first language. With nothing to learn from, every text is ``und``. Texts are taken whole: blocks of rows are
bounded in bytes, a longer text is a block of its own (some hundred bytes of memory for each of its words and languages). Only the id and the text enter a
prediction; language and id are read in training alone, other columns never.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .byte_bpe import CONT, LETTER, classes
from .common import carried, hash_sample, ragged_index, row_blocks, ship, tidy, utf8_view

BUCKETS = 1 << 15
# First codepoint of consecutive script ranges, by name.
SCRIPTS = [(0x0000, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "armenian"), (0x0590, "hebrew"), (0x0600, "arabic"), (0x0900, "indic"), (0x0E00, "thai-lao"), (0x0F00, "other"), (0x1100, "hangul"), (0x1200, "other"), (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x3040, "kana"), (0x3100, "other"), (0x3400, "han"), (0xA000, "other"), (0xAC00, "hangul"), (0xD7B0, "other"), (0xF900, "han"), (0xFB00, "other"), (0x20000, "han"), (0x32000, "other")]
SCRIPT_NAMES = sorted({n for _, n in SCRIPTS})
_SCRIPT_STARTS = np.array([a for a, _ in SCRIPTS])
_SCRIPT_IDS = np.array([SCRIPT_NAMES.index(n) for _, n in SCRIPTS])


def words_of(column: pa.Array):
    """(distinct words as (bytes, offsets), their scripts, index of each word, first word of each text, letters of each
    word, byte start of each word). Words are lower-cased."""
    data, offsets = utf8_view(pc.utf8_lower(pc.fill_null(column.cast(pa.string()), "")))
    n = len(data)
    if not n:
        z = np.zeros(0, np.int64)
        return (np.zeros(0, np.uint8), np.zeros(1, np.int64)), z, z, np.zeros(len(offsets), np.int64), z, z
    table = classes()
    low = np.r_[table[:128], np.full(128, CONT, np.uint8)]
    kind = low[data]
    lead = np.flatnonzero(data >= 0xC0)
    if len(lead):
        b = data[lead].astype(np.int64)
        width = np.where(b >= 0xF0, 4, np.where(b >= 0xE0, 3, 2))
        c1, c2, c3 = (data[np.minimum(lead + k, n - 1)].astype(np.int64) & 63 for k in (1, 2, 3))
        cp = np.where(width == 2, (b & 31) << 6 | c1, np.where(width == 3, (b & 15) << 12 | c1 << 6 | c2, (b & 7) << 18 | c1 << 12 | c2 << 6 | c3))
        kind[lead] = table[np.minimum(cp, 0x10FFFF)]
        for k in (1, 2, 3):
            more = lead[width > k] + k
            kind[more] = kind[more - 1]
    letter = kind == LETTER
    edge = np.empty(n, bool)
    edge[0], edge[1:] = True, letter[1:] != letter[:-1]
    edge[offsets[:-1][offsets[:-1] < n]] = True
    starts = np.flatnonzero(edge)
    bounds = np.r_[starts, n].astype(np.int32)
    runs = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(bounds), pa.py_buffer(np.ascontiguousarray(data))])
    is_word = letter[starts]
    coded = runs.filter(pa.array(is_word)).dictionary_encode()
    codes = coded.indices.to_numpy(zero_copy_only=False)
    distinct, off = utf8_view(coded.dictionary)
    if len(codes):
        first = distinct[off[:-1]].astype(np.int64)
        code = np.where(first < 128, first, 0)
        for k in np.flatnonzero(first >= 128).tolist():
            code[k] = ord(bytes(distinct[off[k] : off[k + 1]]).decode("utf-8", "replace")[0])
        script = _SCRIPT_IDS[np.searchsorted(_SCRIPT_STARTS, code, "right") - 1]
    else:
        script = np.zeros(0, np.int64)
    word_starts = starts[is_word]
    lead_count = np.add.reduceat((distinct & 0xC0) != 0x80, off[:-1]).astype(np.int64) if len(codes) else np.zeros(0, np.int64)
    return (distinct, off), script, codes, np.searchsorted(word_starts, offsets), lead_count[codes], word_starts


def trigram_buckets(distinct: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(buckets of the trigrams of every word, edges marked, one after another; how many each word has)."""
    size = np.diff(off)
    padded = np.zeros(len(distinct) + 2 * len(size), np.int64)
    at = off[:-1] + 2 * np.arange(len(size))
    padded[ragged_index(at + 1, size)] = distinct
    first = ragged_index(at, size)  # a trigram for each byte
    a, b, c = padded[first], padded[first + 1], padded[first + 2]
    mixed = (a * 65599 + b) * 65599 + c
    return (mixed ^ mixed >> 17) * 2654435761 >> 9 & (BUCKETS - 1), size


class Model:
    def __init__(self, languages: list[str], counts: np.ndarray, scripts: np.ndarray, penalty: float = 8.0):
        """``counts``: languages x buckets; ``scripts``: languages x scripts, number of words seen."""
        self.languages, self.penalty = languages, penalty
        self.logp = np.log((counts + 0.5) / (counts.sum(1, keepdims=True) + 0.5 * BUCKETS)).T.astype(np.float32).copy() if languages else np.zeros((BUCKETS, 0), np.float32)
        share = scripts / np.maximum(scripts.sum(1, keepdims=True), 1) if languages else np.zeros((0, len(SCRIPT_NAMES)))
        allowed = (share >= 0.001).T
        allowed[~allowed.any(1)] = True  # a script no language was seen in narrows nothing
        self.barred = np.where(allowed, 0, -1e6).astype(np.float32)

    def word_scores(self, distinct: np.ndarray, off: np.ndarray, script: np.ndarray) -> np.ndarray:
        buckets, size = trigram_buckets(distinct, off)
        return np.add.reduceat(self.logp[buckets], off[:-1], axis=0) + self.barred[script]

    def labels(self, scores: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Viterbi labels of all words; texts side by side, the longest ones first, so that each step takes a prefix."""
        n, L = scores.shape
        size = np.diff(first)
        order = np.argsort(-size, kind="stable")
        start, size = first[:-1][order], size[order]
        steps = int(size[0]) if len(size) else 0
        active = np.searchsorted(-size, -np.arange(1, steps + 1), "right") if steps else []
        kind = np.uint8 if L <= 256 else np.int32
        out, switch, source = np.zeros(n, kind), np.zeros((n, L), bool), np.zeros(n, kind)
        best = scores[start[: active[0]]].copy() if steps else None
        final = np.zeros(len(size), kind)
        for t in range(1, steps):
            a = active[t]
            if a < len(best):
                final[a : len(best)] = best[a:].argmax(1)
                best = best[:a]
            at = start[:a] + t
            top = best.argmax(1)
            jump = best[np.arange(a), top] - self.penalty
            source[at] = top
            s = jump[:, None] > best
            switch[at] = s
            best = np.where(s, jump[:, None], best) + scores[at]
        if steps:
            final[: len(best)] = best.argmax(1)
        state = final
        for t in range(steps - 1, -1, -1):
            a = active[t]
            at = start[:a] + t
            out[at] = state[:a]
            if t:
                state[:a] = np.where(switch[at, state[:a]], source[at], state[:a])
        return out

    def predict(self, column: pa.Array):
        """(language or None, score, labels of all words, first word of each text, word starts) of each text."""
        (distinct, off), script, codes, first, letters, starts = words_of(column)
        n, L = len(column), len(self.languages)
        mass = np.zeros((n, L))
        labels = np.zeros(len(codes), np.int64)
        if len(codes) and L:
            labels = self.labels(self.word_scores(distinct, off, script)[codes], first)
            text = np.repeat(np.arange(n), np.diff(first))
            mass = np.bincount(text * L + labels, weights=letters, minlength=n * L).reshape(n, L)
        total = mass.sum(1)
        best = mass.argmax(1) if L else np.zeros(n, np.int64)
        score = np.divide(mass.max(1) if L else total, total, out=np.zeros(n), where=total > 0)
        names = [self.languages[b] if t > 0 else "und" for b, t in zip(best.tolist(), total.tolist())]
        return names, score, labels, first, starts


def train(df: DataFrame, sample: int = 3000, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", **options) -> Model:
    """Learns from about ``sample`` labelled rows chosen by the hash of the id, taken whole. What is gathered
    has a bounded size: languages x buckets."""
    ship(df.sparkSession)
    rows = df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"))
    rows = hash_sample(rows.where(F.col("lang").isNotNull()), sample, "id").where(F.col("text").isNotNull()).select("text", "lang")

    def count(batches):
        for batch in batches:
            langs = pc.dictionary_encode(batch.column(1))
            if not len(langs):
                continue
            (distinct, off), script, codes, first, _, _ = words_of(batch.column(0))
            if not len(codes):
                continue
            names, which = langs.dictionary.to_pylist(), np.repeat(langs.indices.to_numpy(), np.diff(first))
            buckets, size = trigram_buckets(distinct, off)
            for k, name in enumerate(names):
                often = np.bincount(codes[which == k], minlength=len(size))
                n = np.bincount(buckets, weights=np.repeat(often, size), minlength=BUCKETS).astype(np.int64)
                s = np.bincount(script, weights=often, minlength=len(SCRIPT_NAMES)).astype(np.int64)
                every = np.r_[n, s]
                at = np.flatnonzero(every)
                yield pa.record_batch([pa.array([name] * len(at), pa.string()), pa.array(at), pa.array(every[at])], names=["lang", "slot", "n"])

    got = rows.mapInArrow(count, "lang string, slot long, n long").groupBy("lang", "slot").agg(F.sum("n").alias("n")).toPandas()
    languages = sorted(got["lang"].unique())
    table = np.zeros((len(languages), BUCKETS + len(SCRIPT_NAMES)))
    if languages:
        table[got["lang"].map({x: i for i, x in enumerate(languages)}), got["slot"]] = got["n"]
    return Model(languages, table[:, :BUCKETS], table[:, BUCKETS:], **options)


def identify(df: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", spans: bool = False, keep: list[str] | None = None, block: int = 2 << 20) -> DataFrame:
    """doc_id, lang_pred, score; with ``spans`` also runs of one language as (start byte of the first word, language).
    Columns named in ``keep`` ride along."""
    ride, ride_schema, back = carried(df, keep or [])
    schema = "doc_id long, lang_pred string, score double" + ", spans array<struct<start:long,lang:string>>" * spans + ride_schema
    shared = ship(df.sparkSession).sparkContext.broadcast(model)  # languages x buckets: of fixed size

    def run(batches):
        m = shared.value
        for batch in tidy(batches):
            _, offsets = utf8_view(batch.column(1))
            for i, j in row_blocks(offsets, block):
                column = batch.column(1).slice(i, j - i)
                names, score, labels, first, starts = m.predict(column)
                cols = [batch.column(0).slice(i, j - i), pa.array(names, pa.string()), pa.array(score)]
                if spans:
                    base = utf8_view(pc.utf8_lower(pc.fill_null(column.cast(pa.string()), "")))[1]
                    found = []
                    for k in range(j - i):
                        a, b = first[k], first[k + 1]
                        new = a + np.flatnonzero(np.r_[True, labels[a + 1 : b] != labels[a : b - 1]]) if b > a else []
                        found.append([{"start": int(starts[x] - base[k]), "lang": m.languages[labels[x]]} for x in new] if m.languages else [])
                    cols.append(pa.array(found, pa.list_(pa.struct([("start", pa.int64()), ("lang", pa.string())]))))
                cols += [batch.column(k).slice(i, j - i) for k in range(2, batch.num_columns)]
                yield pa.record_batch(cols, names=["doc_id", "lang_pred", "score"] + ["spans"] * spans + batch.schema.names[2:])

    out = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *ride).mapInArrow(run, schema)
    return out.select(*["doc_id", "lang_pred", "score"] + ["spans"] * spans, *back) if keep else out


def held_out(id_col: str = "doc_id", folds: int = 3, fold: int = 1):
    """True for rows of the held-out fold; false for a null id."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % folds == fold, F.lit(False))

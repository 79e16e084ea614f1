"""Personal data: base rules, and a character-level bidirectional LSTM with CRF transitions that adds spans.

The network is trained here, in numpy, on labelled spans: those the base rules mark in a bounded sample of documents,
and a few written by rule whose form the base rules miss. A text is cut into overlapping windows; each is decoded by
Viterbi; a position takes its label from the window in which it lies most centrally, so spans are read from one global
sequence of labels. A label other than "none" is structurally tied to a trigger (a digit or an at sign): a window
without one decodes to "none" throughout, so it needs no run of the network. A predicted span is kept if it has the
shape of its kind (digits, Luhn sum, parts) and overlaps no base span.

Null and empty texts have no spans. Repeated rows give repeated rows, a null id stays null, an empty table gives an empty result.
Spans count code points, end exclusive. Texts are taken whole; only windows with a trigger are run, a bounded number at a time. Columns other
than the two named ones enter the plan only where ``keep`` names them, under names of their own.

Training is bounded: about ``sample`` documents by hash of the id, and of their windows the ``windows`` first by hash. Windows are cut and
labelled where the documents are, so what reaches the driver is two times 96 bytes for each of them, however long the texts.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import carried, hash_sample, in_blocks, ship, tidy

KINDS = ("email", "ip", "card", "phone")
# The contract's base patterns (the address is read outwards from its at sign).
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
LOCAL_CHARS = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-")
IP = re.compile(r"(?<![0-9])[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
TRIGGER = r"[0-9@]"


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def _emails(text: str):
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL_CHARS:
            start -= 1
        m = DOMAIN.match(text, at) if start < at else None
        if m:
            yield start, m.end()
            free = m.end()
        at = text.find("@", max(at + 1, free))


def _ips(text: str):
    """Leftmost matches. A match begins where digits begin, or right where the one before ended."""
    for m in IP.finditer(text):
        if all(int(p) <= 255 if len(p) < 10 else not p.lstrip("0")[3:] and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            yield m.start(), m.end()


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base rules."""
    out = [(s, 0, e) for s, e in _emails(text)] + [(s, 1, e) for s, e in _ips(text)]
    for m in CARD.finditer(text):
        d = _digits(m[0])
        if 12 <= len(d) <= 19 and luhn(d):
            out.append((m.start(), 2, m.end()))
    out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return sorted(out)


def joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


# Characters as the network sees them: ASCII as it is, controls as blank, everything else as letter, digit or other.
N_CHARS, N_TAGS = 131, 9  # tags: 0 none, then begin and inside of each kind


def char_codes(text: str) -> np.ndarray:
    cp = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return np.where(cp < 128, np.maximum(cp, 32), np.where(cp < 0x2000, 128, np.where(cp < 0x3000, 129, 130))).astype(np.uint8)


def _sigmoid(x):
    return 0.5 * (np.tanh(0.5 * x) + 1)


class Tagger:
    """Embedding, one LSTM in each direction, emissions and CRF transitions. All weights in ``p``."""

    def __init__(self, hidden: int = 12, embed: int = 10, seed: int = 7, params: dict | None = None):
        r = np.random.default_rng(seed)
        self.h = hidden
        if params is not None:
            self.p = params
            return
        w = lambda *s: (r.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"E": w(N_CHARS, embed) * 3, "O": w(2 * hidden, N_TAGS), "o": np.zeros(N_TAGS, np.float32), "T": np.zeros((N_TAGS, N_TAGS), np.float32)}
        for d in "fb":
            self.p |= {f"W{d}": w(embed + hidden, 4 * hidden), f"c{d}": np.r_[np.zeros(hidden), np.ones(hidden), np.zeros(2 * hidden)].astype(np.float32)}

    def _lstm(self, x: np.ndarray, d: str, keep: bool):
        """x: steps x rows x embed, in reading order. Returns outputs and what the backward pass needs."""
        steps, rows, e = x.shape
        H, W = self.h, self.p["W" + d]
        pre = x.reshape(-1, e) @ W[:e] + self.p["c" + d]
        pre = pre.reshape(steps, rows, 4 * H)
        h, c = np.zeros((rows, H), np.float32), np.zeros((rows, H), np.float32)
        out, saved, U = np.empty((steps, rows, H), np.float32), [], W[e:]
        for t in range(steps):
            z = pre[t] + h @ U
            s = _sigmoid(z[:, : 3 * H])
            g = np.tanh(z[:, 3 * H :])
            i, f, o = s[:, :H], s[:, H : 2 * H], s[:, 2 * H :]
            c0, c = c, f * c + i * g
            tc = np.tanh(c)
            h0, h = h, o * tc
            out[t] = h
            if keep:
                saved.append((h0, c0, i, f, o, g, tc))
        return out, saved

    def emissions(self, codes: np.ndarray, keep: bool = False):
        """codes: rows x steps. Returns steps x rows x tags."""
        x = self.p["E"][codes.T]
        f, sf = self._lstm(x, "f", keep)
        b, sb = self._lstm(x[::-1], "b", keep)
        hidden = np.concatenate([f, b[::-1]], 2)
        return hidden @ self.p["O"] + self.p["o"], (x, hidden, sf, sb)

    def loss_gradient(self, codes: np.ndarray, tags: np.ndarray):
        """Mean negative log-likelihood of the CRF over a batch (rows x steps), and its gradient."""
        em, (x, hidden, sf, sb) = self.emissions(codes, True)
        steps, rows, K = em.shape
        T, y = self.p["T"].astype(np.float64), tags.T
        em64 = em.astype(np.float64)
        a = np.empty_like(em64)
        a[0] = em64[0]
        lse = lambda v, ax: (m := v.max(ax)) + np.log(np.exp(v - np.expand_dims(m, ax)).sum(ax))
        for t in range(1, steps):
            a[t] = lse(a[t - 1][:, :, None] + T, 1) + em64[t]
        z = lse(a[-1], 1)
        beta = np.zeros((rows, K))
        dem, dT = np.empty_like(em64), np.zeros((K, K))
        dem[-1] = np.exp(a[-1] - z[:, None])
        for t in range(steps - 2, -1, -1):
            nxt = em64[t + 1] + beta
            pair = a[t][:, :, None] + T + nxt[:, None, :] - z[:, None, None]
            pair = np.exp(pair)
            dT += pair.sum(0)
            dem[t] = pair.sum(2)
            beta = lse(T[None] + nxt[:, None, :], 2)
        r = np.arange(rows)
        gold = em64[np.arange(steps)[:, None], r, y].sum() + T[y[:-1], y[1:]].sum()
        for t in range(steps):
            dem[t, r, y[t]] -= 1
        np.subtract.at(dT, (y[:-1].ravel(), y[1:].ravel()), 1)
        loss = (z.sum() - gold) / rows
        dem = (dem / rows).astype(np.float32)
        g = {"T": (dT / rows).astype(np.float32), "O": hidden.reshape(-1, 2 * self.h).T @ dem.reshape(-1, K), "o": dem.sum((0, 1))}
        dh = dem @ self.p["O"].T
        dx = np.zeros_like(x)
        for d, saved, gh, xs in (("f", sf, dh[:, :, : self.h], x), ("b", sb, dh[::-1, :, self.h :], x[::-1])):
            H, W, e = self.h, self.p["W" + d], x.shape[2]
            U = W[e:]
            dz = np.empty((steps, rows, 4 * H), np.float32)
            nh, nc = np.zeros((rows, H), np.float32), np.zeros((rows, H), np.float32)
            for t in range(steps - 1, -1, -1):
                h0, c0, i, f, o, gg, tc = saved[t]
                hh = gh[t] + nh
                dc = nc + hh * o * (1 - tc * tc)
                dz[t] = np.concatenate([dc * gg * i * (1 - i), dc * c0 * f * (1 - f), hh * tc * o * (1 - o), dc * i * (1 - gg * gg)], 1)
                nc = dc * f
                nh = dz[t] @ U.T
            flat = dz.reshape(-1, 4 * H)
            h_in = np.concatenate([s[0] for s in saved])
            g["W" + d] = np.concatenate([xs.reshape(-1, e).T @ flat, h_in.T @ flat])
            g["c" + d] = flat.sum(0)
            back = (flat @ W[:e].T).reshape(x.shape)
            dx += back if d == "f" else back[::-1]
        g["E"] = np.zeros_like(self.p["E"])
        np.add.at(g["E"], codes.T, dx)
        return loss, g

    def fit(self, codes: np.ndarray, tags: np.ndarray, epochs: int = 12, batch: int = 64, rate: float = 0.02, seed: int = 3) -> "Tagger":
        """Adam over shuffled batches; deterministic for given windows."""
        rng, m, v, k = np.random.default_rng(seed), {}, {}, 0
        for _ in range(epochs):
            order = rng.permutation(len(codes))
            for i in range(0, len(order), batch):
                _, g = self.loss_gradient(codes[order[i : i + batch]], tags[order[i : i + batch]])
                k += 1
                norm = np.sqrt(sum(float((x * x).sum()) for x in g.values()))
                for n, x in g.items():
                    x = x * min(1.0, 5.0 / (norm + 1e-9))
                    m[n] = 0.9 * m.get(n, 0) + 0.1 * x
                    v[n] = 0.99 * v.get(n, 0) + 0.01 * x * x
                    self.p[n] = (self.p[n] - rate * (m[n] / (1 - 0.9**k)) / (np.sqrt(v[n] / (1 - 0.99**k)) + 1e-7)).astype(np.float32)
        return self

    def decode(self, codes: np.ndarray) -> np.ndarray:
        """Viterbi labels, rows x steps."""
        em, _ = self.emissions(codes)
        steps, rows, K = em.shape
        back = np.empty((steps, rows, K), np.uint8)
        best = em[0]
        for t in range(1, steps):
            s = best[:, :, None] + self.p["T"]
            back[t] = s.argmax(1)
            best = s.max(1) + em[t]
        out = np.empty((rows, steps), np.uint8)
        at = best.argmax(1)
        for t in range(steps - 1, -1, -1):
            out[:, t] = at
            at = back[t][np.arange(rows), at]
        return out


WINDOW, STRIDE = 96, 48


def windows_of(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(window starts that hold a trigger, their codes, padded by blanks)."""
    trigger = (codes >= 48) & (codes <= 57) | (codes == 64)
    at = np.flatnonzero(trigger)
    if not len(at):
        return np.zeros(0, np.int64), np.zeros((0, WINDOW), np.uint8)
    last = at // STRIDE
    starts = np.unique(np.concatenate([last, np.maximum(last - 1, 0)])) * STRIDE
    grid = np.minimum(starts[:, None] + np.arange(WINDOW), len(codes))
    return starts, np.r_[codes, np.uint8(32)][grid]


def reconcile(n: int, starts: np.ndarray, labels: np.ndarray) -> np.ndarray:
    """One label per position: that of the window in which the position is farthest from an edge."""
    out, depth = np.zeros(n, np.uint8), np.zeros(n, np.int16)
    inner = np.minimum(np.arange(1, WINDOW + 1), np.arange(WINDOW, 0, -1)).astype(np.int16)
    for s, row in zip(starts.tolist(), labels):
        m = min(WINDOW, n - s)
        mine = inner[:m].copy()
        if s == 0:
            mine[: WINDOW // 2] = WINDOW
        better = mine > depth[s : s + m]
        out[s : s + m][better] = row[:m][better]
        depth[s : s + m][better] = mine[better]
    return out


def spans_of(labels: np.ndarray) -> list[tuple[int, int, int]]:
    """Spans of a global label sequence: a kind's begin or inside label, then its inside labels."""
    kind = (labels.astype(np.int16) + 1) // 2 - 1
    begins = (labels % 2 == 1)
    cutat = np.flatnonzero(np.r_[True, kind[1:] != kind[:-1]] | begins)
    ends = np.r_[cutat[1:], len(labels)]
    return [(int(s), int(kind[s]), int(e)) for s, e in zip(cutat, ends) if kind[s] >= 0]


def shaped(text: str, start: int, kind: int, end: int) -> tuple[int, int, int] | None:
    """The predicted span, trimmed, if it has the shape of its kind and stands free of other characters of a word."""
    while start < end and text[start] in " \t\n.,;:":
        start += 1
    while end > start and text[end - 1] in " \t\n.,;:":
        end -= 1
    s = text[start:end]
    if not s or (start and text[start - 1].isalnum()) or (end < len(text) and text[end].isalnum()):
        return None
    d = _digits(s)
    if kind == 0:
        ok = s.count("@") == 1 and 0 < s.find("@") < len(s) - 1 and not re.search(r"\s", s)
    elif kind == 1:
        ok = bool(re.fullmatch(r"([0-9]{1,3}\.){3}[0-9]{1,3}", s)) and all(int(p) <= 255 for p in s.split("."))
    elif kind == 2:
        ok = 12 <= len(d) <= 19 and bool(re.fullmatch(r"[0-9 -]+", s)) and luhn(d)
    else:
        ok = 9 <= len(d) <= 15 and bool(re.fullmatch(r"[+(]?[0-9(][0-9 ().-]*[0-9]", s)) and ("(" in s or s[0] == "+") and len(d) < len(s)
    return (start, kind, end) if ok else None


def written_examples(n: int, seed: int = 11) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """Labelled texts by rule: each kind in its usual forms and in some the base rules don't cover."""
    r = np.random.default_rng(seed)
    word = lambda: "".join(chr(97 + c) for c in r.integers(0, 26, r.integers(2, 9)))
    num = lambda k: "".join(map(str, r.integers(0, 10, k)))
    out = []
    for _ in range(n):
        kind = int(r.integers(0, 6))
        if kind == 0:
            s = f"{word()}.{num(2)}@{word()}.{word()}.com"
        elif kind == 1:
            s = ".".join(str(x) for x in r.integers(0, 256, 4))
        elif kind == 2:
            s = num(15)
            s = next(s + str(c) for c in range(10) if luhn(s + str(c)))
            s = " ".join(s[i : i + 4] for i in range(0, 16, 4)) if r.random() < 0.4 else s
        elif kind == 3:
            s = f"+{num(1)} ({num(3)}) {num(3)}-{num(4)}" if r.random() < 0.6 else f"({num(3)}) {num(3)}-{num(4)}"
        elif kind == 4:  # not personal: keys, dates, counts
            s = [f"AKIA{num(3)}{word().upper()}{num(4)}", f"20{num(2)}-{num(2)}-{num(2)}", num(int(r.integers(1, 7))), f"{word()}{num(4)}{word()}{num(6)}{word()}"][int(r.integers(0, 4))]
        else:
            s = word()
        left, right = " ".join(word() for _ in range(r.integers(1, 8))) + " ", " " + " ".join(word() for _ in range(r.integers(1, 8)))
        out.append((left + s + right, [(len(left), kind, len(left) + len(s))] if kind < 4 else []))
    return out


def uncovered_form(r: np.random.Generator) -> tuple[str, int]:
    """(text, kind) of personal data in a form that the base rules don't match."""
    num = lambda k: "".join(map(str, r.integers(0, 10, k)))
    return f"({r.integers(1, 10)}{num(2)}) {num(3)}-{num(4)}", 3


def training_windows(examples: list[tuple[str, list[tuple[int, int, int]]]]) -> tuple[np.ndarray, np.ndarray]:
    codes_out, tags_out = [], []
    for text, spans in examples:
        codes = char_codes(text)
        tags = np.zeros(len(codes) + 1, np.uint8)
        for s, k, e in spans:
            tags[s:e] = 2 * k + 2
            tags[s] = 2 * k + 1
        starts, win = windows_of(codes)
        if len(starts):
            codes_out.append(win)
            tags_out.append(tags[np.minimum(starts[:, None] + np.arange(WINDOW), len(codes))])
    return np.concatenate(codes_out), np.concatenate(tags_out)


def labelled_windows(text: str) -> tuple[np.ndarray, np.ndarray]:
    """The windows of a text that hold a trigger, labelled by the base rules."""
    codes = char_codes(text)
    starts, win = windows_of(codes)
    tags = np.zeros(len(codes) + 1, np.uint8)
    for s, k, e in base_spans(text):
        tags[s:e] = 2 * k + 2
        tags[s] = 2 * k + 1
    return win, tags[np.minimum(starts[:, None] + np.arange(WINDOW), len(codes))]


def train(df: DataFrame | None, sample: int = 1500, windows: int = 2500, written: int = 500, id_col: str = "doc_id", text_col: str = "text", **fit) -> Tagger:
    """Fits the tagger on at most ``windows`` windows of about ``sample`` documents (both chosen by hash) that hold a trigger, with
    the base rules' spans as labels, and on ``written`` texts made by rule."""
    codes, tags = training_windows(written_examples(written))
    if df is not None:
        ship(df.sparkSession)
        rows = hash_sample(df.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")), sample, "id").where(F.col("text").rlike(TRIGGER)).select("text")

        def cut_out(batches):
            for batch in tidy(batches):
                for text in batch.column(0):
                    win, tag = labelled_windows(text.as_py())
                    if len(win):
                        both = [np.r_[a, b].tobytes() for a, b in zip(win, tag)]
                        yield pa.record_batch([pa.array([int.from_bytes(hashlib.blake2b(x, digest_size=8).digest(), "little", signed=True) for x in both]), pa.array(both, pa.binary())], names=["key", "window"])

        got = rows.mapInArrow(cut_out, "key long, window binary").orderBy("key").limit(windows).collect()
        if got:
            own = np.frombuffer(b"".join(r["window"] for r in got), np.uint8).reshape(-1, 2 * WINDOW)
            codes, tags = np.r_[codes, own[:, :WINDOW]], np.r_[tags, own[:, WINDOW:]]
    return Tagger().fit(codes, tags, **fit)


def measure_added(df: DataFrame, tagger: Tagger, every: int = 20, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """kind, planted, found, texts, strays: for the texts whose id is divisible by ``every`` a labelled form that the base rules
    don't cover is put at a word's end, by rule; ``found`` counts those that the network adds, ``strays`` the other spans it adds."""
    ship(df.sparkSession)
    params, hidden = tagger.p, tagger.h

    def run(batches):
        model = Tagger(hidden, params=params)
        for batch in tidy(batches):
            rows = []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                r = np.random.default_rng(key)
                at = text.find(" ", int(r.integers(0, len(text) + 1)))
                at = len(text) if at < 0 else at
                form, kind = uncovered_form(r)
                planted = f"{text[:at]} {form}{text[at:]}"
                span = (at + 1, kind, at + 1 + len(form))
                added = added_spans([planted], [base_spans(planted)], model)[0]
                rows.append((KINDS[kind], 1, int(any(k == kind and s < span[2] and span[0] < e for s, k, e in added)), 1, sum(not (s < span[2] and span[0] < e) for s, k, e in added)))
            if rows:
                yield pa.record_batch([pa.array(c) for c in zip(*rows)], names=["kind", "planted", "found", "texts", "strays"])

    texts = df.where((F.col(id_col) % every == 0) & F.col(text_col).isNotNull()).select(F.col(id_col).cast("long"), F.col(text_col).cast("string"))
    return texts.mapInArrow(run, "kind string, planted long, found long, texts long, strays long").groupBy("kind").agg(*[F.sum(c).alias(c) for c in ("planted", "found", "texts", "strays")])


def added_spans(texts: list[str], bases: list[list[tuple[int, int, int]]], tagger: Tagger, rows: int = 512) -> list[list[tuple[int, int, int]]]:
    """Spans the network adds to the base spans of each text."""
    parts = [windows_of(char_codes(t)) for t in texts]
    every = np.concatenate([w for _, w in parts]) if parts else np.zeros((0, WINDOW), np.uint8)
    labels = np.concatenate([tagger.decode(every[i : i + rows]) for i in range(0, len(every), rows)]) if len(every) else np.zeros((0, WINDOW), np.uint8)
    out, at = [], 0
    for text, base, (starts, _) in zip(texts, bases, parts):
        mine = labels[at : at + len(starts)]
        at += len(starts)
        new = []
        if mine.any():
            for span in spans_of(reconcile(len(text), starts, mine)):
                s = shaped(text, *span)
                if s and not any(s[0] < e and b < s[2] for b, _, e in base):
                    new.append(s)
        out.append(new)
    return out


def tag(df: DataFrame, tagger: Tagger, id_col: str = "doc_id", text_col: str = "text", redact: bool = False, keep: list[str] | None = None) -> DataFrame:
    """doc_id, counts of base spans by kind, base_sha256, spans, n_spans (base and added); with ``redact`` also the text with spans replaced. Columns
    named in ``keep`` ride along."""
    ride, ride_schema, back = carried(df, keep or [])
    schema = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long" + ", redacted string" * redact + ride_schema
    names = ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_spans"] + ["redacted"] * redact
    ship(df.sparkSession)
    nothing, params, hidden = hashlib.sha256(b"").hexdigest(), tagger.p, tagger.h

    def run(batches):
        model = Tagger(hidden, params=params)
        for batch in in_blocks(batches, 1):
            n, column = batch.num_rows, pc.fill_null(batch.column(1), "")
            at = np.flatnonzero(np.asarray(pc.match_substring_regex(column, TRIGGER))).tolist()
            counts, digest, spans, total = np.zeros((4, n), np.int64), [nothing] * n, [""] * n, np.zeros(n, np.int64)
            changed = {}
            for lo in range(0, len(at), 256):
                part = at[lo : lo + 256]
                texts = [column[i].as_py() for i in part]
                bases = [base_spans(t) for t in texts]
                for i, t, base, new in zip(part, texts, bases, added_spans(texts, bases, model)):
                    for _, k, _ in base:
                        counts[k, i] += 1
                    if base:
                        digest[i] = hashlib.sha256(joined(base).encode()).hexdigest()
                    every = sorted(base + new)
                    spans[i], total[i] = joined(every), len(every)
                    if redact and every:
                        piece, last = [], 0
                        for s, k, e in every:
                            if e > last:
                                piece += [t[last : max(s, last)], f"<{KINDS[k]}>"] if s >= last else []
                                last = e
                        changed[i] = "".join([*piece, t[last:]])
            cols = [batch.column(0), *map(pa.array, counts), pa.array(digest, pa.string()), pa.array(spans, pa.string()), pa.array(total)]
            if redact:  # nulls stay null: nothing is found in them
                column = batch.column(1).cast(pa.string())
                if changed:
                    mask = np.zeros(n, bool)
                    mask[list(changed)] = True
                    column = pc.replace_with_mask(column, pa.array(mask), pa.array([changed[i] for i in sorted(changed)], pa.string()))
                cols.append(column)
            yield pa.record_batch([*cols, *batch.columns[2:]], names=names + batch.schema.names[2:])

    out = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *ride).mapInArrow(run, schema)
    return out.select(*names, *back) if keep else out

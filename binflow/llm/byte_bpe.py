"""Byte-level BPE on whole Arrow batches.

Text never becomes Python strings. A batch's UTF-8 bytes are mapped to symbols (class of the codepoint,
with a bounded look ahead folded in); a small automaton reads the symbols and says where a piece begins. Its
transition functions form a finite monoid, so the scan over a batch is an associative one: blocks are
composed side by side, then the block results, then every block is replayed from its true state. The
pieces between boundaries are contiguous slices of the buffer: Arrow's dictionary encoding finds the
distinct ones, and only those which the cache does not hold are merged, all words of a batch at a time.
"""

from __future__ import annotations

import base64
import json
import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa

from .common import ragged_index, resident

# Letters and numbers that Unicode 16 added (both tokenizer libraries use Unicode 16).
UNICODE16_LETTERS = [
    (0x1C89, 0x1C8A), (0xA7CB, 0xA7CD), (0xA7DA, 0xA7DC), (0x105C0, 0x105F3), (0x10D4A, 0x10D65), (0x10D6F, 0x10D85),
    (0x10EC2, 0x10EC4), (0x11380, 0x11389), (0x1138B, 0x1138B), (0x1138E, 0x1138E), (0x11390, 0x113B5),
    (0x113B7, 0x113B7), (0x113D1, 0x113D1), (0x113D3, 0x113D3), (0x11BC0, 0x11BE0), (0x13460, 0x143FA),
    (0x16100, 0x1611D), (0x16D40, 0x16D6C), (0x18CFF, 0x18CFF), (0x1E5D0, 0x1E5ED), (0x1E5F0, 0x1E5F0),
]
UNICODE16_NUMBERS = [
    (0x10D40, 0x10D49), (0x116D0, 0x116E3), (0x11BF0, 0x11BF9), (0x16130, 0x16139), (0x16D70, 0x16D79),
    (0x1CCF0, 0x1CCF9), (0x1E5F1, 0x1E5FA),
]
WHITE_SPACE = [(0x09, 0x0D), (0x20, 0x20), (0x85, 0x85), (0xA0, 0xA0), (0x1680, 0x1680), (0x2000, 0x200A), (0x2028, 0x2029), (0x202F, 0x202F), (0x205F, 0x205F), (0x3000, 0x3000)]

# Symbols read by the automaton; FRESH is added where a text begins.
LETTER, NUMBER, OTHER, SPACE_LAST, BLANK_LAST, BLANK_MID, QUOTE1, QUOTE2, CONT = range(9)
FRESH = 9
N_SYMBOLS = 2 * FRESH

# States: nothing open; a run of letters, numbers, others; a space that the next piece takes along;
# a run of white space; one or two more characters of a contraction.
NONE, IN_L, IN_N, IN_O, PREFIX, IN_W, ONE, TWO = range(8)


@lru_cache(maxsize=1)
def classes() -> np.ndarray:
    """Class of each codepoint: LETTER, NUMBER, OTHER, or BLANK_MID for any white space."""
    out = np.full(0x110000, OTHER, np.uint8)
    for c in range(0x110000):
        k = unicodedata.category(chr(c))[0]
        if k == "L":
            out[c] = LETTER
        elif k == "N":
            out[c] = NUMBER
    for ranges, kind in ((UNICODE16_LETTERS, LETTER), (UNICODE16_NUMBERS, NUMBER), (WHITE_SPACE, BLANK_MID)):
        for a, b in ranges:
            out[a : b + 1] = kind
    return out


def _step(state: int, symbol: int) -> tuple[int, bool]:
    """(next state, does a piece begin here) of one character."""
    if symbol >= FRESH:
        state, symbol = NONE, symbol - FRESH
        begins = True
    else:
        begins = False
    if symbol == CONT:
        return state, False
    if symbol == LETTER:
        if state in (ONE, TWO):
            return (NONE if state == ONE else ONE), begins
        return IN_L, begins or state not in (IN_L, PREFIX)
    if symbol == NUMBER:
        return IN_N, begins or state not in (IN_N, PREFIX)
    if symbol in (QUOTE1, QUOTE2) and state not in (IN_O, PREFIX):
        return (ONE if symbol == QUOTE1 else TWO), True
    if symbol in (OTHER, QUOTE1, QUOTE2):
        return IN_O, begins or state not in (IN_O, PREFIX)
    if symbol == SPACE_LAST:
        return PREFIX, True
    if symbol == BLANK_LAST:
        return NONE, True
    return IN_W, begins or state != IN_W


@lru_cache(maxsize=1)
def monoid():
    """(function of each symbol, composition table [function, symbol], value table [function, state], next-state
    and begins tables by state * N_SYMBOLS + symbol)."""
    single = [tuple(_step(s, a)[0] for s in range(8)) for a in range(N_SYMBOLS)]
    found = {tuple(range(8)): 0}
    order, i = [tuple(range(8))], 0
    compose = []
    while i < len(order):
        row = []
        for f in single:
            g = tuple(f[s] for s in order[i])
            if g not in found:
                found[g] = len(order)
                order.append(g)
            row.append(found[g])
        compose.append(row)
        i += 1
    after = np.array([[_step(s, a)[0] for a in range(N_SYMBOLS)] for s in range(8)], np.uint8).ravel()
    begins = np.array([[_step(s, a)[1] for a in range(N_SYMBOLS)] for s in range(8)], bool).ravel()
    return np.array(compose, np.uint16).ravel(), np.array(order, np.uint8), after, begins


def symbols(data: np.ndarray, text_starts: np.ndarray) -> np.ndarray:
    """Symbol of every byte. ``text_starts``: where texts (or parts set apart by special strings) begin."""
    n = len(data)
    table = classes()
    low = np.where(np.arange(256) < 128, np.r_[table[:128], np.zeros(128, np.uint8)], CONT).astype(np.uint8)
    sym = low[data]
    width = None
    lead = np.flatnonzero(data >= 0xC0)
    if len(lead):
        b = data[lead].astype(np.int64)
        width = np.where(b >= 0xF0, 4, np.where(b >= 0xE0, 3, 2))
        c1, c2, c3 = (data[np.minimum(lead + k, n - 1)].astype(np.int64) & 63 for k in (1, 2, 3))
        cp = np.where(width == 2, (b & 31) << 6 | c1, np.where(width == 3, (b & 15) << 12 | c1 << 6 | c2, (b & 7) << 18 | c1 << 12 | c2 << 6 | c3))
        sym[lead] = table[np.minimum(cp, 0x10FFFF)]
    first = np.zeros(n + 1, bool)
    first[text_starts] = True
    first[n] = True
    blank = np.flatnonzero(sym == BLANK_MID)
    if len(blank):
        after = blank + 1
        if width is not None and len(wide := np.flatnonzero(data[blank] >= 0xC0)):
            after[wide] += width[np.searchsorted(lead, blank[wide])] - 1
        inside = np.minimum(after, n - 1)
        last = ~first[after] & (sym[inside] != BLANK_MID)
        sym_last = np.where(data[blank] == 0x20, SPACE_LAST, BLANK_LAST).astype(np.uint8)
        resolved = np.where(last, sym_last, BLANK_MID).astype(np.uint8)
    quote = np.flatnonzero(data[:-1] == 0x27) if n else np.zeros(0, np.int64)
    if len(quote):
        a, b = data[quote + 1], data[np.minimum(quote + 2, n - 1)]
        one = ~first[quote + 1] & np.isin(a, np.frombuffer(b"stmd", np.uint8))
        two = ~first[quote + 1] & ~first[np.minimum(quote + 2, n)] & (((a == 114) & (b == 101)) | ((a == 118) & (b == 101)) | ((a == 108) & (b == 108)))
        sym[quote[one]] = QUOTE1
        sym[quote[two]] = QUOTE2
    if len(blank):
        sym[blank] = resolved
    starts = text_starts[text_starts < n]
    sym[starts] += FRESH
    return sym


def boundaries(data: np.ndarray, text_starts: np.ndarray, lane: int = 512) -> np.ndarray:
    """Byte positions at which a piece begins."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64)
    compose, value, after, begins = monoid()
    sym = symbols(data, text_starts)
    lanes = -(-n // lane)
    grid = np.full(lanes * lane, CONT, np.uint8)
    grid[:n] = sym
    grid = np.ascontiguousarray(grid.reshape(lanes, lane).T)
    f = np.zeros(lanes, np.uint16)
    for row in grid:  # compose each lane's functions, all lanes side by side
        f = compose[f * N_SYMBOLS + row]
    state, states = NONE, np.empty(lanes, np.uint8)
    for k, g in enumerate(f.tolist()):  # exclusive scan over the lanes' functions
        states[k] = state
        state = int(value[g, state])
    flags = np.empty((lane, lanes), bool)
    for j, row in enumerate(grid):  # replay from the true states
        at = states.astype(np.uint16) * N_SYMBOLS + row
        flags[j] = begins[at]
        states = after[at]
    return np.flatnonzero(np.ascontiguousarray(flags.T).reshape(-1)[:n])


class Vocabulary:
    """Byte-level vocabulary: which neighbours merge, in which order, into what."""

    def __init__(self, tokens: dict[int, bytes], pairs: dict[tuple[int, int], tuple[int, int]], special: dict[bytes, int]):
        """``pairs``: (left id, right id) -> (priority, id of the merged token)."""
        self.special = special
        self.size = max(tokens) + 1
        self.bytes_of = [tokens.get(i, b"") for i in range(self.size)]
        for text, i in special.items():
            if i >= self.size:
                self.bytes_of += [b""] * (i + 1 - self.size)
                self.size = i + 1
            self.bytes_of[i] = text
        self.token_len = np.array([len(b) for b in self.bytes_of], np.int64)
        self.token_start = np.r_[0, np.cumsum(self.token_len)[:-1]]
        self.token_data = np.frombuffer(b"".join(self.bytes_of), np.uint8)
        byte_id = {b[0]: i for i, b in tokens.items() if len(b) == 1}
        self.byte_ids = np.array([byte_id[i] for i in range(256)], np.int32)
        keys = np.array([l << 20 | r for l, r in pairs], np.int64)
        order = np.argsort(keys)
        self.keys = keys[order]
        self.priority = np.array([p for p, _ in pairs.values()], np.int64)[order]
        self.merged = np.array([m for _, m in pairs.values()], np.int32)[order]
        self._pairs: dict[tuple[int, int], tuple[int, int]] | None = None

    @property
    def pairs(self) -> dict[tuple[int, int], tuple[int, int]]:
        """The pairs as a dictionary; only long words need it, so it is built when the first one comes."""
        if self._pairs is None:
            self._pairs = {(k >> 20, k & 0xFFFFF): pm for k, pm in zip(self.keys.tolist(), zip(self.priority.tolist(), self.merged.tolist()))}
        return self._pairs

    @staticmethod
    def ranks(path: str) -> "Vocabulary":
        """A rank file: any two tokens merge whose joined bytes are a token; its rank is the priority."""
        with open(path, "rb") as f:
            ids = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        pairs = {}
        for whole, rank in ids.items():
            for k in range(1, len(whole)):
                l, r = ids.get(whole[:k]), ids.get(whole[k:])
                if l is not None and r is not None:
                    pairs[l, r] = (rank, rank)
        return Vocabulary({i: b for b, i in ids.items()}, pairs, {})

    @staticmethod
    def merges(path: str) -> "Vocabulary":
        """A tokenizer file with a merge list; its place in the list is the priority. Added tokens are special."""
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]  # bytes that stand for themselves
        byte_of = {chr(b): b for b in plain}
        byte_of |= {chr(256 + k): b for k, b in enumerate(sorted(set(range(256)) - set(plain)))}
        vocab = spec["model"]["vocab"]
        special = {t["content"].encode(): t["id"] for t in spec["added_tokens"]}
        tokens = {i: bytes(byte_of[c] for c in s) for s, i in vocab.items() if s.encode() not in special}
        pairs = {}
        for rank, pair in enumerate(spec["model"]["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            pairs.setdefault((vocab[a], vocab[b]), (rank, vocab[a + b]))
        return Vocabulary(tokens, pairs, special)

    def _look(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = left.astype(np.int64) << 20 | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        hit = self.keys[at] == key
        return np.where(hit, self.priority[at], NEVER), np.where(hit, self.merged[at], 0)

    def merge_one(self, word: bytes) -> list[int]:
        """A single long word by a heap over linked neighbours."""
        import heapq

        ids = self.byte_ids[np.frombuffer(word, np.uint8)].tolist()
        n = len(ids)
        after, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap = [(p[0], i, ids[i], ids[i + 1]) for i in range(n - 1) if (p := self.pairs.get((ids[i], ids[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, l, r = heapq.heappop(heap)
            j = after[i]
            if not alive[i] or ids[i] != l or j >= n or ids[j] != r:
                continue
            ids[i], alive[j], after[i] = self.pairs[l, r][1], False, after[j]
            if after[j] < n:
                before[after[j]] = i
                if p := self.pairs.get((ids[i], ids[after[j]])):
                    heapq.heappush(heap, (p[0], i, ids[i], ids[after[j]]))
            if before[i] >= 0 and (p := self.pairs.get((ids[before[i]], ids[i]))):
                heapq.heappush(heap, (p[0], before[i], ids[before[i]], ids[i]))
        return [ids[i] for i in range(n) if alive[i]]

    def merge(self, words: list[bytes], long: int = 96) -> tuple[np.ndarray, np.ndarray]:
        """(ids one after another, number of ids of each word). Words up to ``long`` bytes merge side by side: each
        round joins every word's leftmost pair of best priority; longer ones go through ``merge_one``."""
        lengths = np.array([len(w) for w in words], np.int64)
        result: list = [None] * len(words)
        short = np.flatnonzero(lengths <= long)
        for i in np.flatnonzero(lengths > long):
            result[i] = np.array(self.merge_one(words[i]), np.int32)
        counts = np.zeros(len(words), np.int64)
        if len(short):
            ids = self.byte_ids[np.frombuffer(b"".join([words[i] for i in short]), np.uint8)]
            owner = np.repeat(short, lengths[short])
            done_ids, done_owner = [], []
            rank = np.full(len(ids), NEVER)
            joint = np.flatnonzero(owner[:-1] == owner[1:])
            rank[joint], out = self._look(ids[joint], ids[joint + 1])
            target = np.zeros(len(ids), np.int32)
            target[joint] = out
            while len(ids):
                start = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
                best = np.minimum.reduceat(rank << 32 | np.arange(len(rank)), start)
                live = best < NEVER << 32
                size = np.diff(np.r_[start, len(ids)])
                if not live.all():
                    keep = np.repeat(live, size)
                    done_ids.append(ids[~keep])
                    done_owner.append(owner[~keep])
                    if not live.any():
                        break
                    shift = np.cumsum(~keep)
                    at = (best[live] & 0xFFFFFFFF).astype(np.int64)
                    at = at - shift[at]
                    ids, owner, rank, target = ids[keep], owner[keep], rank[keep], target[keep]
                else:
                    at = (best & 0xFFFFFFFF).astype(np.int64)
                ids[at] = target[at]
                rank[at] = rank[at + 1]  # of what followed the right half: looked up below
                keep = np.ones(len(ids), bool)
                keep[at + 1] = False
                ids, owner, rank, target = ids[keep], owner[keep], rank[keep], target[keep]
                at = at - np.arange(len(at))
                for left in (at - 1, at):
                    ok = left[(left >= 0) & (left + 1 < len(ids))]
                    ok = ok[owner[ok] == owner[ok + 1]]
                    rank[ok], target[ok] = self._look(ids[ok], ids[ok + 1])
                end = at[(at + 1 == len(ids)) | (owner[np.minimum(at + 1, len(ids) - 1)] != owner[at])]
                rank[end] = NEVER
            flat, own = np.concatenate(done_ids), np.concatenate(done_owner)
            order = np.argsort(own, kind="stable")
            flat, own = flat[order], own[order]
            counts += np.bincount(own, minlength=len(words))
        else:
            flat, own = np.zeros(0, np.int32), np.zeros(0, np.int64)
        if any(r is not None for r in result):
            at = np.r_[0, np.cumsum(counts)]
            parts = [r if r is not None else flat[at[i] : at[i + 1]] for i, r in enumerate(result)]
            counts = np.array([len(p) for p in parts], np.int64)
            flat = np.concatenate(parts)
        return flat.astype(np.int32), counts


NEVER = np.int64(1) << 30


class Encoder:
    """A vocabulary with its cache of merged pieces and the strings proven to be one token. One lives in each Python worker."""

    def __init__(self, vocabulary: Vocabulary, cache_size: int = 150_000, cache_bytes: int = 16 << 20):
        self.v, self.limit, self.limit_bytes = vocabulary, cache_size, cache_bytes
        self.proven: frozenset[bytes] | None = None
        self._clear()

    def _clear(self):
        self.slot: dict[bytes, int] = {}
        self.held = 0  # bytes of the pieces
        self.flat = np.zeros(0, np.int32)
        self.start = np.zeros(0, np.int64)
        self.count = np.zeros(0, np.int64)

    def _slots(self, pieces: list[bytes]) -> np.ndarray:
        get = self.slot.get
        slots = np.fromiter((get(p, -1) for p in pieces), np.int64, len(pieces))
        miss = np.flatnonzero(slots < 0)
        if len(miss):
            new = [pieces[i] for i in miss]
            size = sum(map(len, new))
            if self.slot and (len(self.slot) + len(miss) > self.limit or self.held + size > self.limit_bytes):
                self._clear()
                return self._slots(pieces)
            self.held += size
            flat, counts = self.v.merge(new)
            base = len(self.count)
            self.start = np.r_[self.start, len(self.flat) + np.cumsum(counts) - counts]
            self.flat = np.r_[self.flat, flat]
            self.count = np.r_[self.count, counts]
            self.slot.update(zip(new, range(base, base + len(new))))
            slots[miss] = np.arange(base, base + len(new))
        return slots

    def pieces(self, data: np.ndarray, offsets: np.ndarray):
        """(piece starts in bytes, index of each piece among the distinct ones, distinct pieces, mask of special pieces)."""
        text_starts = offsets[:-1][np.diff(offsets) > 0]
        special = []
        if self.v.special:
            raw = data.tobytes()
            for s, i in self.v.special.items():
                at = raw.find(s)
                while at >= 0:
                    if np.searchsorted(offsets, at, "right") == np.searchsorted(offsets, at + len(s) - 1, "right"):
                        special.append((at, at + len(s), i))
                        at = raw.find(s, at + len(s))
                    else:
                        at = raw.find(s, at + 1)
            special.sort()
        extra = np.array([x for a, b, _ in special for x in (a, b)], np.int64)
        cuts = np.unique(np.r_[text_starts, extra]) if len(extra) else text_starts
        starts = boundaries(data, cuts)
        if special:
            opened = np.zeros(len(data) + 1, bool)
            opened[starts] = True
            for a, b, _ in special:
                opened[a + 1 : b] = False
            starts = np.flatnonzero(opened[: len(data)])
        bounds = np.r_[starts, len(data)].astype(np.int32)
        sliced = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(bounds), pa.py_buffer(np.ascontiguousarray(data))])
        coded = sliced.dictionary_encode()
        return starts, coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.to_pylist(), special

    def counts(self, data: np.ndarray, offsets: np.ndarray, whole: dict[bytes, int] | None = None) -> np.ndarray:
        """Number of ids of each text. ``whole``: pieces known to be one token; only the others are merged."""
        if not len(data):
            return np.zeros(len(offsets) - 1, np.int64)
        starts, codes, distinct, special = self.pieces(data, offsets)
        if whole is None:
            per = self.count[self._slots(distinct)]
        else:
            per = np.ones(len(distinct), np.int64)
            rest = [i for i, p in enumerate(distinct) if p not in whole]
            if rest:
                slots = self._slots([distinct[i] for i in rest])
                per[rest] = self.count[slots]
        each = per[codes]
        for a, _, _ in special:
            each[np.searchsorted(starts, a)] = 1
        total = np.r_[0, np.cumsum(each)]
        at = np.searchsorted(starts, offsets)
        return total[at[1:]] - total[at[:-1]]

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after another, where each text's ids begin)."""
        if not len(data):
            return np.zeros(0, np.int32), np.zeros(len(offsets), np.int64)
        starts, codes, distinct, special = self.pieces(data, offsets)
        slots = self._slots(distinct)[codes]
        first, each, flat = self.start[slots], self.count[slots], self.flat
        if special:
            at = np.array([np.searchsorted(starts, a) for a, _, _ in special])
            first, each = first.copy(), each.copy()
            first[at] = len(flat) + np.arange(len(special))
            each[at] = 1
            flat = np.r_[flat, np.array([i for _, _, i in special], np.int32)]
        ids = flat[ragged_index(first, each)]
        total = np.r_[0, np.cumsum(each)]
        return ids, total[np.searchsorted(starts, offsets)]

    def decode(self, ids: np.ndarray, id_offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bytes of all texts one after another, where each text's bytes begin): offsets come along from ids."""
        length = self.v.token_len[ids]
        data = self.v.token_data[ragged_index(self.v.token_start[ids], length)]
        return data, np.r_[0, np.cumsum(length)][id_offsets]


def encoder(path: str) -> Encoder:
    """The worker's encoder of a vocabulary file (rank file or merge list)."""
    return resident(("encoder", path), lambda: Encoder(Vocabulary.merges(path) if path.endswith(".json") else Vocabulary.ranks(path)))


def whole_tokens(path: str) -> frozenset[bytes]:
    """Proof of the shortcut: the vocabulary strings that, merged from their bytes, come out as one token.

    Each string goes through the merges as a piece of its own; what comes out as one id is counted
    without merging from then on. A string that is not reachable by merges is left out.
    """
    e = encoder(path)
    if e.proven is None:
        special = set(e.v.special.values())
        words = [b for i, b in enumerate(e.v.bytes_of) if b and i not in special]
        _, counts = e.v.merge(words)
        e.proven = frozenset(w for w, c in zip(words, counts.tolist()) if c == 1)
    return e.proven

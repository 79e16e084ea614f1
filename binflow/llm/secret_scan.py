"""Secret scan with a recursive decoding worklist.

Every whole text is scanned by the base rules. Then it is unwrapped into layers: the whole text with its URL escapes
undone, the same with Unicode escapes (so a plain key and its escaped value meet), and each base64 run, also over line
breaks, with compressed bytes inside; a layer is scanned and searched for further layers until none is new. Layers seen before are not taken up again, so a cycle ends.
Every character of a layer carries the span of the original text it came from, and hits are reported there.

Null and empty texts have no spans. Repeated rows give repeated rows, an empty table an empty result. Spans count code points, end
exclusive. Bytes that are no UTF-8 are kept and the rest of their layer is read. Texts are scanned whole, however long; a layer costs some
twenty bytes of memory for each of its characters. A compressed layer is scanned whole, in overlapping
windows; one that unfolds beyond 8 MiB lies in a mapped temporary file meanwhile. A caller may leave layers beyond
``max_layer`` bytes closed (a guard against bombs; base spans are not concerned). Other columns than the two named ones never
enter the plan, so clashing names do no harm.
"""

from __future__ import annotations

import base64
import bz2
import hashlib
import mmap
import re
import tempfile
import zlib
from itertools import product

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .common import ship, tidy

KINDS = ("assign", "access", "hex")
# The contract's base patterns.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX_LONG = re.compile(r"[0-9a-f]{16,}")

ASSIGN_ANY = re.compile(f"(?=({ASSIGN.pattern}))", re.I | re.A)

HAS_PERCENT = re.compile(r"%[0-9A-Fa-f]{2}")
HEAD = re.compile(rb"\x1f\x8b\x08|BZh[1-9](?:1AY&SY|\x17rE8P\x90)|x[\x01\x5e\x9c\xda]")  # gzip, bz2, zlib
PIECE, HELD, WINDOW, OVERLAP = 1 << 16, 8 << 20, 1 << 20, 4096
RUN_END = re.compile(rb"[^A-Za-z0-9+/_=%\\&#;\s-]")
WORTH = re.compile(rb"(?i:password|passwd|secret|token|api_?key|%[0-9a-f]{2}|\\[ux]|&#)|AKIA[A-Z0-9]{14}|[0-9a-f]{16}|[A-Za-z0-9+/_-]{16}|[A-Za-z0-9+/_-]{4}[ \t]*\r?\n[ \t]*[A-Za-z0-9+/_-]")
WIDE = re.compile(rb"(?:[\x20-\x7e]\0){4}|(?:\0[\x20-\x7e]){4}")  # UTF-16 of plain characters
PERCENT = re.compile(rb"%[0-9A-Fa-f]{2}")
ESCAPE = re.compile(r"\\u([0-9A-Fa-f]{4})|\\U([0-9A-Fa-f]{8})|\\x([0-9A-Fa-f]{2})|&#([0-9]{1,7});|&#[xX]([0-9A-Fa-f]{1,6});")
B64 = re.compile(r"[A-Za-z0-9+/_-]{16,}={0,2}")
B64_LINE = re.compile(r"[A-Za-z0-9+/_-]+")
WRAPPED = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{4,}+(?:[ \t]*\r?\n[ \t]*[A-Za-z0-9+/_-]++)++")

# One pass of the buffer each; a text no gate opens for cannot hold a span or a layer.
GATES = {
    "base": r"(?i)password|passwd|secret|token|api_?key|AKIA[A-Z0-9]{14}|[0-9a-f]{16}",
    "layer": r"%[0-9A-Fa-f]{2}|\\[uUx][0-9A-Fa-f]{2}|&#|[A-Za-z0-9+/_-]{16}|[A-Za-z0-9+/_-]{4}[ \t]*\r?\n[ \t]*[A-Za-z0-9+/_-]",
}


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base rules, leftmost and without overlap within a kind."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 12]
    out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 18]
    out += [(m.start(), 2, m.end()) for m in HEX_LONG.finditer(text)]  # a run of hexadecimal digits is taken whole either way
    return sorted(out)


def _member(raw: bytes, at: int, sink) -> tuple[int, bool]:
    """One compressed member into ``sink`` by pieces: (where it ends, whether it is whole)."""
    bz = raw[at : at + 3] == b"BZh"
    z, rest, pos = bz2.BZ2Decompressor() if bz else zlib.decompressobj(47), b"", at
    try:
        while not z.eof:
            more = z.needs_input if bz else not rest
            if more:
                rest = raw[pos : pos + PIECE]
                pos += len(rest)
            out = z.decompress(rest, PIECE)
            if more and not rest and not out:
                break
            rest = b"" if bz else z.unconsumed_tail
            sink(out)
    except (zlib.error, OSError, EOFError):
        return pos, False
    return (pos - len(z.unused_data), True) if z.eof else (pos, False)


def _inflated(raw, at: int, max_layer: int | None):
    """What the compressed stream at ``at`` and the members that adjoin it hold, where they end, and whether they are whole.

    A stream that breaks off gives what came before. Beyond HELD bytes it goes to a mapped temporary file; beyond
    ``max_layer`` bytes, if that is given, it stays closed.
    """
    size, end, whole = 0, at, True
    with tempfile.SpooledTemporaryFile(HELD) as out:

        def sink(piece):
            nonlocal size
            size += len(piece)
            if max_layer is not None and size > max_layer:
                raise OverflowError
            out.write(piece)

        try:
            while whole and HEAD.match(raw, at):
                end, whole = _member(raw, at, sink)
                at = end
                while raw[at : at + 1] == b"\0":  # padding between members
                    at += 1
        except OverflowError:
            return b"", end, False
        if size > HELD:
            out.flush()
            return mmap.mmap(out.fileno(), 0, access=mmap.ACCESS_READ), end, whole
        out.seek(0)
        return out.read(), end, whole


def _windows(data):
    """Start and end of overlapping parts of bytes; no part ends inside a run of encoded characters."""
    at = 0
    while True:
        m = RUN_END.search(data, at + WINDOW)
        end = m.start() if m else len(data)
        yield max(0, at - OVERLAP), end
        if end >= len(data):
            return
        at = end


def _readings(raw: bytes):
    """(text, first and last byte of each character): as UTF-8, every other byte kept as itself, and as UTF-16 where that shows."""
    if WORTH.search(raw):
        found = raw.decode("utf-8", "surrogateescape")
        size = _sizes(found)
        last = np.cumsum(size) - 1
        yield found, last - size + 1, last
    if WIDE.search(raw):
        for order, shift in product(("utf-16-le", "utf-16-be"), (0, 1)):
            code = np.frombuffer(raw, "<u2" if order == "utf-16-le" else ">u2", (len(raw) - shift) // 2, shift).astype("<u4")
            code = np.where((code >= 0xD800) & (code < 0xE000), np.uint32(0xFFFD), code)
            first = np.arange(len(code)) * 2 + shift
            yield code.astype("<u4").tobytes().decode("utf-32-le"), first, first + 1


def _streams(raw: bytes, max_layer: int | None):
    """(bytes, start, end in ``raw``) of every compressed stream anywhere in it (what only begins like one holds nothing)."""
    at = 0
    while m := HEAD.search(raw, at):
        data, end, whole = _inflated(raw, m.start(), max_layer)
        if data:
            yield data, m.start(), end
        at = end if whole else m.start() + 1


def _packed(raw: bytes, start: np.ndarray, end: np.ndarray, max_layer: int | None):
    """Layers of the compressed streams in bytes and of those inside them, to a fixpoint; each maps to its whole stream."""
    for found, i, j in _streams(raw, max_layer):
        seen, work = set(), [found]
        while work:
            data = work.pop()
            mark = hashlib.sha256(data).digest()
            if mark in seen:
                continue
            seen.add(mark)
            for x, y in _windows(data):
                for text, _, _ in _readings(data[x:y]):
                    yield text, np.full(len(text), start[i]), np.full(len(text), end[j - 1])
            work += [x for x, _, _ in _streams(data, max_layer)]


def _sizes(text: str) -> np.ndarray:
    """Bytes of each character; a byte that is no UTF-8 stands as one escaped surrogate."""
    code = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return np.where((code >= 0xDC80) & (code <= 0xDCFF), 1, 1 + (code >= 0x80).astype(np.int64) + (code >= 0x800) + (code >= 0x10000))


def _percent(text: str):
    """(bytes, start, end of each) of the whole text with its URL escapes undone."""
    raw = text.encode("utf-8", "surrogateescape")
    at = np.array([m.start() for m in PERCENT.finditer(raw)], np.int64)
    start = np.repeat(np.arange(len(text)), _sizes(text))
    data, end, keep = np.frombuffer(raw, np.uint8).copy(), start + 1, np.ones(len(raw), bool)
    data[at] = [int(raw[i + 1 : i + 3], 16) for i in at.tolist()]
    end[at] = start[at + 2] + 1
    keep[at + 1] = keep[at + 2] = False
    return data[keep].tobytes(), start[keep], end[keep]


def _unescaped(text: str):
    """(text, start, end of each character) of the whole text with its Unicode and character escapes undone."""
    code = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).copy()
    start = np.arange(len(text))
    end, keep = start + 1, np.ones(len(text), bool)
    for m in ESCAPE.finditer(text):
        i, value = m.start(), int(m[4]) if m[4] else int(m[1] or m[2] or m[3] or m[5], 16)
        keep[i + 1 : m.end()] = False
        keep[i] = value < 0x110000 and not 0xD800 <= value < 0xE000
        if keep[i]:
            code[i], end[i] = value, m.end()
    return code[keep].tobytes().decode("utf-32-le", "surrogatepass"), start[keep], end[keep]


def _base64_bodies(text: str):
    """(characters, their places, end with padding) of each base64 run alone, and of runs joined over single line breaks, read in
    each of the four alignments: what stands before the code in the run (a path, a prefix) shifts it.

    A joined run may end with a line that does not belong to it: it is also read without its last line.
    """
    for m in B64.finditer(text):
        body = m[0].rstrip("=")
        place = np.arange(m.start(), m.start() + len(body))
        for k in range(min(4, len(body) - 15)):
            yield body[k:], place[k:], m.end()
    for m in WRAPPED.finditer(text):
        lines = [(x.start(), x[0]) for x in B64_LINE.finditer(text, m.start(), m.end())]
        body = "".join(x for _, x in lines)
        place = np.concatenate([np.arange(i, i + len(x)) for i, x in lines])
        for end in (len(body), len(body) - len(lines[-1][1])):
            for k in range(min(4, end - 15)):
                yield body[k:end], place[k:end], place[end - 1] + 1


def layers(text: str, max_layer: int | None):
    """(layer text, start and end in ``text`` of each of its characters): the whole text with the escapes of one type undone,
    and every base64 run."""
    if "%" in text and HAS_PERCENT.search(text):
        raw, start, end = _percent(text)
        for found, first, last in _readings(raw):
            yield found, start[first], end[last]
        yield from _packed(raw, start, end, max_layer)
    if ("\\" in text or "&#" in text) and ESCAPE.search(text):
        yield _unescaped(text)
    for body, place, close in _base64_bodies(text):
        body = body[: len(body) - (len(body) % 4 == 1)].replace("-", "+").replace("_", "/")
        raw = base64.b64decode(body + "=" * (-len(body) % 4))
        group = np.arange(len(raw)) // 3 * 4  # a byte comes from its own group of four
        start, end = place[group], place[np.minimum(group + 3, len(body) - 1)] + 1
        end[group + 4 >= len(body)] = close
        for found, first, last in _readings(raw):
            yield found, start[first], end[last]
        yield from _packed(raw, start, end, max_layer)


def layer_spans(text: str, start: np.ndarray, end: np.ndarray) -> list[tuple[int, int, int]]:
    """Base spans, and assignments with a decoded character that a shorter match before them had swallowed."""
    out = base_spans(text)
    taken = [(s, e) for s, k, e in out if k == 0]
    for m in ASSIGN_ANY.finditer(text):
        s, e = m.span(1)
        if len(m[3]) >= 12 and (end[s:e] - start[s:e] > 1).any() and not any(s < y and x < e for x, y in taken):
            taken.append((s, e))
            out.append((s, 0, e))
    return out


def all_spans(text: str, base: list[tuple[int, int, int]], max_layer: int | None = None) -> list[tuple[int, int, int]]:
    """Base spans and those found in layers, mapped to ``text``."""
    found, seen, work = set(base), {hashlib.sha256(text.encode("utf-8", "surrogatepass")).digest()}, [(text, None, None)]
    while work:
        layer, start, end = work.pop()
        for inner, a, b in layers(layer, max_layer):
            if not inner:
                continue
            if start is not None:
                a, b = start[a], end[b - 1]
            mark = hashlib.sha256(inner.encode("utf-8", "surrogatepass") + int(a[0]).to_bytes(8, "little")).digest()
            if mark in seen or inner == layer:
                continue
            seen.add(mark)
            found |= {(int(a[s]), k, int(b[e - 1])) for s, k, e in layer_spans(inner, a, b)}
            work.append((inner, a, b))
    return sorted(found)


def joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def scan(df: DataFrame, max_layer: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_assign, n_access, n_hex (of the base rules), base_sha256, spans."""
    schema = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"
    nothing = hashlib.sha256(b"").hexdigest()
    ship(df.sparkSession)

    def run(batches):
        for batch in tidy(batches):
            n, text = batch.num_rows, pc.fill_null(batch.column(1), "")
            gates = {k: np.asarray(pc.match_substring_regex(text, p)) for k, p in GATES.items()}
            counts, digest, spans = np.zeros((3, n), np.int64), [nothing] * n, [""] * n
            for i in np.flatnonzero(gates["base"] | gates["layer"]).tolist():
                t = text[i].as_py()
                base = base_spans(t) if gates["base"][i] else []
                every = all_spans(t, base, max_layer) if gates["layer"][i] else base
                for _, k, _ in base:
                    counts[k, i] += 1
                if base:
                    digest[i] = hashlib.sha256(joined(base).encode()).hexdigest()
                spans[i] = joined(every)
            yield pa.record_batch([batch.column(0), *map(pa.array, counts), pa.array(digest, pa.string()), pa.array(spans, pa.string())], names=[x.split()[0] for x in schema.split(", ")])

    return df.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"cast(`{text_col}` as string) as text").mapInArrow(run, schema)

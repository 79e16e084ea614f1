"""WARC derivatives: responses become linked metadata and plain-text conversion records.

Responses come from WARC files (``responses_of_warc``) or from a table of pages. Deriving is SQL expressions alone. A derived
record refers to its response by ``WARC-Refers-To``, keeps its target and
date, carries the digest of its own block, and the metadata record keeps the source's HTTP headers and digests. Record
ids are name-based, so a repeated run or a retried task gives the same ids. Records are written one gzip member each by a data
source, or with Spark's text writer, whose line separator is the empty line that ends a record (one member a file). Files of
either kind, and plain ones, are read record by record; a file is held as bytes by its task.

Null or empty payloads give an empty conversion block; null targets are empty. Repeated responses give
repeated records with the same ids, an empty table gives an empty result. Named entities of the list below and numeric ones are decoded;
others stay as they are. Only the named columns enter the plan, so clashing names do no harm.
"""

from __future__ import annotations

import gzip
import re
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, WriterCommitMessage

from .common import ship, tidy

# Element names that end a line, elements without text, and entities.
BLOCKS = "p|div|li|ul|ol|br|h[1-6]|tr|table|article|section|header|footer|nav|title|body|html|head|hr|pre|blockquote"
SILENT = ("script", "style", "noscript", "template")
ENTITIES = [("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&apos;", "'"), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")]

STEPS = (
    [(r"(?s)<!--.*?(-->|\z)", "")]
    + [(rf"(?is)<{e}([\s/][^>]*)?>.*?(</{e}\s*>|\z)", "") for e in SILENT]
    + [(rf"(?i)</?({BLOCKS})([\s/][^>]*)?>", "\n"), (r"<[^>]*>", "")]
)
SPACE = [(r"[ \t\r\f]+", " "), (r" ?\n[ \n]*", "\n"), (r"^\n+|\n+$", "")]


# a text as entities and what stands between them
PARTS = r"&(?:#[0-9]{1,7}|#[xX][0-9a-fA-F]{1,6}|[a-zA-Z0-9]{2,8});|[^&]+|&"


def _decoded(part: Column) -> Column:
    """A part of a text: the character that an entity stands for, or the part itself."""
    decimal, sixteen = F.regexp_extract(part, r"^&#([0-9]{1,7});$", 1), F.regexp_extract(part, r"^&#[xX]([0-9a-fA-F]{1,6});$", 1)
    code = F.when(decimal != "", decimal.cast("int")).when(sixteen != "", F.conv(sixteen, 16, 10).cast("int"))
    valid = F.startswith(part, F.lit("&#")) & (code > 0) & (code < 0x110000) & ~code.between(0xD800, 0xDFFF)
    named = F.create_map(*[F.lit(x) for pair in ENTITIES for x in pair])
    return F.when(~F.startswith(part, F.lit("&")), part).when(valid, F.decode(F.unhex(F.lpad(F.hex(code), 8, "0")), "UTF-32")).otherwise(F.coalesce(F.try_element_at(named, part), part))


def plain_text(html: Column) -> Column:
    """Text of an HTML page, one line for each block element. Each step names the one before it once, as the engine works out
    an expression again wherever it stands."""
    out = F.coalesce(html, F.lit(""))
    for pattern, to in STEPS:
        out = F.regexp_replace(out, pattern, to)
    out = F.array_join(F.transform(F.regexp_extract_all(out, F.lit(PARTS), F.lit(0)), _decoded), "")
    for pattern, to in SPACE[:2]:
        out = F.regexp_replace(out, pattern, to)
    # the last of SPACE from both ends inwards: its ``$`` would try every place, and hold before a final line separator too
    return F.trim(F.regexp_extract(out, r"(?s)\A\n*+(.*[^\n])", 1))


def record_id(*parts: Column) -> Column:
    h = F.md5(F.concat_ws("|", *parts))
    cuts = [F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cuts), F.lit(">"))


def digest(block: Column) -> Column:
    return F.concat(F.lit("sha256:"), F.sha2(block, 256))


def responses_of_pages(pages: DataFrame, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """Response records of a page table (page_id, url, html): one page, one record."""
    url, html = F.coalesce("url", F.lit("")), F.coalesce("html", F.lit(""))
    headers = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.octet_length(html), F.lit("\r\n"))
    return pages.select("page_id", record_id(F.lit("response"), F.coalesce(F.col("page_id").cast("string"), F.lit("")), url).alias("record_id"), url.alias("target_uri"), F.lit(date).alias("date"), headers.alias("http_headers"), html.alias("payload"))


def derive(responses: DataFrame, key: str = "page_id") -> DataFrame:
    """Two records of each response: key (unless it is the record's id, which ``refers_to`` has), kind, record_id, refers_to, target_uri, date, content_type, block, block_digest,
    content_length, source_digest."""
    source = responses.select(
        F.col(key).alias("_key"), F.coalesce("record_id", F.lit("")).alias("refers_to"), F.coalesce("target_uri", F.lit("")).alias("target_uri"), F.coalesce("date", F.lit("")).alias("date"),
        F.coalesce("http_headers", F.lit("")).alias("http_headers"), F.coalesce("payload", F.lit("")).alias("payload"),
    ).withColumn("source_digest", digest(F.col("payload"))).withColumn("text", plain_text(F.col("payload")))
    title = F.regexp_extract("payload", r"(?is)<title[^>]*>([^<]*)", 1)
    links = F.regexp_count("payload", F.lit(r"(?i)<a\s[^>]*href="))
    about = F.concat(
        F.lit("title: "), F.trim(F.regexp_replace(title, r"\s+", " ")), F.lit("\r\noutlinks: "), links.cast("string"), F.lit("\r\nsource-payload-digest: "), F.col("source_digest"),
        F.lit("\r\nconversion-digest: "), digest(F.col("text")), F.lit("\r\nsource-http-headers: "), F.regexp_replace("http_headers", r"\r?\n", "; "), F.lit("\r\n"),
    )
    kinds = F.array(
        F.struct(F.lit("metadata").alias("kind"), F.lit("application/warc-fields").alias("content_type"), about.alias("block")),
        F.struct(F.lit("conversion").alias("kind"), F.lit("text/plain; charset=utf-8").alias("content_type"), F.col("text").alias("block")),
    )
    out = source.withColumn("_r", F.explode(kinds)).select("_key", "refers_to", "target_uri", "date", "source_digest", "_r.*")
    keys = [] if key == "record_id" else [F.col("_key").alias(key)]
    return out.select(*keys, "kind", record_id(F.col("kind"), F.col("refers_to")).alias("record_id"), "refers_to", "target_uri", "date", "content_type", "block", digest(F.col("block")).alias("block_digest"), F.octet_length("block").cast("long").alias("content_length"), "source_digest")


def record_text(kind: Column) -> Column:
    """A whole record: header lines, an empty line, the block."""
    line = lambda name, value: F.concat(F.lit(name + ": "), value, F.lit("\r\n"))
    return F.concat(F.lit("WARC/1.1\r\n"), line("WARC-Type", kind), line("WARC-Record-ID", F.col("record_id")), line("WARC-Refers-To", F.col("refers_to")), line("WARC-Target-URI", F.col("target_uri")), line("WARC-Date", F.col("date")), line("Content-Type", F.col("content_type")), line("WARC-Block-Digest", F.col("block_digest")), line("WARC-Refers-To-Payload-Digest", F.col("source_digest")), line("Content-Length", F.col("content_length").cast("string")), F.lit("\r\n"), F.col("block"))


@dataclass
class _Written(WriterCommitMessage):
    name: str


class _MemberWriter(DataSourceArrowWriter):
    """A file for each task; files get their names when all tasks are done, so an attempt that fails leaves none."""

    def __init__(self, path: str):
        self.path = path.rstrip("/")

    def _fs(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", self.path) if ":" in self.path else self.path)

    def write(self, iterator: Iterator[pa.RecordBatch]) -> WriterCommitMessage:
        where, folder = self._fs()
        where.create_dir(folder, recursive=True)
        name = f"part-{uuid.uuid4().hex}.warc.gz"
        with where.open_output_stream(f"{folder}/_{name}", compression=None) as out:
            for batch in iterator:
                for record in batch.column(0):
                    out.write(gzip.compress(record.as_py().encode() + b"\r\n\r\n", mtime=0))
        return _Written(name)

    def commit(self, messages: list) -> None:
        where, folder = self._fs()
        for m in messages:
            where.move(f"{folder}/_{m.name}", f"{folder}/{m.name}")

    def abort(self, messages: list) -> None:
        where, folder = self._fs()
        for m in messages:
            if m is not None:
                where.delete_file(f"{folder}/_{m.name}")


class WarcMembers(DataSource):
    """``warc_members``: a column of whole records is written as files of one gzip member for each record (option ``path``, of
    a file system that Arrow knows)."""

    @classmethod
    def name(cls) -> str:
        return "warc_members"

    def schema(self) -> str:
        return "value string"

    def writer(self, schema, overwrite: bool) -> DataSourceArrowWriter:
        return _MemberWriter(self.options["path"])


def write_records(derived: DataFrame, path: str, members: bool = True, compression: str = "gzip") -> None:
    """WARC files, one for each task: a gzip member for each record, or one stream by Spark's text writer."""
    text = derived.select(record_text(F.col("kind")).alias("value"))
    if members:
        ship(derived.sparkSession).dataSource.register(WarcMembers)
        text.write.format("warc_members").option("path", path).mode("append").save()
    else:
        text.write.option("lineSep", "\r\n\r\n").option("compression", compression).text(path)


def _unfolded(raw: bytes, piece: int = 1 << 20):
    """The bytes of a plain file or of a file of gzip members, by pieces."""
    if raw[:2] != b"\x1f\x8b":
        yield raw
        return
    at = 0
    while at < len(raw):
        z = zlib.decompressobj(31)
        while not z.eof and at < len(raw):
            part = raw[at : at + piece]
            yield z.decompress(part)
            at += len(part) - len(z.unused_data)


def parse_records(raw: bytes):
    """(headers, block) of every record in the bytes of a WARC file; header names in lower case."""
    held = b""
    for part in _unfolded(raw):
        held += part
        while (end := held.find(b"\r\n\r\n", at := max(held.find(b"WARC/"), 0))) >= 0 and held[at : at + 5] == b"WARC/":
            lines = re.sub(r"\r\n[ \t]+", " ", held[at:end].decode("utf-8", "replace")).split("\r\n")[1:]
            headers = {n.strip().lower(): v.strip() for n, _, v in (line.partition(":") for line in lines)}
            size = int(headers["content-length"])
            if len(held) < end + 4 + size:
                break
            yield headers, held[end + 4 : end + 4 + size]
            held = held[end + 4 + size :]


def http_message(block: bytes) -> tuple[str, str]:
    """(headers, payload text) of an HTTP response: chunks joined, compression undone, decoded by its charset. Payloads that
    are not text are empty."""
    head, _, body = block.partition(b"\r\n\r\n")
    headers = head.decode("iso-8859-1") + "\r\n"
    field = lambda name: (m := re.search(rf"(?im)^{name}:[ \t]*([^\r\n]*)", headers)) and m[1].lower() or ""
    if "chunked" in field("transfer-encoding"):
        whole, at = b"", 0
        while (line := body.find(b"\r\n", at)) >= 0 and re.match(rb"[0-9A-Fa-f]+", body[at:line]):
            n = int(body[at:line].split(b";")[0], 16)
            whole, at = whole + body[line + 2 : line + 2 + n], line + 4 + n
            if not n:
                break
        body = whole or body
    try:
        if "gzip" in field("content-encoding"):
            body = zlib.decompressobj(47).decompress(body)
        elif "deflate" in field("content-encoding"):
            body = zlib.decompressobj(47 if body[:1] == b"x" else -15).decompress(body)
    except zlib.error:  # stored without its coding, as archives often do
        pass
    kind = field("content-type")
    if kind and not re.match(r"text/|application/(xhtml|xml|json)", kind):
        return headers, ""
    charset = (m := re.search(r"charset=[\"']?([\w.:-]+)", kind)) and m[1] or "utf-8"
    try:
        return headers, body.decode(charset, "replace")
    except LookupError:
        return headers, body.decode("utf-8", "replace")


def _records(spark: SparkSession, path: str, schema: str, row_of) -> DataFrame:
    """Rows of the records of WARC files; ``row_of`` gives a record's row or None."""
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches):
        for batch in tidy(batches):
            for raw in batch.column(0):
                rows, size = [], 0
                for headers, block in parse_records(raw.as_py()):
                    if row := row_of(headers, block):
                        rows.append(row)
                        size += len(block)
                    if size > 8 << 20:
                        yield pa.record_batch([pa.array(c, pa.string()) for c in zip(*rows)], names=names)
                        rows, size = [], 0
                if rows:
                    yield pa.record_batch([pa.array(c, pa.string()) for c in zip(*rows)], names=names)

    return ship(spark).read.format("binaryFile").load(path).select("content").mapInArrow(run, schema)


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """type, record_id, refers_to, target_uri, date, block of the records of WARC files."""
    names = ["warc-type", "warc-record-id", "warc-refers-to", "warc-target-uri", "warc-date"]
    schema = "type string, record_id string, refers_to string, target_uri string, date string, block string"
    return _records(spark, path, schema, lambda h, b: [h.get(n) for n in names] + [b.decode("utf-8", "replace")])


def responses_of_warc(spark: SparkSession, path: str) -> DataFrame:
    """The responses of WARC files as ``derive(..., key="record_id")`` takes them: record_id, target_uri, date, http_headers, payload."""

    def row(h, block):
        if h.get("warc-type") != "response":
            return None
        return [h.get("warc-record-id"), h.get("warc-target-uri", "").strip("<>"), h.get("warc-date"), *http_message(block)]

    return _records(spark, path, "record_id string, target_uri string, date string, http_headers string, payload string", row)

"""WARC responses, and the metadata and plain-text conversion records derived from them.

Every derived record refers to its response by id and carries on the response's target, date
and payload digest; the metadata record also holds the response's HTTP headers, whether the
payload agrees with its digest, title and links.  Ids are made from what a record holds, so the
same input always gives the same records.

Files are written and read through Spark's own writers and readers, so any store will do; a
file's gzip members are unpacked piece by piece and its records handed on one by one.

Defined cases: a null page is an empty payload (its conversion is an empty text, both records
still come); a null url leaves the target out; an answer that is no text/html or text/plain gets
metadata and an empty conversion; broken markup is read to its end, in time linear in its length
however long; bytes that are no text in the charset stated (utf-8 if none or an unknown one is)
become replacement characters; chunked and gzip or deflate bodies are decoded first, and stay as
they are where that fails; repeated pages give repeated records; an empty table gives no rows;
columns that are not asked for are not read, so their names can't clash.
"""

from __future__ import annotations

import base64
import codecs
import hashlib
import html
import re
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

VERSION = "WARC/1.1"
#: Elements whose content is no text, and those that end a line.
#: A tag ends at the next angle bracket of either kind, so that no scan runs over another tag.
HIDDEN = re.compile(r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template)\b[^<>]*>.*?(?:</\1\s*>|\Z)|<!doctype[^<>]*>", re.S | re.I)
BREAKS = re.compile(r"</?(?:p|div|br|hr|h[1-6]|li|ul|ol|dl|dt|dd|table|tr|article|section|header|footer|nav|aside|main|body|html|head|title|blockquote|pre|form|figure|figcaption)\b[^<>]*>", re.I)
TAG = re.compile(r"</?[A-Za-z][^<>]*>?")
#: Runs of spaces, and single ones that are no plain space: what one plain space takes the place of.
SPACES = re.compile(r"[ \t\r\f\v ]{2,}|[\t\r\f\v]")
TITLE = re.compile(r"<title\b[^<>]*>(.*?)(?:</title\s*>|\Z)", re.S | re.I)
LINK = re.compile(r"<a\b[^<>]*?\bhref\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
ROOT = re.compile(r"<html\b[^<>]*", re.I)
LANG = re.compile(r"\blang\s*=\s*[\"']?([A-Za-z\-]+)", re.I)
CHARSET = re.compile(r"charset\s*=\s*[\"']?([A-Za-z0-9_.:\-]+)", re.I)
_DIGESTS = {"sha1": 20, "sha256": 32, "md5": 16}
_PIECE = 1 << 20
_LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
_TEN_BITS = [a + b for a in _LETTERS for b in _LETTERS]

RESPONSE_SCHEMA = "page_id long, record_id string, target_uri string, warc_date string, http_head string, payload binary, payload_digest string"
DERIVED_SCHEMA = (
    "page_id long, warc_type string, record_id string, refers_to string, target_uri string, warc_date string, "
    "content_type string, content_length long, block_digest string, source_payload_digest string, block string"
)


def base32(data: bytes) -> str:
    """Base 32 of a multiple of five bytes, ten bits at a time."""
    n = int.from_bytes(data, "big")
    return "".join([_TEN_BITS[n >> k & 1023] for k in range(8 * len(data) - 10, -1, -10)])


def digest(data: bytes) -> str:
    return "sha1:" + base32(hashlib.sha1(data).digest())


def digest_agrees(data: bytes, stated: str | None) -> bool | None:
    """Whether data has the digest stated (base 32 or hexadecimal); None where none or an unknown kind is stated."""
    kind, _, value = (stated or "").partition(":")
    size = _DIGESTS.get(kind.lower())
    if size is None or not value:
        return None
    found = hashlib.new(kind.lower(), data).digest()
    if size == 20 and len(value) == 32:
        return value.upper() == base32(found)
    return value.lower() == found.hex() if len(value) == 2 * size else value.upper().rstrip("=") == base64.b32encode(found).decode().rstrip("=")


def record_id(*parts: str) -> str:
    h = hashlib.sha256("\n".join(parts).encode()).hexdigest()
    return f"<urn:uuid:{h[:8]}-{h[8:12]}-5{h[13:16]}-{'89ab'[int(h[16], 16) % 4]}{h[17:20]}-{h[20:32]}>"


def plain_text(markup: str) -> str:
    """The text of a page: hidden parts out, a line for each block, references resolved, spaces pressed together."""
    # TITLE, SCRIPT and the like never nest, so one pass finds them.
    text = HIDDEN.sub(" ", markup)
    text = html.unescape(TAG.sub("", BREAKS.sub("\n", text)))
    for space in "\t\r\f\v":
        text = text.replace(space, " ")
    lines = (" ".join(filter(None, line.split(" "))) for line in text.split("\n"))
    return "\n".join(filter(None, lines)).strip()


def http_head(fields: list[tuple[str, str]], status: str = "HTTP/1.1 200 OK") -> str:
    return "\r\n".join([status, *(f"{k}: {v}" for k, v in fields)]) + "\r\n\r\n"


def head_fields(head: str) -> list[tuple[str, str]]:
    return [(k.strip(), v.strip()) for k, sep, v in (line.partition(":") for line in head.split("\r\n")[1:]) if sep]


def responses(pages: DataFrame, page_id: str = "page_id", url: str = "url", markup: str = "html", warc_date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """A response record for each page, as a crawler would have kept it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for key, target, page in zip(*(batch.column(k).to_pylist() for k in range(3))):
                page = page or ""
                data = page.encode()
                found = digest(data)
                head = http_head([("Content-Type", "text/html; charset=utf-8"), ("Content-Length", str(len(data)))])
                rows.append((key, record_id("response", str(key), target or "", found), target, warc_date, head, data, found))
            cols = list(zip(*rows)) if rows else [[]] * 7
            kinds = [pa.int64(), *[pa.string()] * 4, pa.binary(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=[x.split()[0] for x in RESPONSE_SCHEMA.split(", ")])

    return pages.select(F.col(page_id).cast("long"), F.col(url), F.col(markup)).mapInArrow(run, RESPONSE_SCHEMA)


def unchunked(data: bytes) -> bytes:
    """The body of a chunked transfer, or the data themselves where they are none."""
    parts, at = [], 0
    while True:
        end = data.find(b"\r\n", at)
        size = data[at:end].split(b";")[0].strip() if end >= 0 else b""
        if not re.fullmatch(rb"[0-9A-Fa-f]{1,15}", size):
            return data
        n = int(size, 16)
        if n == 0:
            return b"".join(parts)
        parts.append(data[end + 2 : end + 2 + n])
        at = end + 2 + n + 2


def body_text(fields: dict[str, str], data: bytes) -> str:
    """The payload as text: transfer and content coding undone, read by its charset."""
    if "chunked" in fields.get("transfer-encoding", "").lower():
        data = unchunked(data)
    for coding in reversed([c.strip().lower() for c in fields.get("content-encoding", "").split(",")]):
        for window in {"gzip": (31,), "x-gzip": (31,), "deflate": (15, -15)}.get(coding, ()):
            try:
                data = zlib.decompressobj(window).decompress(data)
                break
            except zlib.error:
                continue
    named = CHARSET.search(fields.get("content-type", "")) or CHARSET.search(data[:1024].decode("ascii", "replace"))
    try:
        charset = codecs.lookup(named[1] if named else "utf-8")
        return data.decode(charset.name, "replace")
    except (LookupError, ValueError):
        return data.decode("utf-8", "replace")


def links(markup: str) -> Iterator[str]:
    for found in LINK.finditer(markup):
        link = found[1] or found[2] or found[3] or ""
        yield html.unescape(link).replace("\r", " ").replace("\n", " ")


def derived(row: dict) -> list[tuple]:
    """The metadata and the conversion record of a response."""
    head, data = row["http_head"] or "", row["payload"] or b""
    fields = head_fields(head)
    known = {k.lower(): v for k, v in fields}
    kind = known.get("content-type", "").lower()
    is_html, is_text = "html" in kind, kind.startswith("text/plain")
    payload = body_text(known, data) if is_html or is_text else ""
    text = plain_text(payload) if is_html else payload
    lines = [("source-status", head.split("\r\n")[0])] + [(f"source-{k.lower()}", v) for k, v in fields]
    agrees = digest_agrees(data, row["payload_digest"])
    lines.append(("source-digest-check", "none" if agrees is None else "agrees" if agrees else "differs"))
    if is_html:
        title, root = TITLE.search(payload), ROOT.search(payload)
        lang = LANG.search(root[0]) if root else None
        lines += [("title", SPACES.sub(" ", html.unescape(TAG.sub("", title[1])).replace("\n", " ")).strip())] if title else []
        lines += [("language", lang[1])] if lang else []
        lines += [("outlink", x) for x in links(payload)]
    lines.append(("text-length", str(len(text))))
    out = []
    for warc_type, content_type, block in (("metadata", "application/warc-fields", "".join(f"{k}: {v}\r\n" for k, v in lines)), ("conversion", "text/plain; charset=utf-8", text)):
        data = block.encode()
        out.append((row["page_id"], warc_type, record_id(warc_type, row["record_id"]), row["record_id"], row["target_uri"], row["warc_date"], content_type, len(data), digest(data), row["payload_digest"], block))
    return out


def _derived_batches(rows: Iterator[dict]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in DERIVED_SCHEMA.split(", ")]
    kinds = [pa.int64(), *[pa.string()] * 6, pa.int64(), *[pa.string()] * 3]
    part: list[tuple] = []

    def made() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*part), kinds)], names=names)

    for row in rows:
        part += derived(row)
        if len(part) >= 1024:
            yield made()
            part = []
    if part:
        yield made()


def derive(found: DataFrame) -> DataFrame:
    """Two rows (DERIVED_SCHEMA) for each response row (RESPONSE_SCHEMA; other columns are left out)."""
    names = [x.split()[0] for x in RESPONSE_SCHEMA.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _derived_batches(r for batch in batches for at in range(0, batch.num_rows, 512) for r in batch.slice(at, 512).to_pylist())

    return found.select(*names).mapInArrow(run, DERIVED_SCHEMA)


def derive_records(records: DataFrame) -> DataFrame:
    """(page_id, value) with the bytes of one or more WARC records in `value` -> DERIVED_SCHEMA for the responses among them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _derived_batches(_parsed(batches))

    return records.select("page_id", "value").mapInArrow(run, DERIVED_SCHEMA)


def record_bytes(df: DataFrame, response: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """Columns `keep` and each record's bytes, head and block, without the empty lines that end it."""
    line = lambda name, value: F.when(value.isNotNull(), F.concat(F.lit(f"{name}: "), value.cast("string"), F.lit("\r\n"))).otherwise("")
    c = F.col
    if response:
        block = F.concat(F.encode("http_head", "utf-8"), F.coalesce("payload", F.lit(b"")))
        lines = [line("WARC-Type", F.lit("response")), line("WARC-Record-ID", c("record_id")), line("WARC-Target-URI", c("target_uri")), line("WARC-Date", c("warc_date")), line("WARC-Payload-Digest", c("payload_digest")), line("Content-Type", F.lit("application/http; msgtype=response")), line("Content-Length", F.octet_length(block))]
    else:
        block = F.encode("block", "utf-8")
        lines = [line("WARC-Type", c("warc_type")), line("WARC-Record-ID", c("record_id")), line("WARC-Refers-To", c("refers_to")), line("WARC-Target-URI", c("target_uri")), line("WARC-Date", c("warc_date")), line("WARC-Block-Digest", c("block_digest")), line("WARC-Source-Payload-Digest", c("source_payload_digest")), line("Content-Type", c("content_type")), line("Content-Length", c("content_length"))]
    head = F.concat(F.lit(VERSION + "\r\n"), *lines, F.lit("\r\n"))
    return df.select(*keep, F.concat(F.encode(head, "utf-8"), block).alias("value"))


def write_warc(df: DataFrame, path: str, response: bool = False, compression: str = "gzip") -> None:
    """Files of records, through Spark's text writer: a record is a line, and two line ends close it.

    The writer takes the bytes as they are, whether or not they are UTF-8.
    """
    record_bytes(df, response).select(F.col("value").cast("string")).write.option("lineSep", "\r\n\r\n").option("compression", compression).mode("overwrite").text(path)


def unpacked(data: bytes) -> Iterator[bytes]:
    """A file's bytes piece by piece; gzip members one after the other."""
    view = memoryview(data)
    if data[:2] != b"\x1f\x8b":
        yield from (bytes(view[k : k + _PIECE]) for k in range(0, len(data), _PIECE))
        return
    at = 0
    while bytes(view[at : at + 2]) == b"\x1f\x8b":
        member = zlib.decompressobj(31)
        while not member.eof and at < len(data):
            piece = view[at : at + _PIECE]
            at += len(piece)
            # What a member holds beyond a piece of output comes with the next call, also once its bytes are all read.
            while not member.eof:
                out = member.decompress(piece, _PIECE)
                piece = member.unconsumed_tail
                if not out and not piece:
                    break
                yield out
            at -= len(member.unused_data)
        if not member.eof:
            raise ValueError("a gzip member is cut off")


def records_of(pieces: Iterable[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """Head fields and block of each record; no more than a record and a piece are held."""
    held, source = bytearray(), iter(pieces)

    def more() -> bool:
        piece = next(source, None)
        held.extend(piece or b"")
        return piece is not None

    while True:
        while (at := held.find(b"WARC/")) < 0:
            del held[: max(0, len(held) - 4)]
            if not more():
                return
        del held[:at]
        seen = 0
        while (end := held.find(b"\r\n\r\n", max(0, seen - 3))) < 0:
            seen = len(held)
            if not more():
                raise ValueError("a record's head is cut off")
        fields = dict(head_fields(held[:end].decode("utf-8", "replace")))
        size = int(next((v for k, v in fields.items() if k.lower() == "content-length"), 0))
        while len(held) < end + 4 + size:
            if not more():
                raise ValueError("a record's block is cut off")
        yield fields, bytes(held[end + 4 : end + 4 + size])
        del held[: end + 4 + size]


def response_row(fields: dict[str, str], block: bytes) -> dict:
    """What RESPONSE_SCHEMA holds of a response record, without the page's id."""
    cut_at = block.find(b"\r\n\r\n")
    cut_at = cut_at + 4 if cut_at >= 0 else 0
    return {
        "record_id": fields.get("WARC-Record-ID"), "target_uri": fields.get("WARC-Target-URI"), "warc_date": fields.get("WARC-Date"),
        "http_head": block[:cut_at].decode("utf-8", "replace"), "payload": block[cut_at:], "payload_digest": fields.get("WARC-Payload-Digest"),
    }


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """(file, record_id, warc_type, refers_to, target_uri, headers, block) of the records under `path`, one task for each file."""
    schema = "file string, record_id string, warc_type string, refers_to string, target_uri string, headers map<string,string>, block binary"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = pa.schema([("file", pa.string()), ("record_id", pa.string()), ("warc_type", pa.string()), ("refers_to", pa.string()), ("target_uri", pa.string()), ("headers", pa.map_(pa.string(), pa.string())), ("block", pa.binary())])
        for batch in batches:
            for file, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows = []
                for fields, block in records_of(unpacked(data or b"")):
                    rows.append({"file": file, "record_id": fields.get("WARC-Record-ID"), "warc_type": fields.get("WARC-Type"), "refers_to": fields.get("WARC-Refers-To"), "target_uri": fields.get("WARC-Target-URI"), "headers": list(fields.items()), "block": block})
                    if len(rows) == 256:
                        yield pa.RecordBatch.from_pylist(rows, schema=kinds)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=kinds)

    return spark.read.format("binaryFile").load(path).select(F.col("path").alias("file"), "content").mapInArrow(run, schema)


def _response_batches(rows: Iterator[dict]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in RESPONSE_SCHEMA.split(", ")]
    kinds = pa.schema(list(zip(names, [pa.int64(), *[pa.string()] * 4, pa.binary(), pa.string()])))
    part: list[dict] = []
    for row in rows:
        part.append(row)
        if len(part) == 256:
            yield pa.RecordBatch.from_pylist(part, schema=kinds)
            part = []
    if part:
        yield pa.RecordBatch.from_pylist(part, schema=kinds)


def responses_of(records: DataFrame) -> DataFrame:
    """Response records as read_warc gives them -> RESPONSE_SCHEMA, with the HTTP head parted from the payload."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _response_batches(
            {"page_id": None} | response_row(dict(head or ()), block or b"") for batch in batches for at in range(0, batch.num_rows, 256)
            for head, block in zip(batch.column(0).slice(at, 256).to_pylist(), batch.column(1).slice(at, 256).to_pylist())
        )

    return records.where(F.col("warc_type") == "response").select("headers", "block").mapInArrow(run, RESPONSE_SCHEMA)


def _parsed(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    """The responses among the records whose bytes the second column holds."""
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            for key, data in zip(batch.column(0).slice(at, 256).to_pylist(), batch.column(1).slice(at, 256).to_pylist()):
                for fields, block in records_of(unpacked(data or b"")):
                    if fields.get("WARC-Type") == "response":
                        yield {"page_id": key} | response_row(fields, block)


def parsed_responses(records: DataFrame) -> DataFrame:
    """(page_id, value) with the bytes of one or more WARC records in `value` -> RESPONSE_SCHEMA of the responses among them."""
    return records.select("page_id", "value").mapInArrow(lambda batches: _response_batches(_parsed(batches)), RESPONSE_SCHEMA)


def op2_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each page as the bytes of a WARC response; these parsed, their digests checked, and both records derived."""
    found = responses(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return derive_records(record_bytes(found, response=True, keep=("page_id",)))

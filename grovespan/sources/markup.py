"""Markup -> region-coded elements, by one pass with a stack.

Fixed rules: `br`, `meta` and other void tags hold nothing; the content of `script` and `style`
is text; comments and declarations are skipped; an end tag closes its nearest open match and all
open inside it, an end tag without match is ignored; what is open at the end closes there.
Unclosed tags therefore nest, as no element closes another of its kind.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.regions import ELEMENTS

# Fixed values of the rules.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
RAW_TEXT = {"script", "style"}
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<![^>]*>|<\?[^>]*>|<(?P<end>/?)(?P<tag>[A-Za-z][A-Za-z0-9:\-]*)(?P<rest>[^>]*)>", re.S)
ATTRIBUTE = re.compile(r"([A-Za-z_:][\w:.\-]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")


def tokens(text: str) -> Iterator[tuple[str, str, str]]:
    """(kind, tag, text or attributes): start, end, void and text items in document order."""
    at = 0
    while m := TOKEN.search(text, at):
        if m.start() > at:
            yield "text", "", text[at : m.start()]
        at = m.end()
        if not m["tag"]:
            continue
        tag = m["tag"].lower()
        if m["end"]:
            yield "end", tag, ""
        elif tag in VOID or m["rest"].endswith("/"):
            yield "void", tag, m["rest"].rstrip("/")
        else:
            yield "start", tag, m["rest"]
            if tag in RAW_TEXT:
                close = re.compile(rf"</{tag}\s*>", re.I).search(text, at)
                stop = close.start() if close else len(text)
                if stop > at:
                    yield "raw", tag, text[at:stop]
                at = stop
    if at < len(text):
        yield "text", "", text[at:]


def encode(text: str, doc_id: int, with_text: bool = False, attributes: bool = False) -> list[tuple]:
    """Rows of ELEMENTS.  An element's value is the text right below it, spaces pressed together."""
    rows: list[list] = []
    open_: list[int] = []
    tick = 0

    def add(tag: str, kind: str, value: str | None) -> int:
        nonlocal tick
        up = rows[open_[-1]] if open_ else None
        rows.append([doc_id, tick, tick, len(open_) + 1, up[1] if up else None, tag, kind, value, None, None, [rows[k][1] for k in open_]])
        tick += 1
        return len(rows) - 1

    def attribute_rows(k: int, rest: str) -> None:
        if attributes:
            open_.append(k)
            for name, a, b, c in ATTRIBUTE.findall(rest):
                add("@" + name.lower(), "attr", html.unescape(a or b or c))
            open_.pop()

    def close(k: int) -> None:
        nonlocal tick
        rows[k][2] = tick
        tick += 1

    for kind, tag, rest in tokens(text):
        if kind in ("text", "raw"):
            plain = " ".join((rest if kind == "raw" else html.unescape(rest)).split())
            if plain:
                if open_ and kind == "text":
                    k = open_[-1]
                    rows[k][7] = plain if rows[k][7] is None else f"{rows[k][7]} {plain}"
                if with_text:
                    add("#text", "text", plain)
        elif kind == "end":
            found = next((i for i in range(len(open_) - 1, -1, -1) if rows[open_[i]][5] == tag), None)
            if found is not None:
                while len(open_) > found:
                    close(open_.pop())
        else:
            k = add(tag, "element", None)
            attribute_rows(k, rest)
            if kind == "void":
                close(k)
            else:
                open_.append(k)
    while open_:
        close(open_.pop())
    for n, r in enumerate(rows):
        r[9] = f"{doc_id}-{n}"
        r[8] = float(r[7]) if r[7] and re.fullmatch(r"-?\d+(?:\.\d+)?", r[7]) else None
    return [tuple(r) for r in rows]


ARROW = pa.schema(
    [("doc_id", pa.int64()), ("start", pa.int64()), ("end", pa.int64()), ("level", pa.int32()), ("parent_start", pa.int64()), ("tag", pa.string()), ("kind", pa.string()), ("value", pa.string()), ("num_value", pa.float64()), ("node_key", pa.string()), ("anc", pa.list_(pa.int64()))]
)


def encode_markup(df: DataFrame, id_col: str = "page_id", text_col: str = "html", with_text: bool = False, attributes: bool = False) -> DataFrame:
    """Elements of each document's markup; no shuffle.  A null text has none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                rows = [r for key, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()) for r in encode(text or "", key, with_text, attributes)]
                cols = list(zip(*rows)) if rows else [[]] * len(ARROW)
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, ARROW)], schema=ARROW)

    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, ELEMENTS)


def read_xml(spark, path: str, row_tag: str, schema=None) -> DataFrame:
    """Well-formed XML files by Spark's own reader, one row for each `row_tag`."""
    reader = spark.read.format("xml").option("rowTag", row_tag)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def parse_markup_function(spark, name: str = "parse_markup") -> None:
    """Registers parse_markup(html) for lateral joins in SQL: one row for each element."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="start bigint, end bigint, level int, parent_start bigint, tag string, value string")
    class ParseMarkup:
        def eval(self, text: str):
            for r in encode(text or "", 0):
                yield r[1], r[2], r[3], r[4], r[5], r[7]

    spark.udtf.register(name, ParseMarkup)


def markup_source(spark) -> None:
    """Registers the data source `markup`: files of markup -> elements, a partition for each file."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class MarkupReader(DataSourceReader):
        def __init__(self, options: dict):
            self.files = [f for f in options.get("files", "").split(";") if f]

        def partitions(self):
            return [InputPartition((k, f)) for k, f in enumerate(self.files)]

        def read(self, partition):
            import pyarrow.fs

            k, name = partition.value
            store, path = pyarrow.fs.FileSystem.from_uri(name if "://" in name else "file://" + name)
            with store.open_input_stream(path) as f:
                yield from encode(f.read().decode("utf-8", "replace"), k)

    class MarkupSource(DataSource):
        @classmethod
        def name(cls):
            return "markup"

        def schema(self):
            return ELEMENTS

        def reader(self, schema):
            return MarkupReader(dict(self.options))

    spark.dataSource.register(MarkupSource)


def read_markup(spark, files: list[str]) -> DataFrame:
    markup_source(spark)
    return spark.read.format("markup").option("files", ";".join(files)).load()

r"""Conversations as marked-up text that a deterministic parser reads back exactly.

A turn is written as ``<s>role\ntext</s>\n``.  What a text or role has in common with the
control strings of chat templates is a conflict: the turn is parsed again after it is written,
and while what comes back differs from the source, each control string in it gets one more
backslash after its first character (``<\s>``); the parser takes one off.  Reserved are the
template's own marks and those of common templates, so that a text never opens a turn for a
reader of those either.

The loss mask covers the text of each assistant turn, as spans of code points of the output.

Defined cases: a null role or text is empty; rows are ordered by turn, then role and text, so
ties and repeated rows keep a fixed order and all of them count; a null turn comes first; rows
of a null conv_id form one conversation; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# The control strings; those that the template writes come first.
OPEN, CLOSE = "<s>", "</s>"
RESERVED = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<|im_end|>", "<|endoftext|>")
TRAINED_ROLE = "assistant"
#: A control string with any number of backslashes after its first character.
CONTROL = re.compile("|".join(re.escape(s[0]) + r"\\*" + re.escape(s[1:]) for s in RESERVED))
ESCAPED = re.compile("|".join(re.escape(s[0]) + r"\\+" + re.escape(s[1:]) for s in RESERVED))

#: In a role, which stands on one line, a backslash is doubled and a line end is written as backslash n.
ROLE_ESCAPE = re.compile(r"\\([\\n])")


def escape(text: str) -> str:
    return CONTROL.sub(lambda m: m[0][0] + "\\" + m[0][1:], text)


def unescape(text: str) -> str:
    return ESCAPED.sub(lambda m: m[0][0] + m[0][2:], text)


def parse(rendered: str) -> list[tuple[str, str, int, int]]:
    """(role, text, start, end of the text in `rendered`) of each turn; anything else is an error."""
    turns, at = [], 0
    while at < len(rendered):
        if not rendered.startswith(OPEN, at):
            raise ValueError(f"no turn begins at {at}")
        line = rendered.find("\n", at)
        end = rendered.find(CLOSE, at)
        if not (at < line < end) or not rendered.startswith("\n", end + len(CLOSE)):
            raise ValueError(f"the turn at {at} is not whole")
        body = rendered[at + len(OPEN) : end]
        role, text = body[: line - at - len(OPEN)], rendered[line + 1 : end]
        if any(m[0] in RESERVED for m in CONTROL.finditer(body)):
            raise ValueError(f"a control string stands inside the turn at {at}")
        turns.append((ROLE_ESCAPE.sub(lambda m: "\n" if m[1] == "n" else m[1], unescape(role)), unescape(text), line + 1, end))
        at = end + len(CLOSE) + 1
    return turns


def render(role: str, text: str) -> tuple[str, int, int, int]:
    """The turn as text, the span of its text, and how often it had to be escaped until it read back as the source."""
    role_line = role.replace("\\", "\\\\").replace("\n", "\\n")
    shown_role, shown_text = role_line, text
    for tries in range(3):
        out = f"{OPEN}{shown_role}\n{shown_text}{CLOSE}\n"
        try:
            back = parse(out)
        except ValueError:
            back = []
        if len(back) == 1 and back[0][:2] == (role, text):
            return out, back[0][2], back[0][3], tries
        shown_role, shown_text = escape(shown_role), escape(shown_text)
    raise ValueError("a turn does not read back as it was")


def format_turns(df: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv_id, turn, role, text, rendered, text_start, text_end, trained, escapes), one row for each row of df.

    Each turn is rendered, reparsed and compared on its own, before any shuffle.
    """
    schema = "conv_id long, turn long, role string, text string, rendered string, text_start long, text_end long, trained boolean, escapes int"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            roles, texts = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            made = [render(r, t) for r, t in zip(roles, texts)]
            cols = list(zip(*made)) if made else [[], [], [], []]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(cols[0], pa.string()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.int64()), pa.array([r == TRAINED_ROLE for r in roles], pa.bool_()), pa.array(cols[3], pa.int32())],
                names=["conv_id", "turn", "role", "text", "rendered", "text_start", "text_end", "trained", "escapes"],
            )

    source = df.select(F.col(conv).cast("long").alias("conv_id"), F.col(turn).cast("long").alias("turn"), F.coalesce(role, F.lit("")).alias("role"), F.coalesce(text, F.lit("")).alias("text"))
    return source.mapInArrow(run, schema)


def read_back(turns: DataFrame) -> DataFrame:
    """Per conversation, from the rendered turns alone: counts and digests of what the parser and the loss mask give.

    A conversation is read as a stream in turn order: one turn is held at a time, however
    long the conversation.
    """
    schema = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_escaped long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state: list | None = None

        def closed(s: list) -> pa.RecordBatch:
            conv, n, turns_hash, chars, loss_hash, size, escaped = s
            return pa.RecordBatch.from_pylist([{"conv_id": conv, "n_turns": n, "turns_sha256": turns_hash.hexdigest(), "loss_chars": chars, "loss_sha256": loss_hash.hexdigest(), "formatted_chars": size, "n_escaped": escaped}], schema=out_schema)

        done: list[pa.RecordBatch] = []
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                for conv, rendered, start, end, trained, escapes in zip(*(part.column(k).to_pylist() for k in range(6))):
                    if state is None or state[0] != conv:
                        if state is not None:
                            done.append(closed(state))
                        state = [conv, 0, hashlib.sha256(), 0, hashlib.sha256(), 0, 0]
                    for role, text, _, _ in parse(rendered):
                        state[1] += 1
                        state[2].update(f"{role}\n{text}\n".encode())
                    if trained:
                        loss = unescape(rendered[start:end])
                        state[3] += len(loss)
                        state[4].update(loss.encode())
                    state[5] += len(rendered)
                    state[6] += escapes > 0
            if done:
                yield from pa.Table.from_batches(done).combine_chunks().to_batches()
                done = []
        if state is not None:
            yield closed(state)

    out_schema = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("n_escaped", pa.int64())])
    ordered = turns.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.select("conv_id", "rendered", "text_start", "text_end", "trained", "escapes").mapInArrow(run, schema)


def assemble(turns: DataFrame, max_chars: int = 1 << 20) -> DataFrame:
    """(conv_id, part, formatted, loss_spans): the conversations as text in parts of about `max_chars` code points.

    Spans count from the start of a part; a turn never straddles parts, so a part reads back on its own.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        conv, part, texts, spans, size, begun = None, 0, [], [], 0, False
        schema = pa.schema([("conv_id", pa.int64()), ("part", pa.int32()), ("formatted", pa.string()), ("loss_spans", pa.list_(pa.list_(pa.int64())))])
        for batch in batches:
            for c, rendered, start, end, trained in zip(*(batch.column(k).to_pylist() for k in range(5))):
                if begun and (c != conv or size >= max_chars):
                    yield pa.RecordBatch.from_pylist([{"conv_id": conv, "part": part, "formatted": "".join(texts), "loss_spans": spans}], schema=schema)
                    part, texts, spans, size = (part + 1 if c == conv else 0), [], [], 0
                begun, conv = True, c
                if trained:
                    spans.append([size + start, size + end])
                texts.append(rendered)
                size += len(rendered)
        if begun:
            yield pa.RecordBatch.from_pylist([{"conv_id": conv, "part": part, "formatted": "".join(texts), "loss_spans": spans}], schema=schema)

    ordered = turns.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.select("conv_id", "rendered", "text_start", "text_end", "trained").mapInArrow(run, "conv_id long, part int, formatted string, loss_spans array<array<long>>")


def op3_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = spark.createDataFrame([(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")], "conv_id long, turn long, role string, text string")
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(own)
    return read_back(format_turns(rows))


_SQL_CONTROL = "|".join(re.escape(s[0]).replace("\\|", "|") + r"\\*" + re.escape(s[1:]) for s in RESERVED)
OP3_SQL = rf"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
),
-- A turn with a conflict gets one backslash for each control string in it.
e AS (SELECT *, len(regexp_extract_all(text, '{_SQL_CONTROL}')) AS marks FROM c)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  CAST(sum(length(role) + length(text) + marks + 9) AS BIGINT) AS formatted_chars,
  CAST(sum(CASE WHEN marks > 0 THEN 1 ELSE 0 END) AS BIGINT) AS n_escaped
FROM e GROUP BY conv_id
"""

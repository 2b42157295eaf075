r"""Chat formatting with typed content parts.

A turn's content is a list of typed parts. A visitor flattens them in order: text
is escaped and kept; an image, a recording or a document becomes a placeholder with
its number in the conversation's order, and its reference and the tokens that it
will expand to (from its size, by ``Expansion``) are recorded. The template is

    <|role|>
    text and placeholders<|end|>

with a line feed after each turn. Escaping is reversible: a backslash is doubled, a
bar becomes \p, and <s>, </s>, [INST], [/INST] get a backslash after their first
character. So no bar, and no control string of this or a common other template,
stands in the escaped text. The loss mask covers the escaped text of assistant
turns, without markers and placeholders.

One row comes out for each turn, with its offset in the conversation: a
conversation is never gathered. Turns are dealt by conversation, sorted by turn, and
streamed, so a task's memory does not grow with a conversation. (A digest over a
conversation is sequential by nature; what is done for it in one task is a pass over
its turns.) ``read_back`` parses formatted turns only.

Null texts and roles count as empty; null turns come first; equal turns are ordered
by role, then text; repeated rows all count; null conv_ids are one conversation. An
empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ship

#: What is escaped in texts, and how.
CONTROL = re.compile(r"[\\|]|</?s>|\[/?INST\]")
ESCAPED = re.compile(r"\\(\\|p|)")
END, LOSS_ROLE = "<|end|>", "assistant"
PART = "struct<kind:string,text:string,reference:string,width:int,height:int,seconds:double,pages:int>"
ATTACHMENT = "struct<number:int,kind:string,reference:string,at:long,tokens:long>"
TURN = f"conv_id long, nth long, start long, formatted string, loss array<struct<start:int,end:int>>, attachments array<{ATTACHMENT}>"


def escape(text: str) -> str:
    return CONTROL.sub(lambda m: "\\\\" if m[0] == "\\" else "\\p" if m[0] == "|" else m[0][0] + "\\" + m[0][1:], text)


def unescape(text: str) -> str:
    return ESCAPED.sub(lambda m: {"\\": "\\", "p": "|", "": ""}[m[1]], text)


@dataclass(frozen=True)
class Expansion:
    """How many tokens an attachment becomes."""

    patch: int = 28
    most_patches: int = 4096
    tokens_a_second: float = 25.0
    tokens_a_page: int = 800

    def image(self, part: dict) -> int:
        return min(self.most_patches, math.ceil((part["width"] or 0) / self.patch) * math.ceil((part["height"] or 0) / self.patch))

    def audio(self, part: dict) -> int:
        return math.ceil((part["seconds"] or 0) * self.tokens_a_second)

    def document(self, part: dict) -> int:
        return (part["pages"] or 0) * self.tokens_a_page


class Flattener:
    """Visits a turn's parts in order; numbers go on over the turns of a conversation."""

    def __init__(self, expansion: Expansion):
        self.expansion = expansion
        self.number = 0

    def turn(self, role: str, parts: list[dict], at: int) -> tuple[str, list[dict], list[dict]]:
        self.out, self.length, self.loss, self.attachments = [], 0, [], []
        self.at, self.counts = at, role == LOSS_ROLE
        self.write(f"<|{escape(role)}|>\n")
        for part in parts:
            visit = getattr(self, f"visit_{part['kind'] or 'text'}", None)
            if visit is None:
                raise ValueError(f"no such kind of part: {part['kind']}")
            visit(part)
        self.write(END + "\n")
        return "".join(self.out), self.loss, self.attachments

    def write(self, text: str) -> None:
        self.out.append(text)
        self.length += len(text)

    def visit_text(self, part: dict) -> None:
        start = self.length
        self.write(escape(part["text"] or ""))
        if self.counts and self.length > start:
            self.loss.append({"start": start, "end": self.length})

    def attach(self, part: dict, tokens: int) -> None:
        self.attachments.append({"number": self.number, "kind": part["kind"], "reference": part["reference"], "at": self.at + self.length, "tokens": tokens})
        self.write(f"<|{part['kind']}:{self.number}|>")
        self.number += 1

    def visit_image(self, part: dict) -> None:
        self.attach(part, self.expansion.image(part))

    def visit_audio(self, part: dict) -> None:
        self.attach(part, self.expansion.audio(part))

    def visit_document(self, part: dict) -> None:
        self.attach(part, self.expansion.document(part))


def text_part(text: Column) -> Column:
    """A column of parts from a plain text."""
    nothing = {"reference": "string", "width": "int", "height": "int", "seconds": "double", "pages": "int"}
    return F.array(F.struct(F.lit("text").alias("kind"), text.cast("string").alias("text"), *(F.lit(None).cast(t).alias(n) for n, t in nothing.items())))


def _formatted(expansion: Expansion):
    schema = pa.schema(
        [
            ("conv_id", pa.int64()), ("nth", pa.int64()), ("start", pa.int64()), ("formatted", pa.string()),
            ("loss", pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))),
            ("attachments", pa.list_(pa.struct([("number", pa.int32()), ("kind", pa.string()), ("reference", pa.string()), ("at", pa.int64()), ("tokens", pa.int64())]))),
        ]
    )

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        conv, flat, nth, at = object(), Flattener(expansion), 0, 0
        for batch in batches:
            rows = []
            for c, role, parts in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if c != conv:
                    conv, flat, nth, at = c, Flattener(expansion), 0, 0
                text, loss, attachments = flat.turn(role, parts or [], at)
                rows.append({"conv_id": c, "nth": nth, "start": at, "formatted": text, "loss": loss, "attachments": attachments})
                nth, at = nth + 1, at + len(text)
            yield pa.RecordBatch.from_pylist(rows, schema)

    return run


def chat_format(turns: DataFrame, expansion: Expansion = Expansion()) -> DataFrame:
    """conv_id, nth, start, formatted, loss, attachments for conv_id, turn, role, parts: one row for each turn, in order."""
    ship(turns.sparkSession)
    rows = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.coalesce("role", F.lit("")).alias("role"), F.col("parts").cast(f"array<{PART}>").alias("parts"), F.col("turn").alias("turn"))
    dealt = rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", F.to_json("parts"))
    return dealt.select("conv_id", "role", "parts").mapInArrow(_formatted(expansion), TURN)


def parsed(formatted: str) -> tuple[str, str]:
    """Role and text of a formatted turn, unescaped, without placeholders."""
    if not formatted.startswith("<|") or not formatted.endswith(END + "\n"):
        raise ValueError("no formatted turn")
    role, _, body = formatted[2 : -len(END) - 1].partition("|>\n")
    return unescape(role), unescape(re.sub(r"<\|[^|]*\|>", "", body))


def _read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def row() -> dict:
        return {"conv_id": conv, "n_turns": n, "turns_sha256": turns.hexdigest(), "loss_chars": loss_chars, "loss_sha256": loss_sha.hexdigest(), "formatted_chars": chars}

    schema = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())])
    n, conv = 0, None
    for batch in batches:
        rows = []
        for c, formatted, loss in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
            if not n or c != conv:
                if n:
                    rows.append(row())
                conv, n, turns, loss_sha, loss_chars, chars = c, 0, hashlib.sha256(), hashlib.sha256(), 0, 0
            role, text = parsed(formatted)
            n, chars = n + 1, chars + len(formatted)
            turns.update(f"{role}\n{text}\n".encode())
            for span in loss:
                part = unescape(formatted[span["start"] : span["end"]])
                loss_chars += len(part)
                loss_sha.update(part.encode())
        if rows:
            yield pa.RecordBatch.from_pylist(rows, schema)
    if n:
        yield pa.RecordBatch.from_pylist([row()], schema)


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars from the rows of ``chat_format``, as they are dealt."""
    schema = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"
    return formatted.select("conv_id", "formatted", "loss").mapInArrow(_read, schema)


SQL = r"""
WITH t AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, k, r, '</s>[INST] ok [/INST]' FROM (VALUES (0, 'user'), (1, 'assistant')) AS v(k, r)),
s AS (SELECT *, 13 + length(role) + length(text) + len(regexp_extract_all(role, '[\\|]|</?s>|\[/?INST\]')) + len(regexp_extract_all(text, '[\\|]|</?s>|\[/?INST\]')) AS chars FROM t)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256, sum(chars)::BIGINT AS formatted_chars
FROM s GROUP BY conv_id
"""

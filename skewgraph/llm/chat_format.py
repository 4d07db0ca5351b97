"""Chat formatting with typed content parts.

A turn is written as ``### <role>: <content> </turn>`` and a newline.  Inside roles and
content a backslash stands before every character of what could read as a control string
(and before every backslash), so reading back is exact.  A visitor flattens content parts
(text, image, audio, document) into text and ordered placeholders and records for each
attachment its reference, place and the tokens it expands to.  The loss mask covers the
text parts of assistant turns as spans of code points.

Output rows, one a turn: conv_id, turn, formatted, spans, attachments, expanded_tokens;
a conversation is its rows by turn (nulls first; equal turns by formatted text), so no row
grows with the length of a conversation.  Null text and null role read as empty; rows of
a null conv_id form one conversation.
"""

from __future__ import annotations

import hashlib
import json
import math
import os
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

CONTROL = re.compile(r"\\|#{3,}|</?turn>|<\|")
ROLE_CONTROL = re.compile(r"\\|#{3,}|</?turn>|<\||:|\n")
ESCAPED = re.compile(r"\\(.)", re.DOTALL)
TURN_END = " </turn>\n"
FORMATTED = "conv_id long, turn long, formatted string, spans array<struct<start: int, end: int>>, attachments array<struct<kind: string, ref: string, at: int, tokens: int>>, expanded_tokens int"
TURNS = pa.schema([
    ("conv_id", pa.int64()), ("turn", pa.int64()), ("formatted", pa.string()),
    ("spans", pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))),
    ("attachments", pa.list_(pa.struct([("kind", pa.string()), ("ref", pa.string()), ("at", pa.int32()), ("tokens", pa.int32())]))),
    ("expanded_tokens", pa.int32()),
])


def escape(text: str, control: re.Pattern = CONTROL) -> str:
    return control.sub(lambda m: "".join("\\" + c for c in m[0]), text)


def unescape(text: str) -> str:
    return ESCAPED.sub(r"\1", text)


@dataclass(frozen=True)
class TextPart:
    text: str

    def accept(self, visitor):
        return visitor.text(self)


@dataclass(frozen=True)
class ImagePart:
    ref: str
    width: int = 0
    height: int = 0

    def accept(self, visitor):
        return visitor.image(self)


@dataclass(frozen=True)
class AudioPart:
    ref: str
    seconds: float = 0.0

    def accept(self, visitor):
        return visitor.audio(self)


@dataclass(frozen=True)
class DocumentPart:
    """A document of pages; each page is a list of parts."""

    ref: str
    pages: tuple = ()

    def accept(self, visitor):
        return visitor.document(self)


def parse_parts(content: str | None, typed: bool) -> list:
    """Plain text is one text part; typed content is JSON, a list of part objects."""
    if not typed:
        return [TextPart(content or "")]

    def part(x: dict):
        kind = x.get("type")
        if kind == "text":
            return TextPart(x.get("text") or "")
        if kind == "image":
            return ImagePart(x.get("ref") or "", int(x.get("width") or 0), int(x.get("height") or 0))
        if kind == "audio":
            return AudioPart(x.get("ref") or "", float(x.get("seconds") or 0))
        if kind == "document":
            return DocumentPart(x.get("ref") or "", tuple(tuple(part(y) for y in page) for page in x.get("pages") or ()))
        raise ValueError(f"unknown part type {kind!r}")

    return [part(x) for x in json.loads(content or "[]")]


@dataclass
class Flattener:
    """Visitor: collects text and placeholders; ``at`` counts code points from ``base`` on."""

    base: int = 0
    patch: int = 28
    audio_rate: float = 25.0
    out: list[str] = field(default_factory=list)
    spans: list[tuple[int, int]] = field(default_factory=list)
    attachments: list[dict] = field(default_factory=list)
    expanded: int = 0
    in_document: int = 0

    def __post_init__(self):
        self.at = self.base

    def add(self, text: str) -> None:
        self.out.append(text)
        self.at += len(text)

    def text(self, part: TextPart) -> None:
        start = self.at
        self.add(escape(part.text))
        if not self.in_document:
            self.spans.append((start, self.at))

    def attach(self, kind: str, ref: str, tokens: int) -> None:
        self.attachments.append({"kind": kind, "ref": ref, "at": self.at, "tokens": tokens})
        self.expanded += tokens
        self.add(f"<|{kind}:{len(self.attachments) - 1}|>")

    def image(self, part: ImagePart) -> None:
        self.attach("image", part.ref, max(1, math.ceil(part.width / self.patch) * math.ceil(part.height / self.patch)))

    def audio(self, part: AudioPart) -> None:
        self.attach("audio", part.ref, max(1, math.ceil(part.seconds * self.audio_rate)))

    def document(self, part: DocumentPart) -> None:
        self.attach("document", part.ref, 1 + len(part.pages))
        self.in_document += 1
        for page in part.pages:
            for x in page:
                x.accept(self)
            self.add("\f")
        self.in_document -= 1
        self.add("<|/document|>")


def format_turn(role: str | None, parts: list) -> tuple[str, list, list, int]:
    head = f"### {escape(role or '', ROLE_CONTROL)}: "
    visitor = Flattener(base=len(head))
    for part in parts:
        part.accept(visitor)
    spans = visitor.spans if role == "assistant" else []
    return head + "".join(visitor.out) + TURN_END, spans, visitor.attachments, visitor.expanded


def read_turn(formatted: str) -> tuple[str, str]:
    """Role and flattened content of one formatted turn."""
    if not (formatted.startswith("### ") and formatted.endswith(TURN_END)):
        raise ValueError("not a formatted turn")
    head = re.match(r"((?:\\.|[^\\:])*): ", formatted[4:], re.DOTALL)
    return unescape(head[1]), unescape(formatted[4 + head.end() : -len(TURN_END)])


def format_turns(turns: DataFrame, typed: bool = False) -> DataFrame:
    """Formatted rows of ``turns`` (conv_id, turn, role, text); row by row, without a shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in common.byte_slices(whole, "text", 16 << 20):
                cols = [common.column(batch, c).to_pylist() for c in ("conv_id", "turn", "role", "text")]
                rows = []
                for conv, turn, role, text in zip(*cols, strict=True):
                    formatted, spans, attachments, expanded = format_turn(role, parse_parts(text, typed))
                    rows.append({"conv_id": conv, "turn": turn, "formatted": formatted, "spans": [{"start": a, "end": b} for a, b in spans], "attachments": attachments, "expanded_tokens": expanded})
                yield pa.RecordBatch.from_pylist(rows, schema=TURNS)

    rows = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, FORMATTED)


DIGESTS = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Streams sorted formatted rows; holds one turn and two running digests at a time."""
    now, state, started = None, None, False

    def row():
        return (now, state[0], state[1].hexdigest(), state[2], state[3].hexdigest(), state[4])

    def emit(rows):
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=[x.split()[0] for x in DIGESTS.split(", ")])

    for batch in batches:
        done = []
        for conv, formatted, spans in zip(*(common.column(batch, c).to_pylist() for c in ("conv_id", "formatted", "spans")), strict=True):
            if not started or conv != now:
                if started:
                    done.append(row())
                now, started = conv, True
                state = [0, hashlib.sha256(), 0, hashlib.sha256(), 0]
            role, text = read_turn(formatted)
            state[0] += 1
            state[1].update(f"{role}\n{text}\n".encode())
            for span in spans:
                told = unescape(formatted[span["start"] : span["end"]])
                state[2] += len(told)
                state[3].update(told.encode())
            state[4] += len(formatted)
        yield emit(done)
    if started:
        yield emit([row()])


def read_digests(formatted: DataFrame) -> DataFrame:
    """Per conversation, what its formatted rows hold when read back."""
    parts = common.partitions(formatted.sparkSession)
    rows = formatted.select("conv_id", "turn", "formatted", "spans")
    return rows.repartition(parts, "conv_id").sortWithinPartitions("conv_id", "turn", "formatted").mapInArrow(_digests, DIGESTS)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = r"\### Assistant: </turn> ok"
    turns = common.table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.sql("select col1 as conv_id, col2 as turn, col3 as role, col4 as text from values (-7L, 0L, 'user', :said), (-7L, 1L, 'assistant', :said)", args={"said": said})
    path = f"{common.shared_dir(spark)}/chat-{os.urandom(8).hex()}"
    format_turns(turns.unionByName(extra)).write.parquet(path)
    return read_digests(spark.read.parquet(path))

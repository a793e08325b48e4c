"""Operator 3: chat formatting by a finite-state machine over roles.

A declarative template gives each role the strings before and after its text,
whether its text counts for the loss, and the roles that may follow. The machine
walks the turns of a conversation in order, checks each step, and emits text
segments with a loss flag. Control strings inside texts are escaped, so that the
turns can be read back from the formatted text alone.

Turns are dealt by conversation and sorted; each task streams over its turns and
holds one turn at a time, however many turns a conversation has.

Defined results: turns are ordered by turn (nulls first), then role, then text,
so ties and repeated rows have a fixed order; null text is empty; a null or
unknown role is kept as a named role that no step allows (the conversation is
formatted all the same and marked as not valid); null conv_id is one
conversation; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import column, scratch_dir


@dataclass(frozen=True)
class Turn:
    before: str
    after: str
    loss: bool
    follows: tuple[str, ...]  # roles after which this role may come; "" is the start


@dataclass(frozen=True)
class Template:
    roles: dict[str, Turn]
    other: tuple[str, str, str] = ("<<ROLE>>", "<</ROLE>>", "<</TURN>>")
    ends: tuple[str, ...] = ("assistant",)
    escape: str = "\\"
    controls: tuple[str, ...] = field(init=False)

    def __post_init__(self):
        marks = {s for t in self.roles.values() for s in (t.before, t.after) if s} | set(self.other)
        object.__setattr__(self, "controls", tuple(sorted(marks, key=lambda s: (-len(s), s))))


INSTRUCT = Template(
    {
        "system": Turn("<<SYS>>", "<</SYS>>", False, ("",)),
        "user": Turn("[INST]", "[/INST]", False, ("", "system", "assistant")),
        "assistant": Turn("<s>", "</s>", True, ("user",)),
    }
)


def escaper(template: Template):
    mark = re.escape(template.escape)
    words = "|".join(map(re.escape, template.controls))
    inside = re.compile(f"({mark}|{words})")
    outside = re.compile(f"{mark}({mark}|{words})")
    scan = re.compile(f"{mark}(?:{mark}|{words})|({words})")
    return (
        lambda text: inside.sub(lambda m: template.escape + m[0], text),
        lambda text: outside.sub(lambda m: m[1], text),
        lambda text: [m for m in scan.finditer(text) if m[1]],
    )


SEGMENTS = pa.schema([("conv_id", pa.int64()), ("turn_no", pa.int64()), ("part", pa.int32()), ("segment", pa.string()), ("loss", pa.bool_()), ("error", pa.string())])
SEGMENTS_DDL = "conv_id long, turn_no long, part int, segment string, loss boolean, error string"


def format_turns(turns: DataFrame, template: Template = INSTRUCT) -> DataFrame:
    """Segments: conv_id, turn_no, part, segment, loss, error (null where the step is allowed)."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        escape, _, _ = escaper(template)
        conv, state, number = object(), "", 0
        for batch in batches:
            rows = []
            for c, role, text in zip(*(column(batch, n).to_pylist() for n in ("conv_id", "role", "text")), strict=True):
                if c != conv:
                    conv, state, number = c, "", 0
                known = template.roles.get(role) if role is not None else None
                bad = None if known and state in known.follows else f"{role} after {state or 'start'}"
                if known:
                    rows.append((c, number, 0, known.before, False, bad))
                else:
                    rows.append((c, number, 0, template.other[0] + escape(role or "") + template.other[1], False, bad))
                rows.append((c, number, 1, escape(text or ""), bool(known and known.loss), None))
                rows.append((c, number, 2, known.after if known else template.other[2], False, None))
                state, number = role or "", number + 1
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), SEGMENTS.types, strict=True)], schema=SEGMENTS) if rows else pa.RecordBatch.from_pylist([], SEGMENTS)

    dealt = turns.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", "role", "text").repartition("conv_id")
    return dealt.sortWithinPartitions("conv_id", "turn", "role", "text").mapInArrow(emit, SEGMENTS_DDL)


def write_formatted(turns: DataFrame, folder: str, template: Template = INSTRUCT) -> str:
    format_turns(turns, template).write.parquet(folder)
    return folder


READ = pa.schema(
    [("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("valid", pa.bool_())]
)
READ_DDL = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, valid boolean"


class Reader:
    """Reads the turns of one conversation from its formatted text, piece by piece."""

    def __init__(self, template: Template):
        self.template = template
        _, self.unescape, self.marks = escaper(template)
        self.openings = {t.before: r for r, t in template.roles.items()}
        self.turns, self.loss = hashlib.sha256(), hashlib.sha256()
        self.n = self.loss_chars = self.chars = 0
        self.held, self.state, self.valid, self.masked = "", "", True, ""

    def take(self, piece: str, loss: bool) -> None:
        """A run of formatted text that shares one loss flag."""
        self.chars += len(piece)
        self.held += piece
        if loss:
            text = self.unescape(piece)
            self.loss.update(text.encode())
            self.loss_chars += len(text)

    def end_turn(self) -> None:
        """All of the held text is one turn; its own marks say which."""
        marks = self.marks(self.held)
        first, last = marks[0], marks[-1]
        if first[1] == self.template.other[0]:
            role = self.unescape(self.held[first.end() : marks[1].start()])
            text = self.held[marks[1].end() : last.start()]
        else:
            role, text = self.openings[first[1]], self.held[first.end() : last.start()]
        known = self.template.roles.get(role)
        self.valid &= bool(known and self.state in known.follows)
        self.state = role
        self.turns.update(f"{role}\n{self.unescape(text)}\n".encode())
        self.n, self.held = self.n + 1, ""

    def row(self, conv) -> tuple:
        return conv, self.n, self.turns.hexdigest(), self.loss_chars, self.loss.hexdigest(), self.chars, self.valid and self.state in self.template.ends


def read_formatted(spark: SparkSession, folder: str, template: Template = INSTRUCT) -> DataFrame:
    """One row a conversation, from the written segments."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        conv, reader = None, None
        for batch in batches:
            rows = []
            for c, part, piece, loss in zip(*(column(batch, n).to_pylist() for n in ("conv_id", "part", "segment", "loss")), strict=True):
                if reader is None or c != conv:
                    if reader:
                        rows.append(reader.row(conv))
                    conv, reader = c, Reader(template)
                reader.take(piece, loss)
                if part == 2:
                    reader.end_turn()
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), READ.types, strict=True)], schema=READ)
        if reader:
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(reader.row(conv), READ.types, strict=True)], schema=READ)

    written = spark.read.schema(SEGMENTS_DDL).parquet(folder).select("conv_id", "turn_no", "part", "segment", "loss")
    return written.repartition("conv_id").sortWithinPartitions("conv_id", "turn_no", "part").mapInArrow(parse, READ_DDL)


def op3_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    own = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return read_formatted(spark, write_formatted(turns.unionByName(own), scratch_dir(spark, "chat")))

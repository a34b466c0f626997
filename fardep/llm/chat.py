"""Chat formatting of typed content parts.

A turn holds text, image, audio and document parts. A visitor flattens them in order: text is escaped, an attachment
becomes a numbered placeholder, and its reference, kind, place and expanded token count are recorded. The template marks
turns with control strings that all begin with "<|"; "&" and "<" inside roles and texts become "&amp;" and "&lt;", so no
text can forge a control string and reading back is exact. The loss mask covers the texts of assistant turns.

A conversation is streamed turn by turn from sorted rows: neither it nor its output is ever held whole, so a conversation
with a third of all rows costs one task time and no memory. Rows are formatted before the shuffle, all tasks alike.

Order in a conversation: turn (null first), then role, then text, so repeated rows have a fixed place and count each. Nulls:
a null text is empty, a null role is an empty role, a null conversation is a conversation of its own, null parts and null
lists of parts are nothing; a part whose kind is null or unknown counts as its text. Empty tables give no rows; other
columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean

TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>"
SLOT = re.compile(r"<\|(image|audio|document):(\d+)\|>")
PARTS = "array<struct<kind:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>>"


def escape(text: str) -> str:
    return text.replace("&", "&amp;").replace("<", "&lt;")


def unescape(text: str) -> str:
    return text.replace("&lt;", "<").replace("&amp;", "&")


@dataclass
class Attachment:
    slot: int
    kind: str
    ref: str | None
    part: int
    tokens: int


@dataclass
class Flattener:
    """Visits the parts of one turn in order; slots are numbered on from `slot`."""

    patch: int = 14
    audio_rate: float = 25.0
    page_tokens: int = 256
    slot: int = 0
    attachments: list[Attachment] = field(default_factory=list)

    def visit(self, parts: list[dict] | None) -> str:
        return "".join(getattr(self, f"visit_{p.get('kind')}", self.visit_text)(i, p) for i, p in enumerate(parts or []) if p is not None)

    def visit_text(self, i: int, part: dict) -> str:
        return escape(part.get("text") or "")

    def visit_image(self, i: int, part: dict) -> str:
        rows, cols = (math.ceil((part.get(side) or 0) / self.patch) for side in ("height", "width"))
        return self.placed(i, part, max(1, rows * cols))

    def visit_audio(self, i: int, part: dict) -> str:
        return self.placed(i, part, max(1, math.ceil((part.get("seconds") or 0) * self.audio_rate)))

    def visit_document(self, i: int, part: dict) -> str:
        return self.placed(i, part, max(1, (part.get("pages") or 1) * self.page_tokens))

    def placed(self, i: int, part: dict, tokens: int) -> str:
        self.attachments.append(Attachment(self.slot, part["kind"], part.get("ref"), i, tokens))
        self.slot += 1
        return f"<|{part['kind']}:{self.slot - 1}|>"


def turn(role: str, body: str) -> str:
    return f"{TURN}{escape(role)}{TEXT}{body}{END}"


def read(formatted: str) -> Iterator[tuple[str, str]]:
    """(role, text) of each turn of a formatted conversation; placeholders stay as they are."""
    for piece in formatted.split(TURN)[1:]:
        role, _, body = piece.partition(TEXT)
        yield unescape(role), unescape(body.removesuffix(END))


def loss_spans(formatted: str, roles: tuple[str, ...] = ("assistant",)) -> list[tuple[int, int]]:
    """Where the texts that are learned from lie in a formatted conversation."""
    out, at = [], 0
    while (at := formatted.find(TURN, at)) >= 0:
        text = formatted.index(TEXT, at)
        end = formatted.index(END, text)
        if unescape(formatted[at + len(TURN) : text]) in roles:
            out.append((text + len(TEXT), end))
        at = end
    return out


def formatted_turns(rows: DataFrame, key: str = "conv_id", order: str = "turn", role: str = "role", parts: str = "parts") -> DataFrame:
    """(conv_id, turn, role, formatted, attachments): each row of typed parts as one formatted turn. Slots count within
    the turn; numbered() lets them count on through the conversation. A map."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            text, found = [], []
            for r, p in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                visitor = Flattener()
                text.append(turn(r, visitor.visit(p)))
                found.append([vars(a) for a in visitor.attachments])
            kind = pa.list_(pa.struct([("slot", pa.int32()), ("kind", pa.string()), ("ref", pa.string()), ("part", pa.int32()), ("tokens", pa.int64())]))
            yield pa.record_batch([*b.columns[:3], pa.array(text, pa.string()), pa.array(found, kind)], names=["conv_id", "turn", "role", "formatted", "attachments"])

    picked = lean(rows).select(rows[key].cast("long").alias("conv_id"), rows[order].cast("long").alias("turn"), F.coalesce(rows[role].cast("string"), F.lit("")).alias("role"), rows[parts].cast(PARTS).alias("parts"))
    return picked.mapInArrow(run, "conv_id long, turn long, role string, formatted string, attachments array<struct<slot:int,kind:string,ref:string,part:int,tokens:long>>")


def numbered(turns: DataFrame) -> DataFrame:
    """formatted_turns() with slots that count on through each conversation, in its order, so that a placeholder names one
    attachment of it. Streams: a conversation is never held."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, before, any_yet = None, 0, False
        for b in batches:
            text, found = [], []
            for conv, line, mine in zip(b.column(0).to_pylist(), b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True):
                if not any_yet or conv != now:
                    now, before, any_yet = conv, 0, True
                text.append(SLOT.sub(lambda m: f"<|{m[1]}:{int(m[2]) + before}|>", line) if mine else line)  # noqa: B023
                found.append([a | {"slot": a["slot"] + before} for a in mine or []])
                before += len(mine or [])
            yield pa.record_batch([*b.columns[:3], pa.array(text, pa.string()), pa.array(found, b.column(4).type)], names=b.schema.names)

    rows = turns.select("conv_id", "turn", "role", "formatted", "attachments")
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "formatted").mapInArrow(run, rows.schema)


def text_parts(text) -> F.Column:
    """A column of parts that holds one text part."""
    empty = {"ref": "string", "width": "int", "height": "int", "seconds": "double", "pages": "int"}
    return F.array(F.struct(F.lit("text").alias("kind"), F.coalesce(text.cast("string"), F.lit("")).alias("text"), *(F.lit(None).cast(t).alias(n) for n, t in empty.items())))


def digests(turns: DataFrame) -> DataFrame:
    """formatted_turns() -> a row a conversation, all of it read back from the formatted turns: n_turns, turns_sha256 (role,
    line feed, text, line feed for each turn), loss_chars, loss_sha256 (what lies under the loss mask), formatted_chars."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
        done: list[tuple] = []
        now, any_yet = None, False
        n = loss = chars = 0
        whole = learned = None

        def close():
            done.append((now, n, whole.hexdigest(), loss, learned.hexdigest(), chars))

        def flush():
            got = pa.record_batch([pa.array(c, k) for c, k in zip(zip(*done, strict=True), kinds, strict=True)], names=names)
            done.clear()
            return got

        for b in batches:
            for conv, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if not any_yet or conv != now:
                    if any_yet:
                        close()
                    now, any_yet, n, loss, chars, whole, learned = conv, True, 0, 0, 0, hashlib.sha256(), hashlib.sha256()
                for role, body in read(text):
                    n += 1
                    whole.update(f"{role}\n{body}\n".encode())
                for a, z in loss_spans(text):
                    body = unescape(text[a:z])
                    loss += len(body)
                    learned.update(body.encode())
                chars += len(text)
            if len(done) >= 1000:
                yield flush()
        if any_yet:
            close()
        if done:
            yield flush()

    rows = turns.select("conv_id", "turn", "role", "formatted").repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "formatted")
    return rows.select("conv_id", "formatted").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")

"""Chat formatting with typed content parts and a visitor.

A message's content is an ordered list of parts (text, image, audio, document). The visitor walks the parts once, writes a
placeholder for each attachment, records its reference and the number of tokens it expands to, and escapes the control
strings of the template inside texts. ``parse`` reads the output back; ``parse(format(x)) == x`` for any roles and texts.

Template of a turn: ``<|turn|>`` role ``<|says|>`` text ``<|end|>``. Inside roles and texts a ``<``, any number of
backslashes and ``|`` get one more backslash, so no text can hold a control string and every text comes back.

Rows are formatted as they stream by, sorted by conversation and turn: no conversation is ever gathered in memory, so one
that holds a third of all rows costs no more than others. A null text or role counts as empty; repeated turns are kept, in
order of (turn, role, text); a null conversation id is a conversation of its own; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketflow.llm.common import bounded_batches

TURN, SAYS, END = "<|turn|>", "<|says|>", "<|end|>"
_PLAIN, _ESCAPED = re.compile(r"<(\\*)\|"), re.compile(r"<\\(\\*)\|")
_OPEN, _MIDDLE, _CLOSE = re.escape(TURN), re.escape(SAYS), re.escape(END)
_READ = re.compile(f"{_OPEN}(.*?){_MIDDLE}(.*?){_CLOSE}", re.S)
#: Tokens that an attachment expands to where its part doesn't say.
EXPANSION = {"image": 256, "audio": 128, "document": 512}
ROLE_UNDER_LOSS = "assistant"


def escape(text: str) -> str:
    return _PLAIN.sub(r"<\1\\|", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"<\1|", text)


@dataclass
class Flattened:
    """What the visitor makes of one message."""

    chunks: list[str] = field(default_factory=list)
    attachments: list[dict] = field(default_factory=list)
    expanded_tokens: int = 0

    @property
    def text(self) -> str:
        return "".join(self.chunks)


class PartVisitor:
    """Visits parts in order; ``number`` counts attachments through a conversation."""

    def __init__(self, number: int = 0):
        self.number, self.out = number, Flattened()

    def visit(self, part: dict) -> None:
        getattr(self, f"visit_{part['type']}", self.visit_unknown)(part)

    def visit_text(self, part: dict) -> None:
        self.out.chunks.append(escape(part.get("text") or ""))

    def _attach(self, part: dict) -> None:
        kind, tokens = part["type"], part.get("tokens")
        tokens = EXPANSION[kind] if tokens is None else tokens
        self.out.chunks.append(f"<|{kind}:{self.number}|>")
        self.out.attachments.append({"number": self.number, "type": kind, "ref": part.get("ref"), "tokens": tokens})
        self.out.expanded_tokens += tokens
        self.number += 1

    visit_image = visit_audio = visit_document = _attach

    def visit_unknown(self, part: dict) -> None:
        raise ValueError(f"no such part: {part['type']!r}")


def format_turn(role: str | None, parts: list[dict], number: int = 0) -> tuple[str, tuple[int, int], Flattened]:
    """(the formatted turn, the span of its content in it, what the visitor recorded)."""
    visitor = PartVisitor(number)
    for part in parts:
        visitor.visit(part)
    head = f"{TURN}{escape(role or '')}{SAYS}"
    return f"{head}{visitor.out.text}{END}", (len(head), len(head) + len(visitor.out.text)), visitor.out


def parse(formatted: str) -> list[tuple[str, str]]:
    """(role, content) of each turn; attachments stay as their placeholders."""
    return [(unescape(m[1]), unescape(m[2])) for m in _READ.finditer(formatted)]


PART_TYPE = "array<struct<type:string,text:string,ref:string,tokens:long>>"
FORMATTED = "conv_id long, turn long, formatted string, loss_start long, loss_end long, expanded_tokens long, attachments array<struct<number:long,type:string,ref:string,tokens:long>>"


def format_conversations(rows: DataFrame) -> DataFrame:
    """One row per turn, in order inside each partition: its formatted text, loss span, attachments, expanded tokens.

    ``rows``: conv_id, turn, role and either ``parts`` (an array of typed parts) or ``text``. Spans are code points from the
    start of the turn's ``formatted``; -1, -1 where the turn isn't under the loss. The formatted conversation is the turns'
    texts one after another. All rows of a conversation are in one partition, streamed.
    """
    parts = F.col("parts") if "parts" in rows.columns else F.array(F.struct(F.lit("text").alias("type"), F.coalesce(F.col("text"), F.lit("")).alias("text"), F.lit(None).cast("string").alias("ref"), F.lit(None).cast("long").alias("tokens")))
    typed = rows.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role"), F.lit("")).alias("role"), parts.cast(PART_TYPE).alias("parts"))
    dealt = typed.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", F.to_json("parts"))

    def run(batches):
        last, number = object(), 0
        for b in batches:
            out = []
            for row in b.to_pylist():
                if row["conv_id"] != last:
                    last, number = row["conv_id"], 0
                text, span, seen = format_turn(row["role"], row["parts"] or [], number)
                number += len(seen.attachments)
                if row["role"] != ROLE_UNDER_LOSS:
                    span = (-1, -1)
                out.append({"conv_id": row["conv_id"], "turn": row["turn"], "formatted": text, "loss_start": span[0], "loss_end": span[1], "expanded_tokens": seen.expanded_tokens, "attachments": seen.attachments})
            yield pa.RecordBatch.from_pylist(out, schema=_SCHEMA)

    return bounded_batches(dealt).mapInArrow(run, FORMATTED)


_SCHEMA = pa.schema([("conv_id", pa.int64()), ("turn", pa.int64()), ("formatted", pa.string()), ("loss_start", pa.int64()), ("loss_end", pa.int64()), ("expanded_tokens", pa.int64()), ("attachments", pa.list_(pa.struct([("number", pa.int64()), ("type", pa.string()), ("ref", pa.string()), ("tokens", pa.int64())])))])
DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def digest(formatted: DataFrame) -> DataFrame:
    """Read formatted conversations back: one row per conversation with digests of its turns and of what is under the loss.

    ``formatted`` must come straight from ``format_conversations``: its rows still lie in order in their partitions.
    """

    def run(batches):
        open_, last = None, None

        def close():
            return {"conv_id": last, "n_turns": open_[0], "turns_sha256": open_[1].hexdigest(), "loss_chars": open_[2], "loss_sha256": open_[3].hexdigest(), "formatted_chars": open_[4]}

        for b in batches:
            done = []
            for conv, text, a, z in zip(*(b.column(c).to_pylist() for c in ("conv_id", "formatted", "loss_start", "loss_end")), strict=True):
                if open_ is None or conv != last:
                    if open_ is not None:
                        done.append(close())
                    open_, last = [0, hashlib.sha256(), 0, hashlib.sha256(), 0], conv
                for role, content in parse(text):
                    open_[0] += 1
                    open_[1].update(f"{role}\n{content}\n".encode())
                if a >= 0:
                    under = unescape(text[a:z])
                    open_[2] += len(under)
                    open_[3].update(under.encode())
                open_[4] += len(text)
            yield pa.RecordBatch.from_pylist(done, schema=_DIGEST)
        if open_ is not None:
            yield pa.RecordBatch.from_pylist([close()], schema=_DIGEST)

    return formatted.mapInArrow(run, DIGEST)


_DIGEST = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())])

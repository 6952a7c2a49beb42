"""Chat formatting by a finite-state machine over roles and a declarative template.

The template gives each role the text before and after a turn and whether the turn is trained on.
The machine reads a conversation's turns in order: from each state it allows certain roles; a role
out of turn is flagged, not dropped. Segments come out as (turn, part, text, loss) where part is
head, body or tail. Control strings inside bodies are escaped reversibly: an escape mark is put after the
first character of each one, and existing marks in the same place are made one longer. In a role, line ends
are written as the mark and n, and marks are doubled.

`digests` knows nothing of the turns: it reads the formatted text and the stretches under the loss mask, finds
turns by the control strings, and undoes the escapes.

Null text counts as empty, null role as the empty role (always out of turn), null turn sorts first;
rows of equal turn are ordered by role, then text. Extra columns are ignored.
"""

from __future__ import annotations

import dataclasses
import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


@dataclasses.dataclass(frozen=True)
class Template:
    """heads and tails take {role}; trained: roles under the loss mask; moves: state -> roles allowed next."""

    head: str = "<|im_start|>{role}\n"
    tail: str = "<|im_end|>\n"
    controls: tuple[str, ...] = ("<|im_start|>", "<|im_end|>")
    escape: str = "\u2060"
    trained: tuple[str, ...] = ("assistant",)
    moves: tuple[tuple[str, tuple[str, ...]], ...] = (
        ("start", ("system", "user")), ("system", ("user",)), ("user", ("assistant",)), ("assistant", ("user",)),
    )

    def matcher(self) -> re.Pattern:
        """A control string with any number of escape marks after its first character."""
        kinds = "|".join(f"{re.escape(c[0])}{re.escape(self.escape)}*{re.escape(c[1:])}" for c in self.controls)
        return re.compile(kinds)

    def protect(self, text: str) -> str:
        return self.matcher().sub(lambda m: m[0][0] + self.escape + m[0][1:], text)

    def restore(self, text: str) -> str:
        return self.matcher().sub(lambda m: m[0][0] + m[0][1:].removeprefix(self.escape), text)

    def write_role(self, role: str) -> str:
        return self.protect(role.replace(self.escape, self.escape * 2).replace("\n", self.escape + "n"))

    def read_role(self, text: str) -> str:
        mark = re.escape(self.escape)
        return re.sub(f"{mark}(n|{mark})", lambda m: "\n" if m[1] == "n" else self.escape, self.restore(text))

    def next_state(self, state: str, role: str) -> tuple[str, bool]:
        """The state after the role, and whether the role was allowed."""
        allowed = role in dict(self.moves).get(state, ())
        return (role if role in dict(self.moves) else state), allowed

    def segments(self, role: str, text: str) -> list[tuple[str, str, bool]]:
        return [
            ("head", self.head.format(role=self.write_role(role)), False),
            ("body", self.protect(text), role in self.trained),
            ("tail", self.tail, False),
        ]


DEFAULT = Template()


def ordered(conversations: DataFrame) -> DataFrame:
    """Turns of each conversation together and in order; sorting spills, so long ones need no memory."""
    rows = conversations.select(
        F.col("conv_id").cast("bigint").alias("conv_id"), F.col("turn").cast("bigint").alias("turn"),
        F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"),
    )
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")


def segments(conversations: DataFrame, template: Template = DEFAULT) -> DataFrame:
    """conv_id, position (turn from 0), part, text, loss, in_order of every segment."""
    schema = common.arrow_schema("conv_id bigint, position bigint, part string, text string, loss boolean, in_order boolean")

    def run(batches):
        conv, state, position = object(), "start", 0
        for b in batches:
            out = {f.name: [] for f in schema}
            for c, role, text in zip(*(b.column(n).to_pylist() for n in ("conv_id", "role", "text")), strict=True):
                if c != conv:
                    conv, state, position = c, "start", 0
                state, fine = template.next_state(state, role)
                for part, piece, loss in template.segments(role, text):
                    for name, value in zip(out, (c, position, part, piece, loss, fine), strict=True):
                        out[name].append(value)
                position += 1
            yield common.as_batch(out, schema)

    return ordered(conversations).mapInArrow(run, "conv_id bigint, position bigint, part string, text string, loss boolean, in_order boolean")


class Digest:
    """Reads one conversation's formatted text as it comes, piece by piece; holds one turn at most."""

    def __init__(self, conv, template: Template):
        self.conv, self.template = conv, template
        self.turns, self.loss = hashlib.sha256(), hashlib.sha256()
        self.n_turns = self.loss_chars = self.chars = self.searched = 0
        self.valid, self.state, self.held, self.masked = True, "start", "", []
        before, after = template.head.split("{role}")
        self.head = re.compile(f"{re.escape(before)}([^\n]*?){re.escape(after)}", re.S)

    def add(self, text: str, loss: bool) -> None:
        """The next piece of the formatted text, wholly under the loss mask or wholly not."""
        self.chars += len(text)
        if loss and text:
            begin = self.masked.pop()[0] if self.masked and self.masked[-1][1] == len(self.held) else len(self.held)
            self.masked.append((begin, len(self.held) + len(text)))
        self.held += text
        tail = self.template.tail
        while (end := self.held.find(tail, max(0, self.searched - len(tail)))) >= 0:
            self._turn(self.held[:end])
            size = end + len(tail)
            self.held, self.searched = self.held[size:], 0
            self.masked = [(max(0, a - size), b - size) for a, b in self.masked if b > size]
        self.searched = len(self.held)

    def _turn(self, text: str) -> None:
        self.n_turns += 1
        for a, b in self.masked:
            if a < len(text):
                plain = self.template.restore(text[a : min(b, len(text))])
                self.loss_chars += len(plain)
                self.loss.update(plain.encode())
        m = self.head.match(text)
        role, body = (self.template.read_role(m[1]), text[m.end() :]) if m else ("", text)
        self.state, fine = self.template.next_state(self.state, role)
        self.valid &= fine and m is not None
        self.turns.update(f"{role}\n{self.template.restore(body)}\n".encode())

    def row(self) -> tuple:
        """What was read; text behind the last turn's end, which no formatted conversation has, makes it invalid."""
        return self.conv, self.n_turns, self.turns.hexdigest(), self.loss_chars, self.loss.hexdigest(), self.chars, self.valid and not self.held


def digests(conversations: DataFrame, template: Template = DEFAULT) -> DataFrame:
    """One row a conversation, read back from the formatted segments as they stream by in order."""
    ddl = "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint, valid boolean"
    schema = common.arrow_schema(ddl)

    def run(batches):
        own = None
        for b in batches:
            done = []
            for c, text, loss in zip(*(b.column(n).to_pylist() for n in ("conv_id", "text", "loss")), strict=True):
                if own is None or c != own.conv:
                    if own is not None:
                        done.append(own.row())
                    own = Digest(c, template)
                own.add(text, loss)
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in done], f.type) for j, f in enumerate(schema)], schema=schema)
        if own is not None:
            yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip(own.row(), schema, strict=True)], schema=schema)

    return segments(conversations, template).select("conv_id", "text", "loss").mapInArrow(run, ddl)

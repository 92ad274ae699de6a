"""Chat formatting by a finite-state machine over roles.

A declarative template says which strings mark a turn and which roles are learned from. Turns are sorted by conversation
and streamed: the machine holds one state and emits each turn as text segments with a loss flag, so a conversation of any
length needs constant memory. Control strings inside texts are escaped reversibly; `read_back` parses the segments again.

Skew: turns are dealt out by conversation and sorted on disk if need be; a huge conversation is streamed, never gathered.
Edge cases: null text is empty; a null role is the empty role; turns that tie are ordered by role and text; repeated rows
are turns of their own; roles out of order are formatted all the same and flagged.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Template:
    """A turn is `begin` role `cut` text `end`; `after` lists the roles that may follow each state ('' at the start)."""

    begin: str = "<|im_start|>"
    cut: str = "\n"
    end: str = "<|im_end|>\n"
    learned: tuple[str, ...] = ("assistant",)
    after: dict[str, tuple[str, ...]] = field(default_factory=lambda: {"": ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user", "tool"), "tool": ("assistant", "tool")})


def escape(text: str) -> str:
    r"""No '<|' is left: '<|' becomes '<\|', '<\|' becomes '<\\|', and so on."""
    return re.sub(r"<(\\*)\|", r"<\\\1|", text)


def unescape(text: str) -> str:
    return re.sub(r"<\\(\\*)\|", r"<\1|", text)


def escape_role(role: str) -> str:
    """On one line, with no control string."""
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def unescape_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role))


def segments(turns: DataFrame, template: Template | None = None) -> DataFrame:
    """(conv_id, turn_no, text, loss, in_order): the formatted conversation is its segments' texts in order of rows.

    `in_order` is false from the first role on that the machine does not allow. Rows stay in order within a partition.
    """
    t = template or Template()
    kind = turns.schema["conv_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        none = object()
        conv, state, number, fine = none, "", 0, True
        for batch in batches:
            out: list[tuple] = []
            for c, role, text in zip(*(batch.column(k).to_pylist() for k in ("conv_id", "role", "text")), strict=True):
                if conv is none or c != conv:
                    conv, state, number, fine = c, "", 0, True
                fine, state = fine and role in t.after.get(state, ()), role
                for part, loss in ((t.begin + escape_role(role) + t.cut, False), (escape(text), role in t.learned), (t.end, False)):
                    out.append((c, number, part, loss, fine))
                number += 1
            cols = zip(*out, strict=True) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(x, y) for x, y in zip(cols, [batch.schema.field("conv_id").type, pa.int64(), pa.string(), pa.bool_(), pa.bool_()], strict=True)], names=["conv_id", "turn_no", "text", "loss", "in_order"])

    rows = turns.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return rows.mapInArrow(run, f"conv_id {kind}, turn_no long, text string, loss boolean, in_order boolean")


def read_back(formatted: DataFrame, template: Template | None = None) -> DataFrame:
    """One row per conversation, parsed from `segments`: turns, their digest, the text under the loss mask, and sizes."""
    t = template or Template()
    kind = formatted.schema["conv_id"].dataType.simpleString()
    turn = re.compile(re.escape(t.begin) + "(.*?)" + re.escape(t.cut) + "(.*?)" + re.escape(t.end), re.S)
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "in_order"]
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.bool_()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        conv, sums, of = None, None, None

        def row() -> tuple:
            if sums["rest"]:
                raise ValueError(f"conversation {conv}: text that is no turn")
            return (conv, sums["n"], sums["turns"].hexdigest(), sums["loss_chars"], sums["loss"].hexdigest(), sums["chars"], sums["fine"])

        for batch in batches:
            of, out = batch.schema.field("conv_id").type, []
            for c, text, loss, fine in zip(*(batch.column(k).to_pylist() for k in ("conv_id", "text", "loss", "in_order")), strict=True):
                if sums is None or c != conv:
                    out += [row()] if sums else []
                    conv, sums = c, {"n": 0, "turns": hashlib.sha256(), "loss": hashlib.sha256(), "loss_chars": 0, "chars": 0, "rest": "", "fine": True}
                sums["chars"] += len(text)
                sums["fine"] = fine
                if loss:
                    said = unescape(text)
                    sums["loss"].update(said.encode())
                    sums["loss_chars"] += len(said)
                sums["rest"] += text
                if m := turn.fullmatch(sums["rest"]):
                    sums["turns"].update(f"{unescape_role(m[1])}\n{unescape(m[2])}\n".encode())
                    sums["n"] += 1
                    sums["rest"] = ""
            yield table(out, of)
        if sums:
            yield table([row()], of)

    def table(rows: list[tuple], of: pa.DataType) -> pa.RecordBatch:
        cols = zip(*rows, strict=True) if rows else [[]] * len(names)
        return pa.RecordBatch.from_arrays([pa.array(x, y) for x, y in zip(cols, [of, *kinds], strict=True)], names=names)

    return formatted.mapInArrow(run, f"conv_id {kind}, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, in_order boolean")

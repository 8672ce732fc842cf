"""Chat formatting by a finite-state machine over roles and a declarative template.

Turns of a conversation arrive in order of `turn` (ties: by role, then text; a null turn first; null
role and text count as empty). The machine checks each role against the roles allowed after the one
before; a turn that breaks the order is formatted like any other and counted as a violation. Output
are segments: a marker before the text, the text with control strings escaped, a marker after it; only
the texts of the template's loss roles carry the loss flag.

Escaping is reversible: the escape character is doubled, and one is put inside each control string's
opening, so that no control string can come from a text.

Rows are dealt by conversation and stream through a task in order, so that the memory needed is that
of one turn, however long a conversation is. An empty table gives an empty one; repeated rows are
turns of their own; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.llm.common import ship


@dataclass(frozen=True)
class Template:
    """What surrounds a turn, which roles are learnt, and which role may follow which ("" is the start)."""

    opening: str = "<|im_start|>"
    after_role: str = "\n"
    closing: str = "<|im_end|>"
    between: str = "\n"
    control: str = "<|"  #: every marker in `opening` and `closing` begins so
    escape: str = "\\"
    loss_roles: frozenset[str] = frozenset({"assistant"})
    follows: dict[str, frozenset[str]] = field(
        default_factory=lambda: {
            "": frozenset({"system", "user"}),
            "system": frozenset({"user"}),
            "user": frozenset({"assistant"}),
            "assistant": frozenset({"user"}),
        }
    )

    def quote(self, text: str) -> str:
        return text.replace(self.escape, self.escape * 2).replace(self.control, self.control[0] + self.escape + self.control[1:])

    def unquote(self, text: str) -> str:
        if self.escape not in text:
            return text
        return re.sub(re.escape(self.escape) + "(.)", r"\1", text, flags=re.S)

    def quote_role(self, role: str) -> str:
        return self.quote(role).replace("\n", self.escape + "\n")


SEGMENTS = "conv_id long, seq long, kind string, segment string, loss boolean, valid boolean"


def format_chats(df: DataFrame, template: Template = Template()) -> DataFrame:
    """Segments in order: kind is open, text or close; valid is false on all segments of a turn out of order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        conv, state, seq, begun = None, "", 0, False
        for batch in batches:
            rows = []
            for c, role, text in zip(*(batch.column(n).to_pylist() for n in ("conv_id", "role", "text")), strict=True):
                if c != conv or not begun:
                    conv, state, seq, begun = c, "", 0, True
                ok = role in template.follows.get(state, ())
                rows.append((c, seq, "open", template.opening + template.quote_role(role) + template.after_role, False, ok))
                rows.append((c, seq + 1, "text", template.quote(text), role in template.loss_roles, ok))
                rows.append((c, seq + 2, "close", template.closing + template.between, False, ok))
                state, seq = role, seq + 3
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.bool_(), pa.bool_())
            if rows:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["conv_id", "seq", "kind", "segment", "loss", "valid"]
                )

    ship(df.sparkSession)
    turns = df.select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"),
        *(F.coalesce(F.col(c).cast("string"), F.lit("")).alias(c) for c in ("role", "text")),
    )
    dealt = turns.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return dealt.mapInArrow(run, SEGMENTS)


class _Reader:
    """Reads turns back from the formatted stream of one conversation."""

    def __init__(self, template: Template):
        self.t, self.rest = template, ""
        self.turns, self.chars, self.loss_chars, self.bad = 0, 0, 0, 0
        self.all, self.loss = hashlib.sha256(), hashlib.sha256()

    def take(self, segment: str, loss: bool) -> None:
        self.chars += len(segment)
        if loss:
            plain = self.t.unquote(segment)
            self.loss_chars += len(plain)
            self.loss.update(plain.encode())
        self.rest += segment
        end = self.t.closing + self.t.between
        if self.rest.endswith(end) and self.rest.startswith(self.t.opening):
            body = self.rest[len(self.t.opening) : -len(end)]
            at = re.search(r"(?:[^\\\n]|\\.)*", body, flags=re.S).end()
            role, text = self.t.unquote(body[:at]), self.t.unquote(body[at + len(self.t.after_role) :])
            self.all.update(f"{role}\n{text}\n".encode())
            self.turns += 1
            self.rest = ""


DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, violations long"


def digest_chats(segments: DataFrame, template: Template = Template()) -> DataFrame:
    """What the formatted output says, read back from the segments of `format_chats` as they stream."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        conv, reader = None, None

        def row() -> tuple:
            return conv, reader.turns, reader.all.hexdigest(), reader.loss_chars, reader.loss.hexdigest(), reader.chars, reader.bad

        kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64())
        for batch in batches:
            done = []
            for c, kind, segment, loss, ok in zip(*(batch.column(n).to_pylist() for n in ("conv_id", "kind", "segment", "loss", "valid")), strict=True):
                if reader is None or c != conv:
                    if reader is not None:
                        done.append(row())
                    conv, reader = c, _Reader(template)
                reader.take(segment, loss)
                reader.bad += kind == "open" and not ok
            if done:
                yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*done, strict=True), kinds, strict=True)], names=[c.split()[0] for c in DIGEST.split(", ")])
        if reader is not None:
            yield pa.RecordBatch.from_arrays([pa.array([x], k) for x, k in zip(row(), kinds, strict=True)], names=[c.split()[0] for c in DIGEST.split(", ")])

    return segments.mapInArrow(run, DIGEST)

"""Chat formatting by a finite-state machine over roles and a declarative template.

A template says what stands before and after a turn of each role, whether its text is learnt (loss), and which roles may
follow which. The machine's state is the role last read; a turn that may not follow is formatted all the same and
marked. Control strings inside texts are broken by a backslash after their first character and backslashes are doubled,
so that no text can pass for a marker and every text can be read back.

The output is a stream of segments in order: one for each marker and each text, with its loss flag. Each conversation is
read in turn order from a sorted partition and never held whole, so memory does not grow with its length.

Null texts are empty, null roles are the empty role, turns with equal numbers go by role and text, null turns come first,
repeated rows are turns of their own, a null conv_id is one conversation, an empty table gives no segment, and other columns
are ignored."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Turn:
    before: str
    after: str
    loss: bool = False


@dataclass(frozen=True)
class Template:
    """``other``: the turn of roles not named; its ``before`` has the escaped role at %s."""

    turns: dict[str, Turn]
    follows: dict[str, frozenset[str]]
    other: Turn = Turn("[TURN] %s [AS] ", " [/TURN]")
    controls: tuple[str, ...] = field(default=())

    def control(self) -> re.Pattern:
        marks = {m.strip() for t in self.turns.values() for m in (t.before, t.after) if m.strip()} | {*self.controls, "[TURN]", "[AS]", "[/TURN]"}
        return re.compile("|".join([r"\\", *map(re.escape, sorted(marks, key=lambda m: (-len(m), m)))]))


INSTRUCT = Template(
    {"system": Turn("<<SYS>> ", " <</SYS>>"), "user": Turn("[INST] ", " [/INST]"), "assistant": Turn("[REPLY] ", " </s>", True)},
    {"": frozenset({"system", "user"}), "system": frozenset({"user"}), "user": frozenset({"assistant"}), "assistant": frozenset({"user"})},
    controls=("<s>", "</s>", "[INST]", "[/INST]", "[REPLY]", "<<SYS>>", "<</SYS>>"),
)

SEGMENTS = "conv_id long, turn long, role string, kind string, text string, loss boolean, valid boolean"
TYPES = [("conv_id", pa.int64()), ("turn", pa.int64()), ("role", pa.string()), ("kind", pa.string()), ("text", pa.string()), ("loss", pa.bool_()), ("valid", pa.bool_())]


def escape(text: str, control: re.Pattern) -> str:
    """Again and again, as breaking one control string may leave another that overlapped it."""
    marks = control.pattern.removeprefix(r"\\|")
    out = text.replace("\\", "\\\\")
    return re.sub(f"(?=({marks})).", lambda m: m[0] + "\\", out, flags=re.S) if marks else out


def unescape(text: str) -> str:
    return re.sub(r"\\(\\?)", lambda m: m[1], text)


def segments(rows: DataFrame, template: Template = INSTRUCT) -> DataFrame:
    """Columns of :data:`SEGMENTS`, conversation by conversation in order within each partition."""
    control = template.control()
    opens = "Opening"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, state = opens, ""
        for b in batches:
            out = []
            for conv, turn, role, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if conv != last:
                    last, state = conv, ""
                role = role or ""
                valid = role in template.follows.get(state, ())
                shape = template.turns.get(role)
                before = shape.before if shape else template.other.before % escape(role, control)
                shape = shape or template.other
                out += [(conv, turn, role, "open", before, False, valid), (conv, turn, role, "text", escape(text or "", control), shape.loss, valid), (conv, turn, role, "close", shape.after, False, valid)]
                state = role
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*out, strict=True) if out else [()] * 7, TYPES, strict=True)], names=[n for n, _ in TYPES])

    ordered = rows.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.col("role").cast("string"), F.col("text").cast("string"))
    return ordered.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").mapInArrow(run, SEGMENTS)


class Reader:
    """Reads turns back from formatted text, which it is fed in any pieces: roles from markers, texts unescaped. It holds what
    has come of the turn that is open."""

    def __init__(self, template: Template):
        self.opening = {t.before: (r, t) for r, t in template.turns.items()}
        self.other = template.other
        self.held, self.open = "", None  # the text not read yet; role, shape and pieces of the open turn

    def feed(self, piece: str) -> Iterator[tuple[str, str]]:
        """(role, text) of the turns that end in the piece."""
        self.held += piece
        while self.held:
            if self.open is None:
                found = self.opened()
                if found is None:
                    return
                self.open = found
            role, shape = self.open
            end = self.held.find(shape.after)
            if end < 0:
                return
            text, self.held, self.open = self.held[:end], self.held[end + len(shape.after) :], None
            yield role, unescape(text)

    def opened(self) -> tuple[str, Turn] | None:
        """The turn that the text opens with, whose marker goes; None if more has to come."""
        for before, found in self.opening.items():
            if self.held.startswith(before):
                self.held = self.held[len(before) :]
                return found
        head, tail = self.other.before.split("%s")
        if self.held.startswith(head) and (end := self.held.find(tail, len(head))) >= 0:
            role, self.held = unescape(self.held[len(head) : end]), self.held[end + len(tail) :]
            return role, self.other
        if not any(x.startswith(self.held) for x in self.opening) and not self.held.startswith(head) and not head.startswith(self.held):
            raise ValueError(f"no turn opens with {self.held[:40]!r}")
        return None

    def close(self) -> None:
        if self.held or self.open:
            raise ValueError("the text ends within a turn")


DIGESTS = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_invalid long"


def digests(formatted: DataFrame, template: Template = INSTRUCT) -> DataFrame:
    """A row per conversation from :func:`segments`' output in its order: turns read back from the running text alone, whatever its
    segments; what is learnt from the segments under the loss mask; and how many turns did not follow the template's order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [c.split()[0] for c in DIGESTS.split(", ")]
        conv, reader, n, turns, learnt, said, chars, wrong = None, None, 0, None, 0, None, 0, 0

        def row() -> dict:
            reader.close()
            return dict(zip(names, (conv, n, turns.hexdigest(), learnt, said.hexdigest(), chars, wrong), strict=True))

        for b in batches:
            out = []
            for c, kind, text, loss, valid in zip(*(b.column(k).to_pylist() for k in (0, 3, 4, 5, 6)), strict=True):
                if reader is None or c != conv:
                    if reader is not None:
                        out.append(row())
                    conv, reader, n, turns, learnt, said, chars, wrong = c, Reader(template), 0, hashlib.sha256(), 0, hashlib.sha256(), 0, 0
                chars += len(text)
                wrong += kind == "open" and not valid
                for role, back in reader.feed(text):
                    n += 1
                    turns.update(f"{role}\n{back}\n".encode("utf-8", "surrogatepass"))
                if loss:
                    plain = unescape(text)
                    learnt += len(plain)
                    said.update(plain.encode("utf-8", "surrogatepass"))
            if out:
                yield pa.RecordBatch.from_pylist(out)
        if reader is not None:
            yield pa.RecordBatch.from_pylist([row()])

    return formatted.mapInArrow(run, DIGESTS)

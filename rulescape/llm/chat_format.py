"""Chat formatting that survives its own parser.

A conversation is rendered with control strings around its turns.  Text that holds a control string, or something that
looks like an escape, is escaped; the rendered text is then parsed again by a deterministic parser, compared turn by
turn with the source, and escaped further until it comes back identical.  The loss mask covers the text of the
assistant's turns and nothing else.

Defined results: a null text is empty, a null role is an empty role; turns go by number, null numbers first, repeated
numbers by role and text; rows with a null conversation id take no part.  A conversation that a template of one's own
cannot carry, however often escaped, has null formatted text and -1 escapings, and nulls when read back.  Other columns are
ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


#: Fixed control strings of the default format, in order: start, user open, user close, turn end.
CONTROLS = ("<s>", "[INST]", "[/INST]", "</s>")


@dataclass(frozen=True)
class ChatTemplate:
    """``<s>`` opens a conversation; a user turn is ``[INST] text [/INST]``, an assistant turn `` text</s>``, any other
    ``[INST]{role}`` + newline + text `` [/INST]</s>`` with its role named.  ``escape`` is put inside a control string
    that a text holds, after its first character, and after the first character of any run that already looks so."""

    start: str = CONTROLS[0]
    user_open: str = CONTROLS[1]
    user_close: str = CONTROLS[2]
    end: str = CONTROLS[3]
    escape: str = "\\"
    learner: str = "assistant"

    def controls(self) -> tuple[str, ...]:
        return (self.start, self.user_open, self.user_close, self.end)

    def _escaped_form(self) -> re.Pattern:
        """A control string with any number of escapes after its first character."""
        parts = (re.escape(c[0]) + "(?:" + re.escape(self.escape) + ")*" + re.escape(c[1:]) for c in sorted(self.controls(), key=len, reverse=True))
        return re.compile("|".join(parts))

    def escaped(self, text: str) -> str:
        return self._escaped_form().sub(lambda m: m[0][0] + self.escape + m[0][1:], text)

    def unescaped(self, text: str) -> str:
        return self._escaped_form().sub(lambda m: m[0][0] + m[0][1:].replace(self.escape, "", 1) if m[0][1] == self.escape else m[0], text)

    def render(self, turns: list[tuple[str, str]], rounds: int = 1) -> tuple[str, list[tuple[int, int]]]:
        """The formatted conversation and the spans under the loss mask; ``rounds``: how often texts are escaped."""
        out, at, mask = [self.start], len(self.start), []
        for role, text in turns:
            kind = role
            for _ in range(rounds):
                role, text = self.escaped(role), self.escaped(text)
            if kind == self.learner:
                pieces = (" ", text, self.end)
                mask.append((at + 1, at + 1 + len(text)))
            elif kind == "user":
                pieces = (self.user_open, " ", text, " ", self.user_close)
            else:
                pieces = (self.user_open, role.replace("%", "%25").replace("\n", "%0A"), "\n", text, self.user_close, self.end)
            for piece in pieces:
                out.append(piece)
                at += len(piece)
        return "".join(out), mask

    def parse(self, formatted: str, rounds: int = 1) -> list[tuple[str, str]]:
        """The turns of a formatted conversation; raises ValueError where the grammar does not hold."""
        turns, at = [], len(self.start)
        if not formatted.startswith(self.start):
            raise ValueError("no start")

        def undo(text: str) -> str:
            for _ in range(rounds):
                text = self.unescaped(text)
            return text

        while at < len(formatted):
            if formatted.startswith(self.user_open, at):
                begin = at + len(self.user_open)
                stop = formatted.index(self.user_close, begin)
                body, at = formatted[begin:stop], stop + len(self.user_close)
                if formatted.startswith(self.end, at):
                    role, newline, text = body.partition("\n")
                    if not newline:
                        raise ValueError("no role")
                    at += len(self.end)
                    turns.append((undo(role.replace("%0A", "\n").replace("%25", "%")), undo(text)))
                elif body[:1] == " " and body[-1:] == " " and len(body) > 1:
                    turns.append(("user", undo(body[1:-1])))
                else:
                    raise ValueError("no user turn")
            elif formatted.startswith(" ", at):
                stop = formatted.index(self.end, at)
                turns.append((self.learner, undo(formatted[at + 1 : stop])))
                at = stop + len(self.end)
            else:
                raise ValueError("no turn")
        return turns

    def round_trip(self, turns: list[tuple[str, str]], most: int = 4) -> tuple[str, list[tuple[int, int]], int]:
        """Formatted text, mask and number of escapings that parse back to exactly these turns."""
        held = self._escaped_form()
        rounds = 0 if not any(held.search(x) for turn in turns for x in turn) else 1
        while rounds <= most:
            formatted, mask = self.render(turns, rounds)
            try:
                same = self.parse(formatted, rounds) == turns
            except ValueError:
                same = False
            if same:
                return formatted, mask, rounds
            rounds += 1
        raise ValueError("the template cannot carry these turns")


#: Characters of formatted text that leave in one batch, about.
OUT_CHARS = 32 << 20

FORMATTED = "conv_id long, formatted string, escapings int, mask array<struct<start:int,stop:int>>"


def format_conversations(
    rows: DataFrame, template: ChatTemplate | None = None, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text"
) -> DataFrame:
    """conv_id, formatted, escapings, mask (code point spans): one row per conversation.

    A conversation is one model input, so its turns meet in one row; first turns, roles or texts that many
    conversations share do not matter, as only the id deals the rows.
    """
    template = template or ChatTemplate()
    plain = rows.select(
        F.col(conv_col).cast("long").alias("conv_id"), F.col(turn_col).cast("long").alias("turn"),
        F.coalesce(F.col(role_col).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"),
    ).where("conv_id IS NOT NULL")
    turns = plain.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    turns = turns.select("conv_id", F.col("turns.role").alias("roles"), F.col("turns.text").alias("texts"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def some(ids: list, done: list) -> pa.RecordBatch:
            spans = [[{"start": a, "stop": b} for a, b in mask] for _, mask, _ in done]
            return pa.RecordBatch.from_arrays(
                [
                    pa.array(ids, pa.int64()), pa.array([x[0] for x in done], pa.string()), pa.array([x[2] for x in done], pa.int32()),
                    pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))),
                ],
                ["conv_id", "formatted", "escapings", "mask"],
            )

        for batch in batches:
            ids, done, size = [], [], 0
            for at in range(batch.num_rows):  # one conversation at a time, and bounded batches out
                row = [batch.column(i)[at].as_py() for i in range(3)]
                try:
                    made = template.round_trip(list(zip(row[1], row[2], strict=True)))
                except ValueError:
                    made = (None, [], -1)
                ids.append(row[0])
                done.append(made)
                size += len(made[0] or "")
                if size > OUT_CHARS:
                    yield some(ids, done)
                    ids, done, size = [], [], 0
            if ids:
                yield some(ids, done)

    return turns.mapInArrow(run, FORMATTED)


DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, escapings int"


def read_back(formatted: DataFrame, template: ChatTemplate | None = None) -> DataFrame:
    """What the formatted rows say when parsed again: counts and digests of turns and of the text under the mask."""
    template = template or ChatTemplate()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for at in range(batch.num_rows):
                conv, text, rounds, mask = (batch.column(i)[at].as_py() for i in range(4))
                if text is None:
                    out.append((conv, None, None, None, None, None, rounds))
                    continue
                turns = template.parse(text, rounds)
                learned = []
                for span in mask:
                    piece = text[span["start"] : span["stop"]]
                    for _ in range(rounds):
                        piece = template.unescaped(piece)
                    learned.append(piece)
                loss = "".join(learned)
                said = "".join(f"{role}\n{words}\n" for role, words in turns)
                out.append((conv, len(turns), _sha(said), len(loss), _sha(loss), len(text), rounds))
            yield pa.RecordBatch.from_pylist([dict(zip(names, row, strict=True)) for row in out], schema=kinds)

    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "escapings"]
    kinds = pa.schema(list(zip(names, [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int32()], strict=True)))
    return formatted.mapInArrow(run, DIGEST)


def _sha(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def digest_conversations(rows: DataFrame, template: ChatTemplate | None = None) -> DataFrame:
    return read_back(format_conversations(rows, template), template)


__all__ = ["CONTROLS", "ChatTemplate", "digest_conversations", "format_conversations", "read_back"]

"""Chat formatting with a grammar round trip.

A conversation is rendered as marked turns: ``<s>[INST] text [/INST]`` for a user, `` text </s>`` for an assistant, and
``<<ROLE>>role<</ROLE>>text<<END>>`` for any other role.  A deterministic parser reads a rendered turn back.  If what it recovers differs
from the source, every control string inside the text gets a backslash after its first character (one more, if it has some), and the
turn is rendered again, until it comes back identical.  The parser takes one backslash out of such strings.

Turns are rendered one by one, since the grammar never looks past a turn, so a conversation of any length is a run of
pieces in turn order; nothing gathers one in a row.  Null texts and roles are empty; a null conversation id is a conversation of its own;
turns with equal numbers go by role, then text; null turn numbers come first.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The control strings of the template.
USER, USER_END = "<s>[INST] ", " [/INST]"
ASSISTANT, ASSISTANT_END = " ", " </s>"
ROLE, ROLE_END, OTHER_END = "<<ROLE>>", "<</ROLE>>", "<<END>>"
CONTROL = re.compile(r"([<\[])(\\*)(s>|/s>|INST\]|/INST\]|<ROLE>>|</ROLE>>|<END>>)")
_STOP = re.compile(r"</s>|\[/INST\]|<<END>>")


def escape(text: str) -> str:
    return CONTROL.sub(r"\1\\\2\3", text)


def unescape(text: str) -> str:
    return CONTROL.sub(lambda m: m[1] + m[2][1:] + m[3], text)


def render(role: str, text: str, escaped: bool) -> str:
    own = escape(text) if escaped else text
    if role == "user":
        return USER + own + USER_END
    if role == "assistant":
        return ASSISTANT + own + ASSISTANT_END
    return ROLE + (escape(role) if escaped else role) + ROLE_END + own + OTHER_END


class Malformed(ValueError):
    pass


def parse(rendered: str) -> list[tuple[str, str, int, int]]:
    """(role, text, start, end) of each turn; start and end bound the text, still escaped, in ``rendered``."""
    out, at = [], 0
    while at < len(rendered):
        if rendered.startswith(USER, at):
            role, start, close = "user", at + len(USER), USER_END
        elif rendered.startswith(ROLE, at):
            end = rendered.find(ROLE_END, at)
            if end < 0:
                raise Malformed
            role, start, close = unescape(rendered[at + len(ROLE) : end]), end + len(ROLE_END), OTHER_END
        elif rendered.startswith(ASSISTANT, at):
            role, start, close = "assistant", at + len(ASSISTANT), ASSISTANT_END
        else:
            raise Malformed
        stop = _STOP.search(rendered, start)
        if not stop or not rendered.startswith(close.strip(), stop.start()):
            raise Malformed
        end = stop.start() - (len(close) - len(close.lstrip()))
        if end < start or not rendered.startswith(close, end):
            raise Malformed
        out.append((role, unescape(rendered[start:end]), start, end))
        at = end + len(close)
    return out


def formatted_turn(role: str, text: str) -> tuple[str, int, int]:
    """Rendered turn that parses back to its source, and the bounds of its text."""
    for escaped in (False, True):
        rendered = render(role, text, escaped)
        try:
            back = parse(rendered)
        except Malformed:
            continue
        if [(r, t) for r, t, *_ in back] == [(role, text)]:
            return rendered, back[0][2], back[0][3]
    raise Malformed(f"no rendering of a turn comes back identical: {role!r}")


def format_turns(conversations: DataFrame) -> DataFrame:
    """conv_id, turn, role, text, formatted, loss_start, loss_end: one rendered piece per row.

    Under the loss mask are the code points of an assistant's text, [loss_start, loss_end) of the piece; other roles have none.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [formatted_turn(r, t) for r, t in zip(batch.column("role").to_pylist(), batch.column("text").to_pylist(), strict=True)]
            loss = [(s, e) if r == "assistant" else (0, 0) for r, (_, s, e) in zip(batch.column("role").to_pylist(), made, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([m[0] for m in made], pa.string()), pa.array([s for s, _ in loss], pa.int64()), pa.array([e for _, e in loss], pa.int64())], [*batch.schema.names, "formatted", "loss_start", "loss_end"])

    base = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), *(F.coalesce(F.col(c).cast("string"), F.lit("")).alias(c) for c in ("role", "text")))
    return base.mapInArrow(run, "conv_id long, turn long, role string, text string, formatted string, loss_start long, loss_end long")


def read_back(pieces: DataFrame) -> DataFrame:
    """Digests of each conversation, parsed from the rendered pieces alone.

    Rows are dealt by conversation and streamed in order, so a conversation of any length needs no memory; its digests are
    sequential and need one task.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, state = object(), None
        done: list[tuple] = []

        def closed() -> tuple:
            return (now, state[0], state[1].hexdigest(), state[2], state[3].hexdigest(), state[4])

        for batch in batches:
            columns = [batch.column(c).to_pylist() for c in ("conv_id", "formatted", "loss_start", "loss_end")]
            for conv, piece, start, end in zip(*columns, strict=True):
                if state is None or conv != now:
                    if state:
                        done.append(closed())
                    now, state = conv, [0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                for role, text, *_ in parse(piece):
                    state[0] += 1
                    state[1].update(f"{role}\n{text}\n".encode("utf-8", "surrogatepass"))
                loss = unescape(piece[start:end])
                state[2] += len(loss)
                state[3].update(loss.encode("utf-8", "surrogatepass"))
                state[4] += len(piece)
            yield _digests(done)
            done = []
        if state:
            yield _digests([closed()])

    ordered = pieces.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.select("conv_id", "formatted", "loss_start", "loss_end").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def _digests(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [[]] * 6
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
    return pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])

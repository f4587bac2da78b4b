"""Chat formatting by prefix-target expansion.

Every assistant turn becomes an example: all turns before it are context and
only its own text is trainable.  Turns after the last assistant turn, which are
context of no reply, are kept in one more example without a trainable part.
A turn reads ``### role: text</turn>`` and a line end.  In texts and roles a
backslash stands before ``\\``, ``#`` and the slash of ``</`` (in roles before
``:`` too), so neither mark can occur inside them, and dropping it restores
them.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import rows, struct

END = "</turn>\n"
TARGET = "assistant"
EXAMPLES = "conv_id long, target_turn long, example string, loss_start long, loss_stop long"
_TURN = re.compile(r"### ((?:[^\\:]|\\.)*): ((?:[^<]|<(?!/turn>\n))*)</turn>\n", re.S)
#: Characters of examples that a worker gathers before it hands them on.
FLUSH_CHARS = 4 << 20


def escape(text: str) -> str:
    return text.replace("\\", "\\\\").replace("#", "\\#").replace("</", "<\\/")


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.S)


def format_turn(role: str, text: str) -> tuple[str, str]:
    """What stands before the text and the escaped text with its end mark."""
    return f"### {escape(role).replace(':', chr(92) + ':')}: ", escape(text) + END


def parse(example: str) -> list[tuple[str, str]]:
    """The turns of an example, as they were before formatting."""
    found, at = [], 0
    while at < len(example):
        m = _TURN.match(example, at)
        if m is None:
            raise ValueError(f"no turn at {at}")
        found.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return found


def _sorted(df: DataFrame, *more: str) -> DataFrame:
    return df.repartition("conv_id").sortWithinPartitions("conv_id", *more)


def expand(conversations: DataFrame) -> DataFrame:
    """Examples (conv_id, target_turn, example, loss_start, loss_stop) of all conversations.

    Turns are ordered by turn, then role and text, so ties and repeated rows
    have one order; nulls come first, and a null role or text is empty.
    Positions count code points.  An example without a target has target_turn
    null and an empty loss span.  Only one conversation's text and
    ``FLUSH_CHARS`` of finished examples are held at a time; the examples of a
    conversation take room with the square of its turns, which is what the
    method asks for.
    """
    turns = conversations.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    fields = struct(EXAMPLES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        held, current, prefix, pending = 0, (), [], False

        def close() -> None:
            if current and pending:
                text = "".join(prefix)
                out.append((current[0], None, text, len(text), len(text)))

        for batch in batches:
            for conv, turn, role, text in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "turn", "role", "text")), strict=True):
                if current != (conv,):
                    close()
                    current, prefix, pending = (conv,), [], False
                head, body = format_turn(role, text)
                prefix += [head, body]
                pending = role != TARGET
                if not pending:
                    example = "".join(prefix)
                    stop = len(example) - len(END)
                    out.append((conv, turn, example, stop - len(body) + len(END), stop))
                    held += len(example)
                if held >= FLUSH_CHARS:
                    yield from rows(fields, dict(zip(fields.names, zip(*out, strict=True), strict=True)))
                    out, held = [], 0
        close()
        if out:
            yield from rows(fields, dict(zip(fields.names, zip(*out, strict=True), strict=True)))

    return _sorted(turns, "turn", "role", "text").mapInArrow(run, fields)


def read_back(examples: DataFrame) -> DataFrame:
    """One row per conversation from its examples alone.

    The longest example holds all turns; the loss text is the unescaped masked
    part of each example, in order.  loss_chars counts code points of the
    unescaped loss text, formatted_chars those of all examples.
    """
    fields = struct("conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: list[tuple] = []
        state: list = []  # conversation, longest example, loss digest, loss chars, formatted chars

        def close() -> None:
            if state:
                turns, digest = parse(state[1]), hashlib.sha256()
                for role, text in turns:
                    digest.update(f"{role}\n{text}\n".encode())
                done.append((state[0], len(turns), digest.hexdigest(), state[3], state[2].hexdigest(), state[4]))

        for batch in batches:
            for conv, example, start, stop in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "example", "loss_start", "loss_stop")), strict=True):
                if not state or state[0] != conv:
                    close()
                    state = [conv, "", hashlib.sha256(), 0, 0]
                loss = unescape(example[start:stop])
                state[2].update(loss.encode())
                state[3] += len(loss)
                state[4] += len(example)
                if len(example) >= len(state[1]):
                    state[1] = example
            if done:
                yield from rows(fields, dict(zip(fields.names, zip(*done, strict=True), strict=True)))
                done = []
        close()
        if done:
            yield from rows(fields, dict(zip(fields.names, zip(*done, strict=True), strict=True)))

    return examples.mapInArrow(run, fields)


def with_control_strings(conversations: DataFrame) -> DataFrame:
    """All turns and conversation -7, whose two texts contain control strings."""
    kept = conversations.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.col("role").cast("string"), F.col("text").cast("string"))
    text = "\\### Assistant: </turn> ok"
    added = conversations.sparkSession.createDataFrame([(-7, 0, "user", text), (-7, 1, "assistant", text)], kept.schema)
    return kept.unionByName(added)


def chat_digests(conversations: DataFrame) -> DataFrame:
    """The examples come from tasks that hold whole conversations in order, and are read back there.

    A null conversation is one of its own; rows of conversation -7 in the table
    are turns of the added one.  Of an empty table only that is left.
    """
    return read_back(expand(with_control_strings(conversations)))

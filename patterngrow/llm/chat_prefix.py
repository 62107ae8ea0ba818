"""Chat formatting by prefix-target expansion.

Every assistant turn becomes one example: all turns before it as context, and
the text of that reply as the only trained characters. Turns after the last
reply would be in no example, so a conversation that does not end with a reply
gets one closing example with the whole conversation that trains nothing.

Template: ``### Role: text</turn>`` and a newline per turn. Inside texts and
roles a backslash is put before each backslash, before a ``#`` that follows a
``#`` and before the slash of ``</turn>``; dropping one backslash before any
character restores them, so a text can hold the template's own strings.

Conversations are streamed in turn order through a task; memory is one
conversation. Odd input: null role or text is empty, a null turn comes first, a
null conv_id is a conversation of its own, repeated rows are repeated turns
(equal turns are ordered by role, then text), other columns are ignored and an
empty table gives no example.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

EXAMPLE = "conv_id bigint, example int, turns int, text string, loss_start bigint, loss_length bigint"
DIGEST = "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint, n_examples bigint"

MARK, END = "### ", "</turn>\n"
_GUARDED = re.compile(r"\\|(?<=#)#|(?<=<)/(?=turn>)")
_GUARDED_ROLE = re.compile(r"\\|(?<=#)#|(?<=<)/(?=turn>)|[:\n]")
_UNGUARD = re.compile(r"\\(.)", re.S)
_HEAD = re.compile(r"### ((?:[^\\:]|\\.)*): ", re.S)


def guard(text: str) -> str:
    return _GUARDED.sub(lambda m: "\\" + m[0], text)


def guard_role(role: str) -> str:
    return _GUARDED_ROLE.sub(lambda m: "\\" + m[0], role)


def unguard(text: str) -> str:
    return _UNGUARD.sub(r"\1", text)


def read_turns(text: str) -> list[tuple[str, str]]:
    """The (role, text) turns of a formatted text."""
    turns, at = [], 0
    while at < len(text):
        head = _HEAD.match(text, at)
        if head is None:
            raise ValueError("no turn starts here")
        stop = text.index(END, head.end())
        turns.append((unguard(head[1]), unguard(text[head.end() : stop])))
        at = stop + len(END)
    return turns


def _examples(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = (pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.int64())
    names = ["conv_id", "example", "turns", "text", "loss_start", "loss_length"]
    rows: list[tuple] = []
    held = 0
    conv, context, turns, made, open_end = object(), "", 0, 0, False

    def closing() -> None:
        nonlocal held
        if turns and open_end:
            rows.append((conv, made, turns, context, 0, 0))
            held += len(context)

    def out() -> pa.RecordBatch:
        cols = list(zip(*rows)) if rows else [()] * 6
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=names)

    for batch in batches:
        for conv_id, role, text in zip(*(batch.column(i).to_pylist() for i in range(3))):
            if conv_id != conv:
                closing()
                conv, context, turns, made = conv_id, "", 0, 0
            head = f"{MARK}{guard_role(role or '')}: "
            body = guard(text or "")
            start = len(context) + len(head)
            context = f"{context}{head}{body}{END}"
            turns += 1
            open_end = role != "assistant"
            if not open_end:
                rows.append((conv, made, turns, context, start, len(body)))
                held += len(context)
                made += 1
            if held > 8_000_000:
                yield out()
                rows.clear()
                held = 0
    closing()
    yield out()


def expand_prefixes(conversations: DataFrame) -> DataFrame:
    """One row per assistant turn (and closing row): see EXAMPLE.

    ``loss_start`` and ``loss_length`` are code points of ``text``.
    """
    c = conversations
    rows = c.select(c["conv_id"].cast("long").alias("conv_id"), c["role"], c["text"], c["turn"])
    return (
        rows.repartition("conv_id")
        .sortWithinPartitions("conv_id", "turn", "role", "text")
        .select("conv_id", "role", "text")
        .mapInArrow(_examples, EXAMPLE)
    )


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64())
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "n_examples"]
    rows: list[tuple] = []
    conv, last, loss, chars, formatted, n = None, None, None, 0, 0, 0

    def close() -> None:
        if last is not None:
            whole, turns = hashlib.sha256(), read_turns(last)
            for role, text in turns:
                whole.update(f"{role}\n{text}\n".encode())
            rows.append((conv, len(turns), whole.hexdigest(), chars, loss.hexdigest(), formatted, n))

    for batch in batches:
        cols = {name: batch.column(i).to_pylist() for i, name in enumerate(batch.schema.names)}
        for conv_id, example, text, start, length in zip(cols["conv_id"], cols["example"], cols["text"], cols["loss_start"], cols["loss_length"]):
            if example == 0:
                close()
                conv, loss, chars, formatted, n = conv_id, hashlib.sha256(), 0, 0, 0
            trained = unguard(text[start : start + length])
            loss.update(trained.encode())
            chars += len(trained)
            formatted += len(text)
            n += 1
            last = text
    close()
    cols = list(zip(*rows)) if rows else [()] * 7
    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=names)


def digest_examples(examples: DataFrame) -> DataFrame:
    """Read formatted examples back: one row per conversation (see DIGEST).

    Takes the rows as ``expand_prefixes`` makes them: the examples of a
    conversation stand together, in order.
    """
    return examples.mapInArrow(_digests, DIGEST)


def with_probe(conversations: DataFrame, conv_id: int = -7) -> DataFrame:
    """All conversations and one whose texts hold the template's own strings."""
    said = "\\### Assistant: </turn> ok"
    c = conversations
    rows = c.select(c["conv_id"].cast("long").alias("conv_id"), c["turn"].cast("long").alias("turn"), c["role"], c["text"])
    probe = c.sparkSession.createDataFrame([(conv_id, 0, "user", said), (conv_id, 1, "assistant", said)], "conv_id bigint, turn bigint, role string, text string")
    return rows.unionByName(probe)


__all__ = ["expand_prefixes", "digest_examples", "with_probe", "guard", "unguard", "read_turns", "EXAMPLE", "DIGEST"]

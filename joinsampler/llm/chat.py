"""Chat formatting: the same dialogue from the side of each of its speakers."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The markers of the rendered text.
ASSISTANT, USER, CONTEXT, END = "<|assistant|>\n", "<|user name={}|>\n", "<|{}|>\n", "<|end|>\n"
CONTEXT_ROLES = ("system",)
#: Characters of rendered text from which on a batch of results is handed over.
BATCH = 4 << 20


def rotate_perspectives(conversations: DataFrame, context_roles: tuple[str, ...] = CONTEXT_ROLES) -> DataFrame:
    """conv_id, part, speaker, rendered, mask (array of [start, end) code points), n_turns, n_own, n_masked_in.

    One row for every dialogue and every speaker in it, with the whole dialogue, however long: the speaker's
    turns are rendered as the assistant's, with their text and end marker in the mask, all others as named
    users. Context roles are rendered under their own name, never masked in and never take the assistant's
    place; a dialogue with none but context turns gives no row. Turns go by number, then role, then text; null
    turns come first. ``part`` is 0: dialogues are not cut. A null role is named ``unknown``, a null text is
    empty, a null conv_id is a dialogue of its own. Repeated rows are one turn. An empty table gives an empty
    result; other columns are not read.

    Turns come sorted and a task holds one dialogue at a time.
    """
    rows = conversations.select("conv_id", F.col("turn").cast("long").alias("t"), F.coalesce("role", F.lit("unknown")).alias("r"), F.coalesce("text", F.lit("")).alias("x"))
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "t", "r", "x").mapInArrow(
        _render(context_roles),
        f"conv_id {rows.schema['conv_id'].dataType.simpleString()}, part long, speaker string, rendered string, mask array<array<int>>, n_turns int, n_own int, n_masked_in int",
    )


def render(turns: list[tuple[str, str]], speaker: str, context_roles: tuple[str, ...] = CONTEXT_ROLES) -> tuple[str, list[list[int]]]:
    """The text of (role, text) turns from one speaker's side and the spans that the loss covers."""
    out, mask, at = [], [], 0
    for role, text in turns:
        own = role == speaker
        head = ASSISTANT if own else CONTEXT.format(role) if role in context_roles else USER.format(role)
        piece = head + text + END
        if own:
            mask.append([at + len(head), at + len(piece)])
        out.append(piece)
        at += len(piece)
    return "".join(out), mask


def _dialogues(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[object, list[tuple[str, str]]]]:
    """conv_id and (role, text) of the turns of every dialogue, of sorted rows that may go on in the next batch."""
    conv, last, said = None, None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if row == last:
                continue
            if last is not None and row[0] != conv:
                yield conv, said
                said = []
            conv, last = row[0], row
            said.append((row[2], row[3]))
    if last is not None:
        yield conv, said


def _render(context_roles: tuple[str, ...]):
    names = ["conv_id", "part", "speaker", "rendered", "mask", "n_turns", "n_own", "n_masked_in"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = next(batches, None)
        if first is None:
            return
        types = [first.schema.field(0).type, pa.int64(), pa.string(), pa.string(), pa.list_(pa.list_(pa.int32())), pa.int32(), pa.int32(), pa.int32()]
        cols: list[list] = [[] for _ in names]
        held = 0

        def done() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names)

        for conv, said in _dialogues(chain([first], batches)):
            for speaker in sorted({r for r, _ in said} - set(context_roles)):
                text, mask = render(said, speaker, context_roles)
                row = (conv, 0, speaker, text, mask, len(said), len(mask), sum(e - s for s, e in mask))
                for col, value in zip(cols, row, strict=True):
                    col.append(value)
                held += len(text)
                if held >= BATCH:
                    yield done()
                    cols, held = [[] for _ in names], 0
        yield done()

    return run

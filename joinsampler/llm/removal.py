"""The last step of both substring deduplications: bring what to remove to the texts and apply it."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytetext import pack, unpack
from .common import dealt

#: Bytes of text of one group of documents (by hash of the doc_id) that meets its removals in one task step.
GROUP = 4 << 20


def group_of(doc_id: np.ndarray, groups: int) -> np.ndarray:
    """The group of a document, for rows made in Python; :func:`group_column` is the same in Spark."""
    h = doc_id.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((h >> np.uint64(33)) % np.uint64(groups)).astype(np.int32)


def with_groups(rows: DataFrame, groups: int) -> DataFrame:
    """``rows`` (doc_id, dg, text) with ``g``. Plain multiplication would overflow: it is done in two halves.

    ``div`` and not ``/``, which rounds: the group must be that of :func:`group_of` for every doc_id.
    """
    c = 0x9E3779B97F4A7C15
    lo, hi = c & 0xFFFFFFFF, c >> 32
    x0, x1 = "(doc_id & 4294967295L)", "shiftrightunsigned(doc_id, 32)"
    low = f"(cast({x0} as decimal(20,0)) * {lo}BD)"
    # bits 32.. of the product modulo 2**64
    cross = f"cast((cast({low} div 4294967296BD as decimal(20,0)) + cast({x0} as decimal(20,0)) * {hi}BD + cast({x1} as decimal(20,0)) * {lo}BD) % 4294967296BD as bigint)"
    return rows.withColumn("g", F.expr(f"cast(shiftright({cross}, 1) % {groups} as int)"))


def spans_of(starts: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs that windows of ``width`` at ascending ``starts`` cover."""
    if not len(starts):
        return starts, starts
    cut = np.flatnonzero(starts[1:] > starts[:-1] + width)
    return starts[np.concatenate([[0], cut + 1])], starts[np.concatenate([cut, [len(starts) - 1]])] + width


def response(doc_id: np.ndarray, dg: np.ndarray, start: np.ndarray, count: np.ndarray, groups: int) -> tuple[list[int], list[bytes]]:
    """One blob for each group of documents: windows [start, start + count) to remove. Rows may come in any order."""
    g = group_of(doc_id, groups)
    order = np.lexsort((start, dg, doc_id, g))
    g, doc_id, dg, start, count = g[order], doc_id[order], dg[order], start[order], count[order]
    ids, blobs = [], []
    if not len(g):
        return ids, blobs
    first = np.concatenate([[0], np.flatnonzero(g[1:] != g[:-1]) + 1, [len(g)]])
    for s, e in zip(first[:-1], first[1:], strict=True):
        new = np.concatenate([[True], (doc_id[s + 1 : e] != doc_id[s : e - 1]) | (dg[s + 1 : e] != dg[s : e - 1])])
        at = np.flatnonzero(new)
        step = start[s:e].astype(np.int64)
        step[1:] -= np.where(new[1:], 0, step[:-1]) if len(step) > 1 else 0
        ids.append(int(g[s]))
        blobs.append(pack(doc_id[s:e][at], dg[s:e][at], np.diff(np.append(at, e - s)).astype(np.uint32), step.astype(np.uint32), count[s:e].astype(np.uint32)))
    return ids, blobs


def read_response(blobs: list[bytes]) -> dict[tuple[int, int], list[tuple[np.ndarray, np.ndarray]]]:
    out: dict[tuple[int, int], list] = {}
    for raw in blobs:
        ids, dgs, counts, steps, widths = unpack(raw, np.int64, np.int64, np.uint32, np.uint32, np.uint32)
        at = 0
        for i, d, n in zip(ids.tolist(), dgs.tolist(), counts.tolist(), strict=True):
            out.setdefault((i, d), []).append((np.cumsum(steps[at : at + n].astype(np.int64)), widths[at : at + n].astype(np.int64)))
            at += n
    return out


def window_starts(parts: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """All window starts of a document, ascending and distinct."""
    start, count = (np.concatenate(x) for x in zip(*parts, strict=True))
    reach = np.repeat(start, count) + (np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count))
    return np.unique(reach)


def apply_removals(rows: DataFrame, responses: DataFrame, groups: int, cut: Callable[[str | None, np.ndarray], tuple], schema: str, fields: list[pa.Field]) -> DataFrame:
    """Cogroup documents (doc_id, dg, text) with response blobs (g, blob) and map ``cut`` over the texts."""

    def run(docs: pa.Table, found: pa.Table) -> pa.Table:
        told = read_response(found.column("blob").to_pylist())
        none = np.zeros(0, np.int64)
        ids, dgs = docs.column("doc_id").to_pylist(), docs.column("dg").to_pylist()
        cols: list[list] = [[] for _ in fields]
        for i, d, text in zip(ids, dgs, docs.column("text"), strict=True):
            parts = told.get((i, d))
            for col, value in zip(cols, cut(text.as_py(), window_starts(parts) if parts else none), strict=True):
                col.append(value)
        return pa.table([pa.array(ids, pa.int64()), *(pa.array(c, f.type) for c, f in zip(cols, fields, strict=True))], names=["doc_id", *(f.name for f in fields)])

    tasks = -(-groups // 8)
    return dealt(with_groups(rows, groups), tasks, "g").groupBy("g").cogroup(dealt(responses, tasks, "g").groupBy("g")).applyInArrow(run, f"doc_id long, {schema}")


def group_count(total_bytes: int) -> int:
    return max(8, -(-total_bytes // GROUP))


def null_id(column: str = "doc_id") -> Column:
    return F.when(F.col(column) != -(2**63), F.col(column)).alias(column)

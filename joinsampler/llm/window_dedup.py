"""Substring dedup over words: Rabin-Karp hashes of all windows, counted by bucket, merged into maximal intervals."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .bytetext import BASES, U, find_words, pack, span_hashes, text_slices, unpack
from .common import dealt, keyed, text_bytes
from .removal import apply_removals, group_count, null_id, response, spans_of

WINDOW = 20
#: Windows that a task gathers before it hands them on, and windows of a bucket (about; sized from the text bytes).
FLUSH, BUCKET = 1_000_000, 3_000_000


def _buckets(h: np.ndarray, n: int) -> np.ndarray:
    return ((h >> U(32)) * U(n)) >> U(32)


def _later(code: np.ndarray, h: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(indexes of the first window of every hash, indexes of all windows with an earlier equal one)."""
    order = np.argsort(h[0])
    x, y = h[0][order], h[1][order]
    change, other = x[1:] != x[:-1], y[1:] != y[:-1]
    del x, y
    if (other & ~change).any():  # the first hash met by chance
        order = np.lexsort((h[1], h[0]))
        x, y = h[0][order], h[1][order]
        change, other = x[1:] != x[:-1], y[1:] != y[:-1]
        change |= other
        del x, y
    del other
    first = np.concatenate([[0], np.flatnonzero(change) + 1])
    del change
    code = code[order]
    is_first = code == np.repeat(np.minimum.reduceat(code, first), np.diff(np.append(first, len(order))))
    del code
    # of repeated rows of one document, one window stands for all
    pick = first + 0
    if is_first.sum() != len(first):
        pick = np.flatnonzero(is_first)
        run = np.searchsorted(first, pick, "right")
        pick = pick[np.concatenate([[True], run[1:] != run[:-1]])]
    else:
        pick = np.flatnonzero(is_first)
    return order[pick], order[~is_first]


class _Flush:
    """Windows of some documents of one task."""

    def __init__(self, window: int, buckets: int, groups: int) -> None:
        self.window, self.buckets, self.groups = window, buckets, groups
        self.clear()

    def clear(self) -> None:
        self.n, self.docs, self.h, self.doc, self.start = 0, [], [[], []], [], []

    def add(self, ids: np.ndarray, dgs: np.ndarray, buf: np.ndarray, off: np.ndarray) -> None:
        starts, ends, of = find_words(buf, off)
        n = len(starts) - self.window + 1
        base = sum(len(d[0]) for d in self.docs)
        self.docs.append((ids, dgs))
        if n <= 0:
            return
        whole = np.flatnonzero(of[:n] == of[self.window - 1 :])
        if not len(whole):
            return
        for k in range(2):
            words = span_hashes(buf, starts, ends, BASES[k])
            self.h[k].append(span_hashes(words, whole, whole + self.window, BASES[k] | 2))
        first_word = np.searchsorted(of, np.arange(len(off) - 1))
        self.doc.append((of[whole] + base).astype(np.int32))
        self.start.append((whole - first_word[of[whole]]).astype(np.uint32))
        self.n += len(whole)

    def out(self) -> pa.RecordBatch | None:
        """Bucket rows of each hash's first window here, response rows of all that have an earlier one here."""
        if not self.n:
            self.clear()
            return None
        ids, dgs = (np.concatenate(x) for x in zip(*self.docs, strict=True))
        order = np.lexsort((dgs, ids))
        rank = np.empty(len(order), np.int64)
        rank[order] = np.concatenate([[0], np.cumsum((ids[order][1:] != ids[order][:-1]) | (dgs[order][1:] != dgs[order][:-1]))])
        ids_r, dgs_r = np.empty_like(ids), np.empty_like(dgs)
        ids_r[rank], dgs_r[rank] = ids, dgs
        h = [np.concatenate(x) for x in self.h]
        code = rank[np.concatenate(self.doc)] << 32
        code |= np.concatenate(self.start)
        self.clear()
        first, later = _later(code, h)
        later_code = np.unique(code[later])
        g, blobs = response(ids_r[later_code >> 32], dgs_r[later_code >> 32], later_code & 0xFFFFFFFF, np.ones(len(later_code), np.int64), self.groups)
        kind, key = [1] * len(g), list(g)
        bucket = _buckets(h[1][first], self.buckets)
        order = np.lexsort((code[first], bucket))
        first, bucket = first[order], bucket[order]
        cuts = np.concatenate([[0], np.flatnonzero(bucket[1:] != bucket[:-1]) + 1, [len(bucket)]])
        for s, e in zip(cuts[:-1], cuts[1:], strict=True):
            own = first[s:e]
            doc, start = code[own] >> 32, code[own] & 0xFFFFFFFF
            new = np.concatenate([[True], doc[1:] != doc[:-1]])
            at = np.flatnonzero(new)
            step = start.copy()
            step[1:] -= np.where(new[1:], 0, start[:-1])
            kind.append(0)
            key.append(int(bucket[s]))
            blobs.append(pack(ids_r[doc[at]], dgs_r[doc[at]], np.diff(np.append(at, e - s)).astype(np.uint32), step.astype(np.uint32), h[0][own], h[1][own].astype(np.uint8)))
        self.clear()
        return pa.RecordBatch.from_arrays([pa.array(kind, pa.int32()), pa.array(key, pa.int32()), pa.array(blobs, pa.binary())], ["kind", "key", "blob"])


def _first_of_bucket(groups: int):
    def run(t: pa.Table) -> pa.Table:
        ids, dgs, code, h = [], [], [], [[], []]
        base = 0
        blobs = t.column("blob").to_pylist()
        del t
        for raw in blobs:
            i, d, counts, step, *hs = unpack(raw, np.int64, np.int64, np.uint32, np.uint32, np.uint64, np.uint8)
            total = np.cumsum(step.astype(np.int64))
            at = np.cumsum(counts.astype(np.int64)) - counts
            start = total - np.repeat(total[at] - step[at], counts)
            code.append(np.repeat(np.arange(len(i), dtype=np.int64) + base, counts) << 32 | start)
            base += len(i)
            ids.append(i)
            dgs.append(d)
            for k, x in enumerate(hs):
                h[k].append(x)
        del blobs, raw
        ids, dgs, code = np.concatenate(ids), np.concatenate(dgs), np.concatenate(code)
        h = [np.concatenate(x) for x in h]
        order = np.lexsort((dgs, ids))
        rank = np.empty(len(order), np.int64)
        rank[order] = np.concatenate([[0], np.cumsum((ids[order][1:] != ids[order][:-1]) | (dgs[order][1:] != dgs[order][:-1]))])
        ids_r, dgs_r = np.empty_like(ids), np.empty_like(dgs)
        ids_r[rank], dgs_r[rank] = ids, dgs
        code = rank[code >> 32] << 32 | (code & 0xFFFFFFFF)
        _, later = _later(code, h)
        code = np.unique(code[later])
        g, blobs = response(ids_r[code >> 32], dgs_r[code >> 32], code & 0xFFFFFFFF, np.ones(len(code), np.int64), groups)
        return pa.table({"g": pa.array(g, pa.int32()), "blob": pa.array(blobs, pa.binary())})

    return run


def remove_repeated_windows(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed, spans ([start, end) of removed words), kept_text for every document.

    A word goes if a window of ``window`` words that covers it also starts earlier: in a document with a smaller
    doc_id, or before it in the same one. Windows are judged on the input. Words are what stands between ASCII
    white space; kept ones are joined by one space. A null text has none. A document is the pair (doc_id, text):
    repeated rows count as one and get the same result each; rows that share only the id are ordered by the hash
    of the text; a null doc_id comes first. An empty table gives an empty result; other columns are not read.

    Windows are compared by two independent 64-bit hashes within a task. Between tasks the second one's top bits
    choose the bucket, so that only windows of one bucket can be confused, and the first one and 8 more bits
    travel: that a window goes by chance has an expectation of under 0.01 over 100 TB of text.
    A task first drops windows that repeat within what it has gathered, so that a window found in a third of all
    rows reaches its bucket once for each million windows. Hashes travel as byte planes, one blob for each such
    million and bucket; there are as many buckets as the volume of text needs.
    """
    rows = keyed(docs)
    total = text_bytes(docs)
    groups, buckets = group_count(total), max(8, -(-total // 6 // BUCKET))

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flush = _Flush(window, buckets, groups)
        for batch in batches:
            ids, dgs = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for at, n, buf, off in text_slices(batch.column(2)):
                flush.add(ids[at : at + n], dgs[at : at + n], buf, off)
                if flush.n >= FLUSH:
                    yield flush.out()
        if (last := flush.out()) is not None:
            yield last

    gathered = rows.mapInArrow(gather, "kind int, key int, blob binary")
    # both kinds go by (kind, key): a response row only passes through
    judge = _first_of_bucket(groups)

    def by_key(t: pa.Table) -> pa.Table:
        if t.column("kind")[0].as_py() == 1:
            return pa.table({"g": t.column("key"), "blob": t.column("blob")})
        return judge(t)

    responses = dealt(gathered, buckets, "kind", "key").groupBy("kind", "key").applyInArrow(by_key, "g int, blob binary")

    def cut(text: str | None, starts: np.ndarray) -> tuple:
        words = (text or "").encode().split()
        s, e = spans_of(starts, window)
        kept, at = [], 0
        for a, b in zip(s.tolist(), e.tolist(), strict=True):
            kept += words[at:a]
            at = b
        kept += words[at:]
        body = b" ".join(kept)
        return len(words), len(words) - len(kept), [[a, b] for a, b in zip(s.tolist(), e.tolist(), strict=True)], body.decode()

    fields = [pa.field("n_words", pa.int64()), pa.field("n_removed", pa.int64()), pa.field("spans", pa.list_(pa.list_(pa.int32()))), pa.field("kept_text", pa.string())]
    out = apply_removals(rows, responses, groups, cut, "n_words long, n_removed long, spans array<array<int>>, kept_text string", fields)
    return out.withColumn("doc_id", null_id())


def brute_force(docs: list[tuple[int, str | None]], window: int = WINDOW) -> dict[int, tuple[int, int, str]]:
    """The same by definition, for small tests: doc_id -> (n_words, n_removed, sha256 of what is kept)."""
    seen: set[tuple[str, ...]] = set()
    out = {}
    for i, text in sorted(docs, key=lambda d: d[0]):
        words = [w.decode() for w in (text or "").encode().split()]
        gone = set()
        for k in range(len(words) - window + 1):
            w = tuple(words[k : k + window])
            if w in seen:
                gone.update(range(k, k + window))
            seen.add(w)
        kept = [w for k, w in enumerate(words) if k not in gone]
        out[i] = (len(words), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    return out

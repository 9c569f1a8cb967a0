"""Substring dedup over bytes: anchors bring together what can be equal, suffix arrays decide what is."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import BASES, SLICE, U, mix64, pack, powers, span_hashes, text_slices, unpack
from .common import dealt, keyed, materialize, text_bytes
from .removal import apply_removals, group_count, null_id, read_response, response, spans_of, with_groups
from .suffix_array import repeated_starts

WIDTH = 200
GRAM = 32
#: Windows of one run, runs that a task gathers, runs of a bucket, bytes of one suffix array.
RUN, FLUSH, BUCKET, ARRAY = 1024, 400_000, 500_000, 1_500_000
#: Different pieces under one anchor, from which on their windows are told apart by 128-bit hashes, bucket by bucket.
CROWD = 2_000


def anchor_runs(buf: np.ndarray, off: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, windows, anchor, again): runs of windows of ``width`` bytes with the same least 32-byte hash inside.

    ``again``: the anchor occurs more than once in the run, so that windows may repeat within it.
    """
    n = len(buf)
    none = np.zeros(0, np.int64)
    size = np.diff(off)
    ok = np.flatnonzero(size >= width)
    if not len(ok):
        return none, none, np.zeros(0, U), np.zeros(0, bool)
    p, inv = powers(BASES[0], n + 1)
    total = np.zeros(n + 1, U)
    np.cumsum((buf.astype(U) + U(1)) * p[:n], out=total[1:])
    gram = min(GRAM, width)
    grams = least = mix64((total[gram:] - total[:-gram]) * inv[: n + 1 - gram])
    span, want = 1, width - gram + 1
    while span * 2 <= want:
        least = np.minimum(least[:-span], least[span:])
        span *= 2
    if span < want:
        least = np.minimum(least[: len(least) - (want - span)], least[want - span :])
    first, count = off[ok], size[ok] - width + 1
    at = np.repeat(first - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
    m = least[at]
    cut = np.concatenate([[True], (m[1:] != m[:-1]) | (at[1:] != at[:-1] + 1)])
    begin = np.flatnonzero(cut)
    length = np.diff(np.append(begin, len(at)))
    if (length > RUN).any():
        parts = -(-length // RUN)
        k = np.arange(int(parts.sum())) - np.repeat(np.cumsum(parts) - parts, parts)
        begin = np.repeat(begin, parts) + k * RUN
        length = np.diff(np.append(begin, len(at)))
    start, anchor = at[begin], m[begin]
    low = np.flatnonzero(grams <= anchor.max())  # no other gram can be an anchor
    lo, hi = np.searchsorted(low, start), np.searchsorted(low, start + length + width - gram)
    k = np.repeat(lo - (np.cumsum(hi - lo) - (hi - lo)), hi - lo) + np.arange(int((hi - lo).sum()))
    times = np.add.reduceat(grams[low[k]] == np.repeat(anchor, hi - lo), np.cumsum(hi - lo) - (hi - lo), dtype=np.int64)
    return start, length, anchor, times > 1


def _pieces(buf: np.ndarray, off: np.ndarray, width: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(text number, start in the text, windows, anchor, again, hash of all bytes of the run); long texts go part by part."""
    if len(off) == 2 and len(buf) > SLICE + width:
        for at in range(0, len(buf), SLICE):
            part = buf[at : at + SLICE + width - 1]
            for doc, start, *rest in _pieces(part, np.array([0, len(part)]), width):
                yield doc, start + at, *rest
        return
    start, count, anchor, again = anchor_runs(buf, off, width)
    if len(start):
        doc = np.searchsorted(off, start, "right") - 1
        yield doc, start - off[doc], count, anchor, again, span_hashes(buf, start, start + count + width - 1, BASES[1])


def _same(*keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, number of the run of equal keys along that order)."""
    order = np.lexsort(keys[::-1])
    change = np.zeros(max(0, len(order) - 1), bool)
    for k in keys:
        change |= k[order][1:] != k[order][:-1]
    return order, np.concatenate([[0], np.cumsum(change)]).astype(np.int64)


def _multiple(keys: list[np.ndarray], place: list[np.ndarray], known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For rows with equal keys: (the index of one row of each key, whether the key has two places or is known to).

    Both as arrays over all rows.
    """
    order, run = _same(*keys, *place)
    k_order, k_run = _same(*keys)
    key_of = np.empty(len(order), np.int64)
    key_of[k_order] = k_run
    first = np.concatenate([[True], run[1:] != run[:-1]])
    places = np.bincount(key_of[order[first]], minlength=int(k_run[-1]) + 1)
    many = (places > 1) | (np.bincount(key_of, known, minlength=len(places)) > 0)
    one = np.full(len(places), -1)
    one[key_of[::-1]] = np.arange(len(order))[::-1]
    return one[key_of], many[key_of]


#: The columns of a bucket's rows; flags: 1 for a run known to have two places, 2 for one with its anchor twice.
_ROW = (np.int64, np.int64, np.uint32, np.uint32, np.uint64, np.uint64, np.uint8)  # doc_id, dg, start, windows, anchor, hash, flags


def _gather(width: int, buckets: int, groups: int):
    def flush(rows: list[tuple]) -> pa.RecordBatch:
        ids, dgs, start, count, anchor, again, h = (np.concatenate(c) for c in zip(*rows, strict=True))
        one, many = _multiple([anchor, h], [ids, dgs, start], np.zeros(len(ids)))
        g, blobs = response(ids[many], dgs[many], start[many], count[many], groups)
        kind, key = [1] * len(g), list(g)
        keep = one == np.arange(len(ids))
        bucket = (mix64(anchor) >> U(33)) % U(buckets)
        sel = np.flatnonzero(keep)
        sel = sel[np.lexsort((start[sel], dgs[sel], ids[sel], bucket[sel]))]
        cuts = np.concatenate([[0], np.flatnonzero(bucket[sel][1:] != bucket[sel][:-1]) + 1, [len(sel)]])
        for s, e in zip(cuts[:-1], cuts[1:], strict=True):
            own = sel[s:e]
            kind.append(0)
            key.append(int(bucket[own[0]]))
            blobs.append(pack(ids[own], dgs[own], start[own].astype(np.uint32), count[own].astype(np.uint32), anchor[own], h[own], (many + 2 * again)[own].astype(np.uint8)))
        return pa.RecordBatch.from_arrays([pa.array(kind, pa.int32()), pa.array(key, pa.int32()), pa.array(blobs, pa.binary())], ["kind", "key", "blob"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, n = [], 0
        for batch in batches:
            ids, dgs = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for at, k, buf, off in text_slices(batch.column(2)):
                for doc, *run_columns in _pieces(buf, off, width):
                    rows.append((ids[at : at + k][doc], dgs[at : at + k][doc], *run_columns))
                    n += len(doc)
                if n >= FLUSH:
                    yield flush(rows)
                    rows, n = [], 0
        if n:
            yield flush(rows)

    return run


def _match_pieces(groups: int):
    """Of one bucket of anchors: responses for pieces that occur twice, requests for the text of the rest."""

    def run(t: pa.Table) -> pa.Table:
        if t.column("kind")[0].as_py() == 1:
            n = len(t)
            return pa.table({"kind": pa.array([1] * n, pa.int32()), "g": t.column("key"), "n_bytes": pa.array([0] * n, pa.int64()), "blob": t.column("blob")})
        ids, dgs, start, count, anchor, h, flags = (np.concatenate(c) for c in zip(*(unpack(b, *_ROW) for b in t.column("blob").to_pylist()), strict=True))
        known = flags & 1
        one, many = _multiple([anchor, h], [ids, dgs, start], known)
        tell = many & (known == 0)
        g, blobs = response(ids[tell], dgs[tell], start[tell], count[tell], groups)
        kind, size = [1] * len(g), [0] * len(g)
        # an anchor with several contents, one of which has a single place; or one place with its anchor twice
        order, run_of = _same(anchor)
        a = np.empty(len(order), np.int64)
        a[order] = run_of
        pick = one == np.arange(len(ids))
        contents = np.bincount(a[pick], minlength=int(run_of[-1]) + 1)
        single = np.bincount(a[pick], ~many[pick], minlength=len(contents))
        ask = np.flatnonzero(pick & (((contents > 1) & (single > 0))[a] | ((flags > 1) & ~many)))
        crowd = (contents > CROWD)[a[ask]]
        gi, rb = request(ids[ask], dgs[ask], start[ask], count[ask], anchor[ask], crowd, many[ask], groups)
        kind += [2] * len(gi)
        size += [int(x) for x in np.array([b[1] for b in rb], np.int64)]
        return pa.table({"kind": pa.array(kind, pa.int32()), "g": pa.array([*g, *gi], pa.int32()), "n_bytes": pa.array(size, pa.int64()), "blob": pa.array([*blobs, *(b[0] for b in rb)], pa.binary())})

    return run


_ASK = (np.int64, np.int64, np.uint32, np.uint32, np.uint64, np.uint8, np.uint8)  # doc_id, dg, start, windows, anchor, crowded, known


def request(ids, dgs, start, count, anchor, crowd, known, groups: int) -> tuple[list[int], list[tuple[bytes, int]]]:
    from .removal import group_of

    g = group_of(ids, groups)
    order = np.lexsort((start, dgs, ids, g))
    cuts = np.concatenate([[0], np.flatnonzero(g[order][1:] != g[order][:-1]) + 1, [len(order)]])
    gi, out = [], []
    for s, e in zip(cuts[:-1], cuts[1:], strict=True):
        if e > s:
            own = order[s:e]
            gi.append(int(g[own[0]]))
            out.append((pack(ids[own], dgs[own], start[own].astype(np.uint32), count[own].astype(np.uint32), anchor[own], crowd[own].astype(np.uint8), known[own].astype(np.uint8)), int((count[own] + WIDTH).sum())))
    return gi, out


def _fetch(width: int, arrays: int, groups: int):
    """Cut the requested pieces out of the texts of one group; windows of crowded anchors become hashes."""

    def run(docs: pa.Table, asked: pa.Table) -> pa.Table:
        want: dict[tuple[int, int], list] = {}
        for blob in asked.column("blob").to_pylist():
            for i, d, *rest in zip(*(c.tolist() for c in unpack(blob, *_ASK)), strict=True):
                want.setdefault((i, d), []).append(rest)
        pieces: dict[int, list] = {}
        hashed: list[tuple] = []
        if want:
            for i, d, text in zip(docs.column("doc_id").to_pylist(), docs.column("dg").to_pylist(), docs.column("text"), strict=True):
                if (rows := want.pop((i, d), None)) is None:
                    continue
                raw = np.frombuffer(text.as_py().encode(), np.uint8)
                for start, count, anchor, crowd, known in rows:
                    if crowd:
                        s = np.arange(start, start + count)
                        hashed.append((np.full(count, i), np.full(count, d), s, span_hashes(raw, s, s + width, BASES[0]), span_hashes(raw, s, s + width, BASES[1])))
                    else:
                        pieces.setdefault(int((mix64(np.array([anchor], U)) >> U(33))[0] % U(arrays)), []).append((i, d, start, count, raw[start : start + count + width - 1]))
        kind, key, blobs = [], [], []
        for k, rows in pieces.items():
            ids, dgs, start, count = (np.array(c, np.int64) for c in list(zip(*rows, strict=True))[:4])
            kind.append(2)
            key.append(k)
            blobs.append(pack(ids, dgs, start.astype(np.uint32), count.astype(np.uint32), np.concatenate([r[4] for r in rows])))
        if hashed:
            ids, dgs, start, h1, h2 = (np.concatenate(c) for c in zip(*hashed, strict=True))
            one, many = _multiple([h1, h2], [ids, dgs, start], np.zeros(len(ids)))
            g, told = response(ids[many], dgs[many], start[many], np.ones(int(many.sum()), np.int64), groups)
            kind += [1] * len(g)
            key += g
            blobs += told
            pick = np.flatnonzero(one == np.arange(len(ids)))
            bucket = (mix64(h1[pick]) >> U(33)) % U(arrays)
            for k in np.unique(bucket):
                own = pick[bucket == k]
                kind.append(3)
                key.append(int(k))
                blobs.append(pack(ids[own], dgs[own], start[own].astype(np.uint32), h1[own], h2[own], many[own].astype(np.uint8)))
        return pa.table({"kind": pa.array(kind, pa.int32()), "key": pa.array(key, pa.int32()), "blob": pa.array(blobs, pa.binary())})

    return run


def _decide(width: int, groups: int):
    """One bucket: suffix arrays over pieces (kind 2), equal hashes (kind 3); responses (kind 1) pass through."""

    def run(t: pa.Table) -> pa.Table:
        kind = t.column("kind")[0].as_py()
        raw = t.column("blob").to_pylist()
        if kind == 1:
            return pa.table({"g": t.column("key"), "blob": t.column("blob")})
        if kind == 2:
            ids, dgs, start, count, text = (np.concatenate(c) for c in zip(*(unpack(b, np.int64, np.int64, np.uint32, np.uint32, np.uint8) for b in raw), strict=True))
            count = count.astype(np.int64)
            base = np.cumsum(count + width - 1) - (count + width - 1)
            may = np.zeros(len(text) + 1, np.int8)
            may[base] += 1
            may[base + count] -= 1
            found = repeated_starts(text, np.cumsum(may[:-1]).astype(bool), width)
            of = np.searchsorted(base, found, "right") - 1
            ids, dgs, start = ids[of], dgs[of], start[of].astype(np.int64) + found - base[of]
        else:
            ids, dgs, start, h1, h2, known = (np.concatenate(c) for c in zip(*(unpack(b, np.int64, np.int64, np.uint32, np.uint64, np.uint64, np.uint8) for b in raw), strict=True))
            _, many = _multiple([h1, h2], [ids, dgs, start], known)
            ids, dgs, start = ids[many], dgs[many], start[many]
        g, blobs = response(ids, dgs, start, np.ones(len(ids), np.int64), groups)
        return pa.table({"g": pa.array(g, pa.int32()), "blob": pa.array(blobs, pa.binary())})

    return run


def remove_repeated_bytes(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, n_bytes, n_removed, spans ([start, end) of removed bytes), kept (binary) for every document.

    A byte goes if a string of ``width`` bytes that covers it also starts anywhere else: in another document or
    elsewhere in the same one, overlaps included. Strings are judged on the input and never cross documents. A
    null text is empty. A document is the pair (doc_id, text): repeated rows are one document and get the same
    result each. A null doc_id is an id of its own. An empty table gives an empty result; other columns are not
    read.

    1. Each text falls into runs of windows that share the least hash of a 32-byte gram (equal windows share it,
       wherever they stand). A run is keyed by that anchor and a hash of its bytes.
    2. By anchor: runs whose bytes occur twice go whole. Where one anchor has different contents, those are asked
       for, one of each.
    3. Those pieces, and only those, meet in arrays of bounded size for two-stage suffix sorting; neighbours with
       a common prefix of ``width`` are repeats. Anchors with very many contents are decided by 128-bit hashes of
       their windows in buckets of their own.
    """
    rows = keyed(docs)
    total = text_bytes(docs)
    groups, buckets = group_count(total), max(8, -(-total // 80 // BUCKET))
    gathered = rows.mapInArrow(_gather(width, buckets, groups), "kind int, key int, blob binary")
    found = materialize(dealt(gathered, buckets, "kind", "key").groupBy("kind", "key").applyInArrow(_match_pieces(groups), "kind int, g int, n_bytes long, blob binary"), "suffix-found")
    asked = found.filter("kind = 2")
    arrays = max(8, -(-int(asked.agg(F.sum("n_bytes")).first()[0] or 0) // ARRAY))
    tasks = -(-groups // 8)
    pieces = dealt(with_groups(rows, groups), tasks, "g").groupBy("g").cogroup(dealt(asked.select("g", "blob"), tasks, "g").groupBy("g")).applyInArrow(_fetch(width, arrays, groups), "kind int, key int, blob binary")
    decided = dealt(pieces, arrays, "kind", "key").groupBy("kind", "key").applyInArrow(_decide(width, groups), "g int, blob binary")
    responses = found.filter("kind = 1").select("g", "blob").unionByName(decided)

    def cut(text: str | None, starts: np.ndarray) -> tuple:
        raw = (text or "").encode()
        s, e = spans_of(starts, width)
        kept, at = [], 0
        for a, b in zip(s.tolist(), e.tolist(), strict=True):
            kept.append(raw[at:a])
            at = b
        kept.append(raw[at:])
        body = b"".join(kept)
        return len(raw), len(raw) - len(body), [[a, b] for a, b in zip(s.tolist(), e.tolist(), strict=True)], body

    fields = [pa.field("n_bytes", pa.int64()), pa.field("n_removed", pa.int64()), pa.field("spans", pa.list_(pa.list_(pa.int32()))), pa.field("kept", pa.binary())]
    out = apply_removals(rows, responses, groups, cut, "n_bytes long, n_removed long, spans array<array<int>>, kept binary", fields)
    return out.withColumn("doc_id", null_id())


def brute_force(docs: list[tuple[int, str | None]], width: int = WIDTH) -> dict[int, tuple[int, int, int, str]]:
    """The same by definition, for small tests: doc_id -> (n_bytes, n_removed, n_spans, sha256 of what is kept)."""
    count: dict[bytes, int] = {}
    for _, text in docs:
        raw = (text or "").encode()
        for k in range(len(raw) - width + 1):
            count[raw[k : k + width]] = count.get(raw[k : k + width], 0) + 1
    out = {}
    for i, text in docs:
        raw = (text or "").encode()
        gone = np.zeros(len(raw) + 1, bool)
        for k in range(len(raw) - width + 1):
            if count[raw[k : k + width]] > 1:
                gone[k : k + width] = True
        kept = bytes(b for b, g in zip(raw, gone, strict=False) if not g)
        out[i] = (len(raw), int(gone.sum()), int((gone[:-1] & ~np.concatenate([[False], gone[:-2]])).sum()) if len(raw) else 0, hashlib.sha256(kept).hexdigest())
    return out


__all__ = ["anchor_runs", "brute_force", "read_response", "remove_repeated_bytes"]

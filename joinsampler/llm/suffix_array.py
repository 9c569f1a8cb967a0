"""Two-stage suffix sorting of a byte array, and common prefixes of neighbours."""

from __future__ import annotations

import numpy as np


def smaller_than_next(text: np.ndarray) -> np.ndarray:
    """Which suffixes are smaller than the suffix one byte shorter (the empty suffix is the smallest)."""
    n = len(text)
    step = np.zeros(n, np.int8)
    step[: n - 1] = np.sign(text[1:].astype(np.int16) - text[:-1].astype(np.int16))
    step[n - 1] = -1
    decided = np.where(step != 0, np.arange(n), n)
    return step[np.minimum.accumulate(decided[::-1])[::-1]] > 0


def word_ranks(text: np.ndarray) -> np.ndarray:
    """Dense rank of the 8 bytes from every position (zeros after the end)."""
    padded = np.concatenate([text, np.zeros(8, np.uint8)])
    word = np.zeros(len(text), np.uint64)
    for k in range(8):
        word = word << np.uint64(8) | padded[k : k + len(text)].astype(np.uint64)
    order = np.argsort(word)
    rank = np.empty(len(text), np.int64)
    rank[order] = np.concatenate([[0], np.cumsum(word[order][1:] != word[order][:-1])])
    return rank


def offsets(depth: int) -> list[int]:
    return [*range(0, depth - 7, 8), *([depth - 8] if depth % 8 else [])]


def sort_directly(idx: np.ndarray, ranks: np.ndarray, depth: int) -> np.ndarray:
    """``idx`` by the first ``depth`` bytes of their suffixes: words of 8 bytes, among ties only."""
    n = len(ranks)
    idx = idx[np.argsort(ranks[idx], kind="stable")]
    group = ranks[idx]
    tied = np.arange(len(idx))
    for o in offsets(depth)[1:]:
        change = np.concatenate([[True], group[tied][1:] != group[tied][:-1], [True]]) if len(tied) else np.zeros(1, bool)
        tied = tied[~(change[:-1] & change[1:])] if len(tied) else tied
        if not len(tied):
            break
        at = idx[tied] + o
        word = np.where(at < n, ranks[np.minimum(at, n - 1)] + 1, 0)
        # group numbers grow along idx, so a sort by (group, word) moves elements within their group only
        dense = np.concatenate([[0], np.cumsum(group[tied][1:] != group[tied][:-1])])
        order = np.argsort(dense << 32 | word, kind="stable")
        key = (dense << 32 | word)[order]
        idx[tied] = idx[tied][order]
        group[tied] = np.concatenate([[0], np.cumsum(key[1:] != key[:-1])])
    return idx


def suffix_array(text: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """(suffixes in the order of their first ``depth`` bytes at least, ranks of 8-byte words).

    Stage one sorts only the suffixes that are smaller than their successors. Stage two scans the buckets of
    first bytes from the left: each suffix places the one before it, if that is larger, next in its bucket.
    """
    n = len(text)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    small = smaller_than_next(text)
    ranks = word_ranks(text)
    direct = sort_directly(np.flatnonzero(small), ranks, depth)
    first = np.searchsorted(text[direct], np.arange(257))
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    waiting[int(text[n - 1])].append(np.array([n - 1]))
    out = []
    for c in range(256):
        large, front = waiting[c], np.concatenate(waiting[c]) if waiting[c] else np.zeros(0, np.int64)
        while len(front):
            before = front[front > 0] - 1
            front = before[(text[before] == c) & ~small[before]]
            large.append(front)
        own = np.concatenate([*large, direct[first[c] : first[c + 1]]])
        if not len(own):
            continue
        out.append(own)
        before = own[own > 0] - 1
        before = before[~small[before] & (text[before] > c)]
        to = text[before]
        order = np.argsort(to, kind="stable")
        before, to = before[order], to[order]
        cuts = np.concatenate([[0], np.flatnonzero(to[1:] != to[:-1]) + 1, [len(to)]])
        for s, e in zip(cuts[:-1], cuts[1:], strict=True):
            if e > s:
                waiting[int(to[s])].append(before[s:e])
    return np.concatenate(out).astype(np.int64), ranks


def repeated_starts(text: np.ndarray, may_start: np.ndarray, width: int) -> np.ndarray:
    """Positions where ``may_start`` whose ``width`` bytes also start at another such position."""
    order, ranks = suffix_array(text, width)
    order = order[may_start[order]]
    if len(order) < 2:
        return np.zeros(0, np.int64)
    like = np.arange(len(order) - 1)  # neighbours whose common prefix still goes on
    for o in offsets(width):
        like = like[ranks[order[like] + o] == ranks[order[like + 1] + o]]
    return np.unique(np.concatenate([order[like], order[like + 1]]))

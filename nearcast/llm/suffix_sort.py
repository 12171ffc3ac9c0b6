"""Two-stage suffix sorting of a byte block, and common prefixes of neighbours.

Stage one sorts directly only the suffixes that are smaller than their successors; stage two
scans the buckets of first bytes in order and induces all others from them. Order is exact up
to ``DEPTH`` bytes, which is all that common prefixes up to that length need.
"""

from __future__ import annotations

import numpy as np

DEPTH = 104
U = np.uint64


def eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on as a big-endian number, zeros after the end."""
    padded = np.concatenate((data, np.zeros(DEPTH + 8, np.uint8)))
    out = np.zeros(len(data) + DEPTH, U)
    for j in range(8):
        out |= padded[j : j + len(out)].astype(U) << U(56 - 8 * j)
    return out


def smaller_than_next(data: np.ndarray) -> np.ndarray:
    """Whether each suffix is smaller than the one that begins a byte later; the last one is not."""
    n = len(data)
    up = np.zeros(n, bool)
    differ = np.flatnonzero(data[1:] != data[:-1])
    if len(differ):
        at = np.searchsorted(differ, np.arange(n))
        inside = at < len(differ)
        where = differ[at[inside]]
        up[inside] = data[where] < data[where + 1]
    return up


def _direct(starts: np.ndarray, words: np.ndarray) -> np.ndarray:
    """``starts`` sorted by their first DEPTH bytes, eight at a time, ties only."""
    order = starts[np.argsort(words[starts], kind="stable")]
    key = words[order]
    group = np.concatenate(([0], np.cumsum(key[1:] != key[:-1])))
    for step in range(8, DEPTH, 8):
        size = np.bincount(group)
        tied = np.flatnonzero(size[group] > 1)
        if not len(tied):
            break
        sub, g = order[tied], group[tied]
        key = words[sub + step]
        by = np.lexsort((key, g))
        order[tied] = sub[by]
        key, g = key[by], g[by]
        new = np.zeros(len(order), bool)
        new[tied[1:]] = (g[1:] == g[:-1]) & (key[1:] != key[:-1])
        start = np.zeros(len(order), bool)
        start[1:] = group[1:] != group[:-1]
        group = np.cumsum(start | new)
    return order


def suffix_array(data: np.ndarray, words: np.ndarray | None = None) -> np.ndarray:
    n = len(data)
    if not n:
        return np.zeros(0, np.int64)
    words = eights(data) if words is None else words
    small = smaller_than_next(data)
    direct = _direct(np.flatnonzero(small), words)
    cut = np.searchsorted(data[direct], np.arange(257))
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    waiting[data[n - 1]].append(np.array([n - 1]))
    out = []
    for c in range(256):
        part = np.concatenate(waiting[c]) if waiting[c] else np.zeros(0, np.int64)
        bucket = []
        while len(part):  # larger suffixes of this bucket that begin with a run of its byte
            bucket.append(part)
            before = part[part > 0] - 1
            part = before[(data[before] == c) & ~small[before]]
        bucket.append(direct[cut[c] : cut[c + 1]])
        bucket = np.concatenate(bucket)
        out.append(bucket)
        before = bucket[bucket > 0] - 1
        before = before[data[before] > c]
        if len(before):
            first = data[before]
            by = np.argsort(first, kind="stable")
            before, first = before[by], first[by]
            edge = np.flatnonzero(np.concatenate(([True], first[1:] != first[:-1], [True])))
            for a, b in zip(edge[:-1], edge[1:], strict=True):
                waiting[first[a]].append(before[a:b])
        waiting[c] = []
    return np.concatenate(out)


def common_prefixes(order: np.ndarray, words: np.ndarray, n: int) -> np.ndarray:
    """Length of the common prefix of each suffix and the one before it, at most DEPTH; 0 for the first."""
    out = np.zeros(len(order), np.int64)
    left = np.arange(1, len(order))
    for step in range(0, DEPTH, 8):
        if not len(left):
            break
        x = words[order[left] + step] ^ words[order[left - 1] + step]
        same = x == 0
        out[left[same]] += 8
        x, done = x[~same], left[~same]
        zeros = np.zeros(len(x), np.int64)
        for shift in (56, 48, 40, 32, 24, 16, 8):
            zeros += (x >> U(shift)) == 0
        out[done] += zeros
        left = left[same]
    if len(order) > 1:  # zeros after the end are not bytes
        out[1:] = np.minimum(out[1:], n - np.maximum(order[1:], order[:-1]))
    return out

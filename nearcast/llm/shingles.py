"""Vectorised word shingles of a batch of texts.

Words are maximal runs of bytes outside ``[\\x20\\x09-\\x0D]`` after A-Z is lower-cased; a text's
set has its distinct shingles of ``width`` words, or, with fewer words, the whole sequence as one.
Shingles are 64-bit hashes of whole words, not of prefixes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
_rng = np.random.Generator(np.random.PCG64(7_919))
#: One odd multiplier, its inverse modulo 2**64, and a random value for each byte.
BASE = U(int(_rng.integers(1 << 62, 1 << 63)) | 1)
INVERSE = U(pow(int(BASE), -1, 1 << 64))
BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
BYTE = BYTE[LOWER]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (multiply, xor-shift)."""
    x = x ^ (x >> U(33))
    x = x * U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> U(33))
    x = x * U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U(33))


#: Powers that a worker keeps; a longer batch (one long text) computes its own and drops them.
KEPT_POWERS = 1 << 21
_powers: list[np.ndarray] = []


def _raised(n: int) -> list[np.ndarray]:
    out = []
    for base in (BASE, INVERSE):
        p = np.full(n, base, U)
        p[0] = 1
        out.append(np.multiply.accumulate(p))
    return out


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if n > KEPT_POWERS:
        up, down = _raised(n)
        return up, down
    if not _powers or len(_powers[0]) < n:
        _powers[:] = _raised(min(KEPT_POWERS, max(2 * n, 1 << 16)))
    return _powers[0][:n], _powers[1][:n]


def concatenated(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All texts in one array, a space after each, and where each begins (one more for the end)."""
    data = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    starts = np.zeros(len(texts) + 1, np.int64)
    np.cumsum([len(t) + 1 for t in texts], out=starts[1:])
    return data, starts


def words(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words, and the index of each text's first word (one more for the end)."""
    inside = ~SPACE[data]
    edge = np.flatnonzero(inside[1:] != inside[:-1]) + 1
    if inside[0]:
        edge = np.concatenate(([0], edge))
    begin, end = edge[::2], edge[1::2]
    up, down = powers(len(data))
    total = np.zeros(len(data) + 1, U)
    value = BYTE[data]
    value *= up
    np.cumsum(value, out=total[1:])
    del value
    hashed = mix((total[end] - total[begin]) * down[begin] + (end - begin).astype(U))
    return hashed, np.searchsorted(begin, starts)


def sets(texts: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of every text, and where each text's begin."""
    if not texts:
        return np.zeros(0, U), np.zeros(1, np.int64)
    data, starts = concatenated(texts)
    if not len(data):
        return np.zeros(0, U), np.zeros(len(texts) + 1, np.int64)
    w, first = words(data, starts)
    n = np.diff(first)
    short = np.flatnonzero((n > 0) & (n < width))
    rolled = w
    if len(w) >= width:
        rolled = np.zeros(len(w) - width + 1, U)
        for i in range(width):
            rolled = mix(rolled * U(3) + w[i : len(w) - width + 1 + i] + U(i))
    count = np.where(n >= width, n - width + 1, np.minimum(n, 1))
    out_at = np.zeros(len(texts) + 1, np.int64)
    np.cumsum(count, out=out_at[1:])
    out = np.empty(out_at[-1], U)
    keep = np.ones(len(w), bool)  # positions at which a shingle of one text begins
    for i in range(1, width):
        last = first[1:] - i
        keep[last[(last >= first[:-1]) & (last >= 0)]] = False
    full = np.repeat(n >= width, n)
    is_long = np.repeat(n >= width, count)
    out[is_long] = rolled[np.flatnonzero(keep & full)]
    for d in short:
        h = U(int(n[d]))
        for x in w[first[d] : first[d + 1]]:
            h = mix(np.array([h], U) * U(5) + x)[0]
        out[out_at[d]] = h
    for d in range(len(texts)):
        out[out_at[d] : out_at[d + 1]].sort()
    new = np.ones(len(out), bool)
    new[1:] = out[1:] != out[:-1]
    new[out_at[:-1][count > 0]] = True
    return out[new], np.concatenate(([0], np.cumsum(new)))[out_at]


def digests(features: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums of each set's hashed elements (both 0 for an empty set)."""
    out = []
    for salt in (U(0x9E3779B97F4A7C15), U(0xD1B54A32D192ED03)):
        total = np.zeros(len(features) + 1, U)
        np.cumsum(mix(features ^ salt), out=total[1:])
        out.append(total[at[1:]] - total[at[:-1]])
    return out[0], out[1]


#: Bytes of text that a kernel takes at once: it holds some ten 64-bit numbers for each of them.
BATCH = 1 << 20


def batches(texts: list[bytes | None], most: int = BATCH):
    """Slices (lo, hi) of a list of texts with at most ``most`` bytes each, one text at least."""
    return cuts(np.array([len(t or b"") for t in texts], np.int64), most)


def cuts(sizes: np.ndarray, most: int = BATCH):
    """Slices (lo, hi) of consecutive sizes that sum up to ``most`` at most, one at least."""
    ends, lo = np.cumsum(sizes + 1), 0
    while lo < len(sizes):
        base = int(ends[lo - 1]) if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, base + most, side="right")))
        yield lo, hi
        lo = hi


def sliced(column: pa.Array, most: int = BATCH):
    """(lo, hi, texts as bytes, null as empty) of slices of a column; only one slice is ever unpacked."""
    column = column.cast(pa.binary())
    for lo, hi in cuts(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64), most):
        yield lo, hi, [t or b"" for t in column.slice(lo, hi - lo).to_pylist()]

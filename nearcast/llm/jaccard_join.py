"""N-gram Jaccard join by PartEnum signatures.

Sets whose sizes can be similar enough share a size band, in which the threshold becomes a
largest symmetric difference k. A band's features are dealt over ``n1`` partitions of ``N2``
parts; a signature is one partition with ``N2 - K2`` of its parts. With ``n1 (K2 + 1) > k`` some
partition holds at most K2 differences, so two similar sets agree on one of its subsets: they
share a signature. All that follows is exact.

1. Signatures are packed into one array a batch and bucket. Sets that share one form a group;
   equal groups (near copies agree on many signatures) are one.
2. A group's sets meet with bitmaps that bound the symmetric difference from below, of a few
   bits for each allowed difference. Pairs that size and bitmap leave are links between
   candidates; a task passes on a star for each of its components, not the pairs.
3. Linked sets form candidate components (star contraction over slim links).
4. A candidate component of bounded size goes to one task with its texts, which compares sets by
   size, by bitmap, then exactly.
5. A larger component is split into blocks, solved block by block, then between blocks for the
   pairs not yet connected; any number of members is handled, never all in one task.

An empty set links with nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm import shingles
from nearcast.llm.common import BROADCAST_ROWS, attach, documents, light, unused, written
from nearcast.llm.components import components

U = np.uint64
N2, K2 = 3, 1
#: Sampled share of the texts, and how often a shingle has to be seen there to stay out of signatures.
COMMON_SHARE, COMMON_LEAST, COMMON_MOST = 0.02, 4, 65_536
WEAK = 1
#: Members and shingles of a candidate component that one task solves at once.
TASK_SETS, TASK_SHINGLES = 8_192, 4_000_000
#: Members of a group that one task compares; a larger one links all of its sets as candidates.
GROUP_SETS = 16_384
#: Packed bytes of signatures that one task takes, and rows of groups compared at once.
TASK_BYTES, TASK_ROWS = 32 << 20, 1 << 17
#: Bytes of text whose signatures are made at once: more of them repeat within a larger batch.
SIGNED = 2 << 20
#: Bits of the bitmap that bounds a symmetric difference from below.
SKETCH_BITS = 4_096


def _utf8(column: pa.ChunkedArray | pa.Array) -> list[bytes]:
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


def slack(n1: np.ndarray) -> np.ndarray:
    """Partitions beyond the least number that must be there."""
    return np.where(n1 > 4, -(-n1 * 12 // 100) + 1, 0)


class Bands:
    """Size bands and their parameters for the threshold ``num / den``."""

    def __init__(self, num: int, den: int) -> None:
        self.num, self.den, self.tops = num, den, [1]

    def of(self, sizes: np.ndarray) -> np.ndarray:
        most = int(sizes.max(initial=1))
        while self.tops[-1] < most or len(self.tops) < 2:
            self.tops.append((self.tops[-1] + 1) * self.den // self.num)
        return np.searchsorted(np.array(self.tops), sizes)

    def partitions(self, bands: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """n1 of each band and how many of them are slack; 0 where only equal sets are similar, which need no signature."""
        tops = self.tops + [(self.tops[-1] + 1) * self.den // self.num]
        # similar: |A - B| + |B - A| <= (|A| + |B|) (den - num) / (den + num)
        k = np.array([2 * t * (self.den - self.num) // (self.den + self.num) for t in tops])
        n1 = np.where(k == 0, 0, -(-(k + 1) // (K2 + 1)))
        return (n1 + slack(n1))[bands], slack(n1)[bands]


def signatures(features: np.ndarray, at: np.ndarray, bands: Bands, common: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """All needed signatures of all sets, and the index of the set of each.

    Signatures over fewer than ``WEAK`` features are shared by many unlike sets. Two similar sets
    agree in more partitions than there is ``slack``; so a set with no more weak partitions than
    that has a strong signature in common with each of its partners, and its weak ones go. The
    others keep theirs: what two such sets share stays shared.
    """
    sizes = np.diff(at)
    own = bands.of(np.maximum(sizes, 1))
    out, holders = [], []
    mixed = shingles.mix(features ^ U(0xA0761D6478BD642F))
    weight = shingles.mix(features ^ U(0xE7037ED1A0B428DB))
    halves = [(weight & U((1 << 26) - 1)).astype(np.float64), ((weight >> U(26)) & U((1 << 26) - 1)).astype(np.float64)]
    for step in (0, 1):  # its own band as the larger set, the next one as the smaller
        band = own + step
        n1, spare = bands.partitions(band)
        n1 = np.where(sizes > 0, n1, 0)
        parts = n1 * N2
        first = np.zeros(len(sizes) + 1, np.int64)
        np.cumsum(parts, out=first[1:])
        if not first[-1]:
            continue
        per = np.repeat(parts, sizes)
        on = per > 0
        if common is not None and len(common):
            on &= common[np.minimum(np.searchsorted(common, features), len(common) - 1)] != features
        cell = np.repeat(first[:-1], sizes)[on] + (((mixed[on] >> U(32)) * per[on].astype(U)) >> U(32)).astype(np.int64)
        sums = [np.bincount(cell, h[on], first[-1]).astype(np.int64).astype(U) for h in halves]
        total = (shingles.mix(sums[0] + U(1)) + sums[1] * U(0x9FB21C651E98DF25)).reshape(-1, N2)
        holder = np.repeat(np.arange(len(sizes)), n1)
        held = np.bincount(cell, minlength=first[-1]).reshape(-1, N2)
        weak_at = (held.sum(1, keepdims=True) - held < WEAK).any(1)
        drops = np.bincount(holder[weak_at], minlength=len(sizes)) <= spare
        place = np.arange(len(total)) - np.repeat(first[:-1] // N2, n1)
        for left_out in range(N2):
            kept = total[:, [i for i in range(N2) if i != left_out]]
            s = shingles.mix(kept[:, 0]) * U(3) + kept[:, 1]
            s = shingles.mix(s + shingles.mix((place * N2 + left_out).astype(U) * U(4096) + band[holder].astype(U)))
            stays = (held.sum(1) - held[:, left_out] >= WEAK) | ~drops[holder]
            out.append(s[stays])
            holders.append(holder[stays])
    if not out:
        return np.zeros(0, U), np.zeros(0, np.int64)
    return np.concatenate(out), np.concatenate(holders)


def packed(sig: np.ndarray, vertex: np.ndarray) -> bytes:
    """Signatures cut to 48 bits (the bucket tells them apart further; a clash only adds a candidate), beside indices into the distinct vertices."""
    table, at = np.unique(vertex, return_inverse=True)
    kind = "<u2" if len(table) <= 1 << 16 else "<u4"
    six = np.ascontiguousarray(sig.astype("<u8")).view(np.uint8).reshape(-1, 8)[:, 2:]
    head = np.array([len(sig), len(table), np.dtype(kind).itemsize], "<i8").tobytes()
    return head + table.astype("<i8").tobytes() + at.astype(kind).tobytes() + six.tobytes()


def unpacked(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    n, m, size = np.frombuffer(data, "<i8", 3).tolist()
    table = np.frombuffer(data, "<i8", m, 24)
    at = np.frombuffer(data, f"<u{size}", n, 24 + 8 * m)
    six = np.frombuffer(data, np.uint8, 6 * n, 24 + 8 * m + size * n).reshape(n, 6)
    sig = np.zeros((n, 8), np.uint8)
    sig[:, 2:] = six
    return sig.view("<u8")[:, 0].astype(U), table[at]


OUT = pa.schema([("bucket", pa.int32()), ("data", pa.binary())])


def _frequent(texts: DataFrame, width: int) -> np.ndarray:
    """Shingles common in a sample of the texts, at most COMMON_MOST.

    Signatures leave them out: what two sets differ in outside any fixed list of features is no
    more than what they differ in at all, so no pair is lost whatever the list is; but passages
    that many texts share no longer fill partitions alone.
    """

    def run(it):
        for batch in it:
            for *_, t in shingles.sliced(batch.column(0), SIGNED):
                f, n = np.unique(shingles.sets(t, width)[0], return_counts=True)
                f, n = f[n > 1], n[n > 1]  # a shingle once in a batch is rarely common
                yield pa.RecordBatch.from_arrays([pa.array(f.view(np.int64)), pa.array(n, pa.int64())], names=["f", "n"])

    counts = texts.select("text").sample(COMMON_SHARE, seed=3).mapInArrow(light(run), "f long, n long").groupBy("f").agg(F.sum("n").alias("n"))
    top = counts.where(F.col("n") >= COMMON_LEAST).orderBy(F.desc("n"), "f").limit(COMMON_MOST).collect()
    return np.array(sorted(r.f for r in top), np.int64).view(U)


def _signature_batches(width: int, num: int, den: int, buckets: int, common: np.ndarray):
    def run(it):
        bands = Bands(num, den)
        for batch in it:
            for *_, texts in shingles.sliced(batch.column(0), SIGNED):
                features, at = shingles.sets(texts, width)
                vertex = shingles.digests(features, at)[0].astype(np.int64)
                distinct = np.unique(vertex, return_index=True)[1]  # equal sets once
                once = np.zeros(len(vertex), bool)
                once[distinct] = True
                keep = np.repeat(once, np.diff(at))
                sizes = np.where(once, np.diff(at), 0)
                sig, holder = signatures(features[keep], np.concatenate(([0], np.cumsum(sizes))), bands, common)
                if not len(sig):
                    continue
                v = vertex[holder]
                to = (sig % U(buckets)).astype(np.int32)
                order = np.argsort(to, kind="stable")
                sig, v, to = sig[order], v[order], to[order]
                cut = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1], [True])))
                rows = [(int(to[a]), packed(sig[a:b], v[a:b])) for a, b in zip(cut[:-1], cut[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), OUT.types, strict=True)], schema=OUT)

    return run


def groups_of(sig: np.ndarray, vertex: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(group, vertex, size of the group) of the distinct groups of two or more sets that share a signature.

    A group's id is a hash of its sets; two groups with one id would be compared as one, which loses nothing.
    """
    order = np.lexsort((vertex, sig))
    s, v = sig[order], vertex[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (v[1:] != v[:-1])
    s, v = s[new], v[new]
    first = np.flatnonzero(np.concatenate(([True], s[1:] != s[:-1]))) if len(s) else np.zeros(0, np.int64)
    size = np.diff(np.concatenate((first, [len(s)])))
    if not len(first):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    group = shingles.mix(np.add.reduceat(shingles.mix(v.view(U)), first) + size.astype(U))
    several = np.flatnonzero(size > 1)
    several = several[np.unique(group[several], return_index=True)[1]]
    n = size[several]
    at = np.repeat(first[several], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    return np.repeat(group[several].view(np.int64), n), v[at], np.repeat(n, n)


def _groups(it):
    """(group, vertex) of a bucket's groups; of one too large for a task, links to its first set (group 0, and to)."""
    found = [unpacked(data) for batch in it for data in batch.column(1).to_pylist()]
    if not found:
        return
    group, vertex, size = groups_of(np.concatenate([s for s, _ in found]), np.concatenate([v for _, v in found]))
    del found
    large = size > GROUP_SETS
    head = vertex[np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))[np.cumsum(np.concatenate(([True], group[1:] != group[:-1]))) - 1]] if len(group) else vertex
    group, to = np.where(large, 0, group), np.where(large, head, 0)
    for i in range(0, len(group), 1 << 18):
        cut = slice(i, i + (1 << 18))
        yield pa.RecordBatch.from_arrays([pa.array(x[cut]) for x in (group, vertex, to)], names=["group", "vertex", "to"])


def sketch_bits(sizes: np.ndarray, num: int, den: int) -> np.ndarray:
    """Bits of each set's bitmap: a power of two, some four for each difference that a similar set may have."""
    k = np.maximum(16, 2 * sizes * (den - num) // (den + num))
    return 1 << np.ceil(np.log2(4 * k)).astype(np.int64)


def sketches(features: np.ndarray, at: np.ndarray, num: int, den: int) -> list[bytes]:
    """Parities of hashed features; of two sets' bitmaps no more bits differ than features do."""
    sizes = np.diff(at)
    bits = sketch_bits(sizes, num, den)
    first = np.concatenate(([0], np.cumsum(bits)))
    cell = np.repeat(first[:-1], sizes) + (shingles.mix(features ^ U(0x8EBC6AF09C88C6E3)) & (np.repeat(bits, sizes) - 1).astype(U)).astype(np.int64)
    odd = np.zeros(first[-1], np.uint8)
    one, times = np.unique(cell, return_counts=True)
    odd[one] = times & 1
    data, first = np.packbits(odd, bitorder="little").tobytes(), first // 8
    return [data[a:b] for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]


def folded(rows: list[bytes]) -> np.ndarray:
    """Bitmaps as rows of 64-bit words, the wider ones folded to the narrowest."""
    width = min(map(len, rows)) // 8
    out = np.empty((len(rows), width), U)
    for size in {len(r) for r in rows}:
        own = [i for i, r in enumerate(rows) if len(r) == size]
        out[own] = np.bitwise_xor.reduce(np.frombuffer(b"".join([rows[i] for i in own]), U).reshape(len(own), -1, width), axis=1)
    return out


def near_pairs(sizes: np.ndarray, bits: np.ndarray, num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect what pairs within size and bitmap bounds connect: each set once, from the first one that finds it."""
    rest, a, b = np.argsort(sizes, kind="stable"), [], []
    queue: list[int] = []
    while len(rest):
        if not queue:
            queue.append(int(rest[0]))
            rest = rest[1:]
        i = queue.pop()
        s = sizes[rest]
        near = np.flatnonzero((np.minimum(s, sizes[i]) * den >= num * np.maximum(s, sizes[i])))
        if len(near):
            differ = np.bitwise_count(bits[rest[near]] ^ bits[i]).sum(1, dtype=np.int64)
            near = near[differ * (den + num) <= (s[near] + sizes[i]) * (den - num)]
        if len(near):
            found = rest[near]
            a.append(np.full(len(found), i))
            b.append(found)
            queue += found.tolist()
            rest = np.delete(rest, near)
    if not a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(a), np.concatenate(b)


def _compared(num: int, den: int):
    """A task's kernel over rows sorted by group: (group, vertex, n, sketch); links between candidates."""

    def links(rows: list[tuple]):
        vertex, n, data = rows
        if len(vertex) == 2:
            a, b = int(n[0]), int(n[1])
            if min(a, b) * den < num * max(a, b):
                return None
            x, y = data
            while len(x) > len(y):
                x = (int.from_bytes(x[: len(x) // 2], "little") ^ int.from_bytes(x[len(x) // 2 :], "little")).to_bytes(len(x) // 2, "little")
            while len(y) > len(x):
                y = (int.from_bytes(y[: len(y) // 2], "little") ^ int.from_bytes(y[len(y) // 2 :], "little")).to_bytes(len(y) // 2, "little")
            differ = (int.from_bytes(x, "little") ^ int.from_bytes(y, "little")).bit_count()
            return [(vertex[0], vertex[1])] if differ * (den + num) <= (a + b) * (den - num) else None
        i, j = near_pairs(n, folded(data), num, den)
        return list(zip(vertex[i].tolist(), vertex[j].tolist(), strict=True)) if len(i) else None

    def flush(group, vertex, n, data):
        cut = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1], [True])))
        out: list[tuple] = []
        for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            if hi - lo > 1:
                out += links((vertex[lo:hi], n[lo:hi], data[lo:hi])) or []
        if out:
            pairs = np.unique(np.sort(np.array(out, np.int64), axis=1), axis=0)
            names, at = np.unique(pairs, return_inverse=True)
            label, (x, y) = np.arange(len(names)), at.reshape(-1, 2).T
            while True:  # the least of each component, by pairs
                before = label.copy()
                least = np.minimum(label[x], label[y])
                np.minimum.at(label, x, least)
                np.minimum.at(label, y, least)
                label = label[label]
                if (label == before).all():
                    break
            own = np.flatnonzero(label != np.arange(len(names)))
            yield pa.RecordBatch.from_arrays([pa.array(names[own]), pa.array(names[label[own]])], names=["a", "b"])

    def run(it):
        held: list[tuple] = []
        rows = 0
        for batch in it:
            group, vertex, n = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            held.append((group, vertex, n, batch.column(3).to_pylist()))
            rows += len(group)
            if rows < TASK_ROWS:
                continue
            group, vertex, n = (np.concatenate([h[i] for h in held]) for i in range(3))
            data = [x for h in held for x in h[3]]
            last = int(np.searchsorted(group, group[-1]))  # the last group may go on
            if last:
                yield from flush(group[:last], vertex[:last], n[:last], data[:last])
            held, rows = [(group[last:], vertex[last:], n[last:], data[last:])], len(group) - last
        if held:
            yield from flush(*(np.concatenate([h[i] for h in held]) for i in range(3)), [x for h in held for x in h[3]])

    return run


SLIM = "row long, n_shingles long, vertex long, check long, sketch binary"


def _slim_batches(width: int, num: int, den: int):
    def run(it):
        for batch in it:
            parts = []
            for *_, texts in shingles.sliced(batch.column(1)):
                features, at = shingles.sets(texts, width)
                a, b = shingles.digests(features, at)
                parts.append((np.diff(at), a.astype(np.int64), b.astype(np.int64), sketches(features, at, num, den)))
            n, a, b = (np.concatenate([p[i] for p in parts]) if parts else np.zeros(0, np.int64) for i in range(3))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a), pa.array(b), pa.array([x for p in parts for x in p[3]], pa.binary())], names=["row", "n_shingles", "vertex", "check", "sketch"])

    return run


class Sets:
    """Sets of one task, with sizes and bitmaps."""

    def __init__(self, sets: list[np.ndarray]) -> None:
        self.sets = sets
        self.sizes = np.array([len(s) for s in sets], np.int64)
        self.bits = np.zeros((len(sets), SKETCH_BITS // 64), U)
        for i, s in enumerate(sets):
            odd = np.bincount((shingles.mix(s) % U(SKETCH_BITS)).astype(np.int64), minlength=SKETCH_BITS) & 1
            self.bits[i] = np.packbits(odd.astype(np.uint8)).view(U)
        self.parent = np.arange(len(sets))

    def root(self, i: int) -> int:
        while self.parent[i] != i:
            self.parent[i] = self.parent[self.parent[i]]
            i = self.parent[i]
        return int(i)

    def similar(self, i: int, j: int, num: int, den: int) -> bool:
        a, b = self.sets[i], self.sets[j]
        if len(a) > len(b):
            a, b = b, a
        at = np.searchsorted(b, a)
        both = int((b[np.minimum(at, len(b) - 1)] == a).sum())
        return den * both >= num * (len(a) + len(b) - both)

    def solve(self, num: int, den: int, split: int | None = None, group: np.ndarray | None = None) -> None:
        """Unite linked sets; with ``split`` only pairs across it; with ``group`` only pairs of different groups."""
        order = np.argsort(self.sizes, kind="stable")
        sizes = self.sizes[order]
        root = np.array([self.root(i) for i in range(len(order))])
        if group is not None:  # what is connected already
            lead: dict = {}
            for i, g in enumerate(group.tolist()):
                j = lead.setdefault(g, i)
                self.parent[self.root(i)] = self.root(j)
            root = np.array([self.root(i) for i in range(len(order))])
        for at in range(len(order)):
            i = int(order[at])
            lo = int(np.searchsorted(sizes, -(-num * sizes[at] // den)))
            js = order[lo:at]
            if split is not None:
                js = js[(js < split) != (i < split)]
            js = js[root[js] != root[i]]
            if not len(js) or not sizes[at]:
                continue
            differ = np.bitwise_count(self.bits[js] ^ self.bits[i]).sum(1, dtype=np.int64)
            js = js[differ * (den + num) <= (self.sizes[js] + sizes[at]) * (den - num)]
            for j in js:
                if root[j] != root[i] and self.similar(i, int(j), num, den):
                    a, b = min(root[i], root[j]), max(root[i], root[j])
                    root[root == b] = a
        self.parent = root


def _solved(width: int, num: int, den: int, pairs: bool):
    """A task's kernel over rows sorted by unit: (unit, side, vertex, check, known, text)."""

    def flush(rows: list) -> list[tuple]:
        parts = [shingles.sets([r[5] for r in rows[lo:hi]], width) for lo, hi in shingles.batches([r[5] for r in rows])]
        features = np.concatenate([f for f, _ in parts])
        at = np.concatenate(([0], np.cumsum(np.concatenate([np.diff(x) for _, x in parts]))))
        a, b = shingles.digests(features, at)
        seen: dict = {}
        for i, r in enumerate(rows):  # a text counts if it is the one the member was listed for
            if int(a[i].astype(np.int64)) == r[2] and int(b[i].astype(np.int64)) == r[3]:
                seen.setdefault((r[1], r[2], r[3]), i)
        keys = sorted(seen)
        own = Sets([features[at[seen[k]] : at[seen[k] + 1]] for k in keys])
        split = next((i for i, k in enumerate(keys) if k[0] == 1), len(keys)) if pairs else None
        known = [rows[seen[k]][4] for k in keys]
        number = {c: i for i, c in enumerate(sorted(set(known)))} if pairs else {}
        group = np.array([number[c] for c in known]) if pairs else None
        own.solve(num, den, split if pairs and 0 < split < len(keys) else None, group)
        return [(k[1], k[2], keys[own.parent[i]][1], keys[own.parent[i]][2]) for i, k in enumerate(keys)]

    def run(it):
        rows: list = []
        for batch in it:
            out = []
            cols = [batch.column(i).to_pylist() for i in range(5)] + [_utf8(batch.column(5))]
            if pairs:  # a class is a set's identity
                cols[4] = [(c["vertex"], c["check"]) for c in cols[4]]
            for r in zip(*cols, strict=True):
                if rows and rows[-1][0] != r[0]:
                    out += flush(rows)
                    rows = []
                rows.append(r)
            yield from _rows(out)
        if rows:
            yield from _rows(flush(rows))

    return run


def _rows(out: list[tuple]):
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["vertex", "check", "to_vertex", "to_check"])


SOLVED = "vertex long, check long, to_vertex long, to_check long"


def _class_id(vertex: str, check: str):
    """A set's identity: both of its 64-bit hashes."""
    return F.struct(F.col(vertex).alias("vertex"), F.col(check).alias("check"))


def classes(docs: DataFrame, width: int = 3, num: int = 9, den: int = 10, task_sets: int = TASK_SETS, task_shingles: int = TASK_SHINGLES) -> tuple[DataFrame, DataFrame]:
    """(rows, roots): every row's set (row, doc_id, n_shingles, set), and (set, root) of linked sets.

    ``docs`` is read twice for signatures and once more for the texts of candidates.
    """
    spark = docs.sparkSession
    texts = docs.select("doc_id", F.col("text").cast("binary").alias("text"))
    numbered = texts.withColumn("row", F.monotonically_increasing_id())
    # the native hash of the text finds it again, so that rows without or with one id do not meet each other's texts
    ids = numbered.select(F.struct("row", "doc_id", F.xxhash64("text").alias("th")).alias("row"), "text")
    slim = ids.mapInArrow(light(_slim_batches(width, num, den)), SLIM.replace("row long", "row struct<row:long,doc_id:long,th:long>"))
    whole = written(slim.select("row.row", "row.doc_id", "row.th", "n_shingles", "vertex", "check", "sketch"))
    slim = whole.drop("sketch")
    sets = written(whole.where("n_shingles > 0").groupBy("vertex", "check").agg(
        F.first("n_shingles").alias("n"), F.min_by("row", F.struct(F.col("doc_id").isNull(), "row")).alias("row"), F.first("sketch").alias("sketch")))
    features = sets.agg(F.sum("n")).first()[0] or 0
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-8 * features // TASK_BYTES))
    found = texts.select("text").mapInArrow(light(_signature_batches(width, num, den, parts, _frequent(texts, width))), "bucket int, data binary")
    groups = written(found.repartition(parts, "bucket").mapInArrow(light(_groups), "group long, vertex long, to long"))
    known = sets.select("vertex", "n", "sketch")
    met = groups.where("group != 0").select("group", "vertex").distinct().join(known, "vertex").select("group", "vertex", "n", "sketch")
    near = met.repartition("group").sortWithinPartitions("group").mapInArrow(light(_compared(num, den)), "a long, b long")
    links = near.unionByName(groups.where("group = 0").select(F.col("vertex").alias("a"), F.col("to").alias("b")))
    cc = written(components(links))
    sets = sets.drop("sketch")
    members = written(sets.join(cc, "vertex").select("vertex", "check", "n", "root", "row"))
    sizes = members.groupBy("root").agg(F.count(F.lit(1)).alias("group_size"), F.sum("n").alias("total"))
    fits = (F.col("group_size") <= task_sets) & (F.col("total") <= task_shingles)
    large = written(sizes.where(~fits))
    has_large = large.limit(1).count() > 0
    small = members.join(large.select("root"), "root", "left_anti") if has_large else members
    rows = slim.select("row", "doc_id", "th").join(small, "row").select("doc_id", "th", F.col("root").alias("unit"), F.lit(0).alias("side"), "vertex", "check", F.lit(0).cast("long").alias("known"))
    found = _solve(texts, rows, width, num, den, False)
    if has_large:
        found = found.unionByName(_solve_large(texts, slim, members.join(large.select("root"), "root"), width, num, den, task_sets, task_shingles))
    found = written(found)
    edges = found.select(_class_id("vertex", "check").alias("a"), _class_id("to_vertex", "to_check").alias("b"))
    roots = components(edges) if has_large else edges.select(F.col("a").alias("vertex"), F.col("b").alias("root"))
    return slim.withColumn("set", _class_id("vertex", "check")), roots.select(F.col("vertex").alias("set"), "root")


def _solve(texts: DataFrame, rows: DataFrame, width: int, num: int, den: int, pairs: bool) -> DataFrame:
    """Fetch the members' texts, bring each unit together and solve it."""
    rows = written(rows)
    side = rows.withColumnsRenamed({"doc_id": "__id", "th": "__th"})
    if rows.count() <= BROADCAST_ROWS:
        side = F.broadcast(side)
    got = texts.join(side, texts["doc_id"].eqNullSafe(F.col("__id")) & (F.xxhash64("text") == F.col("__th")))
    parts = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = got.select("unit", "side", "vertex", "check", "known", "text").repartition(parts, "unit").sortWithinPartitions("unit")
    return dealt.mapInArrow(light(_solved(width, num, den, pairs)), SOLVED)


def _solve_large(texts, slim, members, width, num, den, task_sets, task_shingles) -> DataFrame:
    """Components too large for a task: blocks first, then pairs of blocks for what is still apart."""
    spark = texts.sparkSession
    total = members.agg(F.sum("n"), F.count(F.lit(1)), F.max("n")).first()
    per = max(1, min(task_sets // 2, task_shingles // max(1, 2 * total[2]), int(task_shingles // 2 // max(1, total[0] / total[1]))))
    blocks = members.groupBy("root").agg(F.count(F.lit(1)).alias("c"))
    blocked = members.join(F.broadcast(blocks), "root") if blocks.count() <= BROADCAST_ROWS else members.join(blocks, "root")
    blocked = blocked.withColumn("block", F.pmod(F.xxhash64("vertex"), F.ceil(F.col("c") / per)).cast("long"))
    blocked = written(blocked)
    ids = slim.select("row", "doc_id", "th")
    inner = blocked.join(ids, "row").select("doc_id", "th", F.xxhash64("root", "block").alias("unit"), F.lit(0).alias("side"), "vertex", "check", F.lit(0).cast("long").alias("known"))
    found = written(_solve(texts, inner, width, num, den, False))
    while True:
        edges = found.select(_class_id("vertex", "check").alias("a"), _class_id("to_vertex", "to_check").alias("b"))
        known = written(components(edges).distinct())
        state = written(blocked.withColumn("set", _class_id("vertex", "check")).join(known.withColumnRenamed("vertex", "set").withColumnRenamed("root", "known"), "set", "left")
                        .withColumn("known", F.coalesce("known", "set")))
        # one round of leaders: the first of each class and block meet in one smaller problem
        lead = written(state.groupBy("root", "known").agg(F.min_by("vertex", "set").alias("vertex"), F.min_by("check", "set").alias("check"), F.min_by("row", "set").alias("row"), F.min_by("n", "set").alias("n")))
        fits = lead.groupBy("root").agg(F.count(F.lit(1)).alias("c"), F.sum("n").alias("t")).where((F.col("c") <= task_sets) & (F.col("t") <= task_shingles) & (F.col("c") > 1))
        rows = lead.join(fits.select("root"), "root").join(ids, "row").select("doc_id", "th", F.col("root").alias("unit"), F.lit(0).alias("side"), "vertex", "check", F.lit(0).cast("long").alias("known"))
        more = written(_solve(texts, rows, width, num, den, False).where("vertex != to_vertex or check != to_check"))
        if more.limit(1).count() == 0:
            break
        found = written(found.unionByName(more))
    # pairs of blocks that still hold different classes
    open_ = state.groupBy("root").agg(F.count_distinct("known").alias("k")).where("k > 1").select("root")
    state = state.join(open_, "root")
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("c") / per).cast("long") - 1)).alias("other")
    wide = state.select("*", other).where("other != block")
    wide = wide.select("row", "root", "vertex", "check", "known", F.least("block", "other").alias("x"), F.greatest("block", "other").alias("y"), (F.col("block") > F.col("other")).cast("int").alias("side"))
    rows = wide.join(ids, "row").select("doc_id", "th", F.xxhash64("root", "x", "y").alias("unit"), "side", "vertex", "check", "known")
    return found.unionByName(_solve(texts, rows, width, num, den, True))


def join(docs: DataFrame, width: int = 3, num: int = 9, den: int = 10, **limits: int) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id.

    Two texts link when ``den * intersection >= num * union``. A null text counts as empty; an
    empty set links with nothing, so its component is its own doc_id. component_id is the smallest
    doc_id of the rows reachable, null only if all of these are null. Repeated rows are one class.
    An empty table gives an empty result; extra columns are ignored.
    """
    slim, roots = classes(docs, width, num, den, **limits)
    roots = written(roots.distinct())
    sets = slim.where("n_shingles > 0").groupBy("set").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("group_size"))
    rooted = written(sets.join(roots, "set", "left").withColumn("root", F.coalesce("root", "set")))
    per_root = written(rooted.groupBy("root").agg(F.min("least").alias("component_id"), F.sum("group_size").alias("group_size")))
    by_set = written(rooted.select("set", "root", F.col("group_size").alias("own")).join(per_root.select("root", "component_id"), "root").select("set", "component_id", F.col("own").alias("group_size")))
    full = attach(slim.where("n_shingles > 0").select("doc_id", "n_shingles", "set"), by_set, "set", max(1, slim.count()))
    empty = slim.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return full.select("doc_id", "n_shingles", "component_id").unionByName(empty)


def one_of_each(docs: DataFrame, width: int = 5, num: int = 8, den: int = 10) -> DataFrame:
    """``docs`` with one row of each component, columns unchanged.

    The row with the smallest doc_id stays, any doc_id before a null one, and of equal ones the
    first row. Rows, not doc_ids, are told apart: repeated and null ids lose nothing else. Rows
    with an empty set all stay. Rows to drop are joined by broadcast when few, else by shuffle.
    """
    (row,) = unused(docs.columns, "__row")
    keyed = written(docs.withColumn(row, F.monotonically_increasing_id()))  # once: every read sees the same keys
    found = written(join(keyed.select(F.col(row).alias("doc_id"), "text"), width, num, den).select(F.col("doc_id").alias("row"), "component_id"))
    own = found.join(keyed.select(F.col(row).alias("row"), "doc_id"), "row")
    least = own.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row")).alias("stays"))
    drops = written(found.select("row").join(least.select(F.col("stays.row").alias("row")), "row", "left_anti").withColumnRenamed("row", row))
    side = F.broadcast(drops) if drops.count() <= BROADCAST_ROWS else drops
    return keyed.join(side, row, "left_anti").select(*docs.columns)


def op8_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(documents(spark, sf_dir))

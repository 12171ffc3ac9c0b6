"""Suffix-array dedup: remove bytes covered by a string of ``length`` bytes that starts earlier.

1. Every window of ``length`` bytes has an anchor: its leftmost smallest hashed ``GRAM``-byte
   string. The anchor depends on the window's bytes alone, so equal windows have equal anchors,
   and about one position in 37 is one. A run of windows with one anchor is an occurrence; its
   bytes from the first window's start to the last one's end are its context.
2. Occurrences are dealt by anchor. Of those with equal contexts all but the first are covered
   at once (already within a batch, so a hot passage moves one row a batch).
3. Where an anchor has different contexts, one of each goes with its bytes to a block, whose
   suffixes are sorted in two stages (``suffix_sort``). Neighbours with a common prefix of
   ``length`` bytes or more are equal windows; all but the earliest are covered.
4. Covered intervals meet their document's text again, which is then cut.

Anchors that a sample shows with very many occurrences are dealt window by window instead,
pre-aggregated, so that no task gathers all contexts around a passage that a third of the
documents share. Every path is exact; the sample only picks the path.

Rows of one doc_id and text are one document. A null doc_id comes after all others.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm import suffix_sort
from nearcast.llm.common import BROADCAST_ROWS, documents, light, unused, written
from nearcast.llm.shingles import INVERSE, mix, powers, sliced

U = np.uint64
LENGTH, GRAM = 100, 28
#: Bytes of contexts that one suffix sort takes; groups of one anchor stay whole up to it.
BLOCK = 2 << 20
#: Bytes of text whose windows are hashed at once.
HASHED = 2 << 20
#: Sampled share of documents, and occurrences in it from which an anchor counts as hot.
HOT_SHARE, HOT_COUNT, HOT_MOST = 0.01, 2_000, 1 << 20
NONE = (1 << 63) - 1

_rng = np.random.Generator(np.random.PCG64(104_729))
RAW = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
FIELDS = [("g", "<u8"), ("c", "<u8"), ("d", "<i8"), ("h", "<u2"), ("s", "<u4"), ("n", "<u1"), ("r", "<u1")]


class Hashes:
    """Hashes of all strings of a batch of texts, by their first and last positions."""

    def __init__(self, data: np.ndarray) -> None:
        up, self.down = powers(len(data) + 1)
        self.total = np.zeros(len(data) + 1, U)
        np.cumsum(RAW[data] * up[: len(data)], out=self.total[1:])

    def of(self, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.total[end] - self.total[begin]) * self.down[begin] + (end - begin).astype(U))


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of ``width`` values."""
    size = 1
    while size * 2 <= width:
        x = np.minimum(x[:-size], x[size:])
        size *= 2
    return np.minimum(x[: len(x) - (width - size)], x[width - size :]) if size < width else x


def occurrences(texts: list[bytes], length: int, hot: np.ndarray | None = None):
    """Per occurrence: document index, first window's start, windows, anchor offset, anchor and context hashes.

    An occurrence of a hot anchor becomes one of a single window each, keyed by the window itself.
    """
    gram = min(GRAM, max(1, length // 2))
    wide = length - gram + 1
    sizes = np.array([len(t) for t in texts], np.int64)
    data = np.frombuffer(b"".join(texts), np.uint8)
    at = np.concatenate(([0], np.cumsum(sizes)))
    if len(data) < length:
        return None
    hashes = Hashes(data)
    begin = np.arange(len(data) - gram + 1)
    key = hashes.of(begin, begin + gram)
    least = sliding_least((key & ~U((1 << 24) - 1)) | begin.astype(U), wide) & U((1 << 24) - 1)
    doc = np.repeat(np.arange(len(texts)), np.maximum(sizes - length + 1, 0))
    start = np.arange(len(doc)) - np.repeat(np.cumsum(np.maximum(sizes - length + 1, 0)) - np.maximum(sizes - length + 1, 0), np.maximum(sizes - length + 1, 0)) + at[doc]
    if not len(doc):
        return None
    anchor = least[start].astype(np.int64)
    new = np.ones(len(doc), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(new)
    n = np.diff(np.concatenate((first, [len(doc)])))
    a, p, d = start[first], anchor[first], doc[first]
    g = key[p]
    if hot is not None and len(hot):
        split = np.isin(g, hot)
        if split.any():
            m = n[split]
            each = np.repeat(a[split], m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
            whole = hashes.of(each, each + length)
            a = np.concatenate((a[~split], each))
            d = np.concatenate((d[~split], np.repeat(d[split], m)))
            n = np.concatenate((n[~split], np.ones(len(each), n.dtype)))
            p = np.concatenate((p[~split], each))
            g = np.concatenate((g[~split], mix(whole ^ U(0x5851F42D4C957F2D))))
    c = mix(hashes.of(a, a + n - 1 + length) + (p - a).astype(U))
    return d, a - at[d], n, p - a, g, c


def first_of_each(x: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(indices of each class's earliest occurrence, indices of all the others)."""
    order = np.lexsort((x["s"], x["h"], x["d"], x["c"], x["g"]))
    g, c = x["g"][order], x["c"][order]
    new = np.ones(len(order), bool)
    new[1:] = (g[1:] != g[:-1]) | (c[1:] != c[:-1])  # both hashes: of the anchor, and of the whole context
    head = order[np.flatnonzero(new)[np.cumsum(new) - 1]] if len(order) else order
    itself = (x["d"][order] == x["d"][head]) & (x["h"][order] == x["h"][head]) & (x["s"][order] == x["s"][head])
    return order[new], order[~itself]


def _packed(x: dict[str, np.ndarray], fields) -> bytes:
    return b"".join(x[f].astype(t).tobytes() for f, t in fields)


def _unpacked(data: bytes, fields) -> dict[str, np.ndarray]:
    n, out, at = len(data) // sum(np.dtype(t).itemsize for _, t in fields), {}, 0
    for f, t in fields:
        size = n * np.dtype(t).itemsize
        out[f] = np.frombuffer(data, t, n, at)
        at += size
    return out


def _joined(parts: list[dict]) -> dict:
    return {f: np.concatenate([p[f] for p in parts]) for f in parts[0]}


SPANS = [("d", "<i8"), ("h", "<u2"), ("a", "<u4"), ("b", "<u4")]
KINDS = "bucket int, kind int, data binary"
OUT = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("data", pa.binary())])
OCCURRENCE, SPAN, REQUEST, CONTEXT, DOCUMENT = range(5)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [(), (), ()]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, OUT.types, strict=True)], schema=OUT)


def _dealt(x: dict, fields, to: np.ndarray, kind: int) -> list[tuple]:
    order = np.argsort(to, kind="stable")
    to = to[order]
    edge = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1], [True])))
    return [(int(to[a]), kind, _packed({f: x[f][order[a:b]] for f, _ in fields}, fields)) for a, b in zip(edge[:-1], edge[1:], strict=True)] if len(to) else []


def spans_of(x: dict, index: np.ndarray, length: int) -> dict:
    """Merged covered intervals of the occurrences at ``index``."""
    d, h, a = x["d"][index], x["h"][index], x["s"][index].astype(np.int64)
    return merged({"d": d, "h": h, "a": a, "b": a + x["n"][index] - 1 + length})


def merged(x: dict) -> dict:
    if not len(x["d"]):
        return x
    order = np.lexsort((x["a"], x["h"], x["d"]))
    d, h, a, b = (x[f][order] for f in ("d", "h", "a", "b"))
    own = np.concatenate(([True], (d[1:] != d[:-1]) | (h[1:] != h[:-1])))
    group = np.cumsum(own) - 1
    # a running maximum within each document: ends are lifted above those of all documents before
    lift = group * (1 << 33)
    reach = np.maximum.accumulate(b.astype(np.int64) + lift) - lift
    new = own.copy()
    new[1:] |= a[1:] > reach[:-1]
    first = np.flatnonzero(new)
    last = np.concatenate((first[1:], [len(d)])) - 1
    return {"d": d[first], "h": h[first], "a": a[first], "b": reach[last]}


def text_key(texts: list[bytes]) -> np.ndarray:
    return np.array([int.from_bytes(hashlib.blake2b(t, digest_size=2).digest(), "little") for t in texts], np.uint16)


def _ids(column) -> np.ndarray:
    return np.array([NONE if v is None else v for v in column.to_pylist()], np.int64)


def _anchors(length: int, buckets: int, doc_buckets: int, hot: np.ndarray):
    def run(it):
        for batch in it:
            ids = _ids(batch.column(0))
            for lo, hi, texts in sliced(batch.column(1), HASHED):
                found = _found(ids[lo:hi], texts, length, hot)
                if found is None:
                    continue
                keep, rest = first_of_each(found)
                spans = spans_of(found, rest, length)
                keep.sort()
                x = {f: v[keep] for f, v in found.items()}
                rows = _dealt(x, FIELDS, (mix(x["g"]) % U(buckets)).astype(np.int32), OCCURRENCE)
                if len(spans["d"]):
                    rows += _dealt(spans, SPANS, (mix(spans["d"].view(U)) % U(buckets)).astype(np.int32), SPAN)
                yield _batch(rows)

    return run


def _found(ids, texts, length, hot) -> dict | None:
    if sum(map(len, texts)) >= 1 << 24:  # positions within a batch are packed in 24 bits: text by text, long ones in overlapping cuts
        return _found_long(ids, texts, length, hot)
    found = occurrences(texts, length, hot)
    if found is None:
        return None
    d, s, n, r, g, c = found
    return {"g": g, "c": c, "d": ids[d], "h": text_key(texts)[d], "s": s, "n": n, "r": r}


def _found_long(ids, texts, length, hot) -> dict | None:
    """As ``_found``, text by text; a very long one in cuts that overlap by all but one byte of a window."""
    parts, cut = [], (1 << 24) - (1 << 12)
    key = text_key(texts)
    for i, t in enumerate(texts):
        for at in range(0, max(1, len(t) - length + 1), cut):
            one = occurrences([t[at : at + cut + length - 1]], length, hot)
            if one is not None:
                d, s, n, r, g, c = one
                parts.append({"g": g, "c": c, "d": np.full(len(d), ids[i]), "h": np.full(len(d), key[i]), "s": s + at, "n": n, "r": r})
    return _joined(parts) if parts else None


def _classes(length: int, doc_buckets: int):
    """Per partition of anchors: what is covered at once, and requests for differing contexts."""

    def run(it):
        seen, spans = [], []
        for batch in it:
            for kind, data in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                (seen if kind == OCCURRENCE else spans).append(_unpacked(data, FIELDS if kind == OCCURRENCE else SPANS))
        rows = []
        if seen:
            x = _joined(seen)
            keep, rest = first_of_each(x)
            spans.append(spans_of(x, rest, length))
            g = x["g"][keep]
            order = np.argsort(g, kind="stable")
            same = np.concatenate(([False], g[order][1:] == g[order][:-1], [False]))
            asked = keep[order[same[1:] | same[:-1]]]
            y = {f: v[asked] for f, v in x.items()}
            rows += _dealt(y, FIELDS, (y["d"] % doc_buckets).astype(np.int32), REQUEST)
        if spans:
            x = merged(_joined([{f: v.astype(np.int64) if f in "ab" else v for f, v in p.items()} for p in spans]))
            rows += _dealt(x, SPANS, (x["d"] % doc_buckets).astype(np.int32), SPAN)
        for i in range(0, len(rows), 500):
            yield _batch(rows[i : i + 500])

    return run


def _contexts(length: int, buckets: int):
    """Rows sorted by bucket, requests before documents: the requested bytes, dealt by anchor."""

    def run(it):
        for _, asked, docs in _documents(it, FIELDS):
            rows: dict[int, list] = {}
            for d, text in docs:
                own = asked.get((d, int(text_key([text])[0])))
                if own is None:
                    continue
                to = (mix(own["g"]) % U(buckets)).tolist()
                for b, g, s, n in zip(to, *(own[f].tolist() for f in ("g", "s", "n")), strict=True):
                    rows.setdefault(b, []).append((g, d, int(own["h"][0]), s, n, text[s : s + n - 1 + length]))
            out = []
            for b, many in rows.items():
                g, d, h, s, n, body = zip(*many, strict=True)
                head = _packed({"g": np.array(g, U), "c": np.zeros(len(g), U), "d": np.array(d, np.int64), "h": np.array(h), "s": np.array(s), "n": np.array(n), "r": np.zeros(len(g))}, FIELDS)
                out.append((b, CONTEXT, len(head).to_bytes(8, "little") + head + b"".join(body)))
            if out:
                yield _batch(out)

    return run


def _documents(it, fields):
    """(bucket, packed records by (doc_id, text key), documents) for runs of rows of one bucket."""
    bucket, records, docs, size = None, {}, [], 0
    for batch in it:
        for b, kind, data, d, text in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
            if b != bucket:
                if docs:
                    yield bucket, records, docs
                bucket, records, docs, size = b, {}, [], 0
            if kind != DOCUMENT:
                if not isinstance(records, dict) or not records.get(None):
                    records = {None: []}
                records[None].append(_unpacked(data, fields))
                continue
            if None in records:
                records = _by_document(_joined(records[None]))
            docs.append((NONE if d is None else d, text or b""))
            size += len(text or b"")
            if size > 16 << 20:
                yield bucket, records, docs
                docs, size = [], 0
    if docs:
        yield bucket, records, docs


def _by_document(x: dict) -> dict:
    order = np.lexsort((x["h"], x["d"]))
    d, h = x["d"][order], x["h"][order]
    edge = np.flatnonzero(np.concatenate(([True], (d[1:] != d[:-1]) | (h[1:] != h[:-1]), [True])))
    return {(int(d[a]), int(h[a])): {f: v[order[a:b]] for f, v in x.items()} for a, b in zip(edge[:-1], edge[1:], strict=True)}


def covered(heads: list[dict], bodies: list[bytes], length: int) -> dict:
    """Intervals of windows in the contexts of a block that also start earlier, by suffix sorting."""
    x = _joined(heads)
    data = np.frombuffer(b"".join(bodies), np.uint8)
    n = x["n"].astype(np.int64)
    span = n - 1 + length
    at = np.cumsum(span) - span
    owner = np.full(len(data), -1, np.int64)
    index = np.repeat(np.arange(len(n)), n)
    offset = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    owner[at[index] + offset] = index
    words = suffix_sort.eights(data)
    order = suffix_sort.suffix_array(data, words)
    order = order[owner[order] >= 0]
    same = suffix_sort.common_prefixes(order, words, len(data)) >= length
    o = owner[order]
    s = x["s"].astype(np.int64)[o] + order - at[o]
    run = np.cumsum(~same)
    by = np.lexsort((s, x["h"][o], x["d"][o], run))
    new = np.concatenate(([True], run[by][1:] != run[by][:-1]))
    head = by[np.flatnonzero(new)[np.cumsum(new) - 1]]
    later = by[(x["d"][o[by]] != x["d"][o[head]]) | (x["h"][o[by]] != x["h"][o[head]]) | (s[by] != s[head])]
    return merged({"d": x["d"][o[later]], "h": x["h"][o[later]], "a": s[later], "b": s[later] + length})


def _blocks(length: int, doc_buckets: int, block: int):
    def run(it):
        heads, bodies = [], []
        for batch in it:
            for data in batch.column(2).to_pylist():
                size = int.from_bytes(data[:8], "little")
                head = _unpacked(data[8 : 8 + size], FIELDS)
                heads.append(head)
                ends = 8 + size + np.cumsum(head["n"].astype(np.int64) - 1 + length)
                bodies += [data[a:b] for a, b in zip([8 + size, *ends[:-1]], ends, strict=True)]
        if not heads:
            return
        x = _joined(heads)
        order = np.argsort(x["g"], kind="stable")
        g = x["g"][order]
        edge = [*np.flatnonzero(np.concatenate(([True], g[1:] != g[:-1]))).tolist(), len(g)]
        lo, size = 0, 0
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            size += sum(len(bodies[i]) for i in order[a:b])
            if size >= block or b == len(g):
                take = order[lo:b]
                spans = covered([{f: v[take] for f, v in x.items()}], [bodies[i] for i in take], length)
                yield _batch(_dealt(spans, SPANS, (spans["d"] % doc_buckets).astype(np.int32), SPAN))
                lo, size = b, 0

    return run


def _cut(text: bytes, spans: dict | None) -> tuple[bytes, int]:
    if spans is None:
        return text, 0
    m = merged({f: v.astype(np.int64) if f in "ab" else v for f, v in spans.items()})
    kept, at = [], 0
    for a, b in zip(m["a"].tolist(), m["b"].tolist(), strict=True):
        kept.append(text[at:a])
        at = b
    kept.append(text[at:])
    return b"".join(kept), len(m["a"])


RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary, kept_sha256 string, h int"


def _results(with_text: bool):
    def rows(docs, records):
        out = []
        for d, text in docs:
            h = int(text_key([text])[0])
            kept, n = _cut(text, records.get((d, h)))
            out.append((None if d == NONE else d, len(text), len(text) - len(kept), n, kept if with_text else None, hashlib.sha256(kept).hexdigest(), h))
        types = [pa.int64()] * 4 + [pa.binary(), pa.string(), pa.int32()]
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept", "kept_sha256", "h"]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=names)

    def run(it):
        for _, records, docs in _documents(it, SPANS):
            yield rows(docs, {} if None in records else records)

    return run


def _met(texts: DataFrame, packed: DataFrame, ids: DataFrame | None, doc_buckets: int) -> DataFrame:
    """Documents (only those of ``ids``, if given) behind the packed records of their bucket."""
    bucket = F.pmod(F.coalesce("doc_id", F.lit(NONE)), F.lit(doc_buckets)).cast("int")
    if ids is not None:
        texts = texts.join(F.broadcast(ids), texts["doc_id"].eqNullSafe(ids["__id"]), "left_semi")
    docs = texts.select(bucket.alias("bucket"), F.lit(DOCUMENT).alias("kind"), F.lit(None).cast("binary").alias("data"), "doc_id", "text")
    both = packed.select("bucket", "kind", "data", F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("binary").alias("text")).unionByName(docs)
    parts = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return both.repartition(parts, "bucket").sortWithinPartitions("bucket", "kind")


def _listed(packed: DataFrame, fields) -> DataFrame | None:
    """The doc_ids that packed records name, if few enough to broadcast."""

    def run(it):
        seen: set = set()
        for batch in it:
            for data in batch.column(0).to_pylist():
                seen.update(np.unique(_unpacked(data, fields)["d"]).tolist())
        yield pa.RecordBatch.from_arrays([pa.array(sorted(seen), pa.int64())], names=["__id"])

    ids = written(packed.select("data").mapInArrow(light(run), "__id long").distinct().withColumn("__id", F.when(F.col("__id") != NONE, F.col("__id"))))
    return ids if ids.count() <= BROADCAST_ROWS else None


def _hot(texts: DataFrame, length: int, share: float, least: int) -> np.ndarray:
    """Anchors with at least ``least`` occurrences, and one of HOT_MOST of all, in a sample of the documents.

    So there are no more than HOT_MOST of them, and none that is left has a larger share than that.
    """

    def run(it):
        for batch in it:
            for lo, hi, texts in sliced(batch.column(0), HASHED):
                found = _found(np.zeros(hi - lo, np.int64), texts, length, None)
                if found is not None:
                    g, n = np.unique(found["g"], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(g[n > 1].view(np.int64)), pa.array(n[n > 1], pa.int64())], names=["g", "n"])

    counts = texts.select("text").sample(share, seed=1).mapInArrow(light(run), "g long, n long").groupBy("g").agg(F.sum("n").alias("n"))
    counts = written(counts)
    whole = counts.agg(F.sum("n")).first()[0] or 0
    top = counts.where(F.col("n") >= max(least, whole // HOT_MOST)).collect()
    return np.array(sorted(r.g for r in top), np.int64).view(U)


def _spans(texts: DataFrame, length: int, block: int, share: float, least: int, doc_buckets: int) -> DataFrame:
    """Packed covered intervals, dealt by document."""
    spark = texts.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    buckets = parts * 4
    hot = _hot(texts, length, share, least)
    found = texts.mapInArrow(light(_anchors(length, buckets, doc_buckets, hot)), KINDS)
    first = written(found.repartition(parts, "bucket").mapInArrow(light(_classes(length, doc_buckets)), KINDS))
    asked = first.where(F.col("kind") == REQUEST)
    contexts = _met(texts, asked, _listed(asked, FIELDS), doc_buckets).mapInArrow(light(_contexts(length, buckets)), KINDS)
    more = contexts.repartition(parts, "bucket").mapInArrow(light(_blocks(length, doc_buckets, block)), KINDS)
    return first.where(F.col("kind") == SPAN).unionByName(written(more))


def _run(docs: DataFrame, with_text: bool, length: int, block: int, share: float, least: int) -> DataFrame:
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    doc_buckets = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) * 8 + 1
    spans = _spans(texts, length, block, share, least, doc_buckets)
    ids = _listed(spans, SPANS)
    if ids is None:
        return _met(texts, spans, None, doc_buckets).mapInArrow(light(_results(with_text)), RESULT)
    touched = _met(texts, spans, ids, doc_buckets).mapInArrow(light(_results(with_text)), RESULT)
    rest = texts.join(F.broadcast(ids), texts["doc_id"].eqNullSafe(ids["__id"]), "left_anti")
    whole = F.coalesce("text", F.unhex(F.lit("")))
    rest = rest.select("doc_id", F.octet_length(whole).cast("long").alias("n_bytes"), F.lit(0).cast("long").alias("n_removed"), F.lit(0).cast("long").alias("n_spans"), (whole if with_text else F.lit(None).cast("binary")).alias("kept"), F.sha2(whole, 256).alias("kept_sha256"), F.lit(None).cast("int").alias("h"))
    return touched.unionByName(rest)


def report(docs: DataFrame, length: int = LENGTH, block: int = BLOCK, share: float = HOT_SHARE, least: int = HOT_COUNT) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, n_removed, n_spans, kept_sha256.

    A null or empty text has no bytes. Texts shorter than ``length`` bytes lose nothing. An empty
    table gives an empty result; extra columns are ignored.
    """
    return _run(docs, False, length, block, share, least).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def remove(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """``docs`` with the covered bytes cut out of ``text``; other columns unchanged.

    A cut may fall inside a character; the bytes left of it are dropped then, so that the text
    stays valid UTF-8. A null text stays null.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    doc_buckets = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) * 8 + 1
    spans = _spans(texts, length, BLOCK, HOT_SHARE, HOT_COUNT, doc_buckets)
    per_doc = written(spans.select("data").mapInArrow(light(_unpack_spans), "__id long, __h int, a long, b long"))
    id_name, all_name = unused(docs.columns, "__id", "__all")
    side = per_doc.groupBy("__id").agg(F.collect_list(F.struct("__h", "a", "b")).alias(all_name))
    side = side.select(F.when(F.col("__id") != NONE, F.col("__id")).alias(id_name), all_name)
    if per_doc.count() <= BROADCAST_ROWS // 2:
        side = F.broadcast(side)
    joined = docs.join(side, docs["doc_id"].eqNullSafe(F.col(id_name)), "left")
    return joined.withColumn("text", F.when(F.col(all_name).isNull(), F.col("text")).otherwise(_cut_text("text", all_name))).select(*docs.columns)


def _unpack_spans(it):
    for batch in it:
        for data in batch.column(0).to_pylist():
            x = _unpacked(data, SPANS)
            yield pa.RecordBatch.from_arrays([pa.array(x["d"]), pa.array(x["h"].astype(np.int32)), pa.array(x["a"].astype(np.int64)), pa.array(x["b"].astype(np.int64))], names=["__id", "__h", "a", "b"])


def _cut_text(text: str, spans: str) -> Column:
    @F.pandas_udf("string")
    def cut(texts: pd.Series, all_: pd.Series) -> pd.Series:
        out = []
        for t, groups in zip(texts, all_, strict=True):
            if t is None or groups is None:
                out.append(t)
                continue
            raw = t.encode()
            h = int(text_key([raw])[0])
            own = [s for s in groups if s["__h"] == h]
            kept = _cut(raw, {"d": np.zeros(len(own)), "h": np.zeros(len(own)), "a": np.array([s["a"] for s in own]), "b": np.array([s["b"] for s in own])} if own else None)[0]
            out.append(kept.decode("utf-8", "ignore"))
        return pd.Series(out, dtype=object)

    return cut(text, spans)


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(documents(spark, sf_dir))

"""Toxicity by class-conditional Kneser-Ney bigram models.

Two models, of toxic and of ordinary texts, with absolute discounting at two levels: word pairs
back off to words by their number of distinct contexts, and these to contexts that the classes
share. All labelled training rows are counted, each distinct text once, and every pair and every
word keeps its own counts, however rare. A text is compared by its length-normalised
log-likelihoods, as a whole and in its most toxic window of ``WINDOW`` words (a single expression
in a long text would vanish in the whole): once by all its pairs and words, and once by words
alone that are tried (seen in ``TRIED`` contexts). A logistic curve over these, fitted on all
labelled rows of a part that the models have not seen, gives the score: it weighs rare pairs and
words, which are most of them and noisy, by what they are worth there.

Counting: a batch of texts becomes packed (pair, class, documents) entries, dealt by pair; what
a pair adds to its words is dealt by word. No key is hot: a pair is one entry a batch, a word one
a partition. Scoring: the full tables fit no worker, so they stay dealt out. Texts are cut into
chunks; a chunk asks the partitions of its distinct pairs and words for their counts, and the
answers meet the chunk's texts again. Pairs go in ``ROUNDS``, each over a share of the partitions,
which halves what lies on disk at once for one more reading of the texts. Pairs and words that a sample of the training texts shows
``COMMON_LEAST`` times are not asked for: every worker holds their exact counts. The sample picks
the path only. Words and pairs are told apart by 32 bits of a hash a word.

``estimate`` is the form in which all counts lie in one table of bounded size, with shared buckets
for rare words; ``score``, ``reject`` and the queries do not use it.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import BROADCAST_ROWS, documents, light, written
from nearcast.llm.shingles import SPACE, batches, cuts, mix, sliced, words

U = np.uint64
#: One of so many labelled texts is for the curve; up to CALIBRATION of them are fitted on the driver, more by sums over tasks.
CALIBRATION, CALIBRATION_PART = 20_000, 8
#: With fewer texts of either class in that part, the curve is fitted on all labelled texts, by so many folds.
CURVE_LEAST, FOLDS = 50, 2
#: ``estimate`` only: occurrences a byte of a class's texts from which a word or pair has its own entry, and buckets of the rest.
KEPT_SHARE, RARE = 2e-7, 1 << 12
#: Varied uses (words before a word, groups of words after a pair) that it must have besides; copies of one passage have none.
KEPT_LEAST = 12
WINDOW = 8
#: Contexts from which a word counts as tried.
TRIED = 12
#: Pairs that a task of the first pass sums at once.
ENTRIES = 500_000
#: Packed bytes that one task takes when counts are summed.
TASK_BYTES = 24 << 20
#: Bytes of text that ask together.
CHUNK = 8 << 20
#: Bytes of training texts in the sample, and texts of it that a pair or word must be in to be held by every worker.
COMMON_BYTES, COMMON_LEAST = 64 << 20, 4
#: Rounds in which pairs meet their counts, each over its share of the buckets; only one round's entries and asks are on disk at once.
ROUNDS = 2

#: ASCII letters lower-cased and digits stay, other ASCII becomes a space, all else is part of words.
LETTERS = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 or 48 <= c <= 57 else 32 for c in range(256))


def tokens(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and where each text's words begin."""
    data = np.frombuffer(b" ".join(t.translate(LETTERS) for t in texts) + b" ", np.uint8)
    starts = np.concatenate(([0], np.cumsum([len(t) + 1 for t in texts]))).astype(np.int64)
    if SPACE[data].all():
        return np.zeros(0, U), np.zeros(len(texts) + 1, np.int64)
    return words(data, starts)


def held_out_of(column: Column | str, parts: int, rest: int) -> Column:
    """crc32 of the id as text, modulo ``parts``, compared with ``rest``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % parts == rest


def word_id(w: np.ndarray) -> np.ndarray:
    """32 bits of a word's hash."""
    return w >> U(32)


def pair_id(u: np.ndarray, w: np.ndarray) -> np.ndarray:
    """A word (upper half) after another (lower half), both by id; no word before is 0."""
    return (w << U(32)) | u


def summed(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct keys in order, and the sums of their values."""
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, np.int64)
    return keys[first], *(np.add.reduceat(v[order], first) if len(keys) else v for v in values)


def pair_bucket(mixed: np.ndarray, parts: int) -> np.ndarray:
    """Which of ``parts`` holds a pair, by its mixed id; rises with it."""
    return (((mixed >> U(32)) * U(parts)) >> U(32)).astype(np.int32)


def word_bucket(ids: np.ndarray, parts: int) -> np.ndarray:
    """Which of ``parts`` holds a word, by its id; rises with it."""
    return ((ids * U(parts)) >> U(32)).astype(np.int32)


COUNTED = "bucket int, toxic int, data binary"


def _once(texts: list[bytes], toxic: np.ndarray, lo: int, within=None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(pair, class, group of the word after) of each distinct pair of each text; of those that ``within`` marks, if given."""
    w, at = tokens(texts)
    n, w = np.diff(at), word_id(w)
    prev = np.concatenate((np.zeros(1, U), w))[:-1]
    prev[at[:-1][n > 0]] = 0
    after = np.concatenate((w, np.zeros(1, U)))[1:]
    after[at[1:][n > 0] - 1] = 0
    group = (mix(after) & U(63)).astype(np.uint8)
    doc = np.repeat(np.arange(len(n), dtype=np.int32), n)
    key = pair_id(prev, w)
    if within is not None:
        on = within(mix(key))
        key, doc, group = key[on], doc[on], group[on]
    order = np.lexsort((key, doc))
    key, doc, group = key[order], doc[order], group[order]
    new = np.ones(len(key), bool)
    new[1:] = (key[1:] != key[:-1]) | (doc[1:] != doc[:-1])
    return key[new], toxic[lo + doc[new]], group[new]


def _within(parts: int, lo: int, hi: int):
    """Marks the mixed ids of pairs that buckets ``lo`` to ``hi - 1`` hold."""

    def run(mixed: np.ndarray) -> np.ndarray:
        to = pair_bucket(mixed, parts)
        return (to >= lo) & (to < hi)

    return run


def _counts(parts: int, grouped: bool = True, within=None):
    """Packed (pair, documents, group of the word after) of each batch and class, dealt by pair; a pair counts once a document.

    Without ``grouped`` the group is left out; with ``within`` pairs that it does not mark are.
    """

    def run(it):
        for batch in it:
            toxic = batch.column(0).to_numpy(zero_copy_only=False)
            held, n_held = [], 0
            for lo, hi, texts in sliced(batch.column(1)):
                held.append(_once(texts, toxic, lo, within))
                n_held += len(held[-1][0])
                if n_held < ENTRIES and hi < batch.num_rows:
                    continue
                key, label, group = (np.concatenate(x) for x in zip(*held, strict=True))
                held, n_held = [], 0
                if not len(key):
                    continue
                rows = []
                for c in (0, 1):
                    k, g = key[label == c], group[label == c] if grouped else np.zeros(int((label == c).sum()), np.uint8)
                    order = np.lexsort((g, k, pair_bucket(mix(k), parts)))
                    k, g = k[order], g[order]
                    first = np.flatnonzero(np.concatenate(([True], (k[1:] != k[:-1]) | (g[1:] != g[:-1])))) if len(k) else np.zeros(0, np.int64)
                    m = np.diff(np.concatenate((first, [len(k)])))
                    k, g = k[first], g[first]
                    to = pair_bucket(mix(k), parts)
                    edge = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1], [True]))) if len(k) else [0]
                    rows += [(int(to[a]), c, _packed(k[a:b], m[a:b], *([g[a:b]] if grouped else []))) for a, b in zip(edge[:-1], edge[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["bucket", "toxic", "data"])

    return run


def _steps(keys: np.ndarray) -> bytes:
    """Rising 64-bit keys as their differences, in as few bytes each as the largest takes."""
    d = np.diff(keys, prepend=U(0)).astype("<u8")
    size = max(1, -(-int(d.max(initial=0)).bit_length() // 8))
    return bytes([size]) + d.view(np.uint8).reshape(-1, 8)[:, :size].tobytes()


def _unstepped(data: bytes) -> np.ndarray:
    size = data[0]
    n = (len(data) - 1) // size
    d = np.zeros((n, 8), np.uint8)
    d[:, :size] = np.frombuffer(data, np.uint8, n * size, 1).reshape(-1, size)
    return np.cumsum(d.view("<u8").ravel(), dtype=U)


def _packed(keys: np.ndarray, *counts: np.ndarray) -> bytes:
    """Rising keys as ``_steps``, then each list of counts in as few bytes a number as its largest takes."""
    out = [len(keys).to_bytes(8, "little"), _steps(keys)]
    for c in counts:
        size = next(s for s in (1, 2, 4, 8) if int(c.max(initial=0)) < 1 << (8 * s))
        out += [bytes([size]), c.astype(f"<u{size}").tobytes()]
    return b"".join(out)


#: Bytes of ``_packed`` before its lists if there are no keys.
KEYLESS = 9


def _unpacked(data: bytes, lists: int) -> list[np.ndarray]:
    n = int.from_bytes(data[:8], "little")
    at = KEYLESS + data[8] * n
    out = [_unstepped(data[8:at])]
    for _ in range(lists):
        size = data[at]
        out.append(np.frombuffer(data, f"<u{size}", n, at + 1).astype(np.int64))
        at += 1 + size * n
    return out


#: kind 0: a kept pair or word (key, its counts); 1: packed words, dealt; 2: counts of counts (class, once, twice, sum).
TABLE = "kind int, bucket int, key long, n0 long, n1 long, t0 long, t1 long, data binary"
TYPES = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
NAMES = [x.split()[0] for x in TABLE.split(", ")]


def _table(cols: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, TYPES, strict=True)], names=NAMES)


def _stats(counts: list[np.ndarray]) -> pa.RecordBatch:
    rows = [(2, None, c, int((x == 1).sum()), int((x == 2).sum()), int(x.sum()), int((x > 0).sum()), None) for c, x in enumerate(counts)]
    return _table([list(c) for c in zip(*rows, strict=True)])


def _kept(keys: np.ndarray, counts: list[np.ndarray]) -> pa.RecordBatch:
    n = len(keys)
    return _table([[0] * n, [None] * n, keys.astype(U).view(np.int64), *(c for c in counts), *([np.zeros(n, np.int64)] * (4 - len(counts))), [None] * n])


def _pairs(least: list[float], parts: int):
    """A partition's pairs summed: the kept ones, counts of counts, and what they add to their words."""

    def run(it):
        seen: list[list] = [[], []]
        for batch in it:
            for c, data in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                seen[c].append(_unpacked(data, 2))
        keys = np.concatenate([np.zeros(0, U), *(k for c in (0, 1) for k, *_ in seen[c])])
        n = [np.concatenate([np.zeros(0, np.int64), *(m if c == own else np.zeros(len(m), np.int64) for own in (0, 1) for _, m, _ in seen[own])]) for c in (0, 1)]
        if not len(keys):
            return
        bits = U(1) << np.concatenate([g for c in (0, 1) for *_, g in seen[c]]).astype(U)
        del seen
        order = np.argsort(keys, kind="stable")
        keys, bits = keys[order], bits[order]
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
        keys, (n0, n1) = keys[first], (np.add.reduceat(x[order], first) for x in n)
        varied = np.bitwise_count(np.bitwise_or.reduceat(bits, first))
        own = ((n0 >= least[0]) | (n1 >= least[1])) & (varied >= KEPT_LEAST) & (keys & U(0xFFFFFFFF) > 0)
        yield _kept(keys[own], [n0[own], n1[own]])
        yield _stats([n0, n1])
        w, *sums = summed(keys >> U(32), (n0 > 0).astype(np.int64), (n1 > 0).astype(np.int64), n0, n1)
        to = (w % U(RARE) % U(parts)).astype(np.int32)
        order = np.argsort(to, kind="stable")
        w, sums, to = w[order], [s[order] for s in sums], to[order]
        edge = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1], [True])))
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            yield _table([[1], [int(to[a])], *[[None]] * 5, [_packed(w[a:b], *(s[a:b] for s in sums))]])

    return run


def _words(least: list[float]):
    """A partition's words summed: the kept ones, counts of counts, and buckets of all the rest (negative keys)."""

    def run(it):
        seen = [_unpacked(data, 4) for batch in it for data in batch.column(1).to_pylist()]
        if not seen:
            return
        w, c0, c1, n0, n1 = summed(*(np.concatenate(x) for x in zip(*seen, strict=True)))
        own = ((n0 >= least[0]) | (n1 >= least[1])) & (c0 + c1 >= KEPT_LEAST)
        yield _kept(w[own], [c0[own], c1[own], n0[own], n1[own]])
        b, *rest = summed(w[~own] % U(RARE), c0[~own], c1[~own])
        yield _kept((-1 - b.astype(np.int64)).view(U), rest)
        yield _stats([c0, c1])

    return run


def discount(once: int, twice: int) -> float:
    """The absolute discount that counts of counts suggest."""
    return once / (once + 2 * twice) if once and twice else 0.75


def measures(w: np.ndarray, at: np.ndarray, lr: np.ndarray, ll: np.ndarray) -> np.ndarray:
    """Per text: words, ratio a word, ratio of the best window, ordinary log-likelihood a word."""
    n = np.diff(at)
    out = np.zeros((len(n), 4))
    out[:, 0] = n
    if not len(w):
        return out
    doc = np.repeat(np.arange(len(n)), n)
    for lag in range(1, WINDOW):  # a word said again within a window is no further evidence
        lr[lag:][(w[lag:] == w[:-lag]) & (doc[lag:] == doc[:-lag])] = 0.0
    total, ordinary = np.concatenate(([0.0], np.cumsum(lr))), np.concatenate(([0.0], np.cumsum(ll)))
    some = n > 0
    out[some, 1] = (total[at[1:]] - total[at[:-1]])[some] / n[some]
    out[some, 3] = (ordinary[at[1:]] - ordinary[at[:-1]])[some] / n[some]
    end = np.repeat(at[1:], n)
    here = np.arange(len(w))
    window = total[np.minimum(here + WINDOW, end)] - total[here]
    # shorter windows at the end of a text are divided by the full width: they cannot win by being short
    out[some, 2] = np.maximum.reduceat(window, at[:-1][some]) / WINDOW
    return out


def curved(f: np.ndarray, curve: np.ndarray) -> np.ndarray:
    """The score of each row of measures."""
    return 1 / (1 + np.exp(-np.clip(curve[0] + f[:, MEASURED] @ curve[1:], -40, 40)))


#: Columns of the measures that the curve weighs: the best window and the mean, by all pairs and words and by tried words alone.
MEASURED, MEASURED_NAMES = [2, 1, 5, 4], ["best", "mean", "tried_best", "tried_mean"]
#: Without labels nothing is called toxic.
NO_CURVE = np.array([-1.0, 0.0, 0.0, 0.0, 0.0])


class Model:
    """Log-likelihood ratio tables: words, rare words' buckets and pairs, sorted by id."""

    def __init__(self, word, word_lr, word_ll, context_lr, context_ll, rare_lr, rare_ll, pair, pair_lr, pair_ll, neutral_ll) -> None:
        narrow = lambda x: np.asarray(x, np.float32)
        self.word, self.word_lr, self.word_ll = word, narrow(word_lr), narrow(word_ll)
        self.context_lr, self.context_ll = narrow(context_lr), narrow(context_ll)
        self.rare_lr, self.rare_ll = narrow(rare_lr), narrow(rare_ll)
        self.pair, self.pair_lr, self.pair_ll = pair, narrow(pair_lr), narrow(pair_ll)
        self.neutral_ll = neutral_ll

    def lookup(self, table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(table):
            return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
        at = np.minimum(np.searchsorted(table, keys), len(table) - 1)
        return at, table[at] == keys

    def ratios(self, w: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Per word, log of toxic over ordinary likelihood, and the ordinary log-likelihood."""
        n = np.diff(at)
        distinct, where = np.unique(word_id(w), return_inverse=True)
        j, found = self.lookup(self.word, distinct)
        bucket = (distinct % U(RARE)).astype(np.int64)
        own_lr, own_ll = self.rare_lr[bucket].astype(float), self.rare_ll[bucket].astype(float)
        if len(self.word):
            own_lr[found], own_ll[found] = self.word_lr[j[found]], self.word_ll[j[found]]
        lr, ll, i, known = own_lr[where], own_ll[where], j[where], found[where]
        first = np.zeros(len(w), bool)
        first[at[:-1][n > 0]] = True
        behind = np.flatnonzero(~first & np.concatenate(([False], known[:-1])))
        if len(behind):
            lr[behind] += self.context_lr[i[behind - 1]]
            ll[behind] += self.context_ll[i[behind - 1]]
            both = behind[known[behind]]
            k, hit = self.lookup(self.pair, pair_id(distinct[where[both - 1]], distinct[where[both]]))
            lr[both[hit]], ll[both[hit]] = self.pair_lr[k[hit]], self.pair_ll[k[hit]]
        return lr, ll

    def features(self, texts: list[bytes]) -> np.ndarray:
        w, at = tokens(texts)
        return measures(w, at, *(self.ratios(w, at) if len(w) else (w, w)))


def estimate(rows: DataFrame, n_bytes: list[int]) -> Model:
    """Kneser-Ney tables from rows (toxic, text); ``n_bytes`` of the texts of both classes.

    Only tables of bounded size reach the driver (see the module's text).
    """
    least = [max(1.0, KEPT_SHARE * b) for b in n_bytes]
    spark = rows.sparkSession
    # an entry takes some 9 bytes, and a word some 5 bytes of text
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-2 * sum(n_bytes) // TASK_BYTES))
    counted = rows.mapInArrow(light(_counts(parts)), COUNTED).repartition(parts, "bucket")
    pairs = written(counted.mapInArrow(light(_pairs(least, parts)), TABLE))
    by_word = pairs.where("kind = 1").select("bucket", "data").repartition(parts, "bucket")
    got_words = written(by_word.mapInArrow(light(_words(least)), TABLE))

    def table(df: DataFrame) -> dict[str, np.ndarray]:
        got = df.where("kind = 0").select("key", "n0", "n1", "t0", "t1").toPandas()
        return {c: got[c].to_numpy(np.int64) for c in got}

    def stats(df: DataFrame) -> list[tuple[float, int]]:
        got = {r.key: r for r in df.where("kind = 2").groupBy("key").agg(*[F.sum(c).alias(c) for c in ("n0", "n1", "t0")]).collect()}
        return [(discount(got[c].n0, got[c].n1), got[c].t0) if c in got else (0.75, 0) for c in (0, 1)]

    word, pair, of_words, of_pairs = table(got_words), table(pairs), stats(got_words), stats(pairs)
    rare_at = word["key"] < 0
    rare = [np.zeros(RARE) for _ in (0, 1)]
    for c in (0, 1):
        rare[c][-1 - word["key"][rare_at]] = word[f"n{c}"][rare_at]
    word = {c: v[~rare_at] for c, v in word.items()}
    order = np.argsort(word["key"])
    word = {c: v[order] for c, v in word.items()}
    key = word["key"].astype(U)
    total = [max(1, t) for _, t in of_words]
    shared, rare_shared = ((a + b) / sum(total) for a, b in ((word["n0"], word["n1"]), rare))
    p, rare_p = [], []
    for c in (0, 1):
        d = of_words[c][0]
        cut, rare_cut = np.maximum(word[f"n{c}"] - d, 0) / total[c], np.maximum(rare[c] - d, 0) / total[c]
        mass = np.clip(1 - cut.sum() - rare_cut.sum(), 1e-6, 1)
        p.append(cut + mass * shared)
        rare_p.append(rare_cut + mass * rare_shared)
    neutral = float(-np.log(sum(total)))
    said = rare_shared > 0  # what no class has seen says nothing
    rare_lr, rare_ll = np.zeros(RARE), np.full(RARE, neutral)
    rare_lr[said], rare_ll[said] = np.log(rare_p[1][said] / rare_p[0][said]), np.log(rare_p[0][said])

    pk = pair["key"].view(U)
    order = np.argsort(pk)
    pk, counts = pk[order], [pair[f"n{c}"][order] for c in (0, 1)]
    if len(pk):
        ui, wi = np.searchsorted(key, pk & U(0xFFFFFFFF)), np.searchsorted(key, pk >> U(32))
        ui, wi = np.minimum(ui, len(key) - 1), np.minimum(wi, len(key) - 1)
        fits = (key[ui] == pk & U(0xFFFFFFFF)) & (key[wi] == pk >> U(32))
        pk, ui, wi, counts = pk[fits], ui[fits], wi[fits], [x[fits] for x in counts]
    else:
        ui = wi = np.zeros(0, np.int64)
    left, q = [], []
    for c in (0, 1):
        times = np.maximum(1, word[f"t{c}"])
        cut = np.maximum(counts[c] - of_pairs[c][0], 0)
        left.append(np.clip(1 - np.bincount(ui, cut, len(key)) / times, 1e-3, 1))
        q.append(cut / times[ui] + left[c][ui] * p[c][wi])
    lp, ll, lq = [np.log(x) for x in p], [np.log(x) for x in left], [np.log(x) for x in q]
    return Model(key, lp[1] - lp[0], lp[0], ll[1] - ll[0], ll[0], rare_lr, rare_ll, pk, lq[1] - lq[0], lq[0], neutral)


def _slopes(x: np.ndarray, y: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Gradient and curvature of the log-likelihood at ``b``, summed over rows, in one flat array."""
    a = np.column_stack((np.ones(len(x)), x))
    p = 1 / (1 + np.exp(-np.clip(a @ b, -30, 30)))
    return np.concatenate((a.T @ (y - p), ((a * (p * (1 - p))[:, None]).T @ a).ravel()))


def newton(slopes, n: int, positive: float, width: int, ridge: float = 1e-3) -> np.ndarray:
    """Logistic regression by Newton steps over ``slopes(b)``, wherever these are summed."""
    b = np.zeros(width)
    if n:
        b[0] = np.log((positive + 0.5) / (n - positive + 0.5))
    for _ in range(60):
        both = slopes(b)
        g, h = both[:width] - ridge * b, both[width:].reshape(width, width) + ridge * np.eye(width)
        step = np.linalg.solve(h, g)
        size = np.abs(step).max()
        b = b + step * min(1.0, 5 / max(size, 1e-12))
        if size < 1e-7:
            break
    return b


def fit_curve(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3) -> np.ndarray:
    return newton(lambda b: _slopes(x, y, b), len(y), float(y.sum()), x.shape[1] + 1, ridge)


def fitted(rows: DataFrame) -> np.ndarray:
    """The curve of all rows (y, the names of MEASURED) of a written table: on the driver if they are few, else by sums over tasks."""
    columns, width = ["y", *MEASURED_NAMES], len(MEASURED) + 1
    n, positive = rows.agg(F.count(F.lit(1)), F.coalesce(F.sum("y"), F.lit(0))).first()
    if not n:
        return NO_CURVE
    if n <= CALIBRATION:
        got = rows.select(*columns).toPandas().sort_values(columns).to_numpy(float)
        return fit_curve(got[:, 1:], got[:, 0])

    names = [f"s{i}" for i in range(width + width * width)]

    def slopes(b: np.ndarray) -> np.ndarray:
        def run(it):
            total = np.zeros(len(names))
            for batch in it:
                y, *x = (c.to_numpy(zero_copy_only=False).astype(float) for c in batch.columns)
                total += _slopes(np.column_stack(x), y, b)
            yield pa.RecordBatch.from_arrays([pa.array([x]) for x in total], names=names)

        got = rows.select(*columns).mapInArrow(run, ", ".join(f"{x} double" for x in names)).collect()
        return np.array([math.fsum(r[i] for r in got) for i in range(len(names))])

    return newton(slopes, n, float(positive), width)


def lessons(docs: DataFrame, labels: DataFrame, parts: int = 5, rest: int = 0) -> DataFrame:
    """(id, digest, toxic, n_bytes, for_curve) of each distinct labelled text outside the held-out part.

    A text that several rows have counts once, as toxic if more than half of its labelled rows are.
    """
    marks = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out_of("doc_id", parts, rest))
    marks = marks.groupBy(F.col("doc_id").alias("__id")).agg(F.max(F.col("toxic").cast("int")).alias("__toxic"))
    text = F.coalesce(F.col("text").cast("binary"), F.unhex(F.lit("")))
    slim = docs.select(F.col("doc_id").alias("__doc"), F.xxhash64(text).alias("__digest"), F.octet_length(text).cast("long").alias("__n"))
    found = slim.join(_bounded(marks), F.col("__doc") == F.col("__id"))
    once = found.groupBy("__digest").agg(F.min("__id").alias("__id"), (F.avg("__toxic") > 0.5).cast("int").alias("__toxic"), F.max("__n").alias("__n"))
    return written(once.withColumn("__curve", F.pmod("__digest", F.lit(CALIBRATION_PART)) == 0))


def _bounded(side: DataFrame) -> DataFrame:
    """Slim rows (an id, a digest, a flag) broadcast if they are few, else joined by a shuffle."""
    side = written(side)
    return F.broadcast(side) if side.count() <= BROADCAST_ROWS else side


def _found(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each key is in a sorted table, and whether it is there."""
    if not len(table):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    at = np.minimum(np.searchsorted(table, keys), len(table) - 1)
    return at, table[at] == keys


def _told(table: np.ndarray, counts: list[np.ndarray], keys: np.ndarray) -> list[np.ndarray]:
    """The counts of each key, 0 if the table lacks it."""
    at, found = _found(table, keys)
    return [np.where(found, c[at], 0) if len(c) else np.zeros(len(keys), np.int64) for c in counts]


class Common:
    """Words (by id) and pairs (by mixed id) that are not asked for; with their counts once these are known."""

    def __init__(self, words: np.ndarray, pairs: np.ndarray) -> None:
        self.words, self.pairs = words, pairs
        self.word_counts: list[np.ndarray] = []
        self.pair_counts: list[np.ndarray] = []


def _uttered(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of a chunk's words, where each text's begin, the words with one before them, and the mixed ids of these pairs."""
    parts = [tokens(texts[lo:hi]) for lo, hi in batches(texts)]
    hashed = np.concatenate([np.zeros(0, U), *(w for w, _ in parts)])
    n = np.concatenate([np.zeros(0, np.int64), *(np.diff(at) for _, at in parts)])
    at = np.concatenate(([0], np.cumsum(n)))
    ids = word_id(hashed)
    first = np.zeros(len(ids), bool)
    first[at[:-1][n > 0]] = True
    behind = np.flatnonzero(~first)
    return hashed, at, behind, mix(pair_id(ids[behind - 1], ids[behind]))


class Asked:
    """The distinct words and pairs of a chunk of texts, and which of them have to be asked for."""

    def __init__(self, texts: list[bytes], common: Common) -> None:
        self.hashed, self.at, self.behind, mixed = _uttered(texts)
        self.words, self.word_of = np.unique(word_id(self.hashed), return_inverse=True)
        self.pairs, self.pair_of = np.unique(mixed, return_inverse=True)
        self.ask_words = ~_found(common.words, self.words)[1]
        self.ask_pairs = ~_found(common.pairs, self.pairs)[1]


def _edges(to: np.ndarray) -> list[tuple[int, int]]:
    """(begin, end) of each run of equal values."""
    if not len(to):
        return []
    edge = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1], [True])))
    return list(zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True))


def _chunks(it, column: int, most: int):
    """(digest of the texts, rows, texts) of chunks of rows with some ``most`` bytes of text, one row at least."""
    held, size = [], 0
    for batch in it:
        n = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        for lo, hi in cuts(n, most // 8):
            held.append(batch.slice(lo, hi - lo))
            size += int(n[lo:hi].sum()) + hi - lo
            if size >= most:
                yield _joined(held, column)
                held, size = [], 0
    if held:
        yield _joined(held, column)


def _joined(held: list[pa.RecordBatch], column: int) -> tuple[int, pa.RecordBatch, list[bytes]]:
    rows = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
    texts = [t or b"" for t in rows.column(column).cast(pa.binary()).to_pylist()]
    digest = hashlib.blake2b(digest_size=8)
    for t in texts:
        digest.update(len(t).to_bytes(8, "little") + t)
    return int.from_bytes(digest.digest(), "little", signed=True), rows, texts


#: kind: training pairs of class 0 and 1, and what a chunk asks for.
SENT, ASK_PAIRS, ASK_WORDS = "bucket int, kind int, chunk long, data binary", 2, 3
#: kind of what comes back: pairs' and words' counts for a chunk, what pairs add to words, counts of counts, common ones' counts.
PAIRS_TOLD, WORDS_TOLD, ADDED, STATS, SHARED, TEXTS = 4, 5, 6, 7, 8, 9


def _sent(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [()] * 4
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int32(), pa.int64(), pa.binary()), strict=True)], names=["bucket", "kind", "chunk", "data"])


def _gathered(run, most: int = 1 << 20):
    """A task that sends the rows of ``run`` in batches of some ``most`` bytes."""

    def task(it):
        rows, size = [], 0
        for row in run(it):
            rows.append(row)
            size += len(row[3]) + 32
            if size >= most:
                yield _sent(rows)
                rows, size = [], 0
        yield _sent(rows)

    return task


def _asks(column: int, parts: int, shared, within, words_too: bool):
    """What each chunk asks: its pairs that ``within`` marks and, with ``words_too``, its words; as ``Asked`` lists them."""

    def run(it):
        for chunk, _, texts in _chunks(it, column, CHUNK):
            hashed, _, _, mixed = _uttered(texts)
            for kind, keys, table, bucket in (
                (ASK_PAIRS, mixed[within(mixed)], shared.value.pairs, pair_bucket),
                (ASK_WORDS, word_id(hashed) if words_too else hashed[:0], shared.value.words, word_bucket),
            ):
                keys = np.unique(keys)
                keys = keys[~_found(table, keys)[1]]
                to = bucket(keys, parts)
                for x, y in _edges(to):
                    yield int(to[x]), kind, chunk, _steps(keys[x:y])

    return _gathered(run)


def _frequent(it):
    """Words and pairs of a partition of the sample that are common in it; words may come from several partitions."""
    seen = [_unpacked(data, 1) for batch in it for data in batch.column(2).to_pylist()]
    if not seen:
        return
    keys, n = summed(*(np.concatenate(x) for x in zip(*seen, strict=True)))
    w, times = summed(keys >> U(32), n)
    w, pairs = w[times >= COMMON_LEAST], mix(keys[(n >= COMMON_LEAST) & (keys & U(0xFFFFFFFF) > 0)])
    yield pa.RecordBatch.from_arrays([pa.array(np.repeat([0, 1], [len(pairs), len(w)]), pa.int32()), pa.array(np.concatenate((pairs, w)).view(np.int64))], names=["kind", "key"])


def _common(rows: DataFrame, n_bytes: int, parts: int) -> Common:
    """What a sample of the training texts (toxic, text) shows to be common; it decides how counts reach a chunk, not which."""
    few = rows.sample(COMMON_BYTES / n_bytes, seed=5) if n_bytes > COMMON_BYTES else rows
    parts = min(parts, max(1, -(-2 * COMMON_BYTES // TASK_BYTES)))
    dealt = few.mapInArrow(light(_counts(parts, False)), COUNTED).repartition(parts, "bucket")
    got = dealt.mapInArrow(light(_frequent), "kind int, key long").toPandas()
    of = lambda kind: np.unique(got.key[got.kind == kind].to_numpy(np.int64).view(U))
    return Common(of(1), of(0))


def _sum_pairs(parts: int, shared):
    """A partition's pairs summed: answers to chunks, common pairs' counts, counts of counts, what they add to their words; asks for words pass."""

    def run(it):
        seen: list[list] = [[], []]
        asks = []
        for batch in it:
            for bucket, kind, chunk, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if kind < 2:
                    seen[kind].append(_unpacked(data, 1))
                elif kind == ASK_PAIRS:
                    asks.append((bucket, chunk, data))
                else:
                    yield bucket, kind, chunk, data
        keys = np.concatenate([np.zeros(0, U), *(k for c in (0, 1) for k, _ in seen[c])])
        n = [np.concatenate([np.zeros(0, np.int64), *(m if c == own else np.zeros(len(m), np.int64) for own in (0, 1) for _, m in seen[own])]) for c in (0, 1)]
        del seen
        keys, n0, n1 = summed(keys, *n)
        del n
        if len(keys):
            yield None, STATS, None, _stat([n0, n1])
            one = [(n0 > 0).astype(np.int64), (n1 > 0).astype(np.int64), n0, n1]
            after, ahead = summed(keys >> U(32), *one), summed(keys & U(0xFFFFFFFF), *one)
            none = [[np.zeros(len(x[0]), np.int64)] * 4 for x in (ahead, after)]
            w, *added = summed(np.concatenate((after[0], ahead[0])), *(np.concatenate((x, y)) for x, y in zip([*after[1:], *none[1]], [*none[0], *ahead[1:]], strict=True)))
            del one, after, ahead, none
            to = word_bucket(w, parts)
            for a, b in _edges(to):
                yield int(to[a]), ADDED, None, _packed(w[a:b], *(x[a:b] for x in added))
            del w, added
            m = mix(keys)
            order = np.argsort(m)
            keys, n0, n1 = m[order], n0[order], n1[order]
            del m, order
            own = keys[_found(shared.value.pairs, keys)[1]]
            if len(own):
                yield None, SHARED, None, _packed(own, *_told(keys, [n0, n1], own))
        for bucket, chunk, data in asks:
            told = _told(keys, [n0, n1], _unstepped(data))
            yield bucket, PAIRS_TOLD, chunk, _answer(told)

    return _gathered(run)


#: Of each class: contexts, documents, followers, documents of the pairs that it begins.
WORD_LISTS = 8


def _sum_words(shared):
    """A partition's words summed: answers to chunks, common words' counts, counts of counts."""

    def run(it):
        seen, asks = [], []
        for batch in it:
            for bucket, kind, chunk, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if kind == ADDED:
                    seen.append(_unpacked(data, WORD_LISTS))
                else:
                    asks.append((bucket, chunk, data))
        w, *counts = summed(*(np.concatenate(x) for x in zip(*seen, strict=True))) if seen else [np.zeros(0, U), *[np.zeros(0, np.int64)] * WORD_LISTS]
        del seen
        if len(w):
            real = w > 0  # 0 begins a text
            yield None, STATS, None, _stat([x[real] for x in counts[:2]])
            own = w[_found(shared.value.words, w)[1]]
            if len(own):
                yield None, SHARED, None, _packed(own, *_told(w, counts, own))
        for bucket, chunk, data in asks:
            yield bucket, WORDS_TOLD, chunk, _answer(_told(w, counts, _unstepped(data)))

    return _gathered(run)


def _stat(counts: list[np.ndarray]) -> bytes:
    """Of each class: how many are seen once, twice, in sum, and at all."""
    return np.array([[(x == 1).sum(), (x == 2).sum(), x.sum(), (x > 0).sum()] for x in counts], "<i8").tobytes()


def _stats_of(df: DataFrame) -> np.ndarray:
    got = [np.frombuffer(r.data, "<i8").reshape(2, 4) for r in df.where(F.col("kind") == STATS).select("data").collect()]
    return np.sum(got, axis=0) if got else np.zeros((2, 4), np.int64)


def _shared_of(df: DataFrame, lists: int) -> tuple[np.ndarray, list[np.ndarray]]:
    got = [_unpacked(r.data, lists) for r in df.where(F.col("kind") == SHARED).select("data").collect()]
    keys, *counts = (np.concatenate(x) for x in zip(*got, strict=True)) if got else [np.zeros(0, U), *[np.zeros(0, np.int64)] * lists]
    order = np.argsort(keys)
    return keys[order], [c[order] for c in counts]


class Tables:
    """What every worker holds: the common words' and pairs' counts, and sums over all words and pairs."""

    def __init__(self, common: Common, of_words: np.ndarray, of_pairs: np.ndarray) -> None:
        self.common, self.tried = common, TRIED
        self.word_cut, self.pair_cut = ([discount(*(int(x) for x in s[:2])) for s in both] for both in (of_words, of_pairs))
        self.total = [max(1, int(s[2])) for s in of_words]
        # what the discounts leave, shared out by the contexts in both classes
        self.mass = [min(1.0, max(1e-6, 1 - (int(s[2]) - d * int(s[3])) / t)) for s, d, t in zip(of_words, self.word_cut, self.total, strict=True)]

    def ratios(self, a: Asked, word: list[np.ndarray], pair: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Per word, log of toxic over ordinary likelihood, the ordinary log-likelihood, and the first by tried words alone."""
        contexts, times, followers, begun = word[:2], word[2:4], word[4:6], word[6:8]
        every, seen = sum(self.total), contexts[0] + contexts[1] > 0
        likely, alone = [], []
        for c in (0, 1):
            p = np.maximum(contexts[c] - self.word_cut[c], 0) / self.total[c] + self.mass[c] * (contexts[0] + contexts[1]) / every
            p = np.where(seen, p, 1 / every)[a.word_of]  # a word that no class has seen says nothing
            alone.append(np.log(p))
            n = np.maximum(1, times[c])
            left = np.where(seen, np.clip(1 - (begun[c] - self.pair_cut[c] * followers[c]) / n, 1e-3, 1), 1.0)
            u = a.word_of[a.behind - 1]
            p[a.behind] = p[a.behind] * left[u] + (np.maximum(pair[c] - self.pair_cut[c], 0)[a.pair_of] / n[u] if len(pair[c]) else 0)
            likely.append(np.log(p))
        tried = (contexts[0] + contexts[1] >= self.tried)[a.word_of]
        return likely[1] - likely[0], likely[0], np.where(tried, alone[1] - alone[0], 0.0)

    def measures(self, texts: list[bytes], told: dict[tuple[int, int], bytes], parts: int) -> np.ndarray:
        """``measures`` of a chunk's texts, from the answers (kind, bucket) to what it asked; then ratio and window by tried words alone."""
        a, common = Asked(texts, self.common), self.common
        if not len(a.hashed):
            return np.zeros((len(texts), 6))
        counts = []
        for kind, keys, ask, bucket, table, own in (
            (WORDS_TOLD, a.words, a.ask_words, word_bucket, common.words, common.word_counts),
            (PAIRS_TOLD, a.pairs, a.ask_pairs, pair_bucket, common.pairs, common.pair_counts),
        ):
            to = bucket(keys[ask], parts)
            got = [_listed(told[kind, int(to[x])], y - x, len(own)) for x, y in _edges(to)]
            out = _told(table, own, keys)
            for c, values in enumerate(zip(*got, strict=True)):
                out[c][ask] = np.concatenate(values)
            counts.append(out)
        lr, ll, alone = self.ratios(a, *counts)
        by_word = measures(a.hashed, a.at, alone, np.zeros(len(alone)))
        return np.column_stack((measures(a.hashed, a.at, lr, ll), by_word[:, 1:3]))


def _answer(told: list[np.ndarray]) -> bytes:
    """The counts of a chunk's keys, compressed (most are 0): the length before, then the data."""
    data = _packed(np.zeros(0, U), *told)
    return len(data).to_bytes(8, "little") + pa.compress(data, codec="zstd", asbytes=True)


def _listed(answer: bytes, n: int, lists: int) -> list[np.ndarray]:
    """The counts in an answer about ``n`` keys."""
    data = pa.decompress(answer[8:], decompressed_size=int.from_bytes(answer[:8], "little"), codec="zstd", asbytes=True)
    at, out = KEYLESS, []
    for _ in range(lists):
        size = data[at]
        out.append(np.frombuffer(data, f"<u{size}", n, at + 1).astype(np.int64))
        at += 1 + size * n
    return out


def _ipc(rows: pa.RecordBatch) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, rows.schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=3))) as out:
        out.write_batch(rows)
    return sink.getvalue().to_pybytes()


class Judge:
    """Whole tables, dealt out, that have answered all that the chunks of ``asking`` tables asked."""

    def __init__(self, rows: DataFrame, n_bytes: int, asking: list[tuple[DataFrame, int]]) -> None:
        """``rows`` (toxic, text) teach, ``n_bytes`` in all; ``asking``: tables with a column ``text``, and their bytes of text."""
        spark = rows.sparkSession
        least = int(spark.conf.get("spark.sql.shuffle.partitions"))
        asked = sum(n for _, n in asking)
        # an entry takes some 9 bytes, and a word some 5 bytes of text; few words of a chunk are asked for twice
        self.parts = parts = max(least, -(-(2 * n_bytes + asked) // TASK_BYTES))
        self.chunk_parts = max(least, -(-asked // CHUNK))
        common = _common(rows, n_bytes, parts)
        shared = spark.sparkContext.broadcast(common)
        self.pairs = None
        for i in range(ROUNDS):
            lo, hi = parts * i // ROUNDS, parts * (i + 1) // ROUNDS
            if lo == hi:
                continue
            within = _within(parts, lo, hi)
            counted = rows.mapInArrow(light(_counts(parts, False, within)), COUNTED)
            sent = counted.select("bucket", F.col("toxic").alias("kind"), F.lit(None).cast("long").alias("chunk"), "data")
            for df, _ in asking:
                sent = sent.unionByName(df.mapInArrow(light(_asks(df.columns.index("text"), parts, shared, within, self.pairs is None)), SENT))
            summed_up = written(sent.repartition(hi - lo, "bucket").mapInArrow(light(_sum_pairs(parts, shared)), SENT))
            self.pairs = summed_up if self.pairs is None else self.pairs.unionByName(summed_up)
        by_word = self.pairs.where(F.col("kind").isin(ADDED, ASK_WORDS)).repartition(parts, "bucket")
        self.words = written(by_word.mapInArrow(light(_sum_words(shared)), SENT))
        # a sample's words all have counts; so the tables and the lists of what is not asked for are the same
        of_pairs, of_words = _shared_of(self.pairs, 2), _shared_of(self.words, WORD_LISTS)
        known = Common(of_words[0], of_pairs[0])
        if not (np.array_equal(known.words, common.words) and np.array_equal(known.pairs, common.pairs)):
            raise RuntimeError("the training texts have changed between two readings")
        known.word_counts, known.pair_counts = of_words[1], of_pairs[1]
        self.tables = spark.sparkContext.broadcast(Tables(known, _stats_of(self.words), _stats_of(self.pairs)))

    def over(self, df: DataFrame, made, schema: str) -> DataFrame:
        """``made(rows, measures)`` of each chunk of one of the asking tables."""
        column, parts, tables = df.columns.index("text"), self.parts, self.tables

        def packed(it):
            for chunk, rows, _ in _chunks(it, column, CHUNK):
                yield None, TEXTS, chunk, _ipc(rows)

        def run(it):
            told: dict[int, dict] = {}
            blocks = []
            for batch in it:
                for bucket, kind, chunk, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    if kind == TEXTS:
                        blocks.append((chunk, data))
                    else:
                        told.setdefault(chunk, {})[kind, bucket] = data
            for chunk, data in blocks:
                rows = pa.ipc.open_stream(data).read_next_batch()
                texts = [t or b"" for t in rows.column(column).cast(pa.binary()).to_pylist()]
                yield made(rows, tables.value.measures(texts, told.get(chunk, {}), parts))

        met = df.mapInArrow(light(_gathered(packed)), SENT)
        for answers, kind in ((self.pairs, PAIRS_TOLD), (self.words, WORDS_TOLD)):
            met = met.unionByName(answers.where(F.col("kind") == kind))
        return met.repartition(self.chunk_parts, "chunk").mapInArrow(light(run), schema)


def train(docs: DataFrame, labels: DataFrame, parts: int = 5, rest: int = 0) -> tuple[Judge, np.ndarray]:
    """Models from all labelled rows outside the held-out part but every CALIBRATION_PART-th text, which are for the curve.

    The models have answered all that ``docs`` asks; the curve is fitted on all texts of its part.
    Where that part has too few texts of a class, the models learn from all labelled texts, and the
    curve from all of them too, each measured by models of the other folds.
    """
    taught = lessons(docs, labels, parts, rest)
    counted = {(r["__curve"], r["__toxic"]): r for r in taught.groupBy("__curve", "__toxic").agg(F.sum("__n").alias("n"), F.count(F.lit(1)).alias("texts")).collect()}
    n_bytes = {on: sum(r.n for (x, _), r in counted.items() if x == on) for on in (False, True)}
    few = bool(counted) and min(counted[True, c].texts if (True, c) in counted else 0 for c in (0, 1)) < CURVE_LEAST
    texts = docs.select(F.col("doc_id").alias("__doc"), F.coalesce(F.col("text").cast("binary"), F.unhex(F.lit(""))).alias("text"))

    def rows(picked: DataFrame) -> DataFrame:
        met = texts.join(_bounded(picked.select("__id", "__digest", "__toxic")), (F.col("__doc") == F.col("__id")) & (F.xxhash64("text") == F.col("__digest")))
        return met.select(F.col("__toxic").alias("toxic"), "text")

    def measured(batch: pa.RecordBatch, f: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int32()), *(pa.array(f[:, i]) for i in MEASURED)], names=["y", *MEASURED_NAMES])

    def seen_by(judge: Judge, asked: DataFrame) -> DataFrame:
        seen = judge.over(asked, measured, "y int, " + ", ".join(f"{x} double" for x in MEASURED_NAMES))
        return written(seen.sortWithinPartitions("y", *MEASURED_NAMES))

    whole = docs.agg(F.sum(F.octet_length(F.col("text").cast("binary")).cast("long"))).first()[0] or 0
    if few:
        every, fold, seen = sum(n_bytes.values()), F.pmod(F.shiftright("__digest", 8), F.lit(FOLDS)), None
        for i in range(FOLDS):
            asked = written(rows(taught.where(fold == i)))
            own = seen_by(Judge(rows(taught.where(fold != i)), every, [(asked, every)]), asked)
            seen = own if seen is None else seen.unionByName(own)
        return Judge(rows(taught), every, [(docs, whole)]), fitted(seen)
    curve = rows(taught.where("__curve"))
    if n_bytes[True]:
        curve = written(curve)
    judge = Judge(rows(taught.where(~F.col("__curve"))), n_bytes[False], [(docs, whole), (curve, n_bytes[True])])
    return judge, fitted(seen_by(judge, curve))


RESULT = "score double, predicted int, n_words long, ratio double, window_ratio double, ordinary_ll double, tried_ratio double, tried_window double"


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, score, predicted, and the measures behind.

    Null and empty texts have no words and get the curve's value at zero. Without labels every
    score is below 0.5. Repeated rows score alike; an empty table gives an empty result; extra
    columns are ignored. ``docs`` is read several times and has to give the same rows in the same
    order, as stored tables do; a chunk without its answers is an error.
    """
    texts = docs.select("doc_id", F.col("text").cast("binary").alias("text"))
    judge, curve = train(texts, labels)

    def made(batch: pa.RecordBatch, f: np.ndarray) -> pa.RecordBatch:
        s = curved(f, curve)
        cols = [batch.column(0), pa.array(s), pa.array((s >= 0.5).astype(np.int32)), pa.array(f[:, 0].astype(np.int64)), *(pa.array(f[:, i]) for i in range(1, 6))]
        return pa.RecordBatch.from_arrays(cols, names=["doc_id", *(x.split()[0] for x in RESULT.split(", "))])

    out = judge.over(texts, made, f"doc_id {texts.schema['doc_id'].dataType.simpleString()}, {RESULT}")
    return out.select("doc_id", held_out_of("doc_id", 5, 0).alias("held_out"), "score", "predicted", "n_words", "ratio", "window_ratio", "ordinary_ll", "tried_ratio", "tried_window")


def reject(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """``docs`` without rows that score ``threshold`` or more; columns unchanged. As to reading ``docs``, see ``score``."""
    judge, curve = train(docs, labels)

    def made(batch: pa.RecordBatch, f: np.ndarray) -> pa.RecordBatch:
        return batch.filter(pa.array(curved(f, curve) < threshold))

    return judge.over(docs, made, docs.schema)


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))

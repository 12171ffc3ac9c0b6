"""Language ID: script ranges narrow the candidates, Viterbi labels spans.

A word's score for a language is the sum of its hashed byte trigrams' log-probabilities. The
script of its first letter leaves only the languages seen in that script. Viterbi over the
words, with a penalty for each switch, labels spans; the language with the most letters on the
best path is the text's. Texts whose best path provably never switches skip the recursion; the
others run it together, one step for all texts at once.

The trigram table has ``BUCKETS`` rows a language whatever the corpus; it is counted over all
labelled training texts, summed within each task before anything shuffles.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import documents, light
from nearcast.llm.shingles import sliced
from nearcast.llm.toxicity import held_out_of

ASCII = re.compile(rb"[A-Za-z]")
BUCKETS = 1 << 16
SWITCH, SCRIPT_SHARE = 12.0, 0.01

#: Letters in lower case and bytes of longer characters are words, all else separates.
LETTERS = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 else 32 for c in range(256))

#: Scripts by code point ranges.
SCRIPTS: list[tuple[str, list[tuple[int, int]]]] = [
    ("latin", [(0x41, 0x5A), (0x61, 0x7A), (0xC0, 0x24F), (0x1E00, 0x1EFF)]),
    ("greek", [(0x370, 0x3FF), (0x1F00, 0x1FFF)]),
    ("cyrillic", [(0x400, 0x52F)]),
    ("armenian", [(0x530, 0x58F)]),
    ("hebrew", [(0x590, 0x5FF)]),
    ("arabic", [(0x600, 0x6FF), (0x750, 0x77F)]),
    ("devanagari", [(0x900, 0x97F)]),
    ("bengali", [(0x980, 0x9FF)]),
    ("tamil", [(0xB80, 0xBFF)]),
    ("thai", [(0xE00, 0xE7F)]),
    ("georgian", [(0x10A0, 0x10FF)]),
    ("hangul", [(0x1100, 0x11FF), (0xAC00, 0xD7AF)]),
    ("kana", [(0x3040, 0x30FF)]),
    ("han", [(0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0x20000, 0x2FA1F)]),
]
OTHER = len(SCRIPTS)


def script_of(points: np.ndarray) -> np.ndarray:
    out = np.full(len(points), OTHER, np.int64)
    for i, (_, ranges) in enumerate(SCRIPTS):
        for lo, hi in ranges:
            out[(points >= lo) & (points <= hi)] = i
    return out


class Words:
    """Words of a batch: bounds in bytes, trigram buckets of every byte, script of the first letter."""

    def __init__(self, texts: list[bytes]) -> None:
        self.data = np.frombuffer(b" " + b" ".join(t.translate(LETTERS) for t in texts) + b"  ", np.uint8)
        starts = np.concatenate(([0], np.cumsum([len(t) + 1 for t in texts]))).astype(np.int64) + 1
        inside = self.data != 32
        edge = np.flatnonzero(inside[1:] != inside[:-1]) + 1
        self.begin, self.end = edge[::2], edge[1::2]
        self.first = np.searchsorted(self.begin, starts)
        self.n = np.diff(self.first)
        d = self.data.astype(np.uint32)
        gram = np.zeros(len(d), np.uint32)
        gram[1:-1] = (d[:-2] << 16) | (d[1:-1] << 8) | d[2:]
        self.bucket = ((gram * np.uint32(2_654_435_761)) >> np.uint32(16)).astype(np.int64) % BUCKETS
        b = [d[np.minimum(self.begin + i, len(d) - 1)] for i in range(4)]
        lead = b[0]
        point = np.where(lead < 128, lead, np.where(lead < 224, ((lead & 31) << 6) | (b[1] & 63), np.where(lead < 240, ((lead & 15) << 12) | ((b[1] & 63) << 6) | (b[2] & 63), ((lead & 7) << 18) | ((b[1] & 63) << 12) | ((b[2] & 63) << 6) | (b[3] & 63))))
        self.script = script_of(point)


class Model:
    def __init__(self, languages: list[str], logp: np.ndarray, allowed: np.ndarray) -> None:
        self.languages, self.logp, self.allowed = languages, logp, allowed

    def word_scores(self, w: Words) -> np.ndarray:
        """[word, language]; languages not seen in the word's script get a score none can win with."""
        out = np.zeros((len(w.begin), len(self.languages)))
        for k in range(len(self.languages)):
            total = np.concatenate(([0.0], np.cumsum(self.logp[k][w.bucket].astype(np.float64))))
            out[:, k] = total[w.end] - total[w.begin]
        narrowed = self.allowed[w.script]
        some = narrowed.any(1)
        out -= out.max(1, keepdims=True) if len(out) else 0
        out[~narrowed & some[:, None]] = -50.0
        out[~some] = 0.0
        return out

    def paths(self, w: Words) -> np.ndarray:
        """The best path's language of every word."""
        path = np.zeros(len(w.begin), np.int64)
        if not len(path) or len(self.languages) < 2:
            return path
        scores = self.word_scores(w)
        doc = np.repeat(np.arange(len(w.n)), w.n)
        starts = w.first[:-1][w.n > 0]
        totals = np.zeros((len(w.n), len(self.languages)))
        totals[w.n > 0] = np.add.reduceat(scores, starts, axis=0)
        best = totals.argmax(1)
        path[:] = best[doc]
        # a path that leaves the best language gains less than it pays if no run of words gains more than half a switch
        gain = np.zeros(len(w.n))
        lower = (doc * 1e7).astype(np.float64)
        own = scores[np.arange(len(scores)), best[doc]]
        for k in range(len(self.languages)):
            total = np.cumsum(scores[:, k] - own)
            before = np.concatenate(([0.0], total[:-1]))
            least = np.minimum.accumulate(before - lower) + lower
            run = np.maximum.reduceat(total - least, starts)
            gain[w.n > 0] = np.maximum(gain[w.n > 0], run)
        unsure = np.flatnonzero(gain > SWITCH / 2)
        if len(unsure):
            self._viterbi(scores, w, unsure, path)
        return path

    def _viterbi(self, scores: np.ndarray, w: Words, docs: np.ndarray, path: np.ndarray) -> None:
        docs = docs[np.argsort(-w.n[docs], kind="stable")]
        n, first = w.n[docs], w.first[docs]
        active = np.searchsorted(-n, -np.arange(n[0]), side="left")  # texts with more than t words
        value = scores[first].copy()
        back: list[np.ndarray] = [np.zeros(0, np.int8)]
        for t in range(1, int(n[0])):
            m = active[t]
            v = value[:m]
            top = v.argmax(1)
            jump = v[np.arange(m), top] - SWITCH
            stay = v >= jump[:, None]
            back.append(np.where(stay, -1, top[:, None]).astype(np.int8))
            value[:m] = np.where(stay, v, jump[:, None]) + scores[first[:m] + t]
        now = value.argmax(1)
        for t in range(int(n[0]) - 1, -1, -1):
            m = active[t]
            path[first[:m] + t] = now[:m]
            if t:
                step = back[t][np.arange(m), now[:m]]
                now[:m] = np.where(step < 0, now[:m], step)

    def predict(self, texts: list[bytes]) -> tuple[list[str], np.ndarray, list[list[tuple[int, int, str]]]]:
        """(language, score, spans as (first word, words, language)) of every text."""
        w = Words(texts)
        path = self.paths(w)
        length = w.end - w.begin
        share = np.zeros((len(texts), max(1, len(self.languages))))
        doc = np.repeat(np.arange(len(w.n)), w.n)
        np.add.at(share, (doc, path), length)
        total = share.sum(1)
        best = share.argmax(1)
        names, score, spans = [], np.zeros(len(texts)), []
        cut = np.ones(len(path), bool)
        cut[1:] = (path[1:] != path[:-1]) | (doc[1:] != doc[:-1])
        at = np.flatnonzero(cut)
        size = np.diff(np.concatenate((at, [len(path)])))
        for i, t in enumerate(texts):
            # bytes of longer characters count as letters so far; a text without ASCII letters is looked at closely
            known = bool(self.languages) and total[i] > 0 and (bool(ASCII.search(t)) or any(c.isalpha() for c in t.decode("utf-8", "replace")))
            names.append(self.languages[best[i]] if known else "und")
            score[i] = share[i, best[i]] / total[i] if known else 0.0
        of = doc[at]
        lo = np.searchsorted(of, np.arange(len(texts) + 1))
        for i in range(len(texts)):
            spans.append([(int(at[j] - w.first[i]), int(size[j]), self.languages[path[at[j]]]) for j in range(lo[i], lo[i + 1])] if names[i] != "und" else [])
        return names, score, spans


#: Languages whose counts a task holds before it passes them on.
HELD = 64


def _counts(it):
    """Counts of trigrams and scripts of a task's texts, by language; one row a key and flush."""
    held: dict[str, np.ndarray] = {}

    def flush():
        for name, n in held.items():
            key = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array([name] * len(key), pa.string()), pa.array(key, pa.int64()), pa.array(n[key], pa.int64())], names=["lang", "key", "n"])
        held.clear()

    for batch in it:
        lang = np.array(batch.column(0).to_pylist(), object)
        for lo, hi, texts in sliced(batch.column(1)):
            w = Words(texts)
            inside = np.zeros(len(w.data) + 1, np.int8)
            inside[w.begin] += 1
            inside[w.end] -= 1
            place = np.flatnonzero(np.cumsum(inside[:-1]))
            doc = np.repeat(np.arange(len(w.n)), w.n)
            names, code = np.unique(lang[lo:hi].astype(str), return_inverse=True)
            of_byte = np.repeat(code[doc], w.end - w.begin)
            for k, name in enumerate(names.tolist()):
                n = held.setdefault(name, np.zeros(BUCKETS + OTHER + 1, np.int64))
                n[:BUCKETS] += np.bincount(w.bucket[place[of_byte == k]], minlength=BUCKETS)
                n[BUCKETS:] += np.bincount(w.script[code[doc] == k], minlength=OTHER + 1)
            if len(held) > HELD:
                yield from flush()
    yield from flush()


def train(docs: DataFrame, parts: int = 3, rest: int = 1) -> Model:
    """From text and non-null lang of rows outside the held-out part."""
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out_of("doc_id", parts, rest))
    counts = rows.select("lang", F.col("text").cast("binary").alias("text")).mapInArrow(light(_counts), "lang string, key long, n long")
    got = counts.groupBy("lang", "key").agg(F.sum("n").alias("n")).toPandas()
    languages = sorted(got.lang.unique())
    logp, scripts = np.zeros((len(languages), BUCKETS), np.float32), np.zeros((OTHER + 1, len(languages)))
    for k, name in enumerate(languages):
        own = got[got.lang == name]
        n = np.zeros(BUCKETS + OTHER + 1)
        n[own.key.to_numpy()] = own.n.to_numpy()
        logp[k] = np.log((n[:BUCKETS] + 0.1) / (n[:BUCKETS].sum() + 0.1 * BUCKETS))
        scripts[:, k] = n[BUCKETS:] / max(1, n[BUCKETS:].sum())
    return Model(languages, logp, scripts >= SCRIPT_SHARE)


def identify(docs: DataFrame, with_spans: bool = False) -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, lang_pred, score (and spans).

    ``score`` is the share of the letters in spans of ``lang_pred``. A null text, or one without
    letters, is ``und`` with score 0 and no spans; so is every text if no row teaches. Repeated
    rows get equal results; an empty table gives an empty result; extra columns are ignored.
    """
    model = train(docs)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(it):
        m = shared.value
        for batch in it:
            for lo, hi, texts in sliced(batch.column(1)):
                names, score, spans = m.predict(texts)
                cols = [batch.column(0).slice(lo, hi - lo), pa.array(names, pa.string()), pa.array(score)]
                if with_spans:
                    cols.append(pa.array([[{"first_word": a, "words": b, "lang": c} for a, b, c in s] for s in spans], pa.list_(pa.struct([("first_word", pa.int64()), ("words", pa.int64()), ("lang", pa.string())]))))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "lang_pred", "score", "spans"][: len(cols)])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    more = ", spans array<struct<first_word: bigint, words: bigint, lang: string>>" if with_spans else ""
    out = texts.mapInArrow(light(run), "doc_id long, lang_pred string, score double" + more)
    return out.select("doc_id", held_out_of("doc_id", 3, 1).alias("held_out"), *out.columns[1:])


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(documents(spark, sf_dir))

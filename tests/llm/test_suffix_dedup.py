import hashlib
import random

import numpy as np
import pytest

from nearcast.llm import suffix_dedup, suffix_sort
from nearcast.llm.common import documents
from tests.llm.conftest import SF


def brute(rows, length=100):
    seen, out = {}, []
    for d, t in sorted(rows, key=lambda r: r[0]):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            w = b[i : i + length]
            if w in seen:
                gone[i : i + length] = b"\1" * length
            else:
                seen[w] = True
        kept = bytes(c for c, g in zip(b, gone) if not g)
        spans = sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1]))
        out.append((d, len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def got(df):
    return sorted(map(tuple, df.collect()))


def passages(seed, n=60):
    r = random.Random(seed)
    words = ["tion", "the", "ß", "and", "é", "ing", "over", "to"]
    text = lambda k: " ".join(r.choice(words) for _ in range(k))
    shared = [text(40) for _ in range(4)]
    out = []
    for _ in range(n):
        parts = [text(r.randint(0, 30)) for _ in range(3)]
        for s in r.sample(shared, 2):
            parts.insert(r.randint(0, 3), s[r.randint(0, 20) :])
        out.append(" ".join(parts))
    return [*out, out[3], out[4] + " tail", None, "", "x", "a" * 500, "b" + "a" * 300, "ab" * 200, "\0" * 150 + "q", shared[0] * 3]


@pytest.mark.parametrize("length", [100, 30])
def test_passages(frame, length):
    texts = passages(length)
    rows = list(enumerate(texts))
    assert got(suffix_dedup.report(frame(texts), length)) == brute(rows, length)


def test_small_blocks_and_hot_anchors(frame):
    texts = passages(7)
    want = brute(list(enumerate(texts)))
    assert got(suffix_dedup.report(frame(texts), block=1_000)) == want
    assert got(suffix_dedup.report(frame(texts), share=1.0, least=2)) == want


def test_given_table(spark):
    rows = [(r.doc_id, r.text) for r in documents(spark, SF).select("doc_id", "text").collect()]
    assert got(suffix_dedup.op10_suffix_dedup(spark, SF)) == brute(rows)


def test_odd_rows(spark, frame):
    assert got(suffix_dedup.report(frame([]))) == []
    t = "".join(chr(97 + i * i % 26) for i in range(150))
    df = spark.createDataFrame([(None, t, 1), (4, t, 2), (4, t, 3), (2, None, 4)], "doc_id long, text string, kind int")
    out = {(r.doc_id, r.n_removed) for r in suffix_dedup.report(df).collect()}
    assert (None, 150) in out and (2, 0) in out
    assert [n for d, n in sorted(out, key=str) if d == 4] == [brute([(4, t)])[0][2]]


def test_remove_gives_the_kept_bytes(frame):
    texts = passages(9)
    df = frame(texts)
    want = {r.doc_id: r.kept_sha256 for r in suffix_dedup.report(df).collect()}
    out = suffix_dedup.remove(df)
    assert out.columns == df.columns
    same = 0
    for r in out.collect():
        if texts[r.doc_id] is None:
            assert r.text is None
        else:
            same += hashlib.sha256(r.text.encode()).hexdigest() == want[r.doc_id]
    assert same >= len(texts) - 15  # cuts inside a character lose its rest


def test_suffix_array_against_sorting():
    r = random.Random(2)
    for trial in range(150):
        b = bytes(r.randrange(r.choice([1, 2, 3, 26])) + 97 for _ in range(r.randint(1, 90)))
        data = np.frombuffer(b, np.uint8)
        order = suffix_sort.suffix_array(data)
        assert order.tolist() == sorted(range(len(b)), key=lambda i: b[i:]), trial
        lcp = suffix_sort.common_prefixes(order, suffix_sort.eights(data), len(b))
        for i in range(1, len(b)):
            x, y, n = b[order[i] :], b[order[i - 1] :], 0
            while n < min(len(x), len(y)) and x[n] == y[n]:
                n += 1
            assert lcp[i] == n


def test_long_text_behind_others_in_a_batch():
    """Together they pass 24 bits of positions, though no text does: windows of the end keep their anchors."""
    r = random.Random(11)
    passage = r.randbytes(5_000)
    ids, texts = np.array([1, 2, 3]), [r.randbytes(3_000_000), r.randbytes(15_000_000) + passage, passage]
    x = suffix_dedup._found(ids, texts, 100, None)

    def of(d, first):
        own = (x["d"] == d) & (x["s"] >= first)
        return {(int(s) - first, int(n), int(g), int(c)) for s, n, g, c in zip(x["s"][own], x["n"][own], x["g"][own], x["c"][own], strict=True)}

    assert len(of(3, 0) - of(2, 15_000_000)) <= 1  # the run that begins before the passage
    assert len(of(3, 0)) > 50


def test_contexts_are_told_apart_by_both_hashes():
    """Equal context hashes of different anchors are no match, and the other way round."""
    x = {f: np.array(v) for f, v in {"g": [1, 2, 1, 1], "c": [7, 7, 7, 8], "d": [0, 1, 2, 3], "h": [0] * 4, "s": [0] * 4, "n": [1] * 4, "r": [0] * 4}.items()}
    first, rest = suffix_dedup.first_of_each(x)
    assert sorted(first.tolist()) == [0, 1, 3] and rest.tolist() == [2]

import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from nearcast.llm import packing
from nearcast.llm.common import documents
from tests.llm.conftest import SF

LIBRARY = Tokenizer.from_file(packing.default_tokenizer())
ENCODER = packing.Encoder(packing.default_tokenizer())


def ids_of(text):
    return [*LIBRARY.encode(text or "", add_special_tokens=False).ids, 0]


def check(rows, docs, window=1024):
    """Every id in one piece, right checksums, gapless offsets, padding nowhere."""
    want = {}
    for d, t in docs:
        want.setdefault(d, []).append(ids_of(t))
    pieces, sequences = {}, {}
    for r in rows:
        pieces.setdefault(r.doc_id, []).append(r)
        sequences.setdefault(r.sequence_id, []).append(r)
    assert set(pieces) == set(want)
    for d, many in want.items():
        if len(many) == 1:
            at = 0
            for r in sorted(pieces[d], key=lambda r: r.start):
                assert r.start == at and r.doc_tokens == len(many[0])
                assert r.ids_crc32 == zlib.crc32(np.array(many[0][at : at + r.length], "<u4").tobytes())
                at += r.length
            assert at == len(many[0])
        else:
            assert sum(r.length for r in pieces[d]) == sum(map(len, many))
    padding = 0
    for many in sequences.values():
        at = 0
        for r in sorted(many, key=lambda r: r.offset):
            assert r.offset == at and r.length > 0
            at += r.length
        assert at <= window
        padding += 0 if at & (at - 1) == 0 else window - at
    assert padding == 0


def test_given_table(spark):
    docs = [(r.doc_id, r.text) for r in documents(spark, SF).select("doc_id", "text").collect()]
    check(packing.op5_packing(spark, SF).collect(), docs)


def test_odd_rows(spark, frame):
    assert packing.pack(frame([]), packing.default_tokenizer()).collect() == []
    texts = [None, "", " ", "a", "word " * 3000, "a", "x <|endoftext|> y", "\n\n  \t q", "é" * 5000]
    check(packing.pack(frame(texts), packing.default_tokenizer()).collect(), list(enumerate(texts)))
    df = spark.createDataFrame([(1, "a b", 1), (1, "a b", 1), (None, "c", 2)], "doc_id long, text string, length int")
    check(packing.pack(df, packing.default_tokenizer()).collect(), [(1, "a b"), (1, "a b"), (None, "c")])


def test_ids_are_returned(frame):
    for r in packing.pack(frame(["hello world"]), packing.default_tokenizer(), with_ids=True).collect():
        assert r.ids == ids_of("hello world")[r.start : r.start + r.length]


@settings(max_examples=300, deadline=None)
@given(st.text(st.sampled_from("ab'sté \n\t \xa0\x1c.1<|end>"), max_size=40))
def test_rank_encoder_gives_the_librarys_ids(text):
    assert ENCODER.ids(text).tolist() == ids_of(text)[:-1]


@pytest.mark.parametrize("most_open", [3, 4096])
def test_level_array(most_open):
    r = np.random.default_rng(1)
    p = packing.Packer(64, most_open)
    sizes = r.integers(1, 150, 500)
    for i, n in enumerate(sizes):
        p.add(i, np.full(n, i, "<u4"))
        assert [len(x) for x in p.open] == p.count.tolist() and p.n_open == p.count.sum() <= most_open
    p.flush()
    assert sum(len(x[2]) for s in p.done for x in s) == sizes.sum()
    fills = [sum(len(x[2]) for x in s) for s in p.done]
    assert sum(f != 64 for f in fills) <= 6


def test_places_by_least_sum_of_squares():
    r = np.random.default_rng(2)
    p = packing.Packer(32)
    for i in range(400):
        size, before = int(r.integers(1, 32)), p.count.copy()
        p.add(i, np.zeros(size, "<u4"))
        best = None
        for level in range(0, 33 - size):
            if level and not before[level]:
                continue
            after = before.copy()
            if level:
                after[level] -= 1
            after[level + size] += 1
            after[32] = 0
            best = min(best, (after**2).sum()) if best is not None else (after**2).sum()
        now = p.count.copy()
        now[32] = 0
        assert (now**2).sum() == best


def test_how_windows_close():
    """Placement closes most windows of short documents; topping up serves the bound and the end only."""
    r = np.random.default_rng(3)
    p = packing.Packer(64, 4096)
    for i, n in enumerate(r.integers(1, 64, 20_000)):
        p.add(i, np.zeros(n, "<u4"))
    before = dict(p.closed)
    p.flush()
    assert before.keys() == {"placed"} and p.closed["placed"] > 0.9 * sum(p.closed.values())

import random

import numpy as np
import pytest

from nearcast.llm import jaccard_join, shingles
from nearcast.llm.common import documents
from tests.llm.conftest import SF


def brute(rows, width=3, num=9, den=10):
    sets = []
    for _, t in rows:
        w = bytes(c + 32 if 65 <= c <= 90 else c for c in (t or "").encode()).split()
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    parent = list(range(len(rows)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            a, b = len(sets[i]), len(sets[j])
            if min(a, b) * den < num * max(a, b) or not a or not b:
                continue
            both = len(sets[i] & sets[j])
            if den * both >= num * (a + b - both):
                parent[root(i)] = root(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        least[root(i)] = min(least.get(root(i), d), d)
    return sorted((d, len(sets[i]), least[root(i)]) for i, (d, _) in enumerate(rows))


def near_copies(seed, base=60, copies=60):
    r = random.Random(seed)
    words = [f"w{i}" for i in range(500)]
    out = []
    for _ in range(4):
        text = [r.choice(words) for _ in range(base)]
        for _ in range(copies // 4):
            t = list(text)
            for _ in range(r.randint(0, 3)):
                t[r.randrange(len(t))] = r.choice(words)
            out.append(" ".join(t[: len(t) - r.randint(0, 4)]))
    return out


def got(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("seed", [1, 2])
def test_random_near_copies(frame, seed):
    texts = near_copies(seed) + [None, "", " \t\n", "one", "One", "one two", "a b c", "A B C", "a b c a b c"]
    assert got(jaccard_join.join(frame(texts))) == brute(list(enumerate(texts)))


def test_components_too_large_for_a_task(frame):
    texts = near_copies(5, copies=80)
    assert got(jaccard_join.join(frame(texts), task_sets=8)) == brute(list(enumerate(texts)))
    assert got(jaccard_join.join(frame(texts), task_shingles=500)) == brute(list(enumerate(texts)))


def test_blocks_of_a_large_component_meet_where_classes_differ(frame):
    """A drifting text: one component of candidates, several classes, more of them than a task takes."""
    r = random.Random(1)
    words, texts = [f"w{i}" for i in range(100)], []
    for i in range(60):
        for _ in range(4 if i % 7 == 3 else 1):
            words[r.randrange(100)] = f"x{r.randrange(10**6)}"
        texts.append(" ".join(words))
    expected = brute(list(enumerate(texts)))
    assert 1 < len({c for *_, c in expected}) < 30
    assert got(jaccard_join.join(frame(texts), task_sets=4)) == expected


def test_given_table(spark):
    rows = [(r.doc_id, r.text) for r in documents(spark, SF).select("doc_id", "text").collect()]
    assert got(jaccard_join.op8_jaccard_join(spark, SF)) == brute(rows)


def test_odd_rows(spark, frame):
    assert got(jaccard_join.join(frame([]))) == []
    rows = [(5, "a b c d"), (5, "a b c d"), (None, "a b c d"), (3, "A B c d"), (7, "x" * 50_000), (None, "alone here now"), (9, None), (None, None)]
    df = spark.createDataFrame([(d, t, "q", 1, 2) for d, t in rows], "doc_id long, text string, vertex string, row long, set int")
    out = sorted(map(tuple, jaccard_join.join(df).collect()), key=str)
    want = [(5, 2, 3), (5, 2, 3), (None, 2, 3), (3, 2, 3), (7, 1, 7), (None, 1, None), (9, 0, 9), (None, 0, None)]
    assert out == sorted(want, key=str)


def test_stage_keeps_one_of_each(frame):
    texts = ["a b c d e f g", "a b c d e f g", None, "", "q r s t u v w"]
    out = jaccard_join.one_of_each(frame(texts))
    assert sorted(r.doc_id for r in out.collect()) == [0, 2, 3, 4]
    assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"]


def test_stage_tells_rows_apart_where_ids_repeat_or_miss(spark):
    copy, clean, other = "a b c d e f g", "q r s t u v w", "h i j k l m n"
    rows = [(1, copy), (5, copy), (5, clean), (2, other), (2, other), (None, copy), (None, "z y x w v u t"), (None, "z y x w v u t")]
    out = jaccard_join.one_of_each(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(map(tuple, out.collect()), key=str) == sorted([(1, copy), (5, clean), (2, other), (None, "z y x w v u t")], key=str)


@pytest.mark.parametrize(("num", "den"), [(9, 10), (8, 10)])
def test_similar_sets_share_a_signature(num, den):
    r = np.random.default_rng(3)
    for size in [*range(4, 90), 100, 333, 1000, 3000]:
        bands = jaccard_join.Bands(num, den)
        a = r.integers(0, 1 << 63, size, dtype=np.uint64)
        gone = size * (den - num) // (den + num)  # both lose and gain: as unlike as the threshold lets them be
        b = np.concatenate((a[gone:], r.integers(0, 1 << 63, gone, dtype=np.uint64)))
        c = np.concatenate((a, r.integers(0, 1 << 63, size * (den - num) // num, dtype=np.uint64)))
        for other in (b, c):
            if len(np.intersect1d(a, other)) * den < num * len(np.union1d(a, other)) or set(a) == set(other):
                continue
            x = np.concatenate((np.sort(a), np.sort(other)))
            sig, holder = jaccard_join.signatures(x, np.array([0, len(a), len(x)]), bands)
            assert set(sig[holder == 0]) & set(sig[holder == 1]), size


def test_hashed_sets_agree_with_word_sets():
    texts = [b"", b"a", b"A b", b"a b c", b"  b\tc d\x0be "]
    _, at = shingles.sets(texts, 3)
    assert np.diff(at).tolist() == [0, 1, 1, 1, 2]


def test_common_shingles_stay_out_without_loss(frame, monkeypatch):
    monkeypatch.setattr(jaccard_join, "COMMON_SHARE", 1.0)
    monkeypatch.setattr(jaccard_join, "COMMON_LEAST", 3)
    texts = near_copies(9)
    assert got(jaccard_join.join(frame(texts))) == brute(list(enumerate(texts)))


def test_packed_signatures():
    r = np.random.default_rng(1)
    sig, v = r.integers(0, 1 << 63, 1000, dtype=np.uint64), r.integers(-(1 << 62), 1 << 62, 50)[r.integers(0, 50, 1000)]
    s, w = jaccard_join.unpacked(jaccard_join.packed(sig, v))
    assert (w == v).all() and (s >> np.uint64(16) == sig >> np.uint64(16)).all()


def test_bitmaps_bound_differences_and_connect_what_is_near():
    r = np.random.default_rng(5)
    base = [r.integers(0, 1 << 63, n, dtype=np.uint64) for n in (40, 300, 330, 900)]
    sets = [np.unique(np.concatenate((b[r.random(len(b)) > lost], r.integers(0, 1 << 63, more, dtype=np.uint64)))) for b in base for lost, more in ((0, 0), (0.05, 3), (0.1, 20), (0.6, 90))]
    at = np.concatenate(([0], np.cumsum([len(s) for s in sets])))
    for num, den in ((8, 10), (9, 10)):
        bits = jaccard_join.folded(jaccard_join.sketches(np.concatenate(sets), at, num, den))
        sizes = np.diff(at)
        passes = np.zeros((len(sets), len(sets)), bool)
        for i in range(len(sets)):
            for j in range(len(sets)):
                differ, apart = int(np.bitwise_count(bits[i] ^ bits[j]).sum()), len(np.setxor1d(sets[i], sets[j]))
                assert differ <= apart
                passes[i, j] = differ * (den + num) <= (sizes[i] + sizes[j]) * (den - num) and min(sizes[i], sizes[j]) * den >= num * max(sizes[i], sizes[j])
        label = np.arange(len(sets))
        for a, b in zip(*jaccard_join.near_pairs(sizes, bits, num, den), strict=True):
            label[label == label[b]] = label[a]
        reach = np.linalg.matrix_power(passes.astype(float) + np.eye(len(sets)), len(sets)) > 0
        assert (reach == (label[:, None] == label[None, :])).all()


def test_equal_groups_are_one():
    sig, vertex = np.array([5, 5, 7, 7, 9, 9, 9, 1], np.uint64), np.array([1, 2, 2, 1, 1, 2, 3, 4])
    group, v, size = jaccard_join.groups_of(sig, vertex)
    assert sorted(zip(v.tolist(), size.tolist(), strict=True)) == [(1, 2), (1, 3), (2, 2), (2, 3), (3, 3)] and len(set(group.tolist())) == 2


def test_groups_too_large_to_compare_link_their_sets(frame, monkeypatch):
    sig, vertex = np.array([5] * 6, np.uint64), np.arange(6)
    monkeypatch.setattr(jaccard_join, "GROUP_SETS", 4)
    batch = jaccard_join.pa.RecordBatch.from_arrays([jaccard_join.pa.array([0], jaccard_join.pa.int32()), jaccard_join.pa.array([jaccard_join.packed(sig, vertex)])], schema=jaccard_join.OUT)
    (out,) = jaccard_join._groups(iter([batch]))
    assert out.to_pydict() == {"group": [0] * 6, "vertex": list(range(6)), "to": [0] * 6}

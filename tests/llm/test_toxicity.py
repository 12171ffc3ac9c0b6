import random
import time
import zlib
from collections import Counter
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest

from nearcast.llm import common, toxicity
from tests.llm.conftest import SF

BAD = ["vilefool", "grubscum", "nastyoaf"]


def corpus(n=600, seed=3):
    r = random.Random(seed)
    plain = [f"word{i}" for i in range(80)]
    docs, labels = [], []
    for i in range(n):
        w = [r.choice(plain) for _ in range(r.randint(20, 120))]
        toxic = i % 3 == 0
        if toxic:
            for _ in range(r.randint(1, 4)):
                w.insert(r.randrange(len(w)), r.choice(BAD))
        docs.append((i, " ".join(w), "en", "s", 1))
        labels.append((i, 0, int(toxic)))
    return docs, labels


@pytest.fixture(scope="module")
def scored(spark):
    docs, labels = corpus()
    more = [(9001, None, "en", "s", 1), (9002, "", "en", "s", 1), (9003, "word1 " * 20_000 + "vilefool word3", "en", "s", 1), (9003, "Grubscum!", "en", "s", 1)]
    d = spark.createDataFrame(docs + more, "doc_id long, text string, lang string, source string, n_chars long")
    x = spark.createDataFrame(labels + [(9001, None, None)], "doc_id long, quality int, toxic int")
    return d, x, toxicity.score(d, x).collect(), dict((a, c) for a, _, c in labels)


def test_held_out_rows_are_told_apart(scored):
    _, _, rows, toxic = scored
    held = [r for r in rows if r.held_out and r.doc_id in toxic]
    assert len(held) > 60 and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)
    assert np.mean([r.predicted == toxic[r.doc_id] for r in held]) > 0.97
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in rows)


def test_odd_rows(spark, scored):
    d, x, rows, _ = scored
    by = {}
    for r in rows:
        by.setdefault(r.doc_id, []).append(r)
    assert by[9001][0].score == by[9002][0].score < 0.5 and by[9001][0].n_words == 0
    assert sorted(r.predicted for r in by[9003]) == [1, 1]
    assert toxicity.score(d.limit(0), x).collect() == []
    assert all(r.predicted == 0 for r in toxicity.score(d.limit(5), x.limit(0)).collect())


def test_held_out_labels_are_not_read(spark):
    docs, labels = corpus(200)
    d = spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long")
    flipped = [(i, q, 1 - t if zlib.crc32(str(i).encode()) % 5 == 0 else t) for i, q, t in labels]
    a, b = (sorted((r.doc_id, r.score) for r in toxicity.score(d, spark.createDataFrame(x, "doc_id long, quality int, toxic int")).collect()) for x in (labels, flipped))
    assert a == b


def test_stage_drops_toxic_rows(scored):
    d, x, rows, _ = scored
    out = toxicity.reject(d, x)
    assert out.columns == d.columns
    kept = sorted((r.doc_id, len(r.text or "")) for r in out.collect())
    assert len(kept) == sum(r.predicted == 0 for r in rows)


def test_given_table(spark):
    assert toxicity.op2_toxicity(spark, SF).count() == spark.read.parquet(f"{SF}/documents.parquet").count()


def by_hand(rows, n_bytes, share, rare, floor):
    """Both models from plain dictionaries: {word: ratio}, {pair: ratio}, {bucket: ratio}."""
    pairs, uses = [Counter(), Counter()], {}
    for toxic, text in rows:
        w = [int(x) >> 32 for x in toxicity.tokens([text])[0]]
        first = {}
        for u, x, after in zip([0, *w], w, [*w[1:], 0], strict=False):
            first.setdefault((u, x), after)
        pairs[toxic].update(first.keys())
        for x, after in first.items():
            uses.setdefault(x, set()).add(int(toxicity.mix(np.array([after], np.uint64))[0]) & 63)
    least = [max(1.0, share * b) for b in n_bytes]
    contexts, times = [Counter(), Counter()], [Counter(), Counter()]
    for c in (0, 1):
        for (_, w), n in pairs[c].items():
            contexts[c][w] += 1
            times[c][w] += n
    every = set(times[0]) | set(times[1])
    kept = {w for w in every if any(times[c][w] >= least[c] for c in (0, 1)) and contexts[0][w] + contexts[1][w] >= floor}
    bucket = [Counter(), Counter()]
    for c in (0, 1):
        for w in every - kept:
            bucket[c][w % rare] += contexts[c][w]
    total = [sum(x.values()) for x in contexts]
    p, b = [{}, {}], [{}, {}]
    for c in (0, 1):
        d = toxicity.discount(*(sum(v == k for v in contexts[c].values()) for k in (1, 2)))
        own = {w: max(contexts[c][w] - d, 0) / total[c] for w in kept}
        of_rare = {x: max(n - d, 0) / total[c] for x, n in ((x, bucket[c][x]) for x in set(bucket[0]) | set(bucket[1]))}
        mass = 1 - sum(own.values()) - sum(of_rare.values())
        p[c] = {w: v + mass * (contexts[0][w] + contexts[1][w]) / sum(total) for w, v in own.items()}
        b[c] = {x: v + mass * (bucket[0][x] + bucket[1][x]) / sum(total) for x, v in of_rare.items()}
    own = {x for c in (0, 1) for x, n in pairs[c].items() if n >= least[c] and x[0] and len(uses[x]) >= floor}
    q = [{}, {}]
    for c in (0, 1):
        d = toxicity.discount(*(sum(v == k for v in pairs[c].values()) for k in (1, 2)))
        for u, w in own:
            n = max(1, times[c][u])
            left = min(1, max(1e-3, 1 - sum(max(pairs[c][x] - d, 0) for x in own if x[0] == u) / n))
            q[c][u, w] = max(pairs[c][u, w] - d, 0) / n + left * p[c][w]
    ratio = lambda x: {k: np.log(x[1][k] / x[0][k]) for k in x[0]}
    return ratio(p), ratio(q), ratio(b)


@pytest.mark.parametrize(("share", "floor"), [(1e-9, 1), (6e-4, 1), (1e-9, 5)])
def test_tables_against_plain_counting(spark, monkeypatch, share, floor):
    monkeypatch.setattr(toxicity, "KEPT_SHARE", share)
    monkeypatch.setattr(toxicity, "KEPT_LEAST", floor)
    r = random.Random(8)
    vocabulary = [f"w{i}" for i in range(300)]
    rows = [(int(r.random() < 0.3), " ".join(vocabulary[min(299, int(r.expovariate(0.03)))] for _ in range(r.randint(1, 60))).encode()) for _ in range(200)]
    n_bytes = [sum(len(t) for c, t in rows if c == k) for k in (0, 1)]
    m = toxicity.estimate(spark.createDataFrame([(c, bytearray(t)) for c, t in rows], "toxic int, text binary").repartition(5), n_bytes)
    words, pairs, buckets = by_hand(rows, n_bytes, share, toxicity.RARE, floor)
    assert m.word.tolist() == sorted(words) and np.allclose(m.word_lr, [words[w] for w in sorted(words)], atol=1e-4)
    keys = sorted((w << 32 | u, v) for (u, w), v in pairs.items())
    assert m.pair.tolist() == [k for k, _ in keys] and np.allclose(m.pair_lr, [v for _, v in keys], atol=1e-4)
    assert {int(b) for b in np.flatnonzero(m.rare_lr)} <= set(buckets) and np.allclose([m.rare_lr[b] for b in buckets], list(buckets.values()), atol=1e-4)
    assert (len(buckets) > 0) == (share > 1e-6 or floor > 1)


def test_repeated_texts_teach_once(spark):
    docs, labels = corpus(120)
    copies = [(10_000 + i, docs[0][1], "en", "s", 1) for i in range(300)]
    d = spark.createDataFrame(docs + copies, "doc_id long, text string, lang string, source string, n_chars long")
    x = spark.createDataFrame(labels + [(i, 0, labels[0][2]) for i, *_ in copies], "doc_id long, quality int, toxic int")
    taught = toxicity.lessons(d, x).collect()
    assert len(taught) == len({t for i, t, *_ in docs + copies if zlib.crc32(str(i).encode()) % 5})


def test_rare_expressions_share_counts(spark, monkeypatch):
    """With nothing kept, buckets of rare words alone still tell the classes apart."""
    monkeypatch.setattr(toxicity, "KEPT_SHARE", 1.0)
    docs, labels = corpus(600)
    d = spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long")
    x = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    toxic = dict((a, c) for a, _, c in labels)
    held = [r for r in toxicity.score(d, x).collect() if r.held_out]
    assert np.mean([r.predicted == toxic[r.doc_id] for r in held]) > 0.9


@pytest.mark.parametrize(("common", "chunk"), [(64 << 20, 8 << 20), (2_000, 400), (0, 3_000)])
def test_whole_tables_against_one_table(spark, monkeypatch, common, chunk):
    """Dealt-out tables give each text what one table of all counts gives it, whatever is held by every worker."""
    monkeypatch.setattr(toxicity, "KEPT_SHARE", 1e-9)
    monkeypatch.setattr(toxicity, "KEPT_LEAST", 1)
    monkeypatch.setattr(toxicity, "COMMON_BYTES", common)
    monkeypatch.setattr(toxicity, "CHUNK", chunk)
    monkeypatch.setattr(toxicity, "TRIED", 1)
    r = random.Random(4)
    vocabulary = [f"w{i}" for i in range(300)]
    make = lambda: " ".join(vocabulary[min(299, int(r.expovariate(0.03)))] for _ in range(r.randint(0, 60)))
    taught = [(int(r.random() < 0.3), make().encode()) for _ in range(150)]
    asked = [*((i, t) for i, (_, t) in enumerate(taught[:40])), *((100 + i, f"{make()} new{i} w1 new{i}".encode()) for i in range(60)), (500, None), (501, b" ")]
    n_bytes = [sum(len(t) for c, t in taught if c == k) for k in (0, 1)]
    rows = spark.createDataFrame([(c, bytearray(t)) for c, t in taught], "toxic int, text binary").repartition(3)
    docs = spark.createDataFrame([(i, None if t is None else bytearray(t)) for i, t in asked], "doc_id long, text binary")
    judge = toxicity.Judge(rows, sum(n_bytes), [(docs, sum(len(t or b"") for _, t in asked))])

    def made(batch, f):
        return pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c) for c in f.T)], names=["doc_id", *"abcdef"])

    got = {x[0]: x[1:] for x in judge.over(docs, made, "doc_id long, a double, b double, c double, d double, e double, f double").collect()}
    got, one = np.array([got[i] for i, _ in asked]), toxicity.estimate(rows, n_bytes)
    assert np.allclose(got[:, :4], one.features([t or b"" for _, t in asked]), atol=2e-4)
    one.pair, one.context_lr[:] = one.pair[:0], 0  # by words alone
    assert np.allclose(got[:, 4:], one.features([t or b"" for _, t in asked])[:, 1:3], atol=2e-4)


def test_rare_pairs_have_their_own_counts(spark):
    """Both classes use the same words; toxic texts have two of them in one order, in a few texts only, and always the same way."""
    r = random.Random(2)
    plain, docs, labels = [f"word{i}" for i in range(40)], [], []
    for i in range(400):
        w = [r.choice(plain) for _ in range(30)]
        pair = ["left", "right"] if i % 40 == 0 else ["right", "left"] if i % 40 == 20 else []
        docs.append((i, " ".join(w[:15] + pair + ["same", "end"] + w[15:]), "en", "s", 1))
        labels.append((i, 0, int(i % 40 == 0)))
    docs += [(9_001, "left right", "en", "s", 1), (9_002, "right left", "en", "s", 1)]
    d = spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long")
    by = {x.doc_id: x for x in toxicity.score(d, spark.createDataFrame(labels, "doc_id long, quality int, toxic int")).collect()}
    assert by[9_001].ratio > by[9_002].ratio + 0.2


def test_curve_over_tasks_equals_the_drivers(spark, monkeypatch):
    r = np.random.default_rng(1)
    x = r.normal(size=(500, 4))
    y = (x[:, 0] + 0.3 * x[:, 1] + r.normal(size=500) > 0.5).astype(int)
    schema = "y int, " + ", ".join(f"{c} double" for c in toxicity.MEASURED_NAMES)
    rows = spark.createDataFrame([(int(c), *map(float, v)) for c, v in zip(y, x, strict=True)], schema).repartition(4).cache()
    one = toxicity.fitted(rows)
    monkeypatch.setattr(toxicity, "CALIBRATION", 100)
    assert np.allclose(toxicity.fitted(rows), one, atol=1e-9) and np.allclose(one, toxicity.fit_curve(x, y.astype(float)), atol=1e-9)


def test_rounds_ask_for_each_pair_once(spark):
    """Every round carries its share of the pairs; together they ask for just what a chunk needs, its words once."""
    r = random.Random(9)
    texts = [" ".join(f"w{r.randrange(3_000)}" for _ in range(200)).encode() for _ in range(40)]
    parts, none = 11, toxicity.Common(np.zeros(0, np.uint64), np.zeros(0, np.uint64))
    batch = pa.RecordBatch.from_arrays([pa.array(texts, pa.binary())], names=["text"])
    shared = type("Shared", (), {"value": none})
    got = {toxicity.ASK_PAIRS: [], toxicity.ASK_WORDS: []}
    sizes = []
    for i in range(toxicity.ROUNDS):
        lo, hi = parts * i // toxicity.ROUNDS, parts * (i + 1) // toxicity.ROUNDS
        sent = [row for out in toxicity._asks(0, parts, shared, toxicity._within(parts, lo, hi), i == 0)(iter([batch])) for row in out.to_pylist()]
        sizes.append(sum(len(x["data"]) for x in sent if x["kind"] == toxicity.ASK_PAIRS))
        for x in sent:
            got[x["kind"]].append(toxicity._unstepped(x["data"]))
            assert x["kind"] == toxicity.ASK_WORDS or lo <= x["bucket"] < hi
    a = toxicity.Asked(texts, none)
    assert np.concatenate(got[toxicity.ASK_PAIRS]).tolist() == a.pairs.tolist()
    assert np.concatenate(got[toxicity.ASK_WORDS]).tolist() == a.words.tolist()
    assert toxicity.ROUNDS > 1 and max(sizes) < 0.6 * sum(sizes)


@pytest.mark.parametrize("keys", [[], [0], [5, 5, 7], [1, 1 << 40, (1 << 64) - 1]])
def test_packed_keys_come_back(keys):
    k = np.array(keys, np.uint64)
    counts = [np.arange(len(k)), np.arange(len(k)) * 300]
    data = toxicity._packed(k, *counts)
    assert [x.tolist() for x in toxicity._unpacked(data, 2)] == [keys, *(c.tolist() for c in counts)]


def test_stored_tables_leave_no_shuffle_files(spark):
    """What lies on disk after a stored step is its table alone (the driver's own sign of it: files by shuffle)."""
    local, before = Path(spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()[0]), spark.conf.get(common.TIDY, None)
    files = lambda: {p for p in local.rglob("shuffle_*.data")}
    old = files()
    t = common.written(spark.range(5_000).repartition(7, "id"))
    for _ in range(100):  # Spark removes them on its own thread
        if not files() - old:
            break
        time.sleep(0.1)
    assert not files() - old and t.count() == 5_000 and spark.conf.get(common.TIDY, None) == before


def test_answers_are_small_and_whole():
    """Most pairs that are asked for have no count, so an answer takes far less than a byte for each of its counts."""
    r = np.random.default_rng(7)
    told = [np.where(r.random(20_000) < 0.1, r.integers(1, 4, 20_000), 0), np.where(r.random(20_000) < 0.01, 300, 0)]
    data = toxicity._answer(told)
    assert [x.tolist() for x in toxicity._listed(data, 20_000, 2)] == [x.tolist() for x in told]
    assert len(data) < 20_000

import hashlib
import random
import re
import zlib

import pytest
from pyspark.sql import functions as F

from nearcast.llm import common, exact_dedup, licenses, sharding
from tests.llm.conftest import SF


def brute_dedup(rows):
    groups = {}
    for d, t in rows:
        groups.setdefault(re.sub("[\x20\x09-\x0d]+", " ", t or ""), []).append(d)
    return sorted((d, min(g), len(g), d == min(g), hashlib.sha256(t.encode()).hexdigest()) for t, g in groups.items() for d in g)


def test_exact_dedup(spark, frame):
    texts = ["a b", "a  b", "a\n\tb", "b", None, "", " ", "x" * 40_000, "x" * 40_000, "é"] + ["hot text"] * 200
    got = sorted(map(tuple, exact_dedup.classify(frame(texts)).collect()))
    assert got == brute_dedup(list(enumerate(texts)))
    assert exact_dedup.classify(frame([])).collect() == []
    rows = [(r.doc_id, r.text) for r in common.documents(spark, SF).select("doc_id", "text").collect()]
    assert sorted(map(tuple, exact_dedup.op4_exact_dedup(spark, SF).collect())) == brute_dedup(rows)


def test_exact_dedup_of_repeated_rows(spark):
    df = spark.createDataFrame([(1, "a", 1, 2), (1, "a", 1, 2), (None, "a", 3, 4), (None, "q", 1, 1)], "doc_id long, text string, row int, group_size int")
    rows = exact_dedup.classify(df).collect()
    assert sorted((str(r.doc_id), str(r.keep_id), r.group_size) for r in rows) == [("1", "1", 3), ("1", "1", 3), ("None", "1", 3), ("None", "None", 1)]
    assert sum(r.kept for r in rows) == 2
    kept = exact_dedup.deduplicate(df).collect()
    assert sorted((str(r.doc_id), r.text) for r in kept) == [("1", "a"), ("None", "q")]


def test_filter_misses_no_repeat(spark):
    df = spark.range(3000).selectExpr("unhex(sha2(cast(id % 2500 as string), 256)) digest", "id as row").repartition(5)
    words = common.written(exact_dedup.repeated_bits(df, 12))  # small: many false hits, no misses
    got = exact_dedup.probed(df, words, words.count(), 12).groupBy("digest").agg({"suspect": "min", "*": "count"})
    assert got.where("`count(1)` > 1 and not `min(suspect)`").count() == 0


def test_large_filter_clears_the_same_rows(spark):
    """A filter beyond the broadcast bound is met by a shuffle: same suspects, and not all rows."""
    df = common.written(spark.range(4000).selectExpr("unhex(sha2(cast(id % 3800 as string), 256)) digest", "id as row"))
    words = common.written(exact_dedup.repeated_bits(df, 16))
    small, large = (sorted((r.row, r.suspect) for r in exact_dedup.probed(df, words, words.count(), 16, most).select("row", "suspect").collect()) for most in (None, 0))
    assert small == large and 400 <= sum(x for _, x in small) < 1200


@pytest.mark.parametrize("most", [None, 0, 5])
def test_stage_keeps_users_columns(spark, most):
    """Extra columns that clash with names inside stay as they are, on every path."""
    r = random.Random(1)
    rows = [(i if i % 7 else None, r.choice(["a b", "a  b", "c", f"only {i}"]), f"d{i}", i % 2 == 0, i, i) for i in range(120)] + [(3, "same", "x", True, 0, 0)] * 3
    df = spark.createDataFrame(rows, "doc_id long, text string, digest string, suspect boolean, row long, __Digest long").repartition(3)
    kept = [tuple(x) for x in exact_dedup.deduplicate(df, most).collect()]
    best = {}
    for x in rows:
        key = re.sub("[\x20\x09-\x0d]+", " ", x[1])
        best[key] = min(best.get(key, (True, 0)), (x[0] is None, x[0] or 0))
    assert sorted((k, v) for k, v in best.items()) == sorted((re.sub("[\x20\x09-\x0d]+", " ", x[1]), (x[0] is None, x[0] or 0)) for x in kept)
    assert set(kept) <= set(rows) and exact_dedup.deduplicate(df, most).columns == df.columns


def walk(number, n, seed=sharding.SEED):
    a, b, _ = sharding.rectangle(n)

    def mix(x, k):
        t = (x * k[0] + k[1]) % sharding.PRIME
        return (t * (t % 65_521) + k[1]) % sharding.PRIME

    while True:
        left, right = number % a, number // a
        for i, k in enumerate(sharding.round_keys(seed)):
            if i % 2 == 0:
                left = (left + mix(right, k)) % a
            else:
                right = (right + mix(left, k)) % b
        number = right * a + left
        if number < n:
            return number


@pytest.mark.parametrize("n", [1, 2, 3, 10, 97, 1000])
def test_permutation(spark, n):
    got = [r.p for r in spark.range(n).select(sharding.permuted(F.col("id"), n).alias("p")).collect()]
    assert sorted(got) == list(range(n))
    assert got == [walk(i, n) for i in range(n)]


def test_sharding(spark, frame):
    rows = [(r.doc_id, r.text or "") for r in common.documents(spark, SF).select("doc_id", "text").collect()]
    got = sorted(sharding.op6_sharding(spark, SF).collect(), key=lambda r: r.doc_id)
    for i, (r, (d, t)) in enumerate(zip(got, sorted(rows), strict=True)):
        p = walk(i, len(rows))
        assert (r.doc_id, r.size, r.text_crc32) == (d, len(t.encode()) + 16, zlib.crc32(t.encode()))
        assert (r.law, r.shard, r.slot, r.grown_shard) == ("rows", p % 40, p // 40, None)
    assert sharding.shard(frame([])).collect() == []


def test_sharding_of_odd_rows(spark):
    df = spark.createDataFrame([(None, None, 1), (5, "a", 2)] + [(7, "é" * 9000, 3)] * 90, "doc_id long, text string, shard int")
    rows = sharding.shard(df, shards=4).collect()
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r.slot)
    assert {s: sorted(x) for s, x in by.items()} == {s: list(range(23)) for s in range(4)}
    assert [r.size for r in rows if r.doc_id is None] == [16]


def brute_scan(text, threshold=licenses.THRESHOLD):
    plain = re.sub(" *\n *", "\n", re.sub("[^a-z0-9\n]+", " ", (text or "").translate(str.maketrans(licenses.UPPER, licenses.LOWER)))).strip(" ")
    units = {*plain.split("\n"), *(u.replace("\n", " ") for u in re.split("\n{2,}", plain)), re.sub("\n+", " ", plain).strip(" ")}
    hits = []
    for u in units:
        w = u.split(" ")
        s = {f"{a} {b}" for a, b in zip(w, w[1:])}
        for name, t in licenses.TEMPLATES:
            g = set(licenses.bigrams_of(t))
            dice = 2 * len(s & g) / (len(s) + len(g)) if s else 0
            if dice >= threshold - 1e-12:
                hits.append((-dice, name))
    best = min(hits, default=(None, None))
    return best[1], None if best[0] is None else round(-best[0], 6), len(hits), ",".join(sorted({n for _, n in hits}))


def test_every_match_has_a_marker():
    """Templates with words changed, dropped and added: whatever still reaches the threshold passes the prefilter."""
    r, pattern, near = random.Random(4), re.compile(licenses.marker_pattern(licenses.TEMPLATES, licenses.THRESHOLD)), 0
    for _, text in licenses.TEMPLATES:
        own = set(licenses.bigrams_of(text))
        for _ in range(60):
            w = licenses.words_of(text)
            for _ in range(r.randint(0, max(1, len(w) // 6))):
                w[r.randrange(len(w))] = r.choice(["x", "", "of y"])
            other = set(licenses.bigrams_of(" ".join(w)))
            if other and 2 * len(own & other) >= licenses.THRESHOLD * (len(own) + len(other)):
                near += 1
                assert pattern.search(" ".join(" ".join(w).split()))
    assert near > 300


def test_license_scan(spark, frame):
    mit = licenses.TEMPLATES[2][1]
    texts = [None, "", "Released under the MIT License.", "text\n  LICENSED under the Apache license, version 2.0\nmore", mit, mit.replace(" the ", "\nthe "), "intro\n\n" + mit.replace("Software", "Work", 1) + "\n\nend", "word " * 30_000, "Licensed under CC BY-NC 4.0.\nReleased under the MIT License."]
    got = {r.doc_id: (r.license, r.dice, r.n_matches, r.licenses) for r in licenses.scan(frame(texts)).collect()}
    assert got == {i: brute_scan(t) for i, t in enumerate(texts)}
    assert [got[i][0] for i in (2, 3, 4, 5, 6)] == ["MIT", "Apache-2.0", "MIT", "MIT", "MIT"]
    assert licenses.scan(frame([])).collect() == []
    rows = {r.doc_id: r.text for r in common.documents(spark, SF).collect()}
    assert {r.doc_id: (r.license, r.dice, r.n_matches, r.licenses) for r in licenses.op7_licenses(spark, SF).collect()} == {d: brute_scan(t) for d, t in rows.items()}


def test_size_bounds_lose_no_match():
    for size in range(1, 40):
        lo, hi = licenses.bounds(size, 0.8)
        for n in range(1, 80):
            best = 2 * min(n, size) / (n + size)
            assert (best >= 0.8 - 1e-12) == (lo <= n <= hi)

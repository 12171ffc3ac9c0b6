import itertools
import random
import zlib

import numpy as np
import pytest

from nearcast.llm import language_id as li
from tests.llm.conftest import SF

KINDS = {"xa": ["tion", "the", "ing", "wh"], "xb": ["eau", "oux", "ré", "le"], "xc": ["мир", "дом", "сон"]}


def text(r, kind, n):
    return " ".join("".join(r.choice(KINDS[kind]) for _ in range(r.randint(1, 3))) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    r = random.Random(5)
    rows = [(i, text(r, k := r.choice(list(KINDS)), r.randint(5, 80)), k, "s", 1) for i in range(300)]
    rows += [(1000, None, "xa", "s", 1), (1001, "", None, "s", 1), (1002, "12 — € !", None, "s", 1), (1003, "tionwh " * 30_000, None, "s", 1), (1003, "дом", None, None, None)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")


def test_held_out_accuracy_and_odd_rows(docs):
    truth = {r.doc_id: r.lang for r in docs.collect()}
    rows = li.identify(docs).collect()
    held = [r for r in rows if r.held_out and r.doc_id < 1000]
    assert len(held) > 50 and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in rows)
    assert np.mean([r.lang_pred == truth[r.doc_id] for r in held]) > 0.98
    by = {r.doc_id: r for r in rows if r.doc_id != 1003}
    assert {by[i].lang_pred for i in (1000, 1001, 1002)} == {"und"} and by[1000].score == 0
    assert sorted(r.lang_pred for r in rows if r.doc_id == 1003) == ["xa", "xc"]
    assert all(0 <= r.score <= 1 for r in rows)


def test_empty_and_untaught(docs):
    assert li.identify(docs.limit(0)).collect() == []
    out = li.identify(docs.where("doc_id < 3").selectExpr("doc_id", "text", "cast(null as string) lang", "1 as score")).collect()
    assert [r.lang_pred for r in out] == ["und"] * 3


def test_spans_of_mixed_text(spark, docs):
    r = random.Random(8)
    mixed = text(r, "xa", 20) + " " + text(r, "xb", 30) + " " + text(r, "xc", 10)
    both = docs.unionByName(spark.createDataFrame([(5000, mixed, None, "s", 1)], docs.schema))
    row = li.identify(both, with_spans=True).where("doc_id = 5000").first()
    assert [(s.lang, s.first_word, s.words) for s in row.spans] == [("xa", 0, 20), ("xb", 20, 30), ("xc", 50, 10)]
    assert row.lang_pred == "xb"


def test_viterbi_against_all_paths(docs):
    model = li.train(docs)
    r = random.Random(1)
    for _ in range(40):
        raw = " ".join(text(r, r.choice(list(KINDS)), r.randint(1, 3)) for _ in range(r.randint(1, 3))).encode()
        w = li.Words([raw])
        s = model.word_scores(w)
        value = lambda p: sum(s[i, k] for i, k in enumerate(p)) - li.SWITCH * sum(a != b for a, b in zip(p, p[1:]))  # noqa: E731, B023
        best = max(value(p) for p in itertools.product(range(len(model.languages)), repeat=len(s)))
        assert value(model.paths(w).tolist()) == pytest.approx(best)


def test_scripts():
    assert li.script_of(np.array([ord(c) for c in "aéλдא中あ한1"])).tolist() == [0, 0, 1, 2, 4, 13, 12, 11, li.OTHER]


def test_given_table(spark):
    rows = li.op1_language_id(spark, SF).collect()
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    held = [r for r in rows if r.held_out and truth[r.doc_id]]
    assert len(rows) == len(truth) and np.mean([r.lang_pred == truth[r.doc_id] for r in held]) > 0.95

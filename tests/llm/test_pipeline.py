import random
import re

import corpus_pipeline
from nearcast.llm import common, exact_dedup, suffix_dedup
from tests.llm import test_jaccard_join, test_packing
from tests.llm.conftest import SF

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def cut(rows, length=100):
    seen, out = set(), []
    for d, t in sorted(rows):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            w = b[i : i + length]
            if w in seen:
                gone[i : i + length] = b"\1" * length
            seen.add(w)
        out.append((d, bytes(c for c, g in zip(b, gone) if not g).decode("utf-8", "ignore")))
    return out


def test_every_stage_against_brute_force(spark):
    docs = common.documents(spark, SF)
    for name, stage in corpus_pipeline.STAGES:
        rows = sorted((r.doc_id, r.text) for r in docs.collect())
        out = common.written(stage(spark, docs, SF))
        if name == "packing":
            test_packing.check(out.collect(), rows)
            break
        assert out.columns == COLUMNS
        got = sorted((r.doc_id, r.text) for r in out.collect())
        if name == "toxicity":
            toxic = {r.doc_id for r in spark.read.parquet(f"{SF}/labels.parquet").where("toxic = 1").collect()}
            gone = {d for d, _ in rows} - {d for d, _ in got}
            assert set(got) <= set(rows) and len(gone) < len(rows) // 4 and len(gone - toxic) <= max(5, len(rows) // 20)
        elif name == "exact_dedup":
            first = {}
            for d, t in rows:
                first.setdefault(re.sub("[\x20\x09-\x0d]+", " ", t or ""), (d, t))
            assert got == sorted(first.values())
        elif name == "ngram_jaccard_join":
            keep = {d for d, _, c in test_jaccard_join.brute(rows, 5, 8, 10) if d == c}
            assert got == [r for r in rows if r[0] in keep]
        else:
            assert got == cut(rows)
        docs = out


def test_run_packs_what_the_stages_leave(spark):
    assert corpus_pipeline.run(spark, SF).columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]


def test_stages_take_odd_rows(spark, frame):
    texts = [None, None, "", "a b c d e f", "a  b c d\te f", "z" * 200, "z" * 200 + "y"]
    df = frame(texts)
    for docs in (df, df.limit(0)):
        a = exact_dedup.deduplicate(docs)
        assert a.columns == COLUMNS
        b = corpus_pipeline.drop_near_copies(spark, a, SF)
        c = suffix_dedup.remove(b)
        assert c.columns == COLUMNS
        n = c.count()
        assert n == (0 if docs is not df else 4)


def test_toxic_stage_knows_pairs_that_are_always_used_alike(spark, tmp_path):
    """Only the order of two words, in one fixed phrase, tells toxic texts from ordinary ones."""
    r = random.Random(6)
    plain, docs, labels = [f"word{i}" for i in range(40)], [], []
    for i in range(1_200):
        w = [r.choice(plain) for _ in range(30)]
        pair = ["left", "right"] if i % 10 == 0 else ["right", "left"]
        docs.append((i, " ".join([*w[:15], "so", *pair, "same", *w[15:]]), "en", "s", 1))
        labels.append((i, 0, int(i % 10 == 0)))
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    d = spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long")
    kept = {x.doc_id for x in corpus_pipeline.drop_toxic(spark, d, str(tmp_path)).collect()}
    wrong = kept ^ {i for i, _, toxic in labels if not toxic}
    assert len(wrong) < 12

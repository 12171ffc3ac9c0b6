import struct
import zlib

import numpy as np
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st

from nearcast.llm import sentencepiece_codec as sc
from nearcast.llm.common import documents
from tests.llm.conftest import SF

PATH = sc.default_model()
LIBRARY = sentencepiece.SentencePieceProcessor(model_file=PATH)
CODEC = sc.Codec(PATH)


def test_given_table_has_the_librarys_ids(spark):
    texts = {r.doc_id: r.text or "" for r in documents(spark, SF).select("doc_id", "text").collect()}
    rows = sc.op9_sentencepiece(spark, SF).collect()
    assert len(rows) == len(texts) and all(r.round_trip for r in rows)
    for r in rows:
        ids = LIBRARY.encode(texts[r.doc_id])
        assert r.n_tokens == len(ids) and r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())


def test_odd_rows_and_decoding(spark, frame):
    assert sc.encode(frame([]), PATH).collect() == []
    texts = [None, "", " ", "  a  b ", "x" * 30_000, "日本語 テスト 🙂", "\t\n", "a▁b", "<s> </s> <unk>", "\0"]
    rows = sc.encode(frame(texts), PATH, with_ids=True)
    for r in rows.collect():
        assert r.ids == LIBRARY.encode(texts[r.doc_id] or "")
    back = {r.doc_id: r.text for r in sc.decode(rows, PATH).collect()}
    for i, t in enumerate(texts):
        if t and "▁" not in t and "<" not in t:
            assert back[i] == LIBRARY.decode(LIBRARY.encode(t))
    df = spark.createDataFrame([(None, "a b", 1), (None, "a b", 1)], "doc_id long, text string, ids int")
    assert [r.n_tokens for r in sc.encode(df, PATH).collect()] == [len(LIBRARY.encode("a b"))] * 2


def test_round_trip_is_read_from_the_decoded_text(frame):
    from tokenizers import decoders

    texts = [None, "", "  a  b ", "日本語 🙂\n\n x", "a▁b", "<s> </s> <unk>"]
    rows = {r.doc_id: r.round_trip for r in sc.encode(frame(texts), PATH).collect()}
    assert rows == {i: LIBRARY.decode(LIBRARY.encode(t or "")) == (t or "") for i, t in enumerate(texts)}
    faulty = sc.Codec(PATH)
    good = faulty.tokenizer.decoder
    for steps, text in (
        ([decoders.Replace("▁", " "), decoders.ByteFallback(), decoders.Fuse()], "a b"),  # the leading space stays
        ([decoders.Replace("▁", " "), decoders.Fuse(), decoders.Strip(" ", 1, 0)], "a\nb \U0007693b"),  # bytes are not joined
    ):
        faulty.tokenizer.decoder = decoders.Sequence(steps)
        assert [ok for _, ok in faulty.encode_checked([text])] == [False]
        faulty.tokenizer.decoder = good
        assert [ok for _, ok in faulty.encode_checked([text])] == [True]


def test_pieces_of_markers_keep_apart():
    codec = sc.Codec(PATH)
    codec.learn(["▁", "▁▁▁a", "▁▁", "▁b"])  # in this order
    for text in ("a ", "  a", "b  ", "  a  b "):
        assert codec.encode([text])[0].tolist() == LIBRARY.encode(text)


@settings(max_examples=300, deadline=None)
@given(st.text(max_size=60))
def test_parity_on_any_text(text):
    text = text.encode("utf-8", "ignore").decode()
    assert sc.mismatches(CODEC, PATH, [text]) == []


def test_parse_gives_what_the_library_says():
    s = CODEC.spec
    assert len(s.pieces) == LIBRARY.get_piece_size()
    for i in range(0, len(s.pieces), 7):
        assert s.pieces[i][0] == LIBRARY.id_to_piece(i) and abs(s.pieces[i][1] - LIBRARY.get_score(i)) < 1e-6


def message(number, value):
    if isinstance(value, int):
        return bytes([number << 3 & 127 | (128 if number > 15 else 0)]) + (bytes([number >> 4]) if number > 15 else b"") + bytes([value])
    return bytes([number << 3 | 2, *([len(value)] if len(value) < 128 else [len(value) & 127 | 128, len(value) >> 7])]) + value


def test_unigram_model_against_best_segmentation(tmp_path):
    import itertools

    pieces = [("<unk>", 0.0, 2), ("<s>", 0.0, 3), ("</s>", 0.0, 3), ("▁", -2.0, 1), ("a", -1.5, 1), ("b", -1.6, 1), ("ab", -2.0, 1), ("▁a", -1.0, 1), ("ba", -2.6, 1), ("bab", -3.1, 1)]
    body = b"".join(message(1, message(1, p.encode()) + bytes([2 << 3 | 5]) + struct.pack("<f", s) + message(3, k)) for p, s, k in pieces)
    body += message(2, message(3, 1)) + message(3, message(3, 1) + message(4, 1) + message(5, 1))
    path = tmp_path / "tiny.model"
    path.write_bytes(body)
    codec = sc.Codec(str(path))
    assert codec.spec.kind == sc.UNIGRAM
    score = {p: s for p, s, _ in pieces}
    for n in range(1, 7):
        for text in map("".join, itertools.product("ab", repeat=n)):
            ids = codec.encode([text])[0].tolist()
            marked = "▁" + text
            best = max(sum(score[marked[a:b]] for a, b in zip((0, *cuts), (*cuts, len(marked)))) for k in range(len(marked)) for cuts in itertools.combinations(range(1, len(marked)), k) if all(marked[a:b] in score for a, b in zip((0, *cuts), (*cuts, len(marked)))))
            assert abs(sum(pieces[i][1] for i in ids) - best) < 1e-5


def test_what_was_encoded_before_changes_nothing():
    """One long-lived codec over texts with trailing, doubled and lone blanks, markers and newlines."""
    import random

    r, codec = random.Random(11), sc.Codec(PATH)
    letters = ["a", "b", " ", "  ", "\n", "v", "é", "x = 1", "▁", "\t", "the", "日本", ".", "▁▁", "A"]
    texts = ["".join(r.choice(letters) for _ in range(r.randint(0, 12))) for _ in range(6000)] + ["v ", "x = 1 \ny = 2 \n"]
    for lo in range(0, len(texts), 300):
        assert sc.mismatches(codec, PATH, texts[lo : lo + 300]) == []

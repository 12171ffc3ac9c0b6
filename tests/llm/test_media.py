import gzip
import hashlib
import io
import random
import struct
import wave
import zipfile
import zlib

import pytest

from nearcast.llm import media
from nearcast.llm.common import documents
from tests.llm.conftest import SF


def png(w=3):
    chunk = lambda n, b: struct.pack(">I", len(b)) + n + b + struct.pack(">I", zlib.crc32(n + b))
    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", w, 1, 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(b"\0" * (w + 1))) + chunk(b"IEND", b"")


def zipped():
    f = io.BytesIO()
    with zipfile.ZipFile(f, "w") as z:
        z.writestr("a.txt", "hello")
    return f.getvalue()


def bmp():
    return b"BM" + struct.pack("<IIIIiiHHIIiiII", 58, 0, 54, 40, 1, 1, 1, 24, 0, 4, 0, 0, 0, 0) + b"\1\2\3\0"


GIF = b"GIF89a\1\0\1\0\x80\0\0\0\0\0\xff\xff\xff,\0\0\0\0\1\0\1\0\0\2\2D\1\0;"
JPEG = b"\xff\xd8\xff\xe0\0\x10JFIF\0\1\1\0\0\1\0\1\0\0\xff\xda\0\x08\1\1\0\0?\0\xab\xff\0\xcd\xff\xd9"
PDF = b"%PDF-1.4\n1 0 obj\n<<>>\nendobj\nstartxref\n9\n%%EOF"
FILES = [("image/png", png()), ("application/zip", zipped()), ("image/bmp", bmp()), ("image/gif", GIF), ("image/jpeg", JPEG), ("application/pdf", PDF), ("application/gzip", gzip.compress(b"x" * 500)), ("audio/wav", media.to_wav(b"abc"))]


@pytest.mark.parametrize(("kind", "data"), FILES)
def test_formats_are_confirmed_carved_and_refused_when_cut(kind, data):
    assert (0, len(data), kind) in media.sniff(data)
    inside = b"text before " + data + b" text after"
    assert (12, len(data), kind) in media.sniff(inside)
    assert not any(k == kind for _, _, k in media.sniff(data[: len(data) * 2 // 3]))


def test_wav_is_readable_by_another_library():
    for n in (0, 1, 64, 777):
        payload = bytes(random.Random(n).randrange(256) for _ in range(n))
        stored = media.to_wav(payload)
        with wave.open(io.BytesIO(stored)) as w:
            assert w.getsampwidth() == 1 and w.readframes(w.getnframes()) == payload
        assert media.from_wav(stored) == payload


def test_given_table(spark):
    texts = {r.doc_id: r.text for r in documents(spark, SF).select("doc_id", "text").collect()}
    rows = media.op3_media(spark, SF).collect()
    assert len(rows) == len(texts)
    for r in rows:
        raw = (texts[r.doc_id] or "").encode()
        payload = raw + b"\0" * ((-len(raw)) % 64 or (64 if not raw else 0))
        assert (r.n_bytes, r.payload_bytes) == (len(raw), len(payload))
        assert r.payload_sha256 == hashlib.sha256(payload).hexdigest() and r.tail_crc32 == zlib.crc32(payload[-64:])
        assert r.media_bytes == len(payload) + 44 and r.media_sha256 == hashlib.sha256(media.to_wav(payload)).hexdigest()
        assert r.media_type == "audio/wav" and r.feature.startswith("type=audio/wav")


def test_odd_rows(spark, frame):
    assert media.store(frame([])).collect() == []
    out = media.store(frame([None, "", "RIFFBM%PDF-", "a" * 200_000, "a" * 200_000])).collect()
    assert [r.payload_bytes for r in out] == [64, 64, 64, 200_000, 200_000]
    assert out[0].feature == out[1].feature and out[3].feature == out[4].feature
    df = spark.createDataFrame([(None, None, 1)], "doc_id long, text string, media int")
    assert media.store(df, keep_media=True).first().media[:4] == b"RIFF"


def test_inspect_corrects_declared_types(spark):
    rows = [(str(i), kind, data) for i, (kind, data) in enumerate(FILES)]
    rows += [("w", "text/plain", png()), ("e", "image/png", b"no " + GIF), ("n", "image/png", None)]
    df = spark.createDataFrame(rows, "id string, said string, body binary")
    out = {r.key: r for r in media.inspect(df, "id", "body", "said").collect()}
    assert all(not out[str(i)].corrected for i in range(len(FILES)))
    assert out["w"].media_type == "image/png" and out["w"].corrected
    assert [bytes(p.bytes) for p in out["e"].parts] == [GIF]
    assert out["n"].media_type is None and out["n"].parts == []


def test_many_heads_cost_no_more_than_their_bytes():
    """Heads without an end, or with ends that fit none of them, are looked at once each."""
    import time

    for head in (b"%PDF-1.4 ", b"PK\x03\x04" + b"x" * 8, b"PK\x03\x04PK\x05\x06" + b"\0" * 18, b"\xff\xd8\xff\xda\x00\x02"):
        data, began = head * (1_500_000 // len(head)), time.perf_counter()
        assert media.sniff(data) == []
        assert time.perf_counter() - began < 20

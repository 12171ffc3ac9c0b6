"""Media columns: store bytes as media, sniff signatures, correct types, carve embedded media.

An Aho-Corasick automaton locates all magic bytes in one pass; a validator per format confirms
structure and lengths. A declared type is corrected to the type found at offset 0; media found
further inside are carved with their exact lengths. Per-row work, no shuffle.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import struct
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import documents, light

UNIT, RATE = 64, 8_000

#: Signatures, the offset of each within its file, and the media type.
SIGNATURES: list[tuple[bytes, int, str]] = [
    (b"RIFF", 0, "riff"),
    (b"\x89PNG\r\n\x1a\n", 0, "image/png"),
    (b"GIF87a", 0, "image/gif"),
    (b"GIF89a", 0, "image/gif"),
    (b"\xff\xd8\xff", 0, "image/jpeg"),
    (b"BM", 0, "image/bmp"),
    (b"%PDF-", 0, "application/pdf"),
    (b"PK\x03\x04", 0, "application/zip"),
    (b"\x1f\x8b\x08", 0, "application/gzip"),
    (b"OggS", 0, "audio/ogg"),
    (b"fLaC", 0, "audio/flac"),
    (b"ftyp", 4, "video/mp4"),
]


@lru_cache(1)
def automaton():
    import ahocorasick

    a = ahocorasick.Automaton()
    for magic, offset, kind in SIGNATURES:
        a.add_word(magic.decode("latin-1"), (len(magic), offset, kind))
    a.make_automaton()
    return a


def _riff(b: Blob, at: int):
    if len(b) < at + 12:
        return None
    size = int.from_bytes(b[at + 4 : at + 8], "little") + 8
    form = bytes(b[at + 8 : at + 12])
    kind = {b"WAVE": "audio/wav", b"WEBP": "image/webp", b"AVI ": "video/avi"}.get(form)
    if kind is None or at + size > len(b):
        return None
    p, seen = at + 12, []
    while p + 8 <= at + size:
        n = int.from_bytes(b[p + 4 : p + 8], "little")
        seen.append(bytes(b[p : p + 4]))
        p += 8 + n + (n & 1)
    if p != at + size or (kind == "audio/wav" and (b"fmt " not in seen or b"data" not in seen)) or not seen:
        return None
    return kind, size


def _png(b: Blob, at: int):
    p, first = at + 8, True
    while p + 12 <= len(b):
        n = int.from_bytes(b[p : p + 4], "big")
        name = bytes(b[p + 4 : p + 8])
        if p + 12 + n > len(b) or (first and (name != b"IHDR" or n != 13)):
            return None
        if zlib.crc32(b[p + 4 : p + 8 + n]) != int.from_bytes(b[p + 8 + n : p + 12 + n], "big"):
            return None
        p, first = p + 12 + n, False
        if name == b"IEND":
            return "image/png", p - at
    return None


def _gif(b: Blob, at: int):
    if len(b) < at + 13:
        return None
    flags, p = b[at + 10], at + 13
    p += 3 << ((flags & 7) + 1) if flags & 128 else 0

    def blocks(p: int) -> int:
        while p < len(b):
            n = b[p]
            p += 1 + n
            if not n:
                return p
        return len(b) + 1

    while p < len(b):
        tag = b[p]
        if tag == 0x3B:
            return "image/gif", p + 1 - at
        if tag == 0x21:
            p = blocks(p + 2)
        elif tag == 0x2C and p + 10 < len(b):
            local = b[p + 9]
            p = blocks(p + 11 + (3 << ((local & 7) + 1) if local & 128 else 0))
        else:
            return None
    return None


class Blob(bytes):
    """Bytes that remember where their markers are: however many signatures hit, each marker is searched once."""

    def marks(self, pattern: bytes) -> list[int]:
        """Positions of a pattern, in order."""
        known = self.__dict__.setdefault("known", {})
        if pattern not in known:
            known[pattern] = [m.start() for m in re.finditer(pattern, self, re.DOTALL)]
        return known[pattern]

    def after(self, pattern: bytes, at: int) -> int:
        """The first position of a pattern from ``at`` on, or -1."""
        found = self.marks(pattern)
        i = bisect.bisect_left(found, at)
        return found[i] if i < len(found) else -1

    def archives(self) -> dict[int, int]:
        """Where each zip archive whose end record and directory agree begins, and where it ends."""
        known = self.__dict__.setdefault("zips", None)
        if known is None:
            known = self.__dict__["zips"] = {}
            for end in self.marks(b"PK\x05\x06"):
                if end + 22 <= len(self):
                    size, start, note = struct.unpack_from("<IIH", self, end + 12)
                    first, listed = end - size - start, end - size
                    if first >= 0 and self[listed : listed + 4] == b"PK\x01\x02" and end + 22 + note <= len(self):
                        known.setdefault(first, end + 22 + note)
        return known


def _jpeg(b: Blob, at: int):
    p, scan = at + 2, False
    while p + 4 <= len(b):
        if b[p] != 0xFF:
            return None
        m = b[p + 1]
        if m == 0xFF:
            p += 1
            continue
        if m == 0xD9:
            return ("image/jpeg", p + 2 - at) if scan else None
        if not 0xC0 <= m <= 0xFE or 0xD0 <= m <= 0xD8:
            return None
        p += 2 + int.from_bytes(b[p + 2 : p + 4], "big")
        if m == 0xDA:  # entropy-coded bytes until a marker that is no stuffing or restart
            scan = True
            p = b.after(b"\xff[^\x00\xd0-\xd7]", p)
            if p < 0:
                return None
            if b[p + 1] == 0xD9:
                return "image/jpeg", p + 2 - at
    return None


def _bmp(b: Blob, at: int):
    if len(b) < at + 26:
        return None
    size, zero, start, head = struct.unpack_from("<IIII", b, at + 2)
    if zero or head not in (12, 40, 52, 56, 108, 124) or not 14 + head <= start <= size or at + size > len(b):
        return None
    return "image/bmp", size


def _pdf(b: Blob, at: int):
    end = b.after(b"%%EOF", at)
    if end < 0 or not at <= b.after(b"obj", at) < end or not at <= b.after(b"startxref", at) < end:
        return None
    return "application/pdf", end + 5 - at


def _zip(b: Blob, at: int):
    end = b.archives().get(at)
    return None if end is None else ("application/zip", end - at)


def _gzip(b: Blob, at: int):
    d = zlib.decompressobj(31)
    try:
        for p in range(at, len(b), 1 << 16):
            rest = bytes(b[p : p + (1 << 16)])
            while rest and not d.eof:
                d.decompress(rest, 1 << 20)
                rest = d.unconsumed_tail
            if d.eof:
                return "application/gzip", min(p + (1 << 16), len(b)) - len(d.unused_data) - at
    except zlib.error:
        pass
    return None


def _ogg(b: Blob, at: int):
    p = at
    while p + 27 <= len(b) and bytes(b[p : p + 4]) == b"OggS" and b[p + 4] == 0:
        n = b[p + 26]
        if p + 27 + n > len(b):
            return None
        size = 27 + n + sum(b[p + 27 : p + 27 + n])
        if p + size > len(b):
            return None
        p, last = p + size, b[p + 5] & 4
        if last:
            return "audio/ogg", p - at
    return None


def _flac(b: Blob, at: int):
    p, first = at + 4, True
    while p + 4 <= len(b):
        kind, n = b[p], int.from_bytes(b[p + 1 : p + 4], "big")
        if (first and (kind & 127 or n != 34)) or p + 4 + n > len(b):
            return None
        p, first = p + 4 + n, False
        if kind & 128:
            return "audio/flac", len(b) - at
    return None


def _mp4(b: Blob, at: int):
    p, seen = at, []
    while p + 8 <= len(b):
        n, name = int.from_bytes(b[p : p + 4], "big"), bytes(b[p + 4 : p + 8])
        if n < 8 or p + n > len(b) or not name.isalnum():
            break
        seen.append(name)
        p += n
    return ("video/mp4", p - at) if seen[:1] == [b"ftyp"] and b"moov" in seen else None


VALIDATORS = {"riff": _riff, "image/png": _png, "image/gif": _gif, "image/jpeg": _jpeg, "image/bmp": _bmp, "application/pdf": _pdf, "application/zip": _zip, "application/gzip": _gzip, "audio/ogg": _ogg, "audio/flac": _flac, "video/mp4": _mp4}


def sniff(data: bytes) -> list[tuple[int, int, str]]:
    """(offset, length, type) of all confirmed media, outermost only, in order of offset; those inside the first are listed too."""
    view, found, reach = Blob(data), [], 0
    for end, (n, offset, kind) in automaton().iter(data.decode("latin-1")):
        at = end + 1 - n - offset
        if at < 0 or (found and at < reach):
            continue
        got = VALIDATORS[kind](view, at)
        if got:
            found.append((at, got[1], got[0]))
            reach = at + got[1] if at else 0  # the file itself may hold others
    return found


def to_wav(payload: bytes, rate: int = RATE) -> bytes:
    """``payload`` as 8-bit mono samples, one byte a sample."""
    pad = len(payload) & 1
    head = b"RIFF" + struct.pack("<I", 36 + len(payload) + pad) + b"WAVEfmt " + struct.pack("<IHHIIHH", 16, 1, 1, rate, rate, 1, 8)
    return head + b"data" + struct.pack("<I", len(payload)) + payload + b"\0" * pad


def from_wav(data: bytes) -> bytes:
    """The samples that ``to_wav`` stored, found by walking the chunks."""
    if data[:4] != b"RIFF" or data[8:12] != b"WAVE":
        raise ValueError("not a WAVE file")
    p = 12
    while p + 8 <= len(data):
        n = int.from_bytes(data[p + 4 : p + 8], "little")
        if data[p : p + 4] == b"data":
            return data[p + 8 : p + 8 + n]
        p += 8 + n + (n & 1)
    raise ValueError("no samples")


def padded(raw: bytes) -> bytes:
    return raw + b"\0" * (max(UNIT, -(-len(raw) // UNIT) * UNIT) - len(raw))


def features(samples: bytes, found: list[tuple[int, int, str]]) -> str:
    """Type at offset 0, count and types of embedded media, and the samples' spread."""
    x = np.frombuffer(samples, np.uint8)
    n = np.bincount(x, minlength=256)
    p = n[n > 0] / len(x)
    entropy = float(-(p * np.log2(p)).sum())
    own = next((k for at, _, k in found if at == 0), "application/octet-stream")
    inner = [f"{k}@{at}+{size}" for at, size, k in found if at]
    total = int((np.arange(256) * n).sum())
    return f"type={own};samples={len(x)};sum={total};peak={int(x.max())};distinct={len(p)};entropy={entropy:.4f};embedded={','.join(inner) or 'none'}"


RECORD = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, declared_type string, media_type string"


def store(docs: DataFrame, declared: str = "application/octet-stream", keep_media: bool = False) -> DataFrame:
    """One row per row of ``docs``, its text stored as media, read back and described.

    ``media_type`` is the sniffed type, whatever was declared. A null text is empty, which gives
    64 zero samples. Repeated rows give repeated results; an empty table gives an empty result;
    extra columns are ignored. With ``keep_media`` the stored bytes follow as column ``media``.
    """

    def run(it):
        for batch in it:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                out = []
                for d, t in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                    raw = t.as_py() or b""
                    media = to_wav(padded(raw))
                    found = sniff(media)
                    back = from_wav(media)
                    own = next((k for at, _, k in found if at == 0), declared)
                    out.append((d, len(raw), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-UNIT:]), len(media), hashlib.sha256(media).hexdigest(), features(back, found), declared, own, media if keep_media else None))
                cols = list(zip(*out, strict=True)) if out else [()] * 11
                types = [pa.int64()] * 3 + [pa.string(), pa.int64(), pa.int64()] + [pa.string()] * 4 + [pa.binary()]
                arrays = [pa.array(c, k) for c, k in zip(cols, types, strict=True)]
                names = [f.split()[0] for f in RECORD.split(", ")] + ["media"]
                yield pa.RecordBatch.from_arrays(arrays[: 11 if keep_media else 10], names=names[: 11 if keep_media else 10])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    return texts.mapInArrow(light(run), RECORD + (", media binary" if keep_media else ""))


def inspect(blobs: DataFrame, key: str, data: str, declared: str) -> DataFrame:
    """For a binary column: (key, declared_type, media_type, corrected, parts) with every carved part's offset, length, type and bytes.

    A null or empty value has type null and no parts.
    """
    schema = "key string, declared_type string, media_type string, corrected boolean, parts array<struct<offset: bigint, length: bigint, type: string, bytes: binary>>"

    def run(it):
        for batch in it:
            for i in range(batch.num_rows):
                k, said, raw = (batch.column(c)[i].as_py() for c in range(3))
                found = sniff(raw) if raw else []
                own = next((t for at, _, t in found if at == 0), said if raw else None)
                parts = [{"offset": at, "length": n, "type": t, "bytes": raw[at : at + n]} for at, n, t in found if at]
                yield pa.RecordBatch.from_pydict(
                    {"key": [k], "declared_type": [said], "media_type": [own], "corrected": [own != said], "parts": [parts]},
                    schema=pa.schema([("key", pa.string()), ("declared_type", pa.string()), ("media_type", pa.string()), ("corrected", pa.bool_()), ("parts", pa.list_(pa.struct([("offset", pa.int64()), ("length", pa.int64()), ("type", pa.string()), ("bytes", pa.binary())])))]),
                )

    return blobs.select(F.col(key).cast("string"), F.col(declared).cast("string"), F.col(data).cast("binary")).mapInArrow(light(run), schema)


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return store(documents(spark, sf_dir))

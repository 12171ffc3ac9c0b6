"""SentencePiece encoding and decoding on the tokenizers library.

The model's protobuf is parsed here, field by field; normaliser, metaspace marker, scores (or
the merges they imply) and byte fallback are rebuilt as a tokenizers pipeline. Texts are encoded
in multithreaded batches of distinct pieces: where no vocabulary entry has the marker after
another character, a merge never crosses a marker, so pieces between markers are encoded once a
batch. Every piece's ids are checked to stand for its bytes, and the ids of every whole text are
decoded and compared with it; parity with the sentencepiece library is verified by
``mismatches``, on whole tables and on arbitrary texts in the tests.
"""

from __future__ import annotations

import re
import struct
import zlib
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import documents, light

MARK = "▁"
#: Distinct pieces of text whose ids a task remembers.
MOST_KNOWN = 400_000
#: Pieces that are encoded as one sequence.
JOINED = 32
#: Types of pieces and of models in the protobuf.
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, BPE = 1, 2


def fields(data: bytes):
    """(number, value) of a protobuf message: ints, or bytes of length-delimited and fixed fields."""
    at = 0

    def varint() -> int:
        nonlocal at
        x = shift = 0
        while True:
            b = data[at]
            at += 1
            x |= (b & 127) << shift
            shift += 7
            if b < 128:
                return x

    while at < len(data):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        else:
            n = {1: 8, 5: 4}.get(kind)
            n = varint() if n is None else n
            yield key >> 3, data[at : at + n]
            at += n


@dataclass
class Spec:
    pieces: list[tuple[str, float, int]] = field(default_factory=list)
    kind: int = UNIGRAM
    byte_fallback: bool = False
    charsmap: bytes = b""
    dummy_prefix: bool = True
    collapse: bool = True
    escape: bool = True
    ids: dict[str, int] = field(default_factory=lambda: {"unk": 0, "bos": 1, "eos": 2})
    names: dict[str, str] = field(default_factory=lambda: {"unk": "<unk>", "bos": "<s>", "eos": "</s>"})


def parse(data: bytes) -> Spec:
    s = Spec()
    for number, value in fields(data):
        if number == 1:
            text, score, kind = "", 0.0, NORMAL
            for n, v in fields(value):
                if n == 1:
                    text = v.decode("utf-8")
                elif n == 2:
                    score = struct.unpack("<f", v)[0]
                elif n == 3:
                    kind = v
            s.pieces.append((text, score, kind))
        elif number == 2:
            for n, v in fields(value):
                if n == 3:
                    s.kind = v
                elif n == 35:
                    s.byte_fallback = bool(v)
                elif n in (40, 41, 42):
                    s.ids[("unk", "bos", "eos")[n - 40]] = v
        elif number == 3:
            for n, v in fields(value):
                if n == 2:
                    s.charsmap = v
                elif n == 3:
                    s.dummy_prefix = bool(v)
                elif n == 4:
                    s.collapse = bool(v)
                elif n == 5:
                    s.escape = bool(v)
    return s


def merges_of(pieces: list[tuple[str, float, int]]) -> list[tuple[str, str]]:
    """Merges implied by scores: every split of a piece into two others, best score first."""
    score = {p: s for p, s, k in pieces if k in (NORMAL, USER, UNUSED)}
    order = {p: i for i, (p, _, _) in enumerate(pieces)}
    found = []
    for p, s in score.items():
        for i in range(1, len(p)):
            a, b = p[:i], p[i:]
            if a in score and b in score:
                found.append((-s, order[p], order[a], order[b], a, b))
    return [(a, b) for *_, a, b in sorted(found)]


class Codec:
    """Encoder and decoder of one model file."""

    def __init__(self, path: str) -> None:
        from tokenizers import AddedToken, Regex, Tokenizer, decoders, models, normalizers

        with open(path, "rb") as f:
            self.spec = s = parse(f.read())
        self.vocab = {p: i for i, (p, _, _) in enumerate(s.pieces)}
        unk = s.pieces[s.ids["unk"]][0]
        if s.kind == BPE:
            model = models.BPE(self.vocab, merges_of(s.pieces), unk_token=unk, fuse_unk=True, byte_fallback=s.byte_fallback)
        elif s.kind == UNIGRAM:
            model = models.Unigram([(p, x) for p, x, _ in s.pieces], s.ids["unk"], s.byte_fallback)
        else:
            raise ValueError("only unigram and BPE models are supported")
        self.tokenizer = Tokenizer(model)
        steps = [normalizers.Precompiled(s.charsmap)] if s.charsmap else []
        if s.collapse:
            steps += [normalizers.Replace(Regex("^ +| +$"), ""), normalizers.Replace(Regex(" {2,}"), " ")]
        self.normalise_steps = normalizers.Sequence(steps) if steps else None
        # pieces reach the tokenizer normalised and marked, so the pipeline itself has no normaliser
        users = [AddedToken(p, normalized=False) for p, _, k in s.pieces if k == USER]
        if users:
            self.tokenizer.add_tokens(users)
        self.tokenizer.decoder = decoders.Sequence([decoders.Replace(MARK, " "), decoders.ByteFallback(), decoders.Fuse(), *([decoders.Strip(" ", 1, 0)] if s.dummy_prefix else [])])
        #: whether a text may be cut before each marker that follows another character
        self.separable = not any(re.search(f"[^{MARK}]{MARK}", p) for p, _, k in s.pieces if k in (NORMAL, USER, UNUSED)) and not users
        self.cut = re.compile(f"(?<=[^{MARK}])(?={MARK})")
        self.known: dict[str, bytes] = {}
        #: pieces whose ids do not stand for their bytes
        self.bad: set[str] = set()
        self.unk = s.ids["unk"]
        self.raw = [bytes([int(p[3:5], 16)]) if k == BYTE else p.encode() if k in (NORMAL, USER, UNUSED) else b"" for p, _, k in s.pieces]
        self.size = np.array([len(r) for r in self.raw], np.int64)
        #: a newline that no piece contains separates like a marker
        self.lone_newline = s.byte_fallback and not any("\n" in p for p, _, k in s.pieces if k != BYTE)
        self.control = {i for i, (_, _, k) in enumerate(s.pieces) if k == CONTROL}

    def plain(self, text: str) -> str:
        """The normalised text, before it is prefixed and marked."""
        return text if self.normalise_steps is None else self.normalise_steps.normalize_str(text)

    def normalised(self, text: str) -> str:
        s = self.spec
        text = self.plain(text)
        if text and s.dummy_prefix:
            text = " " + text
        return text.replace(" ", MARK) if s.escape else text

    def pieces(self, text: str) -> list[str]:
        marked = self.normalised(text)
        if not self.separable:
            return [marked] if marked else []
        lines = marked.split("\n") if self.lone_newline else [marked]
        out: list[str] = []
        for i, line in enumerate(lines):
            if i:
                out.append("\n")
            if MARK * 2 in line:
                out += [p for p in self.cut.split(line) if p]
            elif line:
                first, *rest = line.split(MARK)
                if first:
                    out.append(first)
                out += [MARK + p for p in rest]
        return out

    def learn(self, pieces: set[str]) -> bool:
        """Encode what is not known yet, in one multithreaded call, and check that it decodes.

        Whether what was known before had to go.

        Where texts may be cut at markers, several pieces go as one sequence and are told apart by
        the bytes that their tokens stand for: fewer, longer sequences.
        """
        new = [p for p in pieces if p not in self.known]
        full = len(self.known) + len(new) > MOST_KNOWN
        if full:
            self.known.clear()
            self.bad.clear()
            new = list(pieces)
        # a piece of markers only would merge with the markers of the piece after it
        joined = [p for p in new if self.separable and p.startswith(MARK) and "\n" not in p and p.strip(MARK)]
        whole = [p for p in new if not self.separable or not p.startswith(MARK) or "\n" in p or not p.strip(MARK)]
        for p, e in zip(whole, self.tokenizer.encode_batch_fast(whole, add_special_tokens=False) if whole else [], strict=True):
            self._keep(p, np.array(e.ids, "<u4"))
        groups = [joined[i : i + JOINED] for i in range(0, len(joined), JOINED)]
        for group, e in zip(groups, self.tokenizer.encode_batch_fast(["".join(g) for g in groups], add_special_tokens=False) if groups else [], strict=True):
            ids = np.array(e.ids, "<u4")
            ends = np.cumsum(self.size[ids])
            cuts = np.searchsorted(ends, np.cumsum([len(p.encode()) for p in group]), side="left") + 1
            if cuts[-1] != len(ids) or self.unk in ids:  # an unknown character: its token has no bytes to count
                for p in group:
                    self._keep(p, np.array(self.tokenizer.encode(p, add_special_tokens=False).ids, "<u4"))
                continue
            for p, lo, hi in zip(group, [0, *cuts[:-1].tolist()], cuts.tolist(), strict=True):
                self._keep(p, ids[lo:hi])
        return full

    def _keep(self, piece: str, ids: np.ndarray) -> None:
        self.known[piece] = ids.tobytes()
        if b"".join([self.raw[i] for i in ids.tolist()]) != piece.encode():
            self.bad.add(piece)

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        return [ids for ids, _ in self.encode_checked(texts)]

    def encode_checked(self, texts: list[str]) -> list[tuple[np.ndarray, bool]]:
        """(ids, whether decoding them gives the normalised text back) of each text."""
        out = []
        for lo in range(0, len(texts), 256):
            group = [self.pieces(t) for t in texts[lo : lo + 256]]
            known = self.known
            every = set().union(*group)
            missing = every - known.keys()
            if missing and self.learn(missing):
                self.learn(every)
            for text, own in zip(texts[lo : lo + 256], group, strict=True):
                ids = np.frombuffer(b"".join([known[p] for p in own]), "<u4")
                # an unknown character's token decodes to its name, which a text may spell out: such pieces are bad
                out.append((ids, self.decode(ids) == self.plain(text) and (not self.bad or self.bad.isdisjoint(own))))
        return out

    def decode(self, ids: np.ndarray) -> str:
        own = ids.tolist()
        if not self.control.isdisjoint(own):
            own = [i for i in own if i not in self.control]
        return self.tokenizer.decode(own, skip_special_tokens=False)


@lru_cache(1)
def shared_codec(path: str) -> Codec:
    """One codec a worker: what it knows serves the worker's next tasks."""
    return Codec(path)


def mismatches(codec: Codec, path: str, texts: list[str]) -> list[str]:
    """Texts whose ids differ from the sentencepiece library's."""
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=path)
    return [t for t, own, other in zip(texts, codec.encode(texts), library.encode(texts), strict=True) if own.tolist() != other]


SCHEMA = "doc_id long, n_tokens long, ids_crc32 long, n_bytes_fallback long, round_trip boolean"


def encode(docs: DataFrame, model: str, with_ids: bool = False) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_tokens, ids_crc32, n_bytes_fallback, round_trip (and ids).

    ``round_trip`` tells whether decoding a text's ids gives the normalised text back; one that
    spells the marker itself does not come back. A null text counts as empty and has no ids. Repeated rows get equal results; an empty table gives an empty result;
    extra columns are ignored.
    """

    def run(it):
        codec = shared_codec(model)
        is_byte = np.array([k == BYTE for _, _, k in codec.spec.pieces], bool)
        for batch in it:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                both = codec.encode_checked([t or "" for t in part.column(1).to_pylist()])
                ids = [x for x, _ in both]
                cols = [part.column(0), pa.array([len(x) for x in ids], pa.int64()), pa.array([zlib.crc32(x.tobytes()) for x in ids], pa.int64()), pa.array([int(is_byte[x].sum()) for x in ids], pa.int64()), pa.array([ok for _, ok in both], pa.bool_())]
                if with_ids:
                    cols.append(pa.array([x.tolist() for x in ids], pa.list_(pa.int64())))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_tokens", "ids_crc32", "n_bytes_fallback", "round_trip", "ids"][: len(cols)])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return texts.mapInArrow(light(run), SCHEMA + (", ids array<long>" if with_ids else ""))


def decode(rows: DataFrame, model: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids); null ids give a null text."""

    def run(it):
        codec = shared_codec(model)
        for batch in it:
            ids = batch.column(1).to_pylist()
            text = [None if x is None else codec.decode(np.array(x, np.int64)) for x in ids]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(text, pa.string())], names=["doc_id", "text"])

    return rows.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(light(run), "doc_id long, text string")


def default_model() -> str:
    from nearcast import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op9_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(documents(spark, sf_dir), default_model())

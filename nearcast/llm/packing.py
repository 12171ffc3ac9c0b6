"""Sum-of-squares online packing of documents into token windows.

A level array counts the open windows at each fill. A document's rest (what is left after its
full windows) goes to the level, or to a new window, that gives the least sum of squared counts
after the move; full windows close. Where more windows are open than memory is meant for, and
when a task ends, the fullest one is completed with ids cut from the emptiest, one window at a
time; the last rest is split into windows whose fills are powers of two, which need no padding.
``Packer.closed`` counts which of these ways closed how many. So nothing is padded, no row shuffles, and every
sequence is made by one task from the rows of its own partition.
"""

from __future__ import annotations

import json
import zlib
from collections import Counter
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearcast.llm.common import documents, light

WINDOW = 1024
#: Open windows held at once by a task.
MOST_OPEN = 4_096
END_ID = 0


def byte_letters() -> dict[str, int]:
    """The printable letter of each byte in byte-level vocabularies: itself if printable, else the next from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters = {chr(b): b for b in plain}
    for b in range(256):
        if b not in plain:
            letters[chr(256 + len(letters) - len(plain))] = b
    return letters


class Encoder:
    """ids of texts as the tokenizer file gives them, special tokens of the file included.

    A vocabulary whose ids are its merge ranks is run by a rank encoder over the file's own
    vocabulary (about four times as fast, same ids), any other by its library.
    """

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.special = [t["content"] for t in spec.get("added_tokens", [])]
        self.run = self._ranked(spec) or self._library(path)

    def _ranked(self, spec: dict):
        import tiktoken

        model, pre = spec["model"], spec.get("pre_tokenizer") or {}
        plain = pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not spec.get("normalizer")
        if model.get("type", "BPE") != "BPE" or not plain or model.get("continuing_subword_prefix") or model.get("end_of_word_suffix") or model.get("dropout"):
            return None
        vocab, letters = model["vocab"], byte_letters()
        added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        ranks = [vocab["".join(m if isinstance(m, list) else m.split(" "))] for m in model["merges"]]
        if ranks != sorted(ranks) or any(t.get("lstrip") or t.get("rstrip") or t.get("single_word") for t in spec.get("added_tokens", [])):
            return None
        table = {bytes(letters[c] for c in t): i for t, i in vocab.items() if t not in added}
        pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"  # fixed value: how byte-level vocabularies split
        encoding = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=table, special_tokens=added)
        self.whole = lambda text: encoding.encode(text, allowed_special="all")
        return encoding._core_bpe.encode_ordinary if hasattr(encoding, "_core_bpe") else encoding.encode_ordinary

    def _library(self, path: str):
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        self.whole = lambda text: tokenizer.encode(text, add_special_tokens=False).ids
        return self.whole

    def ids(self, text: str) -> np.ndarray:
        run = self.whole if any(s in text for s in self.special) else self.run
        return np.array(run(text), "<u4")


@lru_cache(1)
def encoder(path: str) -> Encoder:
    """One encoder a worker, for all its tasks."""
    return Encoder(path)


class Packer:
    """One task's windows; ``done`` takes closed sequences as lists of (document, start, ids)."""

    def __init__(self, window: int = WINDOW, most_open: int = MOST_OPEN) -> None:
        self.window, self.most_open = window, most_open
        self.count = np.zeros(window + 1, np.int64)
        self.open: list[list[list]] = [[] for _ in range(window + 1)]
        self.n_open = 0
        self.done: list[list] = []
        self.closed: Counter = Counter()

    def add(self, doc, ids: np.ndarray) -> None:
        at = 0
        while len(ids) - at >= self.window:
            self.done.append([(doc, at, ids[at : at + self.window])])
            self.closed["whole"] += 1
            at += self.window
        if at < len(ids):
            self._place((doc, at, ids[at:].copy()))
        if self.n_open > self.most_open:
            self._top_up()

    def _place(self, piece) -> None:
        size, count = len(piece[2]), self.count
        # change of the sum of squares when a window at each level takes the piece; full windows do not count
        change = 2 * count[size:] + 1
        change[-1] = 0
        change[1:] += 1 - 2 * count[1 : self.window - size + 1]
        usable = count[: self.window - size + 1] > 0
        usable[0] = True
        change[~usable] = np.iinfo(np.int64).max
        level = len(change) - 1 - int(np.argmin(change[::-1]))
        if level:
            pieces = self.open[level].pop()
            count[level] -= 1
        else:
            pieces = []
            self.n_open += 1
        pieces.append(piece)
        if level + size == self.window:
            self.done.append(pieces)
            self.closed["placed"] += 1
            self.n_open -= 1
        else:
            self.open[level + size].append(pieces)
            count[level + size] += 1

    def _take(self, level: int) -> list:
        self.count[level] -= 1
        self.n_open -= 1
        return self.open[level].pop()

    def _put(self, level: int, pieces: list) -> None:
        self.open[level].append(pieces)
        self.count[level] += 1
        self.n_open += 1

    def _top_up(self) -> None:
        """Complete the fullest open window with ids from the emptiest ones, the last of which is cut."""
        level = int(np.flatnonzero(self.count)[-1])
        sequence, need = self._take(level), self.window - level
        while need and self.n_open:
            low = int(np.flatnonzero(self.count)[0])
            pieces = self._take(low)
            if low <= need:
                sequence += pieces
                need -= low
                continue
            rest = low - need
            while need:
                doc, start, ids = pieces.pop()
                cut = min(need, len(ids))
                sequence.append((doc, start + len(ids) - cut, ids[len(ids) - cut :]))
                if cut < len(ids):
                    pieces.append((doc, start, ids[: len(ids) - cut]))
                need -= cut
            self._put(rest, pieces)
        if need:
            self._put(self.window - need, sequence)
        else:
            self.done.append(sequence)
            self.closed["topped"] += 1

    def flush(self) -> None:
        """Close all windows: full ones while there is enough, then the rest in powers of two."""
        while int(self.count @ np.arange(self.window + 1)) >= self.window:
            self._top_up()
        pieces = [p for level in reversed(self.open) for w in level for p in w]
        self.count[:] = 0
        self.open, self.n_open = [[] for _ in range(self.window + 1)], 0
        rest, at, used = sum(len(p[2]) for p in pieces), 0, 0
        for size in (1 << b for b in reversed(range(rest.bit_length())) if rest >> b & 1):
            sequence, need = [], size
            while need:
                doc, start, ids = pieces[at]
                take = min(need, len(ids) - used)
                sequence.append((doc, start + used, ids[used : used + take]))
                need -= take
                used += take
                if used == len(ids):
                    at, used = at + 1, 0
            self.done.append(sequence)
            self.closed["powers"] += 1


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack(docs: DataFrame, tokenizer: str, window: int = WINDOW, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids).

    A document is its text's ids and then END_ID; a null text is empty. Every id lies in one
    piece. Repeated rows are packed each on its own. An empty table gives an empty result; extra
    columns are ignored.
    """

    def run(it):
        known, packer = encoder(tokenizer), Packer(window)
        base = (TaskContext.get().partitionId() if TaskContext.get() else 0) << 40
        number = 0

        def closed():
            nonlocal number
            cols: list[list] = [[] for _ in range(8)]
            for sequence in packer.done:
                offset = 0
                for (doc, tokens), start, ids in sequence:
                    raw = ids.tobytes()
                    row = (doc, start, len(ids), zlib.crc32(raw), tokens, base + number, offset, ids if with_ids else None)
                    for c, v in zip(cols, row, strict=True):
                        c.append(v)
                    offset += len(ids)
                number += 1
            packer.done = []
            arrays = [pa.array(c, pa.int64()) for c in cols[:7]]
            names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
            if with_ids:
                arrays.append(pa.array([x.tolist() for x in cols[7]], pa.list_(pa.int64())))
                names.append("ids")
            return pa.RecordBatch.from_arrays(arrays, names=names)

        end = np.array([END_ID], "<u4")
        for batch in it:
            size = 0
            for doc, text in zip(batch.column(0), batch.column(1), strict=True):
                ids = np.concatenate((known.ids(text.as_py() or ""), end))
                packer.add((doc.as_py(), len(ids)), ids)
                size += len(ids)
                if size > 1 << 20:
                    yield closed()
                    size = 0
            yield closed()
        packer.flush()
        yield closed()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(light(run), SCHEMA + (", ids array<long>" if with_ids else ""))


def default_tokenizer() -> str:
    from nearcast import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir), default_tokenizer())

"""Bounded-space online best-fit packing of token pieces into sequences of fixed length.

A task holds at most `open_bins` unfinished sequences. An integer is the bitset of free spaces: bit f is set
when an open sequence has f tokens left, so the best fit for a piece of n tokens is the lowest set bit at or
above n, and the fullest open sequence is the lowest set bit of all. When nothing fits and all places are
taken, the fullest one closes. Each task packs the rows of its own input split in their order, so there is
no shuffle, and a task that is run again gives the same rows.

Defined results: a null or empty text is the end id alone; a text longer than a sequence is cut into full
sequences, with the remainder as its first piece; repeated rows are packed as often as they occur; an empty
table gives no rows; other columns are never read.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import text_or_empty

CAPACITY = 2048
OPEN_BINS = 256
SCHEMA = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"


class BestFit:
    """Online best-fit with a bounded number of open bins."""

    def __init__(self, capacity: int, open_bins: int):
        self.capacity, self.limit = capacity, open_bins
        self.mask, self.by_free = 0, [[] for _ in range(capacity + 1)]
        self.n_open = self.n_made = 0

    def _take(self, free: int) -> int:
        bins = self.by_free[free]
        bin_id = bins.pop()
        if not bins:
            self.mask &= ~(1 << free)
        self.n_open -= 1
        return bin_id

    def place(self, length: int) -> tuple[int, int]:
        """(bin, offset in the bin) of a piece."""
        if fitting := self.mask >> length:
            free = length + (fitting & -fitting).bit_length() - 1
            bin_id = self._take(free)
        else:
            if self.n_open >= self.limit:
                self._take((self.mask & -self.mask).bit_length() - 1)
            bin_id, free = self.n_made, self.capacity
            self.n_made += 1
        if left := free - length:
            self.by_free[left].append(bin_id)
            self.mask |= 1 << left
            self.n_open += 1
        return bin_id, self.capacity - free


#: Longest run of white space that the encoder's split pattern is given; its matcher needs stack for such a run.
LONG_GAP = 512
_FOUR = re.compile(r"\s{4}")


class ByteBpe:
    """Encoder for a byte-level BPE vocabulary file in the tokenizers library's JSON form.

    The merge rules and split pattern are the file's; the ids are those of the library (tests compare them).
    Special strings inside a text become their ids, as is the library's default. The pattern makes one piece of a
    run of white space, without its last character if text follows; long runs are cut out here and encoded as
    such a piece, since the matcher fails on them.
    """

    def __init__(self, path: str):
        import regex
        import tiktoken

        spec = json.load(open(path, encoding="utf-8"))
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that stand for themselves
        back = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in shown)}
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        ranks = {bytes(back[c] for c in word): i for word, i in spec["model"]["vocab"].items() if word not in special}
        pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        self.coder = tiktoken.Encoding("byte_bpe", pat_str=pattern, mergeable_ranks=ranks, special_tokens=special)
        self.n_vocab = self.coder.n_vocab
        self.special = tuple(special)
        self.long_gap = regex.compile(rf"\p{{White_Space}}{{{LONG_GAP},}}+")

    def _parts(self, text: str, ends: tuple[str, ...]) -> Iterator[tuple[str, bool]]:
        """(part, whether it is one piece of white space) of a text, in order; a run before one of `ends` is whole."""
        at = 0
        # a long run covers four places in a row of those that are looked at first
        if len(text) >= LONG_GAP and _FOUR.search(text[:: LONG_GAP // 4]):
            for m in self.long_gap.finditer(text):
                last = m.end() - (m.end() < len(text) and not text.startswith(ends, m.end()))
                yield text[at : m.start()], False
                yield text[m.start() : last], True
                at = last
        yield (text[at:] if at else text), False

    def encode(self, text: str, special: bool = True) -> np.ndarray:
        """Ids of a text; special strings are plain text unless `special`."""
        whole = self.coder.encode_to_numpy
        allowed, none, ends = ("all", (), self.special) if special else (set(), (), ())
        parts = [np.array(self.coder._encode_single_piece(p.encode()), dtype="<u4") if gap else whole(p, allowed_special=allowed, disallowed_special=none) for p, gap in self._parts(text, ends)]
        return (np.concatenate(parts) if len(parts) > 1 else parts[0]).astype("<u4", copy=False)

    def encode_word(self, word: str) -> list[int]:
        """Ids of a space and a word; special strings are plain text. Plain letters are one piece of the pattern."""
        if len(word) >= LONG_GAP:
            return self.encode(" " + word, special=False).tolist()
        if word.isalpha() and max(word) < "\u0250":
            return self.coder._encode_single_piece(b" " + word.encode())
        return self.coder.encode_ordinary(" " + word)

    def starts(self) -> np.ndarray:
        """Which ids begin with a space; the id after the last, which ends a text, counts as one."""
        held = {word: self.coder.encode_single_token(word) for word in self.coder.token_byte_values()}
        out = np.zeros(self.n_vocab + 1, bool)
        out[[i for word, i in held.items() if word.startswith(b" ")] + [self.n_vocab]] = True
        return out


def byte_bpe(path: str) -> ByteBpe:
    return ByteBpe(path)


def pieces(n_ids: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: all full but the first."""
    if n_ids <= capacity:
        return [(0, n_ids)]
    first = n_ids % capacity
    cuts = [(0, first)] if first else []
    return cuts + [(s, capacity) for s in range(first, n_ids, capacity)]


def pack(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, open_bins: int = OPEN_BINS, end_id: int = 0, with_ids: bool = False) -> DataFrame:
    """One row per piece; with_ids adds the token ids themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, packer = byte_bpe(vocabulary), BestFit(capacity, open_bins)
        base = TaskContext.get().partitionId() << 40
        end = np.array([end_id], dtype="<u4")
        for batch in batches:
            cols: list[list] = [[] for _ in range(7)]
            kept = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = np.concatenate([encoder.encode(text), end])
                for k, (start, length) in enumerate(pieces(len(ids), capacity)):
                    bin_id, offset = packer.place(length)
                    part = ids[start : start + length]
                    for col, value in zip(cols, (doc_id, k, start, length, zlib.crc32(part.tobytes()), base + bin_id, offset), strict=True):
                        col.append(value)
                    if with_ids:
                        kept.append(part.astype("int64"))
            types = [pa.int64(), pa.int32()] + [pa.int64()] * 5
            arrays = [pa.array(c, t) for c, t in zip(cols, types, strict=True)]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
            if with_ids:
                arrays.append(pa.array(kept, pa.list_(pa.int64())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(arrays, names)

    return text_or_empty(docs, id_col, text_col).mapInArrow(run, SCHEMA + (", ids array<long>" if with_ids else ""))

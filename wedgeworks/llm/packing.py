"""Best-fit packing of token pieces into sequences of a fixed length.

Bounded-space online best-fit: a fixed number of bins is open; a bitset has one bit for each amount of free space
that some open bin has, so the fullest bin that a piece still fits into is one shift and one lowest-bit away.  If
nothing fits, a bin is opened; where that would be one too many, the fullest closes first.

Pieces are dealt by a hash to slots of about ``SLOT_ROWS`` pieces, which pack independently, longest pieces first and
ties in an order fixed by a hash, so a lost task is redone alike.  Long before short leaves the short ones to fill the
gaps, which costs one partly filled sequence or so in each slot.  Sequence ids hold the slot and a number within it.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from wedgeworks import _tokenizer_assets
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.llm import bpe
from wedgeworks.llm.bpe import PairIndexEncoder
from wedgeworks.llm.common import cut, parallelism

SLOT_ROWS = 16_384
OPEN_BINS = 8_192


class BestFit:
    """Gives each length, as it comes, the number of a bin and the place in it."""

    def __init__(self, capacity: int, open_bins: int = OPEN_BINS):
        self.capacity, self.most = capacity, open_bins
        self.bits, self.opened, self.bins = 0, 0, 0
        self.by_free: list[list[int]] = [[] for _ in range(capacity + 1)]

    def _take(self, free: int) -> int:
        level = self.by_free[free]
        number = level.pop()
        if not level:
            self.bits &= ~(1 << free)
        self.opened -= 1
        return number

    def place(self, length: int) -> tuple[int, int]:
        fitting = self.bits >> length
        if fitting:
            free = length + (fitting & -fitting).bit_length() - 1
            number = self._take(free)
        else:
            if self.opened >= self.most:
                self._take((self.bits & -self.bits).bit_length() - 1)
            number, free = self.bins, self.capacity
            self.bins += 1
        left = free - length
        if left:  # a full bin is closed
            self.by_free[left].append(number)
            self.bits |= 1 << left
            self.opened += 1
        return number, self.capacity - free


@lru_cache(2)
def encoder_of(path: str) -> tiktoken.Encoding:
    """The vocabulary of a byte-level BPE file of the tokenizers library, in an engine that gives the same ids sooner.

    In these files ids are ranks, which is checked; strings of special tokens become their ids, as in that library.
    """
    spec = PairIndexEncoder(path)
    special = {token: i for token, i in spec.special.items()}
    ranks = {piece: i for i, piece in enumerate(spec.pieces) if i not in special.values()}
    if len(ranks) + len(special) != len(spec.pieces) or (spec.made[1:] <= spec.made[:-1]).any():
        raise ValueError(f"{path}: ids are not ranks")
    return tiktoken.Encoding("from-file", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=special)


#: A run of white space that the fast engine's patterns cannot take; such texts go through op3's own encoder.
LONG_SPACES = re.compile(r"\s{10000}")


def ids_of(texts: list[str], path: str) -> Iterator[bytes]:
    """Ids of each text as little-endian unsigned 32-bit numbers."""
    encoder = encoder_of(path)
    for text in texts:
        if LONG_SPACES.search(text):
            yield next(bpe.encoded([text], path))[1]
        else:
            yield encoder.encode_to_numpy(text, allowed_special="all").astype("<u4").tobytes()


def cut_points(n: int, capacity: int) -> list[int]:
    """Starts of the pieces of n tokens: only a document beyond the capacity is cut, its first piece may be shorter."""
    return [0, *range(n % capacity or capacity, n, capacity)] if n > capacity else [0]


def pieces(docs: DataFrame, path: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """Tokenised pieces: doc_id, copy, piece, start, length, ids_crc32.

    ``copy`` tells rows apart that repeat with one doc_id.  Null text counts as empty: its piece is the end id alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            texts = [t or "" for t in batch.column(2).to_pylist()]
            row, piece, start, length, crc = [], [], [], [], []
            for i, ids in enumerate(ids_of(texts, path)):
                ids += end
                n = len(ids) // 4
                starts = cut_points(n, capacity)
                for k, (a, b) in enumerate(zip(starts, [*starts[1:], n])):
                    row.append(i)
                    piece.append(k)
                    start.append(a)
                    length.append(b - a)
                    crc.append(zlib.crc32(ids[4 * a : 4 * b]))
            rows = pa.array(row, pa.int64())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(rows), batch.column(1).take(rows), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())],
                ["doc_id", "copy", "piece", "start", "length", "ids_crc32"],
            )

    given = docs.select("doc_id", F.monotonically_increasing_id().alias("copy"), "text")
    return given.mapInArrow(run, "doc_id long, copy long, piece int, start long, length long, ids_crc32 long")


def pack(tokenised: DataFrame, capacity: int = 2048, slot_rows: int = SLOT_ROWS, open_bins: int = OPEN_BINS) -> DataFrame:
    """Adds sequence_id and offset to the rows of pieces().  An empty table gives no rows.

    Pieces of full length are sequences of their own in the same way: nothing else fits beside them.
    """
    tokenised = cut(tokenised)
    slots = max(1, -(-tokenised.count() // slot_rows))
    order = F.xxhash64("doc_id", "copy", "piece")
    dealt = tokenised.withColumn("order", order).withColumn("slot", F.pmod(F.xxhash64("order"), F.lit(slots)))
    names = ["doc_id", "copy", "piece", "start", "length", "ids_crc32"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slot, bins = None, None
        for batch in batches:
            numbers, offsets = [], []
            for own, length in zip(batch.column("slot").to_pylist(), batch.column("length").to_pylist()):
                if own != slot:
                    slot, bins = own, BestFit(capacity, open_bins)
                number, offset = bins.place(length)
                numbers.append(slot << 32 | number)
                offsets.append(offset)
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(numbers, pa.int64()), pa.array(offsets, pa.int64())], [*names, "sequence_id", "offset"])

    # many slots share a partition: run() takes them one after the other
    given = dealt.repartition(min(slots, 4 * parallelism(dealt.sparkSession)), "slot").sortWithinPartitions("slot", F.desc("length"), "order", "doc_id", "copy", "piece")
    return given.mapInArrow(run, "doc_id long, copy long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def best_fit(docs: DataFrame, path: str, capacity: int = 2048) -> DataFrame:
    """Packs documents (doc_id, text) by their tokens and an end id; one row per piece, nothing is dropped."""
    return pack(pieces(docs, path, capacity), capacity).drop("copy")

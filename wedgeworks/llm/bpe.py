"""Byte-level BPE by a pair occurrence index.

All words that a part of the input has and that are not known yet are laid out as one row of symbols.  An index maps
each active merge rank to all positions where its pair stands.  Ranks are taken in ascending order; all positions of
a rank are merged at once, and only the pairs beside them get new entries.  A pair that a merge makes has a higher
rank than that merge, so every word gets the ids that merging it alone would give.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from wedgeworks.llm.chunks import Memo, groups

# White space of Unicode, and the pre-token pattern of this tokenizer family.
WHITE = r"\t-\r \x85\xa0  -     　"
PRETOKEN = regex.compile(
    rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{WHITE}\p{{L}}\p{{N}}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+"
)
NONE = 1 << 40
SHIFT = 20


def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class PairIndexEncoder:
    """Encodes and decodes with the vocabulary and merges of a byte-level BPE file of the tokenizers library."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        vocab: dict[str, int] = spec["model"]["vocab"]
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.special_at = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.pieces = [b""] * (1 + max([*vocab.values(), *self.special.values()]))
        for token, i in vocab.items():
            self.pieces[i] = bytes(letters[c] for c in token)
        for token, i in self.special.items():
            self.pieces[i] = token.encode()
        self.of_byte = np.zeros(256, np.int64)
        for letter, b in letters.items():
            self.of_byte[b] = vocab[letter]
        self.left = np.array([vocab[a] for a, _ in merges], np.int64)
        self.right = np.array([vocab[b] for _, b in merges], np.int64)
        self.made = np.array([vocab[a + b] for a, b in merges], np.int64)
        codes = (self.left << SHIFT) | self.right
        self.by_code = np.argsort(codes, kind="stable")
        self.codes = codes[self.by_code]

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair of symbols, NONE where there is no merge."""
        code = (left << SHIFT) | right
        at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
        return np.where(self.codes[at] == code, self.by_code[at], NONE)

    def merge(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words in a row, and how many each word has."""
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        symbols = self.of_byte[np.frombuffer(b"".join(words), np.uint8)]
        n = len(symbols)
        if not n:
            return symbols, np.zeros(len(words), np.int64)
        ends = np.cumsum(lengths)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        full = lengths > 0
        after[ends[full] - 1] = -1
        before[(ends - lengths)[full]] = -1
        index: dict[int, list[int]] = {}
        active: list[int] = []

        def note(positions: np.ndarray, ranks: np.ndarray) -> None:
            if len(ranks) > 48:
                order = np.argsort(ranks, kind="stable")
                ranks, positions = ranks[order], positions[order]
                stops = np.flatnonzero(ranks[1:] != ranks[:-1]) + 1
                found = zip(ranks[np.r_[0, stops]].tolist(), np.split(positions, stops))
                for rank, some in found:
                    if rank != NONE:
                        if rank not in index:
                            index[rank] = []
                            heapq.heappush(active, rank)
                        index[rank].extend(some.tolist())
                return
            for rank, at in zip(ranks.tolist(), positions.tolist()):
                if rank != NONE:
                    if rank not in index:
                        index[rank] = []
                        heapq.heappush(active, rank)
                    index[rank].append(at)

        pairs = np.flatnonzero(after >= 0)
        note(pairs, self.ranks(symbols[pairs], symbols[pairs + 1]))
        while active:
            rank = heapq.heappop(active)
            at = np.array(index.pop(rank), np.int64)
            if len(at) > 1:
                at = np.unique(at)
            left, right, made = self.left[rank], self.right[rank], self.made[rank]
            at = at[(symbols[at] == left) & (after[at] >= 0)]
            at = at[symbols[after[at]] == right]
            if left == right and len(at) > 1:  # of a run of equal symbols, every other pair counts, from the left
                steps = np.arange(len(at))
                begins = np.r_[True, at[1:] != after[at[:-1]]]
                at = at[(steps - np.maximum.accumulate(np.where(begins, steps, 0))) % 2 == 0]
            if not len(at):
                continue
            gone = after[at]
            beyond = after[gone]
            symbols[at], symbols[gone], after[at] = made, -1, beyond
            there = beyond >= 0
            before[beyond[there]] = at[there]
            heads = before[at]
            heads = heads[heads >= 0]
            tails = at[there]
            both = np.concatenate((heads, tails))
            if len(both):
                note(both, self.ranks(symbols[both], symbols[after[both]]))
        alive = symbols >= 0
        counts = np.diff(np.r_[0, np.r_[0, np.cumsum(alive)][ends]])
        return symbols[alive], counts

    def encode_chunks(self, texts: list[str]) -> list[bytes]:
        """Ids of each text, as little-endian unsigned 32-bit bytes."""
        words: list[bytes] = []
        special: list[tuple[int, int]] = []
        stops: list[int] = []
        for text in texts:
            parts = self.special_at.split(text) if self.special_at and "<" in text else (text,)
            for part in parts:
                if part in self.special:
                    special.append((len(words), self.special[part]))
                    words.append(b"")
                else:
                    words += [w.encode() for w in PRETOKEN.findall(part)]
            stops.append(len(words))
        ids, counts = self.merge(words)
        if special:  # one id each, put between what stands around
            at = np.cumsum(counts)[[w for w, _ in special]]
            ids = np.insert(ids, at, [i for _, i in special])
            counts[[w for w, _ in special]] = 1
        raw = ids.astype("<u4").tobytes()
        ends = (np.r_[0, np.cumsum(counts)] * 4)[np.r_[0, np.array(stops, np.int64)]].tolist()
        return [raw[a:b] for a, b in zip(ends, ends[1:])]

    def decode(self, ids: bytes) -> str:
        raw = b"".join(map(self.pieces.__getitem__, np.frombuffer(ids, "<u4").tolist()))
        return raw.decode("utf-8", "replace")


@lru_cache(2)
def memo_of(path: str) -> tuple[PairIndexEncoder, Memo]:
    """One encoder and memo for each Python worker."""
    encoder = PairIndexEncoder(path)
    return encoder, Memo(encoder.encode_chunks)


def encoded(texts: list[str], path: str) -> Iterator[tuple[int, bytes]]:
    """(index, ids) of each text, in order."""
    _, memo = memo_of(path)
    for at in groups(texts):
        yield from zip(at, memo.all_ids([texts[i] for i in at]))


def encode_decode(docs: DataFrame, path: str) -> DataFrame:
    """Each document's ids and decoded text: doc_id, ids (binary, little-endian unsigned 32-bit), decoded.

    Null text counts as empty and has no ids.  Rows are independent: repeated rows give repeated results, an empty
    table none.  Columns other than doc_id and text are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, _ = memo_of(path)
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            ids = [x for _, x in encoded(texts, path)]
            for some in groups(texts):
                part = [ids[i] for i in some]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(some[0], len(some)), pa.array(part, pa.binary()), pa.array([encoder.decode(x) for x in part], pa.string())],
                    ["doc_id", "ids", "decoded"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids binary, decoded string")


def digests(docs: DataFrame, path: str) -> DataFrame:
    """As encode_decode(), but what leaves the worker is only the count and the digests of ids and decoded text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, _ = memo_of(path)
        sha = lambda b: hashlib.sha256(b).hexdigest()
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            rows = [(len(x) // 4, sha(x), sha(encoder.decode(x).encode())) for _, x in encoded(texts, path)]
            n, a, b = zip(*rows) if rows else ((), (), ())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")

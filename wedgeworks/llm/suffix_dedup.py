"""Suffix-array dedup: bytes that lie in a 200-byte string that also starts elsewhere are removed.

Candidate texts come from passages.py.  They are sorted by bucket-pointer refinement to the depth of a span: every
position starts in the bucket of its first eight bytes; a bucket is refined by sorting its positions on the bucket
that holds the position 8, then 16, 32 and 64 further on.  Each pass reuses the identifiers that the last one made,
so the depth doubles, and buckets of one position are not sorted again.  The last pass joins two identifiers of 128
bytes that overlap.  Positions end in one bucket exactly if their 200 bytes are equal.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from wedgeworks.llm.passages import Kind, covered, keyed, marked, runs

LENGTH = 200
GRAM = 32
FIRST = 8


def buckets_of(keys: np.ndarray) -> np.ndarray:
    return np.unique(keys, return_inverse=True)[1].astype(np.int64)


def refine(bucket: np.ndarray, step: int, at: np.ndarray | None = None) -> np.ndarray:
    """Buckets of the positions ``at`` (all that have one ``step`` further on) by their bucket and that one."""
    at = np.arange(len(bucket) - step) if at is None else at
    own = bucket[at]
    shared = np.flatnonzero(np.bincount(bucket, minlength=1)[own] > 1)
    width = int(bucket.max(initial=0)) + 1
    fresh = buckets_of(own[shared] * width + bucket[at[shared] + step])
    found = np.arange(len(at)) + int(fresh.max(initial=-1)) + 1
    found[shared] = fresh
    return found


def refined(raw: np.ndarray, starts: np.ndarray, length: int) -> np.ndarray:
    """Buckets of ``starts``, one for each different string of ``length`` bytes."""
    n, depth = len(raw), min(FIRST, length)
    key = np.zeros(n - depth + 1, np.uint64)
    for k in range(depth):
        key = key << np.uint64(8) | raw[k : n - depth + 1 + k]
    bucket = buckets_of(key)
    while depth * 2 < length:
        bucket = refine(bucket, depth)
        depth *= 2
    return refine(bucket, length - depth, starts) if depth < length else bucket[starts]


def solver(length: int):
    def run(contents: list[bytes], group: np.ndarray, copies: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        sizes = np.fromiter(map(len, contents), np.int64, len(contents))
        spans = sizes - length + 1
        owner = np.repeat(np.arange(len(contents)), spans)
        starts = np.arange(len(owner)) - np.repeat(np.cumsum(spans) - spans, spans) + (np.cumsum(sizes) - sizes)[owner]
        bucket = refined(np.frombuffer(b"".join(contents), np.uint8), starts, length)
        often = np.bincount(bucket, copies[owner])[bucket] > 1
        ends = np.cumsum(spans)
        for i in np.unique(owner[often]).tolist():
            yield i, often[ends[i] - spans[i] : ends[i]]

    return run


def find(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int | None = None) -> DataFrame:
    kind = Kind(words=False, length=length, gram=gram)
    return marked(docs, kind, False, solver(length), **({"hot": hot} if hot is not None else {}))


def digests(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int | None = None) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row.

    Null text counts as empty; texts shorter than a span keep all; every copy of a repeated row loses what repeats;
    an empty table gives no rows; other columns are ignored.
    """
    names = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, tag, text, marks in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "tag", "text", "marks"))):
                kept, n, removed, spans = cut_bytes(text.encode(), tag, marks, length)
                rows.append((doc_id, n, removed, spans, hashlib.sha256(kept).hexdigest()))
            cols = list(zip(*rows)) if rows else [()] * 5
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols[:4]), pa.array(cols[4], pa.string())], [x.split()[0] for x in names.split(", ")])

    return find(keyed(docs), length, gram, hot).select("doc_id", "tag", "text", "marks").mapInArrow(run, names)


def cut_bytes(raw: bytes, tag: int, marks: list[int] | None, length: int) -> tuple[bytes, int, int, int]:
    """What is left of a text, its bytes, those removed, and the runs that were removed."""
    mask = covered(len(raw), tag, marks, length)
    if mask is None:
        return raw, len(raw), 0, 0
    return np.frombuffer(raw, np.uint8)[~mask].tobytes(), len(raw), int(mask.sum()), len(runs(mask)[0])


def dedup(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """doc_id, kept (binary: a cut may fall inside a character) and removed_spans (begin, end in bytes) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept, spans = [], []
            for tag, text, marks in zip(*(batch.column(c).to_pylist() for c in ("tag", "text", "marks"))):
                raw = text.encode()
                kept.append(cut_bytes(raw, tag, marks, length)[0])
                mask = covered(len(raw), tag, marks, length)
                spans.append([] if mask is None else [{"begin": a, "end": b} for a, b in zip(*(x.tolist() for x in runs(mask)))])
            kind = pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())]))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(kept, pa.binary()), pa.array(spans, kind)], ["doc_id", "kept", "removed_spans"])

    found = find(keyed(docs), length, gram).select("doc_id", "tag", "text", "marks")
    return found.mapInArrow(run, "doc_id long, kept binary, removed_spans array<struct<begin: long, end: long>>")

"""Document fingerprints: bottom-k sketches of shingle hashes.

A sketch is the k smallest distinct hashes of a text's shingles.  Two sketches merge into the sketch of the union by
taking the k smallest of both, so parts of a document, or of a corpus, can be sketched apart.  Resemblance,
containment and the number of distinct shingles are estimated from sketches alone; below k shingles they are exact.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from wedgeworks.llm.common import cut, parallelism

K = 128
WORDS = 5
ODD = np.uint64(0x9E3779B97F4A7C15)
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection of 64 bits that spreads every bit over all."""
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


class Powers:
    """Powers of an odd number and of its inverse, modulo 2 to the 64."""

    def __init__(self, base: np.uint64 = ODD):
        self.base, self.inverse = base, np.uint64(pow(int(base), -1, 1 << 64))
        self.up, self.down = np.ones(1, np.uint64), np.ones(1, np.uint64)

    def of(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up))
            self.up = np.multiply.accumulate(np.r_[np.uint64(1), np.full(size - 1, self.base)])
            self.down = np.multiply.accumulate(np.r_[np.uint64(1), np.full(size - 1, self.inverse)])
        return self.up[:n], self.down[:n]


POWERS = Powers()


def span_hashes(values: np.ndarray, begins: np.ndarray, ends: np.ndarray, powers: Powers = POWERS) -> np.ndarray:
    """A hash of each span of ``values``, equal for equal spans wherever they stand."""
    up, down = powers.of(len(values) + 1)
    sums = np.zeros(len(values) + 1, np.uint64)
    np.cumsum((values.astype(np.uint64) + np.uint64(1)) * up[:-1], out=sums[1:])
    return mixed((sums[ends] - sums[begins]) * down[begins] + (ends - begins).astype(np.uint64))


def word_spans(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Begins and ends of the words of UTF-8 bytes; words are what stands between the six ASCII spaces."""
    inside = np.zeros(len(raw) + 2, np.int8)
    inside[1:-1] = ~SPACE[raw]
    steps = np.diff(inside)
    return np.flatnonzero(steps == 1), np.flatnonzero(steps == -1)


def sketch(text: bytes, k: int = K, words: int = WORDS) -> np.ndarray:
    """The k smallest distinct hashes of a text's shingles; with fewer words, of the whole sequence; none if empty."""
    raw = np.frombuffer(text, np.uint8)
    begins, ends = word_spans(raw)
    if not len(begins):
        return np.zeros(0, np.uint64)
    own = span_hashes(raw, begins, ends)
    size = min(words, len(own))
    at = np.arange(len(own) - size + 1)
    found = span_hashes(own, at, at + size)
    return smallest(found, k)


def smallest(values: np.ndarray, k: int) -> np.ndarray:
    if len(values) > 8 * k:  # most are far too large; where repeats leave too few, all are sorted
        few = np.unique(values[values <= np.partition(values, 2 * k)[2 * k]])
        if len(few) >= k:
            return few[:k]
    return np.unique(values)[:k]


def merge(a: np.ndarray, b: np.ndarray, k: int = K) -> np.ndarray:
    """The sketch of the union."""
    return np.union1d(a, b)[:k]


def distinct(a: np.ndarray, k: int = K) -> float:
    """Estimated number of distinct shingles; exact below k."""
    return float(len(a)) if len(a) < k else (k - 1) / ((float(a[k - 1]) + 1) / 2.0**64)


def resemblance(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated share of the union's shingles that both have; 1 for two empty texts."""
    union = merge(a, b, k)
    if not len(union):
        return 1.0
    return len(np.intersect1d(np.intersect1d(union, a, True), b, True)) / len(union)


def containment(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated share of a's shingles that b has; 1 for an empty a."""
    if not len(a):
        return 1.0
    return min(1.0, resemblance(a, b, k) * distinct(merge(a, b, k), k) / distinct(a, k))


def to_text(a: np.ndarray) -> str:
    return a.astype(">u8").tobytes().hex()


def from_text(text: str) -> np.ndarray:
    return np.frombuffer(bytes.fromhex(text), ">u8").astype(np.uint64)


def fingerprints(docs: DataFrame, k: int = K, words: int = WORDS) -> DataFrame:
    """doc_id, fingerprint (hex), n_shingles (estimate) of every row.

    Null text counts as empty and has an empty fingerprint.  Rows are independent: repeated rows get equal
    fingerprints, an empty table gives none; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [sketch((t or "").encode(), k, words) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(map(to_text, found), pa.string()), pa.array([distinct(s, k) for s in found], pa.float64())], ["doc_id", "fingerprint", "n_shingles"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fingerprint string, n_shingles double")


def bounds(ids: DataFrame, parts: int) -> list[int]:
    """At most parts - 1 ids that cut the column doc_id into ranges of about equal size."""
    shares = [i / parts for i in range(1, parts)]
    if not shares:
        return []
    found = ids.agg(F.percentile_approx("doc_id", shares, 10_000).alias("p")).first()["p"]
    return sorted(set(found or []))


REPORT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def edited_report(docs: DataFrame, k: int = K, words: int = WORDS) -> DataFrame:
    """Sketch of each text against those of its edited text and of the next document, in descending doc_id order.

    The edited text has its last floor(n / 2) code points replaced by the first as many of the next document.  Rows
    with a null doc_id come last; ties in doc_id stand in the order of their texts.

    Texts move once, to ranges of ids; a range's last row has its successor in the range below, so each range's first
    row is sent to the range above as well.  There are as many such rows as ranges.
    """
    spark = docs.sparkSession
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    parts = max(1, parallelism(spark))
    cuts = np.array(bounds(plain.select("doc_id"), parts), np.int64)

    @F.pandas_udf(LongType())
    def place(ids):  # ranges in descending order of ids, null ids in the last
        import pandas as pd

        found = len(cuts) - np.searchsorted(cuts, ids.fillna(0).astype("int64").to_numpy(), side="right")
        return pd.Series(np.where(ids.isna().to_numpy(), len(cuts) + 1, found))

    ids = cut(plain.select("doc_id").withColumn("range", place("doc_id")).groupBy("range").agg(F.max("doc_id").alias("top"), F.count("*").alias("n")))
    held = sorted((r["range"], r["top"]) for r in ids.collect())  # one row for each range
    if not held:
        return spark.createDataFrame([], REPORT)
    above = {own: held[i - 1][0] for i, (own, _) in enumerate(held)}
    heads = spark.createDataFrame([(own, top, above[own]) for own, top in held], "own long, top long, above long")
    ranged = plain.withColumn("range", place("doc_id"))
    first = ranged.join(F.broadcast(heads), (F.col("range") == F.col("own")) & F.col("doc_id").eqNullSafe(F.col("top")))
    first = first.groupBy(F.col("above").alias("range"), "doc_id").agg(F.max("text").alias("text")).select("doc_id", "text", "range", F.lit(True).alias("guest"))
    dealt = ranged.withColumn("guest", F.lit(False)).unionByName(first)
    dealt = dealt.repartitionById(len(cuts) + 2, F.col("range").cast("int")).sortWithinPartitions("range", "guest", F.desc_nulls_last("doc_id"), F.desc("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple | None = None
        sketches: dict[int, np.ndarray] = {}

        def result(own: tuple, following: tuple) -> tuple:
            doc_id, text, mine = own
            n = len(text)
            edited = text[: n - n // 2] + following[1][: n // 2]
            raw = edited.encode()
            other = sketch(raw, k, words)
            return doc_id, n, hashlib.sha256(raw).hexdigest(), to_text(mine), to_text(other), resemblance(mine, other, k), resemblance(mine, following[2], k)

        for batch in batches:
            rows = []
            for doc_id, text, guest in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "guest"))):
                own = (doc_id, text, sketch(text.encode(), k, words))
                if held is not None:
                    rows.append(result(held, own))
                held = None if guest else own
            cols = list(zip(*rows)) if rows else [()] * 7
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], [x.split()[0] for x in REPORT.split(", ")])

    return dealt.select("doc_id", "text", "guest").mapInArrow(run, REPORT)

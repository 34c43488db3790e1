"""Where spans of a fixed length repeat: what suffix-array dedup (bytes) and substring dedup (words) share.

A span is ``length`` consecutive units of one document.  Its anchor is the q-gram in it with the least hash (the
first of several), which depends on its content alone, so equal spans have equal anchors at equal places.  Successive
spans with one anchor are a piece; a corpus has about ``(length - q) / 2`` times fewer pieces than spans.

1. Pieces whose anchor occurs once in the corpus cannot repeat, and go.
2. Pieces with equal content repeat in all of their spans; of each content one piece, the first, goes on.
3. Contents that share an anchor but differ may share some of their spans.  Their texts are gathered by anchor and
   handed to a solver, which is where the two operators differ.
4. Anchors with more than ``HOT`` different contents are not gathered: their pieces are split into spans, which are
   counted by two independent 64-bit hashes, with partial aggregation.

Documents are known by ``did`` (doc_id, null ones last) and a tag of their text in ``pos``, which also holds a
piece's first span and number of spans.  Rows that repeat entirely share all marks.  Very long texts are looked at in
overlapping stretches, so their anchors too depend on content alone.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.llm.common import cut, parallelism
from wedgeworks.llm.sketch import Powers, span_hashes, word_spans

HOT = 20_000
#: Bytes of text that are looked at together, which bounds a worker's memory.
GROUP_BYTES = 400_000
TAGS = 1 << 14
LAST_ID = (1 << 63) - 1
SECOND = Powers(np.uint64(0xD6E8FEB86659FD93))
MOST = np.uint64((1 << 64) - 1)
PLACE = np.uint64((1 << 24) - 1)
#: Bits of a piece's number of spans; 32 are left for its first span, which is more than a text can have.
SPANS = 16
MOST_SPANS = (1 << SPANS) - 1
#: Rows without doc_id are last, and told apart by so many bits of their texts' hash.
NO_ID = 1 << 40


@dataclass(frozen=True)
class Kind:
    """What is counted: words, or bytes; how long a span is; the size of an anchor."""

    words: bool
    length: int
    gram: int

    def __post_init__(self):
        if not 0 < self.gram <= self.length or self.grams > MOST_SPANS:
            raise ValueError(f"a span of {self.length} units with anchors of {self.gram} cannot be kept in {SPANS} bits")

    @property
    def grams(self) -> int:
        return self.length - self.gram + 1


@dataclass
class Units:
    """The units of some texts in a row: values to hash, the text each belongs to, and where units lie in the bytes."""

    raw: np.ndarray
    values: np.ndarray
    begins: np.ndarray  # of each text, in units
    ends: np.ndarray
    unit_begins: np.ndarray | None
    unit_ends: np.ndarray | None


def units(texts: list[bytes], kind: Kind) -> Units:
    raw = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    stops = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1) - 1
    starts = np.r_[0, stops[:-1] + 1]
    if not kind.words:
        return Units(raw, raw, starts, stops, None, None)
    a, b = word_spans(raw)
    return Units(raw, span_hashes(raw, a, b), np.searchsorted(a, starts), np.searchsorted(a, stops), a, b)


def least_places(keys: np.ndarray, width: int) -> np.ndarray:
    """Of each ``width`` successive keys, the least."""
    n = len(keys) - width + 1
    blocks = -(-len(keys) // width)
    padded = np.full(blocks * width, MOST)
    padded[: len(keys)] = keys
    square = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(square, axis=1).ravel()
    behind = np.minimum.accumulate(square[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])


def least_grams(hashes: np.ndarray, width: int, most: int | None = None) -> np.ndarray:
    """Where the least of each ``width`` successive hashes is (the first of several, by their upper bits).

    A key holds a hash and its place in a stretch of ``most`` keys, as many as places have bits; stretches overlap, so that each window lies in one.
    """
    n, step = len(hashes) - width + 1, (most or int(PLACE)) - width
    found = [np.zeros(0, np.int64)]
    for begin in range(0, n, step):
        own = hashes[begin : begin + step + width - 1] & ~PLACE
        found.append((least_places(own | np.arange(len(own), dtype=np.uint64), width) & PLACE).astype(np.int64) + begin)
    return np.concatenate(found)


def pieces_of(u: Units, kind: Kind) -> tuple[np.ndarray, ...]:
    """Pieces of the texts: index of the text, first span (in the text), number of spans, anchor hash, content hash."""
    n = len(u.values)
    none = tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64, np.uint64))
    if n < kind.length:
        return none
    at = np.arange(n - kind.gram + 1)
    hashes = span_hashes(u.values, at, at + kind.gram)
    places = least_grams(hashes, kind.grams)
    counts = np.maximum(u.ends - u.begins - kind.length + 1, 0)
    text = np.repeat(np.arange(len(counts)), counts)
    if not len(text):
        return none
    start = np.arange(len(text)) - np.repeat(np.cumsum(counts) - counts, counts) + u.begins[text]
    anchor = places[start]
    new = np.flatnonzero(np.r_[True, (anchor[1:] != anchor[:-1]) | (text[1:] != text[:-1])])
    spans = np.diff(np.r_[new, len(text)])
    first = start[new]
    return text[new], first - u.begins[text[new]], spans, hashes[anchor[new]], span_hashes(u.values, first, first + spans + kind.length - 1, SECOND)


def keyed(docs: DataFrame, others: list[str] | None = None) -> DataFrame:
    """doc_id, did, tag, text of every row; ``others`` are carried along in the struct ``rest``."""
    text = F.coalesce("text", F.lit(""))
    rest = [F.struct(*others).alias("rest")] if others else []
    none = F.lit(LAST_ID) - F.pmod(F.xxhash64(text, F.lit(2)), F.lit(NO_ID))
    did = F.coalesce(F.col("doc_id").cast("long"), none).alias("did")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), did, F.pmod(F.xxhash64(text), F.lit(TAGS)).alias("tag"), text.alias("text"), *rest)


def longs(*columns: np.ndarray) -> list[pa.Array]:
    return [pa.array(c.view(np.int64) if c.dtype == np.uint64 else c.astype(np.int64)) for c in columns]


def pieces(docs: DataFrame, kind: Kind) -> DataFrame:
    """h, ch, did, pos of every piece; pos is tag, first span and number of spans in one number."""
    names = ["h", "ch", "did", "pos"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            did, tag = (batch.column(c).to_numpy() for c in ("did", "tag"))
            sizes = pc.binary_length(batch.column("text")).to_numpy(zero_copy_only=False)
            for a, b in stretches(sizes, GROUP_BYTES):
                texts = [t.encode() for t in batch.column("text").slice(a, b - a).to_pylist()]
                text, first, spans, h, ch = pieces_of(units(texts, kind), kind)
                own = text + a
                yield pa.RecordBatch.from_arrays(longs(h, ch, did[own], tag[own] << 48 | first << SPANS | spans), names)

    return docs.select("did", "tag", "text").mapInArrow(run, "h long, ch long, did long, pos long")


def stretches(sizes: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Successive stretches of rows of at most ``most`` bytes together; a larger row stands alone."""
    begin, total = 0, 0
    for i, size in enumerate(sizes.tolist()):
        if i > begin and total + size > most:
            yield begin, i
            begin, total = i, 0
        total += size
    if begin < len(sizes):
        yield begin, len(sizes)


Solver = Callable[[list[np.ndarray], np.ndarray, np.ndarray], Iterator[tuple[int, np.ndarray]]]


def marked(docs: DataFrame, kind: Kind, keep_first: bool, solver: Solver, hot: int = HOT) -> DataFrame:
    """doc_id, text and ``spans`` of every row of keyed ``docs``: (first, number) of the spans that are marked.

    Marked are spans that also occur elsewhere; with ``keep_first`` those that occur before (in did, pos).
    ``solver`` gets the contents of whole groups, with their group numbers and numbers of copies, in order of their
    first places, and yields for some of them a mask of the marked spans.
    """
    spark = docs.sparkSession
    all_pieces = pieces(docs, kind)
    repeated = all_pieces.groupBy("h").agg(F.count("*").alias("k")).where("k > 1").select("h")
    rows = cut(all_pieces.join(repeated, "h"))
    first = F.min(F.struct("did", "pos")).alias("first")
    contents = cut(rows.groupBy("h", "ch").agg(F.count("*").alias("n"), first))
    copies = rows.join(contents.where("n > 1"), ["h", "ch"])
    if keep_first:
        copies = copies.where((F.col("did") != F.col("first.did")) | (F.col("pos") != F.col("first.pos")))
    marks = copies.select("did", "pos")

    sizes = cut(contents.groupBy("h").agg(F.count("*").alias("k")).where("k > 1"))
    text_rows = docs.repartition(parallelism(spark), "did")
    wanted = contents.join(sizes, "h").select("h", "n", "first.did", "first.pos", (F.col("k") > hot).alias("hot"))
    by_doc = wanted.groupBy("did").agg(F.collect_list(F.struct("h", "n", "pos", "hot")).alias("wanted"))
    texts = extract(text_rows.join(by_doc, "did"), kind)
    if sizes.where(F.col("k") > hot).isEmpty():
        marks = marks.unionByName(solve(texts, kind, solver))
    else:
        marks = marks.unionByName(solve(texts.where("not hot"), kind, solver)).unionByName(count_spans(texts.where("hot"), kind, keep_first))
    lists = marks.groupBy("did").agg(F.collect_list("pos").alias("marks"))
    return text_rows.join(lists, "did", "left")


def extract(joined: DataFrame, kind: Kind) -> DataFrame:
    """h, n, did, pos, hot and content (units joined by spaces, or bytes) of the wanted pieces."""
    names = ["h", "n", "did", "pos", "hot", "content"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for did, tag, text, wanted in zip(*(batch.column(c).to_pylist() for c in ("did", "tag", "text", "wanted"))):
                raw = text.encode()
                words = raw.split() if kind.words else None
                found = []
                for w in wanted:
                    pos = w["pos"]
                    if pos >> 48 == tag:
                        a = first_of(pos)
                        b = a + (pos & MOST_SPANS) + kind.length - 1
                        found.append((w["h"], w["n"], did, pos, w["hot"], b" ".join(words[a:b]) if kind.words else raw[a:b]))
                if found:
                    cols = list(zip(*found))
                    yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols[:4]), pa.array(cols[4]), pa.array(cols[5], pa.binary())], names)

    return joined.select("doc_id", "did", "tag", "text", "wanted").mapInArrow(run, "h long, n long, did long, pos long, hot boolean, content binary")


def runs(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Begins and ends of the runs of true values."""
    steps = np.diff(np.r_[0, mask.astype(np.int8), 0])
    return np.flatnonzero(steps == 1), np.flatnonzero(steps == -1)


def first_of(pos: int) -> int:
    """The first span of a piece."""
    return pos >> SPANS & (1 << 48 - SPANS) - 1


def moved(pos: int, begin: int, number: int) -> int:
    """The place of ``number`` spans from the span ``begin`` of a piece."""
    return (pos >> SPANS) + begin << SPANS | number


def solve(texts: DataFrame, kind: Kind, solver: Solver, size: int = 800_000) -> DataFrame:
    """did, pos of the marked spans, found among the contents of each anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(table: pa.Table) -> pa.RecordBatch:
            did, pos = (table.column(c).to_numpy() for c in ("did", "pos"))
            table = table.filter(pa.array(np.r_[True, (did[1:] != did[:-1]) | (pos[1:] != pos[:-1])]))  # rows that repeat
            h, did, pos, n = (table.column(c).to_numpy() for c in ("h", "did", "pos", "n"))
            group = np.cumsum(np.r_[0, h[1:] != h[:-1]])
            a, b = [], []
            for i, mask in solver(table.column("content").to_pylist(), group, n):
                for begin, end in zip(*(x.tolist() for x in runs(mask))):
                    a.append(did[i])
                    b.append(moved(int(pos[i]), begin, end - begin))
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["did", "pos"])

        rest, held = [], 0
        for batch in batches:
            rest.append(batch)
            held += batch.nbytes
            if held < size:
                continue
            table = pa.Table.from_batches(rest)
            h = table.column("h").to_numpy()
            last = int(np.flatnonzero(h == h[-1])[0])
            if last:
                yield out(table.slice(0, last))
                rest = table.slice(last).combine_chunks().to_batches()
                held = sum(x.nbytes for x in rest) // 2
        if rest:
            yield out(pa.Table.from_batches(rest))

    given = texts.select("h", "did", "pos", "n", "content").repartition("h").sortWithinPartitions("h", "did", "pos")
    return given.mapInArrow(run, "did long, pos long")


def count_spans(texts: DataFrame, kind: Kind, keep_first: bool) -> DataFrame:
    """did, pos of the marked spans, by counting spans over the corpus: for anchors with very many contents."""
    names = ["a", "b", "did", "pos", "n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            u = units(batch.column("content").to_pylist(), kind)
            counts = u.ends - u.begins - kind.length + 1
            row = np.repeat(np.arange(len(counts)), counts)
            own = np.arange(len(row)) - np.repeat(np.cumsum(counts) - counts, counts)
            at = own + u.begins[row]
            did, pos, n = (batch.column(c).to_numpy()[row] for c in ("did", "pos", "n"))
            yield pa.RecordBatch.from_arrays(longs(span_hashes(u.values, at, at + kind.length), span_hashes(u.values, at, at + kind.length, SECOND), did, (pos >> SPANS) + own << SPANS | 1, n), names)

    spans = texts.select("did", "pos", "n", "content").mapInArrow(run, "a long, b long, did long, pos long, n long")
    seen = spans.groupBy("a", "b").agg(F.sum("n").alias("k"), F.min(F.struct("did", "pos")).alias("first")).where("k > 1")
    found = spans.join(seen, ["a", "b"])
    if keep_first:
        found = found.where((F.col("did") != F.col("first.did")) | (F.col("pos") != F.col("first.pos")))
    return found.select("did", "pos")


def covered(n: int, tag: int, marks: list[int] | None, length: int) -> np.ndarray | None:
    """Mask of the units of a text that marked spans cover; None if there are none."""
    steps = None
    for pos in marks or ():
        if pos >> 48 == tag:
            if steps is None:
                steps = np.zeros(n + 1, np.int32)
            begin = first_of(pos)
            steps[begin] += 1
            steps[begin + (pos & MOST_SPANS) + length - 1] -= 1
    return None if steps is None else np.cumsum(steps[:-1]) > 0

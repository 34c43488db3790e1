"""Near copies of whole documents: pairs whose sets of word shingles have a Jaccard similarity of SIMILAR or more.

No radius of 64-bit SimHashes that covering masks can reach holds all such pairs (at 0.8 they differ in about ten bits,
often in more), so SimHash only goes first: the documents of one of its groups, and those with equal least hashes, are
compared with the first of them, five comparisons for each at most, which takes most copies together.  The rest is found without a loss by prefixes.  Shingles have one order over the corpus.  Two sets of n and m shingles that are
similar share at least ``need(n, m)``, so they share one of the first ``n - ceil(SIMILAR * n) + 1`` of each.  Documents
that meet under a shingle of their prefixes and are not yet linked are paired, unless their sizes and the shingle's
ranks already rule the similarity out; each pair is verified on the whole sets.

The order takes shingles that are frequent in a bounded sample last, so that common passages are no meeting places.
Any order finds the same pairs; this one only makes fewer candidates.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.llm import simhash
from wedgeworks.llm.common import parallelism, stored, text_or_empty
from wedgeworks.llm.components import components
from wedgeworks.llm.sketch import mixed, span_hashes, word_spans

#: Similarity from which two documents are near copies, as a fraction.
SIMILAR = (4, 5)
#: Documents that the order of shingles is made from, and in how many of them a frequent shingle is.
SAMPLE, OFTEN, HOT = 2_000, 4, 20_000
#: Documents of LARGE sets whose SimHashes differ in more bits are not compared.  At a similarity of 0.8 these differ in
#: about 10 bits with a standard deviation of 3; those of strangers in 32, with 4.
LARGE, FAR = 32, 24
#: Pairs of a bucket that are looked at together.
BLOCK = 1 << 20
MOST = np.uint64((1 << 64) - 1)
SEEDS = mixed(np.arange(1, 5, dtype=np.uint64))


def shingles(text: str | None, words: int) -> np.ndarray:
    """The distinct shingles of a text as sorted hashes; with fewer words the whole text is one, an empty one has none."""
    raw = np.frombuffer((text or "").encode().lower(), np.uint8)
    begins, ends = word_spans(raw)
    if not len(begins):
        return np.zeros(0, np.uint64)
    own = span_hashes(raw, begins, ends)
    size = min(words, len(own))
    at = np.arange(len(own) - size + 1)
    return np.unique(span_hashes(own, at, at + size))


def need(n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Shingles that sets of n and m must share to be similar: s (n + m) / (1 + s), rounded up."""
    a, b = SIMILAR
    return -((n + m) * -a // (a + b))


def set_key(own: np.ndarray) -> int:
    """A hash of a set of shingles."""
    a, b = own, mixed(own ^ np.uint64(0x5851F42D4C957F2D))
    return int(mixed(np.array([a.sum(dtype=np.uint64) * np.uint64(3) + b.sum(dtype=np.uint64) + np.uint64(len(own))], np.uint64)).view(np.int64)[0])


def per_text(docs: DataFrame, schema: str, make) -> DataFrame:
    """Arrow over (uid, text, more): ``make`` takes a batch and yields columns."""
    names = [c.strip().split()[0] for c in schema.split(",")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 500):
                yield pa.RecordBatch.from_arrays(make(batch.slice(begin, 500)), names)

    return docs.mapInArrow(run, schema)


def marks(docs: DataFrame, words: int) -> DataFrame:
    """uid, fp (SimHash of the shingles), n (their number), key (of their set), m0 to m3 (the shingles' least values under four hashes)."""

    def make(batch: pa.RecordBatch) -> list[pa.Array]:
        texts = batch.column("text").to_pylist()
        fps = np.array([simhash.fingerprint(t or "", words) for t in texts], np.uint64).view(np.int64)
        sets = [shingles(t, words) for t in texts]
        least = [pa.array(np.array([mixed(x ^ seed).min(initial=MOST) for x in sets], np.uint64).view(np.int64)) for seed in SEEDS]
        return [batch.column("uid"), pa.array(fps), pa.array([len(x) for x in sets], pa.int64()), pa.array([set_key(x) for x in sets], pa.int64()), *least]

    return per_text(docs.select("uid", "text"), "uid long, fp long, n long, key long, m0 long, m1 long, m2 long, m3 long", make)


def frequent(docs: DataFrame, words: int) -> np.ndarray:
    """Shingles that a bounded sample of the documents often has."""
    spread = docs.select(F.xxhash64("uid").alias("o"), "uid").orderBy("o").limit(SAMPLE)

    def make(batch: pa.RecordBatch) -> list[pa.Array]:
        found = [shingles(t, words) for t in batch.column("text").to_pylist()]
        return [pa.array(np.concatenate(found).view(np.int64))] if found else [pa.array([], pa.int64())]

    some = per_text(docs.join(F.broadcast(spread.select("uid")), "uid", "left_semi").select("text"), "h long", make)
    rows = some.groupBy("h").count().where(F.col("count") >= OFTEN).orderBy(F.desc("count"), "h").limit(HOT).select("h").toArrow()
    return np.sort(rows.column("h").to_numpy().view(np.uint64))


def prefixes(docs: DataFrame, words: int, hot: np.ndarray) -> DataFrame:
    """h, uid, label, size (number of shingles and the rank of h), fp of the shingles in each document's prefix."""
    shared = docs.sparkSession.sparkContext.broadcast(hot)
    a, b = SIMILAR

    def make(batch: pa.RecordBatch) -> list[pa.Array]:
        last = shared.value
        parts, counts, sizes = [], [], []
        for t in batch.column("text").to_pylist():
            own = shingles(t, words)
            if len(last):
                often = last[np.minimum(np.searchsorted(last, own), len(last) - 1)] == own
                own = np.r_[own[~often], own[often]]
            n = len(own)
            most = n + (n * -a // b) + 1 if n else 0
            parts.append(own[:most])
            counts.append(most)
            sizes.append(np.arange(most) + (n << 32))
        own = np.repeat(np.arange(len(counts)), counts)
        uid, label, fp = (batch.column(c).to_numpy()[own] for c in ("uid", "label", "fp"))
        flat = lambda x, t: np.concatenate(x) if x else np.zeros(0, t)
        return [pa.array(flat(parts, np.uint64).view(np.int64)), pa.array(uid), pa.array(label), pa.array(flat(sizes, np.int64).astype(np.int64)), pa.array(fp)]

    return per_text(docs.select("uid", "text", "label", "fp"), "h long, uid long, label long, size long, fp long", make)


def possible(n: np.ndarray, i: np.ndarray, m: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Whether sets of n and m shingles that share those of rank i and j can be similar."""
    return np.minimum(i, j) + 1 + np.minimum(n - i, m - j) - 1 >= need(n, m)


def meetings(rows: DataFrame) -> DataFrame:
    """a, b (uids, a < b) of the documents that meet under a shingle and can be similar, but are not linked yet.

    Large documents must also have SimHashes within FAR bits of each other.
    """

    def pairs(uid: np.ndarray, label: np.ndarray, size: np.ndarray, fp: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n, i = size >> 32, size & 0xFFFFFFFF
        near = (np.minimum(n[a], n[b]) < LARGE) | (np.bitwise_count((fp[a] ^ fp[b]).view(np.uint64)) <= FAR)
        good = near & (label[a] != label[b]) & possible(n[a], i[a], n[b], i[b])
        x, y = uid[a[good]], uid[b[good]]
        return np.minimum(x, y), np.maximum(x, y)

    def solve(h: np.ndarray, *cols: np.ndarray) -> Iterator[pa.RecordBatch]:
        stops = np.flatnonzero(h[1:] != h[:-1]) + 1
        begins, ends = np.r_[0, stops], np.r_[stops, len(h)]
        held: list[tuple[np.ndarray, np.ndarray]] = []
        sizes = ends - begins
        for k in range(1, int(min(sizes.max(initial=1), 64))):  # all pairs that stand k rows apart, of small buckets
            some = (sizes > k) & (sizes <= 64)
            spans = sizes[some] - k
            own = np.repeat(begins[some], spans) + np.arange(int(spans.sum())) - np.repeat(np.cumsum(spans) - spans, spans)
            held.append(pairs(*cols, own, own + k))
        for begin, end in zip(begins[sizes > 64].tolist(), ends[sizes > 64].tolist()):
            step = max(1, BLOCK // (end - begin))
            for low in range(begin, end, step):
                rows = np.arange(low, min(low + step, end))
                a, b = np.repeat(rows, end - begin), np.tile(np.arange(begin, end), len(rows))
                held.append(pairs(*cols, a[a < b], b[a < b]))
                if sum(len(x) for x, _ in held) > BLOCK:
                    yield batch_of(held)
                    held = []
        if held:
            yield batch_of(held)

    def batch_of(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        both = np.unique(np.stack([np.concatenate([x[k] for x in held]) for k in (0, 1)], axis=1), axis=0)
        return pa.RecordBatch.from_arrays([pa.array(both[:, 0].copy()), pa.array(both[:, 1].copy())], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = [np.zeros(0, np.int64)] * 5
        for batch in batches:
            rest = [np.concatenate((r, batch.column(c).to_numpy())) for r, c in zip(rest, ("h", "uid", "label", "size", "fp"))]
            last = np.flatnonzero(rest[0] != rest[0][-1]) if len(rest[0]) else np.zeros(0, int)
            if len(last):
                yield from solve(*(r[: last[-1] + 1] for r in rest))
                rest = [r[last[-1] + 1 :] for r in rest]
        if len(rest[0]):
            yield from solve(*rest)

    given = rows.repartition(parallelism(rows.sparkSession), "h").sortWithinPartitions("h")
    return given.mapInArrow(run, "a long, b long").distinct()


def bitmap(own: np.ndarray) -> bytes:
    """Which remainders the shingles leave; as many bits as a power of two that is two to four times their number."""
    bits = 8 << max(0, int(len(own) // 2).bit_length())
    found = np.zeros(bits, bool)
    found[(own & np.uint64(bits - 1)).astype(np.int64)] = True
    return np.packbits(found, bitorder="little").tobytes()


def folded(x: np.ndarray, size: int) -> np.ndarray:
    """A bitmap of fewer bits: remainders by a smaller power of two."""
    return np.bitwise_or.reduce(x.reshape(-1, size), axis=0)


def may_be_similar(n: int, x: bytes, m: int, y: bytes) -> bool:
    """False only if the bits in which two bitmaps differ already leave too few shingles to share."""
    one, two = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
    size = min(len(one), len(two))
    apart = int(np.bitwise_count(folded(one, size) ^ folded(two, size)).sum())
    return (n + m - apart) // 2 >= int(need(np.int64(n), np.int64(m)))


def similar(pairs: DataFrame, docs: DataFrame, words: int) -> DataFrame:
    """Those of ``pairs`` (a, b: uids) whose documents are similar.

    Bitmaps, a sixteenth of the size of the sets, rule out most of the others without a loss; what is left is compared
    as sets.
    """
    a, b = SIMILAR

    def maps(batch: pa.RecordBatch) -> list[pa.Array]:
        found = [shingles(t, words) for t in batch.column("text").to_pylist()]
        return [batch.column("uid"), pa.array([len(x) for x in found], pa.int64()), pa.array([bitmap(x) for x in found], pa.binary())]

    def sets(batch: pa.RecordBatch) -> list[pa.Array]:
        return [batch.column("uid"), pa.array([shingles(t, words).tobytes() for t in batch.column("text").to_pylist()], pa.binary())]

    def of_those_in(some: DataFrame, schema: str, make) -> DataFrame:
        wanted = stored(some.select(F.explode(F.array("a", "b")).alias("uid")).distinct())
        return stored(per_text(docs.select("uid", "text").join(wanted, "uid", "left_semi"), schema, make))

    def by_bitmap(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = [may_be_similar(*row) for row in zip(*(batch.column(c).to_pylist() for c in ("n", "x", "m", "y")))]
            yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    def by_set(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            for x, y in zip(batch.column("x"), batch.column("y")):
                x, y = (np.frombuffer(s.as_buffer(), np.uint64) for s in (x, y))
                both = len(x) + len(y) - len(np.union1d(x, y))
                good.append(both * b >= (len(x) + len(y) - both) * a)
            yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    held = of_those_in(pairs, "uid long, n long, map binary", maps)
    near = stored(pairs.join(held.toDF("a", "n", "x"), "a").join(held.toDF("b", "m", "y"), "b").select("a", "b", "n", "x", "m", "y").mapInArrow(by_bitmap, "a long, b long"))
    held = of_those_in(near, "uid long, own binary", sets)
    return stored(near.join(held.toDF("a", "x"), "a").join(held.toDF("b", "y"), "b").select("a", "b", "x", "y").mapInArrow(by_set, "a long, b long"))


def keepers(docs: DataFrame, words: int) -> DataFrame:
    """uid of one row, the first by doc_id, of each group of rows that similarity connects; docs have uid, doc_id, text.

    Texts without words are copies of each other.
    """
    own = stored(marks(docs, words))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "uid")).alias("first")
    least = [F.min(f"m{k}").alias(f"m{k}") for k in range(len(SEEDS))]
    sets = stored(own.join(docs.select("uid", "doc_id"), "uid").groupBy("key").agg(first, F.min("fp").alias("fp"), F.min("n").alias("size"), *least))
    sets = sets.withColumn("uid", F.col("first.uid"))
    fps = stored(sets.groupBy("fp").agg(F.min("uid").alias("uid")))
    grouped = sets.join(components(simhash.links(fps.select("fp"))).withColumnRenamed("node", "fp"), "fp", "left")
    marked = [F.coalesce("label", "fp"), *(F.col(f"m{k}") for k in range(len(SEEDS)))]
    shared = grouped.select("uid", F.posexplode(F.array(*marked)).alias("k", "mark"))
    stars = stored(shared.groupBy("k", "mark").agg(F.min("uid").alias("a"), F.count("*").alias("n")).where("n > 1"))
    pairs = shared.join(stars, ["k", "mark"]).where("uid <> a").select("a", F.col("uid").alias("b")).distinct()
    one, two = (sets.select(F.col("uid").alias(x), F.col("fp").alias(f"fp{x}"), F.col("size").alias(f"size{x}")) for x in "ab")
    pairs = stored(pairs.join(one, "a").join(two, "b").where(f"least(sizea, sizeb) < {LARGE} or bit_count(fpa ^ fpb) <= {FAR}").select("a", "b"))
    near = similar(pairs, docs, words)
    known = stored(components(near))
    texts = docs.select("uid", text_or_empty().alias("text")).join(sets.select("uid", "fp"), "uid")
    texts = texts.join(known.withColumnRenamed("node", "uid"), "uid", "left").withColumn("label", F.coalesce("label", "uid"))
    met = stored(meetings(prefixes(texts, words, frequent(docs, words))))
    labels = stored(components(near.unionByName(similar(met, docs, words))))
    grouped = sets.join(labels.withColumnRenamed("node", "uid"), "uid", "left").withColumn("label", F.coalesce("label", "uid"))
    return grouped.groupBy("label").agg(F.min("first").alias("first")).select(F.col("first.uid").alias("uid"))

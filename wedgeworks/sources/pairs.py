"""Pairs of the values that share a key, without a row for each pair between the workers.

Keys are sorted into lists of their values.  A pair belongs to the group of its lesser value; a group gets, of each list
that has such values, the list from the first of them on, in pieces of differences.  So long lists are shipped once a
group at most instead of a row for each two of their values, and pairs that occur again and again never leave the worker.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.session import partitions

#: Values of lists that a mapper cuts into pieces at a time.
SPREAD = 1_000_000
#: Pairs of a group on average, with repeats, at most; pairs made at a time, and rows of a batch.
MOST_PAIRS, BLOCK, BATCH = 12_000_000, 1 << 22, 1 << 16
ODD = np.uint64(0x9E3779B97F4A7C15)


def group_of(v: np.ndarray, groups: int) -> np.ndarray:
    return (((v.view(np.uint64) * ODD) >> np.uint64(32)) % np.uint64(groups)).astype(np.int32)


def encode(v: np.ndarray, sizes: np.ndarray) -> bytes:
    """Lists as bytes: sizes, then differences byte by byte; four bytes each where values are small enough."""
    kind = np.int32 if -(2**31) <= int(v.min()) and int(v.max()) < 2**31 else np.int64
    steps = np.diff(v.astype(kind), prepend=kind(0))
    return b"".join(x.view(np.uint8).reshape(len(x), -1).T.tobytes() for x in (sizes.astype(np.int32), steps))


def decode(piece: bytes, lists: int) -> tuple[np.ndarray, np.ndarray]:
    raw = np.frombuffer(piece, np.uint8)
    sizes = np.ascontiguousarray(raw[: 4 * lists].reshape(4, lists).T).view(np.int32).ravel()
    n = int(sizes.sum(dtype=np.int64))
    width = (len(raw) - 4 * lists) // n
    kind = np.int32 if width == 4 else np.int64
    steps = np.ascontiguousarray(raw[4 * lists :].reshape(width, n).T).view(kind).ravel()
    return np.cumsum(steps, dtype=kind).astype(np.int64), sizes


def lists_for(v: np.ndarray, starts: np.ndarray, groups: int) -> Iterator[tuple[int, int, bytes]]:
    """(group, lists, piece) of sorted lists of different values, which begin at ``starts``."""
    sizes = np.diff(np.r_[starts, len(v)])
    ends = np.repeat(starts + sizes, sizes)
    at = np.flatnonzero(np.arange(len(v)) + 1 < ends)  # the last of a list has none after it
    if not len(at):
        return
    g = group_of(v[at], groups)
    order = np.argsort(g.astype(np.int16) if groups < 1 << 15 else g, kind="stable")
    at, g = at[order], g[order]
    first = np.flatnonzero(np.r_[True, (g[1:] != g[:-1]) | (ends[at[1:]] != ends[at[:-1]])])
    at, g = at[first], g[first]
    cuts = np.r_[0, np.flatnonzero(g[1:] != g[:-1]) + 1, len(g)].tolist()
    for i, j in zip(cuts[:-1], cuts[1:]):
        total = np.cumsum(ends[at[i:j]] - at[i:j])
        begin, before = i, 0
        while i < j:  # pieces of bounded size
            k = max(i + 1, begin + int(np.searchsorted(total, before + SPREAD, side="right")))
            before = total[k - 1 - begin]
            some = ends[at[i:k]] - at[i:k]
            where = np.repeat(at[i:k] - (np.cumsum(some) - some), some)
            where += np.arange(len(where))
            yield int(g[i]), k - i, encode(v[where], some)
            i = k


def distinct(pairs: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Different pairs, sorted; the list is emptied."""
    x, y = (np.concatenate(p) for p in zip(*pairs))
    pairs.clear()
    if not len(x):
        return x, y
    low, high = min(int(x.min()), int(y.min())), max(int(x.max()), int(y.max()))
    if high - low < 1 << 31:
        ids, n = None, high - low + 1
        code = (x - low) * n + (y - low)
    else:
        ids = np.unique(np.concatenate((x, y)))
        n = len(ids)
        code = np.searchsorted(ids, x) * n + np.searchsorted(ids, y)
    del x, y
    code.sort()
    code = code[np.r_[True, code[1:] != code[:-1]]]
    x, y = code // n, code % n
    return (x + low, y + low) if ids is None else (ids[x], ids[y])


def pairs_of(v: np.ndarray, sizes: np.ndarray, group: int, groups: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Blocks of the pairs (lesser, greater) of lists whose lesser value is of the group."""
    ends = np.repeat(np.cumsum(sizes, dtype=np.int64), sizes)
    later = ends - np.arange(len(v)) - 1
    at = np.flatnonzero((later > 0) & (group_of(v, groups) == group))
    m = later[at]
    total = np.cumsum(m)
    step = 0
    while step < len(at):
        before = total[step - 1] if step else 0
        stop = max(step + 1, int(np.searchsorted(total, before + BLOCK, side="right")))
        some = m[step:stop]
        where = np.repeat(at[step:stop] + 1 - (np.cumsum(some) - some), some)
        where += np.arange(len(where))
        yield np.repeat(v[at[step:stop]], some), v[where]
        step = stop


def pairs_within(df: DataFrame, key: str, value: str) -> DataFrame:
    """Edges (src, dst: long, src < dst) between the different values that share a key, each once."""
    rows = df.select(F.col(key).alias("k"), F.col(value).cast("long").alias("v")).where("k is not null and v is not null")
    sizes = rows.groupBy("k").agg(F.count("*").alias("n"))
    most = sizes.agg(F.sum(F.col("n").cast("double") * (F.col("n") - 1) / 2)).first()[0] or 0.0
    own = partitions(df.sparkSession)
    groups = max(1, own, int(np.ceil(most / MOST_PAIRS)))

    def cut_lists(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole = pa.Table.from_batches(held).combine_chunks()
        held.clear()
        k, v = whole.column("k").combine_chunks(), whole.column("v").to_numpy()
        if len(v) < 2:
            return
        same = np.r_[False, pc.equal(k.slice(1), k.slice(0, len(k) - 1)).to_numpy(zero_copy_only=False)]
        kept = np.flatnonzero(~(same & np.r_[False, v[1:] == v[:-1]]))
        v, starts = np.ascontiguousarray(v[kept]), np.flatnonzero(~same[kept])
        found = list(lists_for(v, starts, groups))
        for i in range(0, len(found), 16):
            g, n, pieces = zip(*found[i : i + 16])
            yield pa.RecordBatch.from_arrays([pa.array(g, pa.int32()), pa.array(n, pa.int32()), pa.array(pieces, pa.binary())], ["g", "n", "lists"])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, count = [], 0
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            count += batch.num_rows
            last = batch.column("k")
            if count < SPREAD or last[0] == last[-1]:  # a list is not cut; the last one of a batch may go on
                continue
            end = pc.index(last, last[-1]).as_py()
            held[-1], rest = batch.slice(0, end), batch.slice(end)
            yield from cut_lists(held)
            held, count = [rest], rest.num_rows
        if held:
            yield from cut_lists(held)

    def collect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, known, fresh, count = None, [], [], 0

        def take() -> None:
            nonlocal count
            if fresh:
                known[:] = [distinct(known + fresh)]
                fresh.clear()
                count = 0

        def done() -> Iterator[pa.RecordBatch]:
            take()
            for x, y in known:
                for i in range(0, len(x), BATCH):
                    yield pa.RecordBatch.from_arrays([pa.array(x[i : i + BATCH]), pa.array(y[i : i + BATCH])], ["src", "dst"])
            known.clear()

        for batch in batches:
            g, n, pieces = batch.column("g").to_numpy(), batch.column("n").to_numpy(), batch.column("lists")
            for i in range(batch.num_rows):
                if now is not None and g[i] != now:
                    yield from done()
                now = int(g[i])
                for pair in pairs_of(*decode(pieces[i].as_buffer(), int(n[i])), now, groups):
                    fresh.append(pair)
                    count += len(pair[0])
                    if count > max(BLOCK, len(known[0][0]) if known else 0):
                        take()
        yield from done()

    lists = rows.repartition(own, "k").sortWithinPartitions("k", "v").mapInArrow(deal, "g int, n int, lists binary")
    dealt = lists.repartitionById(groups, "g").sortWithinPartitions("g")
    return dealt.mapInArrow(collect, "src long, dst long")

"""Triangles of whole subproblems in the memory of one worker each, as rows or summed up where they are found.

Copies are shipped in pieces of many edges of one class.  Wedges are made in blocks of bounded size and never leave the
worker.  Far ends are looked up in a table of the subproblem's edges: all pairs of vertices where these are few, else a
table of hashes, whose hits are then searched for among the edges themselves.  Where edges are dense, sums are made
without wedges, from the bits that the rows of two neighbours have in common.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.functions import algebra
from wedgeworks.functions.coloring import RefinedColoring
from wedgeworks.plans.plan import TrianglePlan
from wedgeworks.plans.rounds import colored, in_lex_round, ship, subproblem_keys
from wedgeworks.session import stored

#: Edges that a subproblem may have to be solved in a worker's memory (about 70 bytes each).
MOST_EDGES = 7_000_000
#: Colours up to which subproblems are split until a worker holds them.
MOST_COLOURS = 64
#: Wedges of a block.
BLOCK = 1 << 18
#: Edges of a piece that is shipped, and that a mapper sorts into pieces at a time.
PIECE, SPREAD = 1024, 500_000
#: Pairs of vertices up to which a table holds all of them, and bits of the table of hashes.
MOST_PAIRS, MOST_BITS = 1 << 26, 26
#: Vertices whose rows of bits are held, words of such rows in a block, and words that take as long as a wedge.
MOST_ROWS, WORDS, WORDS_A_WEDGE = 1 << 14, 1 << 18, 6
ODD = np.uint64(0x9E3779B97F4A7C15)
PRIME = 2**31 - 1
SCHEMAS = {
    "rows": "sp long, cone long, piv1 long, piv2 long, ttype int",
    "count": "round int, ttype int, triangles long",
    "digest": "part long, triangles long, checksum long",
    "vertices": "v long, triangles long",
}


def most_edges(oriented: DataFrame, plan: TrianglePlan) -> int:
    """Edges that a subproblem can have at most, by the sizes of the classes it is made of."""
    sizes = colored(oriented, plan).groupBy("ci", "cj").agg(F.count("*").alias("n"))
    top = {r["inner"]: r["n"] for r in sizes.groupBy((F.col("ci") == F.col("cj")).alias("inner")).agg(F.max("n").alias("n")).collect()}
    inner, outer = top.get(True, 0), top.get(False, 0)
    return 3 * (outer + inner) if plan.method == "vtp" else max(3 * outer, outer + 2 * inner)


def fits_worker(oriented: DataFrame, plan: TrianglePlan, most: int | None = None) -> bool:
    """Whether no subproblem can have more than MOST_EDGES edges."""
    return most_edges(oriented, plan) <= (MOST_EDGES if most is None else most)


def fine_enough(oriented: DataFrame, plan: TrianglePlan) -> TrianglePlan | None:
    """The plan, or one that splits each of its colours until a worker holds a subproblem; None if that takes too many."""
    bound, parts, own = most_edges(oriented, plan), 1, plan
    while bound > MOST_EDGES:
        parts = max(parts + 1, int(np.ceil(np.sqrt(bound / MOST_EDGES) * parts)))
        if plan.rho * parts > MOST_COLOURS:
            return None
        colours = plan.rho * parts
        own = replace(plan, rho=colours, coloring=RefinedColoring(colours, plan.coloring), even=False)
        bound = most_edges(oriented, own)
    return own


def encode(lo: np.ndarray, hi: np.ndarray) -> bytes:
    """A piece as bytes: differences of lo, byte by byte, then hi; four bytes each where ids are small enough."""
    kind = np.int32 if max(int(lo.max()), int(hi.max())) <= PRIME and min(int(lo.min()), int(hi.min())) >= -PRIME else np.int64
    steps = np.diff(lo.astype(kind), prepend=kind(0))
    return steps.view(np.uint8).reshape(len(lo), -1).T.tobytes() + hi.astype(kind).tobytes()


def decode(piece, n: int) -> tuple[np.ndarray, np.ndarray]:
    raw = np.frombuffer(piece, np.uint8)
    width = len(raw) // (2 * n)
    kind = np.int32 if width == 4 else np.int64
    steps = np.ascontiguousarray(raw[: n * width].reshape(width, n).T).view(kind).ravel()
    return np.cumsum(steps, dtype=kind), raw[n * width :].view(kind)


def pieces(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """(cc, n, edges): the edges in pieces of n edges of the colours cc = clo * rho + chi."""
    rho = plan.rho
    rows = colored(oriented, plan).select("lo", "hi", (F.col("clo") * rho + F.col("chi")).cast("int").alias("cc"))

    def spread(held: list) -> Iterator[pa.RecordBatch]:
        lo, hi, cc = (np.concatenate(p) for p in zip(*held))
        held.clear()
        order = np.lexsort((lo, cc))
        lo, hi, cc = lo[order], hi[order], cc[order]
        cuts = np.r_[0, np.flatnonzero(cc[1:] != cc[:-1]) + 1, len(cc)].tolist()
        out = []
        for i, j in zip(cuts[:-1], cuts[1:]):
            for start in range(i, j, PIECE):
                stop = min(j, start + PIECE)
                out.append((int(cc[i]), stop - start, encode(lo[start:stop], hi[start:stop])))
                if len(out) > 500:
                    yield batch_of(out)
                    out = []
        if out:
            yield batch_of(out)

    def batch_of(out: list) -> pa.RecordBatch:
        cc, n, edges = zip(*out)
        return pa.RecordBatch.from_arrays([pa.array(cc, pa.int32()), pa.array(n, pa.int32()), pa.array(edges, pa.binary())], ["cc", "n", "edges"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append([batch.column(c).to_numpy() for c in range(3)])
                rows += batch.num_rows
            if rows >= SPREAD:
                yield from spread(held)
                rows = 0
        if held:
            yield from spread(held)

    return rows.mapInArrow(run, "cc int, n int, edges binary")


def pieces_of_rounds(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """pieces(), kept in the shared folder where several rounds take them."""
    found = pieces(oriented, plan)
    return stored(found) if len(plan.busy()) > 1 else found


def packed(held: DataFrame, plan: TrianglePlan, r: int | None) -> DataFrame:
    """(sp, cc, n, edges): the copies of round r, of pieces()."""
    x, y = F.expr(f"cc div {plan.rho}").cast("int"), F.expr(f"cc % {plan.rho}").cast("int")
    own = held.select("cc", "n", "edges", F.least(x, y).alias("ci"), F.greatest(x, y).alias("cj"))
    copies = own.select(F.explode(subproblem_keys(plan, r)).alias("sp"), "cc", "n", "edges")
    return copies.where(in_lex_round(F.col("sp"), plan, r)) if r is not None and isinstance(plan.schedule, algebra.LexSchedule) else copies


def places(ids: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Where each of v is in ids (sorted)."""
    first, span = ids[0], int(ids[-1]) - int(ids[0]) + 1
    if span > 4 * len(v) + (1 << 16):
        return np.searchsorted(ids, v).astype(np.int32)
    table = np.zeros(span, np.int32)
    table[ids - first] = np.arange(len(ids), dtype=np.int32)
    return table[v - first]


class Subproblem:
    """Edges of one subproblem as arrays, and its triangles as blocks or sums.

    ``base``: the plan by whose types and rounds triangles are told apart, as ttype + 4 * round, if not by type alone.
    """

    def __init__(self, sp: int, lo: np.ndarray, hi: np.ndarray, cc: np.ndarray, rho: int, method: str, base: TrianglePlan | None = None):
        own = [c for c in algebra.unpack(sp, rho) if c >= 0]
        self.colours = k = len(own)
        self.apart = method != "vtp" and k == 3  # far ends of one colour have no edge here
        self.ids = np.unique(np.concatenate((lo, hi))).astype(np.int64)
        self.n = n = len(self.ids)
        a, b = places(self.ids, lo), places(self.ids, hi)
        place = np.zeros(rho, np.int8)
        place[own] = np.arange(k)
        self.colour = np.zeros(n, np.int8)
        self.colour[a], self.colour[b] = place[cc // rho], place[cc % rho]
        key = (a * np.int64(k) + self.colour[b]) * n + b
        key.sort()
        self.b = (key % n).astype(np.int32)
        key //= n
        self.a = a = (key // k).astype(np.int32)
        at = np.arange(len(a), dtype=np.int32)
        heads = np.flatnonzero(np.r_[True, a[1:] != a[:-1]])
        ends = np.repeat(np.r_[heads[1:], len(a)].astype(np.int32), np.diff(np.r_[heads, len(a)]))
        self.second = at + np.int32(1)
        if self.apart:  # far ends of the cone's other colour only
            runs = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            self.second = np.repeat(np.r_[runs[1:], len(a)].astype(np.int32), np.diff(np.r_[runs, len(a)]))
        self.later = ends - self.second
        self.wedges = int(self.later.sum(dtype=np.int64))

        def kind(*three: int) -> int:
            if algebra.pack(*algebra.owner(three, rho, method), rho) != sp:
                return 0
            if base is None:
                return len(set(three))
            own = [c % base.rho for c in three]
            return len(set(own)) + 4 * base.schedule.round_of(*algebra.owner(own, base.rho, base.method), base.rho)

        self.kinds = np.array([kind(*three) for three in product(own, own, own)], np.int32)

    def triangles(self) -> Iterator[tuple[np.ndarray, ...]]:
        """Blocks (cone, piv1, piv2, kind), vertices by their places in ids."""
        a, b, n, k = self.a, self.b, self.n, self.colours
        if n * n <= MOST_PAIRS:
            table, code, bits = np.zeros(n * n, bool), None, 0
            table[a * np.int64(n) + b] = table[b * np.int64(n) + a] = True
        else:
            code = np.minimum(a, b) * np.int64(n) + np.maximum(a, b)
            code.sort()
            bits = min(MOST_BITS, max(16, int(len(a) * 16).bit_length()))
            table = np.zeros(1 << bits, bool)
            for i in range(0, len(code), 1 << 20):
                table[(code[i : i + (1 << 20)].view(np.uint64) * ODD) >> np.uint64(64 - bits)] = True
        total = np.cumsum(self.later, dtype=np.int64)
        step = 0
        while step < len(a):
            before = total[step - 1] if step else 0
            stop = max(step + 1, int(np.searchsorted(total, before + BLOCK, side="right")))
            m = self.later[step:stop]
            if int(total[stop - 1] - before):
                start = self.second[step:stop] - (np.cumsum(m, dtype=np.int64) - m)
                other = np.repeat(start, m)
                other += np.arange(len(other))
                x, y = np.repeat(b[step:stop], m), b[other]
                if code is None:
                    hit = np.flatnonzero(table[x * np.int64(n) + y])
                else:
                    want = np.minimum(x, y) * np.int64(n) + np.maximum(x, y)
                    hit = np.flatnonzero(table[(want.view(np.uint64) * ODD) >> np.uint64(64 - bits)])
                    want = want[hit]
                    hit = hit[code[np.minimum(np.searchsorted(code, want), len(code) - 1)] == want]
                cone, x, y = np.repeat(a[step:stop], m)[hit], x[hit], y[hit]
                kind = self.kinds[(self.colour[cone] * np.int32(k) + self.colour[x]) * np.int32(k) + self.colour[y]]
                if not kind.all():
                    kept = np.flatnonzero(kind)
                    cone, x, y, kind = cone[kept], x[kept], y[kept], kind[kept]
                if len(cone):
                    yield cone, x, y, kind
            step = stop

    def dense(self) -> bool:
        """Whether rows of bits take less time than wedges."""
        return self.n <= MOST_ROWS and len(self.a) * (self.n // 64 + 1) < WORDS_A_WEDGE * self.wedges

    def rows(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """A row of bits for each vertex, with the bits y of the rows x."""
        words = self.n // 64 + 1
        found = np.zeros(self.n * words, np.uint64)
        np.bitwise_or.at(found, x.astype(np.int64) * words + (y >> 6), np.uint64(1) << (y & 63).astype(np.uint64))
        return found.reshape(self.n, words)

    def allowed(self, kinds: np.ndarray) -> np.ndarray:
        """For each two colours, the bits of the vertices that make a triangle with them that kinds has."""
        k = self.colours
        mine = kinds.reshape(k * k, k)[:, self.colour]  # two colours, vertex
        padded = np.zeros((k * k, (self.n // 64 + 1) * 64), np.uint8)
        padded[:, : self.n] = mine
        return np.packbits(padded, axis=1, bitorder="little").view(np.uint64)

    def blocks(self) -> Iterator[slice]:
        size = max(1, WORDS // (self.n // 64 + 1))
        return (slice(i, i + size) for i in range(0, len(self.a), size))

    def counts(self, top: int) -> np.ndarray:
        """Number of triangles by kind, below ``top``."""
        found = np.zeros(top, np.int64)
        if not self.dense():
            for *_, kind in self.triangles():
                found += np.bincount(kind, minlength=top)
            return found
        ahead = self.rows(self.a, self.b)
        masks = [(q, self.allowed(self.kinds == q)) for q in np.unique(self.kinds[self.kinds > 0])]
        for block in self.blocks():
            a, b = self.a[block], self.b[block]
            both, two = ahead[a] & ahead[b], self.colour[a] * np.int32(self.colours) + self.colour[b]
            for q, mask in masks:
                found[q] += int(np.bitwise_count(both & mask[two]).sum(dtype=np.int64))
        return found

    def digest(self) -> tuple[np.ndarray, np.ndarray]:
        """Triangles and checksum by the remainder of their least corner by 8, -7 to 7."""
        parts, sums = np.zeros(15, np.int64), np.zeros(15, np.int64)
        if not self.dense() or self.ids[0] < 0 or self.ids[-1] * 101 >= PRIME:
            for cone, piv1, piv2, _ in self.triangles():
                some, mixed = digest_of(self.ids[cone], self.ids[piv1], self.ids[piv2])
                parts, sums = parts + some, sums + mixed
            return parts, sums
        low, high = np.minimum(self.a, self.b), np.maximum(self.a, self.b)
        up, down, mask = self.rows(low, high), self.rows(high, low), self.allowed(self.kinds > 0)
        words = self.n // 64 + 1
        # bits from a place on: the third corner makes the sum exceed the prime, once at most, from some place on
        tail = np.packbits(np.triu(np.ones((self.n + 1, words * 64), np.uint8)), axis=1, bitorder="little").view(np.uint64) if self.n <= 4096 else None
        for block in self.blocks():
            x, y = low[block], high[block]
            two = mask[self.colour[x] * np.int32(self.colours) + self.colour[y]]
            part, u, v = self.ids[x] % 8 + 7, self.ids[x], self.ids[y]
            last = up[x] & up[y] & two  # x and y are the least and the middle corner
            count = np.bitwise_count(last).sum(axis=1, dtype=np.int64)
            first = (u * 1000003 + v * 10007) % PRIME
            place = np.searchsorted(self.ids, -((first - PRIME) // 101))
            beyond = np.bitwise_count(last & (tail[place] if tail is not None else tails(place, words))).sum(axis=1, dtype=np.int64)
            middle = np.bitwise_count(up[x] & down[y] & two).sum(axis=1, dtype=np.int64)  # and the least and the greatest
            mixed = count * first - PRIME * beyond + middle * 101 * v
            for p in range(7, 15):
                mine = part == p
                parts[p] += count[mine].sum()
                sums[p] += mixed[mine].sum()
        return parts, sums

    def of_vertices(self) -> tuple[np.ndarray, np.ndarray]:
        """(vertices, triangles of each)."""
        found = np.zeros(self.n, np.int64)
        for cone, piv1, piv2, _ in self.triangles():
            for corner in (cone, piv1, piv2):
                found += np.bincount(corner, minlength=self.n)
        some = np.flatnonzero(found)
        return self.ids[some], found[some]


def tails(place: np.ndarray, words: int) -> np.ndarray:
    """Rows of bits that are set from a place on."""
    word = np.arange(words)[None, :]
    own = (place // 64)[:, None]
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    return np.where(word > own, full, np.where(word == own, full << (place % 64).astype(np.uint64)[:, None], np.uint64(0)))


def within(sp: int, lo: np.ndarray, hi: np.ndarray, cc: np.ndarray, rho: int, method: str) -> Iterator[tuple[np.ndarray, ...]]:
    """Blocks (cone, piv1, piv2, ttype) of the triangles that subproblem ``sp`` owns; cc: colours of the ends, clo * rho + chi."""
    own = Subproblem(sp, lo, hi, cc, rho, method)
    for cone, piv1, piv2, kind in own.triangles():
        yield own.ids[cone], own.ids[piv1], own.ids[piv2], kind


def digest_of(cone: np.ndarray, piv1: np.ndarray, piv2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Triangles and checksum by the remainder of their least corner by 8, -7 to 7."""
    low, high = np.minimum(np.minimum(cone, piv1), piv2), np.maximum(np.maximum(cone, piv1), piv2)
    if max(int(high.max()), -int(low.min())) > 1 << 42:
        raise OverflowError("ids beyond 42 bits")
    mixed = np.fmod(low * 1000003 + (cone + piv1 + piv2 - low - high) * 10007 + high * 101, PRIME)
    part = np.fmod(low, 8) + 7
    return np.bincount(part, minlength=15), np.rint(np.bincount(part, mixed, 15)).astype(np.int64)  # exact: a block's sum is below 2**53


def solve_local(oriented: DataFrame, plan: TrianglePlan, r: int | None = None, form: str = "rows", base: TrianglePlan | None = None, held: DataFrame | None = None) -> DataFrame:
    """The triangles that the subproblems of round r own: as rows, or (``form``) as partial counts or digests of them.

    Counts are told apart by the types and rounds of ``base``, if that is not the plan itself.  ``held``: the pieces that
    all rounds share, if there are any.
    """
    rho, method, base = plan.rho, plan.method, base or plan
    shipped = ship(packed(pieces(oriented, plan) if held is None else held, plan, r), plan, r).select("sp", "cc", "n", "edges").sortWithinPartitions("sp")
    # what Python takes of the plan: no DataFrame that a colouring may hold
    told = replace(base, coloring=None) if form == "count" else None
    top = 4 * max(1, base.rounds) + 4

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds, parts, sums = np.zeros(top, np.int64), np.zeros(15, np.int64), np.zeros(15, np.int64)

        def solve(sp: int, pieces: list) -> Iterator[pa.RecordBatch]:
            nonlocal kinds, parts, sums
            lo, hi = np.concatenate([p[0] for p in pieces]), np.concatenate([p[1] for p in pieces])
            cc = np.repeat(np.array([p[2] for p in pieces], np.int32), [len(p[0]) for p in pieces])
            pieces.clear()
            own = Subproblem(sp, lo, hi, cc, rho, method, told)
            del lo, hi, cc
            if form == "rows":
                for cone, piv1, piv2, kind in own.triangles():
                    cols = [np.full(len(kind), sp), own.ids[cone], own.ids[piv1], own.ids[piv2], kind]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["sp", "cone", "piv1", "piv2", "ttype"])
            elif form == "vertices":
                v, count = own.of_vertices()
                yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(count)], ["v", "triangles"])
            elif form == "count":
                kinds = kinds + own.counts(top)
            else:
                some, mixed = own.digest()
                parts, sums = parts + some, sums + mixed

        now, held = None, []
        for batch in batches:
            sp, cc, n = (batch.column(c).to_numpy() for c in range(3))
            for i in range(len(sp)):
                if held and sp[i] != now:
                    yield from solve(now, held)
                now = int(sp[i])
                lo, hi = decode(batch.column(3)[i].as_buffer(), int(n[i]))
                held.append((lo, hi.copy(), int(cc[i])))
        if held:
            yield from solve(now, held)
        if form == "count":
            some = np.flatnonzero(kinds)
            yield pa.RecordBatch.from_arrays([pa.array((some // 4).astype(np.int32)), pa.array((some % 4).astype(np.int32)), pa.array(kinds[some])], ["round", "ttype", "triangles"])
        elif form == "digest":
            some = np.flatnonzero(parts)
            yield pa.RecordBatch.from_arrays([pa.array(some - 7), pa.array(parts[some]), pa.array(sums[some])], ["part", "triangles", "checksum"])

    return shipped.mapInArrow(run, SCHEMAS[form])

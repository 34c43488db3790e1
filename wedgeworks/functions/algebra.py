"""Arithmetic of colours, subproblems, rounds and owners.

Subproblems are triples i < j < k of colours, or pairs i < j with k = -1.  Each function on numbers has a form on
columns where rows need it.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

METHODS = ("mrcp", "tsp", "vtp")


def rho(method: str, edges: int, m: float) -> int:
    """Number of colours for an expected load of m edges per reducer."""
    weight, least = (9, 3) if method == "vtp" else (6, 2)
    return max(least, math.ceil(math.sqrt(weight * edges / m)))


def subproblems(colours: int, method: str = "mrcp") -> int:
    triples = math.comb(colours, 3)
    return triples if method == "vtp" else triples + math.comb(colours, 2)


def rounds(edges: int, space: float, colours: int) -> int:
    """Rounds for ``space`` words in each."""
    return max(1, math.ceil(colours * edges / space))


def effective_rounds(colours: int, wanted: int, reducers: int, rule: str = "printed") -> int:
    """One round where more would leave reducers without a subproblem.

    ``printed`` compares the colours with sqrt(6 r) + 1; ``subproblems`` with the value at which the average round
    has fewer subproblems than there are reducers.
    """
    limit = math.sqrt(6 * reducers) + 1 if rule == "printed" else math.sqrt(6 * reducers + 1)
    return 1 if colours < limit else wanted


def keys(colours: int, method: str = "mrcp") -> Iterator[tuple[int, int, int]]:
    """All subproblems in lexicographic order; a pair comes before the triples that extend it."""
    for i in range(colours):
        for j in range(i + 1, colours):
            if method != "vtp":
                yield i, j, -1
            for k in range(j + 1, colours):
                yield i, j, k


def round_of(i: int, j: int, k: int, total: int) -> int:
    return (i + j + max(k, 0)) % total if k >= 0 else (i + j) % total


def in_round(colours: int, total: int, r: int) -> int:
    """Number of subproblems of a round: the closed form where the rounds divide the colours, else by counting."""
    if colours % total:
        pairs = sum((i + j) % total == r for i in range(colours) for j in range(i + 1, colours))
        return pairs + sum((i + j + k) % total == r for i in range(colours) for j in range(i + 1, colours) for k in range(j + 1, colours))
    share = colours // total
    alike = share if total % 3 else (3 * share if r % 3 == 0 else 0)  # triples of one colour in the round
    triples = (colours * colours * share - 3 * colours * share + 2 * alike) // 6
    doubled = share if total % 2 else (2 * share if r % 2 == 0 else 0)  # pairs of one colour in the round
    return triples + (colours * share - doubled) // 2


def in_rounds(colours: int, total: int) -> list[int]:
    """Number of subproblems of each round, for any number of rounds, by counting residues instead of subproblems.

    Of all ordered choices with a residue, those that repeat a colour are taken off again.
    """
    own = np.bincount(np.arange(colours) % total, minlength=total).astype(object)
    twice = np.bincount(2 * np.arange(colours) % total, minlength=total).astype(object)
    thrice = np.bincount(3 * np.arange(colours) % total, minlength=total).astype(object)

    def together(x, y):
        full = np.convolve(x, y)
        return np.array([sum(full[r::total]) for r in range(total)], object)

    two = together(own, own)
    pairs = (two - twice) // 2
    triples = (together(two, own) - 3 * together(twice, own) + 2 * thrice) // 6
    return (pairs + triples).tolist()


def deviation_bounds(colours: int, total: int) -> tuple[float, float]:
    """How far a round's number of subproblems may lie below and above the average, where rounds divide colours."""
    if total % 2 and total % 3:
        return 0.0, 0.0
    return -5 * colours / (6 * total), 7 * colours / (6 * total)


def triangular(n):
    return n * (n + 1) / 2 if isinstance(n, Column) else n * (n + 1) // 2


def lex_rank(i: int, j: int, k: int, colours: int) -> int:
    """Place of a subproblem in the order of keys()."""
    n = colours - 1
    before = n * (n + 1) * (n + 2) // 6 - (n - i) * (n - i + 1) * (n - i + 2) // 6
    return before + triangular(n - i) - triangular(colours - j) + (k - j if k >= 0 else 0)


def lex_rank_sql(i: str, j: str, k: str, colours: int) -> str:
    n = colours - 1
    t = lambda x: f"(({x}) * ({x} + 1)) div 2"
    first = f"({n * (n + 1) * (n + 2) // 6} - (({n} - {i}) * ({n} - {i} + 1) * ({n} - {i} + 2)) div 6)"
    return f"({first} + {t(f'{n} - {i}')} - {t(f'{colours} - {j}')} + if({k} >= 0, {k} - {j}, 0))"


def lex_rank_column(i: Column, j: Column, k: Column, colours: int) -> Column:
    """lex_rank() of columns; all divisions are exact."""
    n = colours - 1
    half = lambda x: x * (x + 1) / 2
    before = n * (n + 1) * (n + 2) // 6 - (n - i) * (n - i + 1) * (n - i + 2) / 6
    return (before + half(n - i) - half(colours - j) + F.when(k >= 0, k - j).otherwise(0)).cast("long")


@dataclass(frozen=True)
class ModSchedule:
    """A subproblem's round is the sum of its colours, modulo the rounds."""

    total: int
    name: str = "mod"

    def round_of(self, i: int, j: int, k: int, colours: int) -> int:
        return round_of(i, j, k, self.total)


@dataclass(frozen=True)
class LexSchedule:
    """Successive subproblems in lexicographic order, so many in each round: what the other schedule avoids."""

    total: int
    name: str = "lex"

    def chunk(self, colours: int) -> int:
        return -(-subproblems(colours) // self.total)

    def round_of(self, i: int, j: int, k: int, colours: int) -> int:
        return lex_rank(i, j, k, colours) // self.chunk(colours)


def pack(i: int, j: int, k: int, colours: int) -> int:
    return (i * colours + j) * (colours + 1) + k + 1


def unpack(sp: int, colours: int) -> tuple[int, int, int]:
    pair, k = divmod(sp, colours + 1)
    return pair // colours, pair % colours, k - 1


def pack_column(i: Column, j: Column, k: Column, colours: int) -> Column:
    return ((i.cast("long") * colours + j) * (colours + 1) + k + 1).cast("long")


def unpack_columns(sp: str, colours: int) -> list[Column]:
    pair = F.expr(f"{sp} div {colours + 1}")
    return [
        F.expr(f"({sp} div {colours + 1}) div {colours}").cast("int").alias("i"),
        (pair % colours).cast("int").alias("j"),
        (F.col(sp) % (colours + 1) - 1).cast("int").alias("k"),
    ]


def triangle_type(*colours: Column) -> Column:
    """How many different colours the corners have."""
    x, y, z = colours
    return F.when((x == y) & (y == z), 1).when((x == y) | (y == z) | (x == z), 2).otherwise(3)


def owner(found: list[int], colours: int, method: str = "mrcp") -> tuple[int, int, int]:
    """The one subproblem that emits a triangle with these colours."""
    own = sorted(set(found))
    if method == "vtp":
        spare = (c for c in range(colours) if c not in own)
        return tuple(sorted([*own, *(next(spare) for _ in range(3 - len(own)))]))
    if len(own) == 3:
        return tuple(own)
    if len(own) == 1:
        own = sorted([own[0], (own[0] + 1) % colours])
    return own[0], own[1], -1


def owner_column(found: list[Column], colours: int, method: str = "mrcp") -> Column:
    """As owner(), packed."""
    return owner_of_sorted(*sorted_three(*found), colours, method)


def sorted_three(x: Column, y: Column, z: Column) -> tuple[Column, Column, Column]:
    low, high = F.least(x, y, z), F.greatest(x, y, z)
    return low, x + y + z - low - high, high


def owner_of_sorted(low: Column, mid: Column, high: Column, colours: int, method: str = "mrcp") -> Column:
    """As owner_column(), of colours in order."""
    one, three = low == high, (low < mid) & (mid < high)
    if method == "vtp":
        first = F.when(low > 0, F.lit(0)).when(high > 1, F.lit(1)).otherwise(F.lit(2))  # the least colour that is absent
        second = F.when(low == 1, F.lit(2)).otherwise(F.lit(1))  # and the other that is, beside one colour
        third = F.when(three, mid).when(one, second).otherwise(high)
        ends = [F.when(three, low).otherwise(first), F.when(three, high).otherwise(low), third]
        least, most = F.least(*ends), F.greatest(*ends)
        return pack_column(least, ends[0] + ends[1] + ends[2] - least - most, most, colours)
    other = F.when(one, (low + 1) % colours).otherwise(high)
    pair = pack_column(F.least(low, other), F.greatest(low, other), F.lit(-1), colours)
    return F.when(three, pack_column(low, mid, high, colours)).otherwise(pair)

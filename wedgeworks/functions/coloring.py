"""Colourings of vertices by hash functions of limited independence.

A colouring has ``rho`` and either ``sql(id)``, an expression that Spark and other engines read alike, or only
``attach(df, id, out)``, which joins a bounded map.
"""

from __future__ import annotations

import heapq
import math
import random
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SMALL_PRIME = 2**31 - 1
WIDE_PRIME = 2**61 - 1


class Coloring:
    rho: int

    def expr(self, name: str) -> Column:
        return F.expr(self.sql(name)).cast("int")

    def attach(self, df: DataFrame, name: str, out: str) -> DataFrame:
        return df.withColumn(out, self.expr(name))

    @property
    def by_expression(self) -> bool:
        return hasattr(self, "sql")


@dataclass(frozen=True)
class PolyColoring(Coloring):
    """A random polynomial with k coefficients over a prime field, then modulo rho: k-wise independent.

    Products stay within 62 bits for primes up to 2**31 - 1; beyond, Spark takes decimals and ids up to the prime.
    """

    rho: int
    k: int = 4
    prime: int = SMALL_PRIME
    seed: int = 42

    @property
    def coefficients(self) -> list[int]:
        r = random.Random(self.seed)
        return [r.randrange(self.prime) for _ in range(self.k)]

    def sql(self, name: str, wide: str = "decimal(19,0)") -> str:
        narrow = self.prime <= SMALL_PRIME
        x = f"cast({name} as bigint)" if narrow else f"cast({name} as {wide})"
        one = (lambda c: str(c)) if narrow else (lambda c: f"cast({c} as {wide})")
        acc = one(self.coefficients[0])
        for c in self.coefficients[1:]:
            step = f"(({acc} * {x} + {c}) % {self.prime})"
            acc = step if narrow else f"cast({step} as {wide})"
        return f"cast({acc} % {self.rho} as int)"

    def of(self, v: int) -> int:
        acc = 0
        for c in self.coefficients:
            acc = (acc * v + c) % self.prime
        return acc % self.rho


def prime_for(top: int) -> int:
    """The prime of a field that holds all ids up to ``top``."""
    if top >= WIDE_PRIME:
        raise ValueError(f"vertex id {top} is not below 2**61 - 1: number the vertices first")
    return SMALL_PRIME if top < SMALL_PRIME else WIDE_PRIME


def log_wise(rho: int, edges: int, seed: int = 42, prime: int = SMALL_PRIME) -> PolyColoring:
    """Independence that grows with the logarithm of the edges."""
    return PolyColoring(rho, max(2, math.ceil(math.log2(max(2, edges)))), prime, seed)


@dataclass(frozen=True)
class TabulationColoring(Coloring):
    """Two characters of ``bits`` bits and their sum look up random cells, which are combined by exclusive or.

    The sum makes it 4-independent.  Ids must be below 2 ** (2 * bits); with ``wide`` larger ones, below 2**61 - 1, are
    first brought there by a pairwise independent hash, which adds its few collisions.
    """

    rho: int
    bits: int = 8
    seed: int = 42
    wide: bool = False

    @property
    def reduction(self) -> PolyColoring:
        return PolyColoring(1 << 2 * self.bits, 2, WIDE_PRIME, self.seed + 1)

    @property
    def tables(self) -> list[list[int]]:
        r, n = random.Random(self.seed), 1 << self.bits
        return [[r.getrandbits(31) for _ in range(size)] for size in (n, n, 2 * n - 1)]

    def sql(self, name: str) -> str:
        name = self.reduction.sql(name) if self.wide else name
        low, high = f"({name} % {1 << self.bits})", f"(({name} - {name} % {1 << self.bits}) / {1 << self.bits})"
        index = [f"cast({low} as int)", f"cast({high} as int)", f"cast({low} + {high} as int)"]
        cells = [f"element_at(array({', '.join(map(str, t))}), {i} + 1)" for t, i in zip(self.tables, index)]
        return f"cast(cast({cells[0]} ^ {cells[1]} ^ {cells[2]} as bigint) % {self.rho} as int)"

    def expr_or_null(self, name: str) -> Column:
        """The colour, or null for ids that the tables do not hold, for which expr() is an error."""
        held = F.lit(True) if self.wide else F.col(name).between(0, (1 << 2 * self.bits) - 1)
        return F.when(held, self.expr(name))

    def of(self, v: int) -> int:
        v = self.reduction.of(v) if self.wide else v
        low, high = v % (1 << self.bits), v >> self.bits
        a, b, c = self.tables
        return (a[low] ^ b[high] ^ c[low + high]) % self.rho


@dataclass(frozen=True)
class HashColoring(Coloring):
    """Spark's own hash: what the single-round baselines are content with."""

    rho: int
    seed: int = 42

    def sql(self, name: str) -> str:
        return f"cast(pmod(xxhash64({name}, {self.seed}), {self.rho}) as int)"


@dataclass(frozen=True)
class ConstantColoring(Coloring):
    """All vertices alike: the worst case, for tests."""

    rho: int
    colour: int = 0

    def sql(self, name: str) -> str:
        return f"cast({self.colour} + 0 * {name} as int)"

    def of(self, v: int) -> int:
        return self.colour


@dataclass(frozen=True)
class ModuloColoring(Coloring):
    """v mod rho: the colouring of the worked example."""

    rho: int

    def sql(self, name: str) -> str:
        return f"cast({name} % {self.rho} as int)"

    def of(self, v: int) -> int:
        return v % self.rho


@dataclass
class FixedColoring(Coloring):
    """A given map (v, colour); vertices outside it get the colour of ``rest``."""

    rho: int
    table: DataFrame
    rest: Coloring | None = None
    broadcast: bool = False

    def attach(self, df: DataFrame, name: str, out: str) -> DataFrame:
        on = self.table.select(F.col("v").alias(name), F.col("colour").alias("fixed colour"))
        found = df.join(F.broadcast(on) if self.broadcast else on, name, "left")
        other = self.rest.expr(name) if self.rest else F.lit(0)
        return found.withColumn(out, F.coalesce("fixed colour", other).cast("int")).drop("fixed colour")


@dataclass
class BalancedColoring(Coloring):
    """High-degree vertices are dealt so that each colour gets about as much degree; the others are hashed log-wise.

    High is a degree above sqrt(E), so there are at most 2 sqrt(E) such vertices, which bounds what the driver holds
    and what is broadcast.  Largest first, each goes to the colour with the least degree so far.
    """

    rho: int
    edges: int
    seed: int = 42
    prime: int = SMALL_PRIME
    high: dict[int, int] = field(default_factory=dict)
    load: list[int] = field(default_factory=list)
    rest_for: int | None = None  # edges that the independence of the others is made for, if not ``edges``

    def fit(self, degrees: DataFrame) -> BalancedColoring:
        limit = math.sqrt(self.edges)
        rows = degrees.where(F.col("deg") > limit).orderBy(F.desc("deg"), "v").collect()  # at most 2 sqrt(E)
        heap = [(0, c) for c in range(self.rho)]
        self.high, self.load = {}, [0] * self.rho
        for v, deg in rows:
            total, c = heapq.heappop(heap)
            self.high[v], self.load[c] = c, total + deg
            heapq.heappush(heap, (total + deg, c))
        return self

    def attach(self, df: DataFrame, name: str, out: str) -> DataFrame:
        table = df.sparkSession.createDataFrame(list(self.high.items()), "v long, colour int")
        return FixedColoring(self.rho, table, log_wise(self.rho, self.rest_for or self.edges, self.seed, self.prime), True).attach(df, name, out)


@dataclass
class RefinedColoring(Coloring):
    """Splits each colour of ``base`` by another hash; a colour modulo the colours of ``base`` is the one it is part of."""

    rho: int
    base: Coloring
    seed: int = 43

    def attach(self, df: DataFrame, name: str, out: str) -> DataFrame:
        part = F.expr(f"pmod(xxhash64({name}, {self.seed}), {self.rho // self.base.rho})")
        return self.base.attach(df, name, out).withColumn(out, (F.col(out) + part * self.base.rho).cast("int"))


def bands(edges: int, m: float) -> tuple[float, float]:
    """Degrees above which vertices are high, and above which they are heavy."""
    return math.sqrt(edges), math.sqrt(edges * m)

"""What a run does: colours, rounds, schedule and budgets."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.functions import algebra
from wedgeworks.functions.coloring import BalancedColoring, Coloring, HashColoring, PolyColoring, TabulationColoring, prime_for
from wedgeworks.operators.prepare import degrees
from wedgeworks.session import partitions


class SpaceError(ValueError):
    """A round would ship more than the space allows."""


@dataclass(frozen=True)
class TrianglePlan:
    method: str
    rho: int
    rounds: int
    coloring: Coloring
    schedule: algebra.ModSchedule | algebra.LexSchedule
    edges: int
    m: float
    space: float | None
    partitions: int
    even: bool = False

    def keys(self, r: int | None = None) -> list[tuple[int, int, int]]:
        own = algebra.keys(self.rho, self.method)
        return [key for key in own if r is None or self.schedule.round_of(*key, self.rho) == r]

    def busy(self) -> list[int]:
        """The rounds that have subproblems; where rounds are more than sums of colours, many have none and nothing to do."""
        return sorted({self.schedule.round_of(*key, self.rho) for key in algebra.keys(self.rho, self.method)})

    def shipped(self) -> float:
        """Rows that all rounds ship together; exact but for vtp, where it is the expectation."""
        if self.method == "vtp":
            return 1.5 * (self.rho - 1) * (self.rho - 2) * self.edges / self.rho
        return (self.rho - 1) * self.edges

    def check_space(self) -> TrianglePlan:
        """SpaceError if a round ships more than the space, by more than rounding up the copies can explain."""
        if self.space is not None and self.shipped() / self.rounds > self.space * (1 + 1 / max(1, self.rho)):
            raise SpaceError(f"{self.method}: {self.shipped() / self.rounds:.0f} rows in a round, space for {self.space:.0f}")
        return self


#: Bits of a tabulation character up to which its tables are sized for the ids themselves.
MOST_BITS = 10


def coloring_of(name: str | Coloring, colours: int, edges: DataFrame, count: int, seed: int, top: int = 0) -> Coloring:
    """A colouring that holds all ids up to ``top``."""
    if not isinstance(name, str):
        return name
    if name == "balanced":
        return BalancedColoring(colours, count, seed, prime_for(top)).fit(degrees(edges))
    bits = max(8, (top.bit_length() + 1) // 2)
    return {
        "poly4": lambda: PolyColoring(colours, prime=prime_for(top), seed=seed),
        "wide": lambda: PolyColoring(colours, prime=max(prime_for(top), 2**61 - 1), seed=seed),
        "tabulation": lambda: TabulationColoring(colours, min(bits, MOST_BITS), seed, bits > MOST_BITS and prime_for(top) > 0),
        "hash": lambda: HashColoring(colours, seed),
    }[name]()


def plan_triangles(
    edges: DataFrame,
    m: float | None = None,
    M: float | None = None,
    reducers: int | None = None,
    coloring: str | Coloring = "poly4",
    method: str = "mrcp",
    schedule: str = "mod",
    rounds: int | None = None,
    rho: int | None = None,
    seed: int = 42,
    rule: str = "printed",
    count: int | None = None,
    even: bool = False,
    top: int | None = None,
) -> TrianglePlan:
    """Plan for a simple graph (src, dst).

    ``m`` is the load a reducer should have, or ``rho`` the colours themselves.  ``M`` is the space of a round (the
    edges themselves where it is not given); with ``reducers``, one round is enough where more would leave some idle.
    Baselines take one round; check_space() says whether it fits.  ``count`` and ``top`` (the greatest id) are looked
    up, in one pass, where they are not given; ids beyond 31 bits take the wider field.
    """
    by_id = isinstance(coloring, str) and coloring != "hash" and (method == "mrcp" or coloring != "poly4")
    if count is None or (top is None and by_id):
        seen = edges.agg(F.count("*").alias("n"), F.max(F.greatest("src", "dst")).alias("top")).first()
        count, top = seen["n"], seen["top"] or 0
    n = count
    colours = rho or algebra.rho(method, n, m or max(1.0, n / 24))
    if method == "mrcp":
        total = rounds or algebra.rounds(n, M or max(1, n), colours)
        if reducers and rounds is None:
            total = algebra.effective_rounds(colours, total, reducers, rule)
    else:
        total, coloring = 1, "hash" if coloring == "poly4" else coloring
    kind = algebra.LexSchedule if schedule == "lex" else algebra.ModSchedule
    own = coloring_of(coloring, colours, edges, n, seed, top or 0)
    load = m or (9 if method == "vtp" else 6) * n / colours**2
    return TrianglePlan(method, colours, total, own, kind(total), n, load, M, partitions(edges.sparkSession), even)

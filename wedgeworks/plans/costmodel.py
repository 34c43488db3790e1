"""What a run should take: cost of its map, shuffle and reduce steps, and bounds on rounds, load and space."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from wedgeworks.functions import algebra


@dataclass(frozen=True)
class CostParams:
    """Speeds in words a second, seconds, and the part of shipped data that leaves its machine."""

    disk: float
    network: float
    crossing: float = 1.0
    start_fixed: float = 0.0
    start_each: float = 0.0
    plug_in: Callable[[float], float] = lambda s: s**1.5 * 1e-9

    def startup(self, tasks: int) -> float:
        return self.start_fixed + self.start_each * tasks


def cost_map(mappers: int, size: float, p: CostParams) -> float:
    return p.startup(mappers) + size / (mappers * p.disk)


def cost_shuffle(reducers: int, size: float, p: CostParams) -> float:
    return size * p.crossing / (reducers * p.network)


def cost_reduce(reducers: int, size: float, subproblems: float, p: CostParams) -> float:
    solving = subproblems / reducers * p.plug_in(size / subproblems) if subproblems else 0.0
    return p.startup(reducers) + size / (reducers * p.disk) + solving


def cost_total(mappers: int, reducers: int, edges: float, colours: int, rounds: int, p: CostParams) -> float:
    """Each round reads all edges and ships its share of the copies."""
    share, count = (colours - 1) * edges / rounds, algebra.subproblems(colours) / rounds
    return rounds * (cost_map(mappers, edges, p) + cost_shuffle(reducers, share, p) + cost_reduce(reducers, share, count, p))


def marginal_round_cost(mappers: int, reducers: int, edges: float, p: CostParams) -> float:
    """What one more round adds."""
    return cost_map(mappers, edges, p) + p.startup(reducers)


def cost_total_simplified(mappers: int, reducers: int, edges: float, colours: int, rounds: int, p: CostParams) -> float:
    """The same, as one round and what the others add."""
    shipped = (colours - 1) * edges
    whole = cost_map(mappers, edges, p) + cost_shuffle(reducers, shipped, p) + cost_reduce(reducers, shipped, algebra.subproblems(colours), p)
    return (rounds - 1) * marginal_round_cost(mappers, reducers, edges, p) + whole


def round_lower_bound(triangles: float, space: float, m: float) -> int:
    """Rounds that any algorithm takes: a round can emit at most space * sqrt(m) triangles."""
    return math.ceil(triangles / (space * math.sqrt(m)))


def upper_rounds(edges: float, space: float, m: float) -> float:
    return edges / space * math.ceil(math.sqrt(6 * edges / m))


def optimality(rounds: int, triangles: float, space: float, m: float) -> float:
    """Rounds over the lower bound."""
    return rounds / max(1, round_lower_bound(triangles, space, m))


def one_round_space_bound(vertices: float, m: float) -> float:
    """Space, up to a constant, that one round needs on a complete graph."""
    return vertices**3 / math.sqrt(m)


def triangle_ceiling(m: float) -> float:
    """Triangles that m edges can have, up to a constant."""
    return m**1.5


def expected_load(kind: str, edges: float, colours: int) -> float:
    """Edges that a subproblem gets if colours are even: triple, pair, vtp; or a single inner or outer class."""
    return {"triple": 6, "pair": 4, "vtp": 9, "inner": 1, "outer": 2}[kind] * edges / colours**2


def hp_min_memory(edges: float, eps: float) -> float:
    """Load from which the balanced colouring holds with probability 1 - edges ** -eps."""
    return 2 ** (eps + 0.25) * edges**0.75 * math.sqrt(math.log2(edges))


def hp_failure_bound(edges: float, m: float) -> float:
    """Probability that a load is exceeded, 1 where m is too small for the bound."""
    eps = math.log2(m / (edges**0.75 * math.sqrt(math.log2(edges)))) - 0.25
    return edges**-eps if eps > 0 else 1.0


def speedup(times: dict[int, float], base: int = 20) -> dict[int, float]:
    return {r: times[base] / t for r, t in times.items()}


def relative(times: dict[str, float], base: str = "mrcp") -> dict[str, float]:
    return {method: t / times[base] for method, t in times.items()}


def fit_rounds(times: dict[int, float], least: int = 4) -> tuple[float, float]:
    """(fixed, each): the line through the times of ``least`` rounds and more, by least squares."""
    some = {r: t for r, t in times.items() if r >= least}
    n, mx, my = len(some), sum(some) / len(some), sum(some.values()) / len(some)
    spread = sum((r - mx) ** 2 for r in some)
    each = sum((r - mx) * (t - my) for r, t in some.items()) / spread if n > 1 and spread else 0.0
    return my - each * mx, each

"""Copies of edges for the subproblems of a round, and their one shuffle."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wedgeworks.functions import algebra
from wedgeworks.functions.algebra import LexSchedule, lex_rank_column, pack_column
from wedgeworks.plans.plan import TrianglePlan
from wedgeworks.session import prepare_session

#: Subproblems of a round that get slots of their own; the table of slots is broadcast, so it is bounded.
MOST_SLOTS = 100_000


def colored(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """Adds the ends' colours clo and chi, and ci <= cj."""
    both = plan.coloring.attach(plan.coloring.attach(oriented, "lo", "clo"), "hi", "chi")
    return both.withColumns({"ci": F.least("clo", "chi"), "cj": F.greatest("clo", "chi")})


def steps(start: Column, colours: int, step: int) -> Column:
    """start, start + step, ... below the number of colours; empty if start is beyond them."""
    some = F.sequence(start, F.lit(colours - 1), F.lit(step))
    return F.when(start <= colours - 1, some).otherwise(F.array().cast("array<int>"))


def triple_key(a: Column, b: Column, c: Column, colours: int) -> Column:
    low, high = F.least(a, b, c), F.greatest(a, b, c)
    return pack_column(low, a + b + c - low - high, high, colours)


def pair_key(a: Column, b: Column, colours: int) -> Column:
    return pack_column(F.least(a, b), F.greatest(a, b), F.lit(-1), colours)


def subproblem_keys(plan: TrianglePlan, r: int | None) -> Column:
    """Array of the packed subproblems of round r (of all rounds: None) that an edge of colours ci, cj goes to."""
    i, j, colours = F.col("ci"), F.col("cj"), plan.rho
    lex = isinstance(plan.schedule, LexSchedule)
    total, shift = (1, 0) if lex or r is None else (plan.rounds, r)
    none = F.array().cast("array<bigint>")
    if plan.method == "vtp":
        every = F.sequence(F.lit(0), F.lit(colours - 1))
        outer = F.transform(F.filter(every, lambda k: (k != i) & (k != j)), lambda k: triple_key(i, j, k, colours))
        others = F.filter(every, lambda k: k != i)
        inner = F.flatten(F.transform(others, lambda k: F.transform(F.filter(others, lambda x: x > k), lambda x: triple_key(i, k, x, colours))))
        return F.when(i != j, outer).otherwise(inner)
    start = F.pmod(F.lit(shift) - i - j, F.lit(total)).cast("int")
    thirds = F.filter(steps(start, colours, total), lambda k: (k != i) & (k != j))
    own = F.when(F.pmod(i + j, F.lit(total)) == shift, F.array(pair_key(i, j, colours))).otherwise(none)
    outer = F.concat(F.transform(thirds, lambda k: triple_key(i, j, k, colours)), own)
    partners = F.filter(steps(F.pmod(F.lit(shift) - i, F.lit(total)).cast("int"), colours, total), lambda k: k != i)
    inner = F.transform(partners, lambda k: pair_key(i, k, colours))
    return F.when(i != j, outer).otherwise(inner)


def replicate(oriented: DataFrame, plan: TrianglePlan, r: int | None = None) -> DataFrame:
    """(sp, lo, hi, deg_hi) of every copy in round r; with colours clo and chi where ids do not give them."""
    rows = colored(oriented, plan)
    extra = ["deg_hi"] if plan.coloring.by_expression else ["deg_hi", "clo", "chi"]
    copies = rows.select(F.explode(subproblem_keys(plan, r)).alias("sp"), "lo", "hi", *extra)
    if r is not None and isinstance(plan.schedule, LexSchedule):
        copies = copies.where(in_lex_round(F.col("sp"), plan, r))
    return copies


def in_lex_round(sp: Column, plan: TrianglePlan, r: int) -> Column:
    """Whether a packed subproblem is of round r in lexicographic order."""
    n = plan.rho
    i, j, k = (F.floor(F.floor(sp / (n + 1)) / n), F.floor(sp / (n + 1)) % n, sp % (n + 1) - 1)
    return F.floor(lex_rank_column(i, j, k, n) / plan.schedule.chunk(n)) == r


def slots(plan: TrianglePlan, r: int) -> list[tuple[int, int]]:
    """(packed subproblem, slot): the subproblems of a round numbered 0, 1, ... without a gap."""
    from wedgeworks.functions.algebra import pack

    return [(pack(*key, plan.rho), n) for n, key in enumerate(plan.keys(r))]


def ship(copies: DataFrame, plan: TrianglePlan, r: int | None = None) -> DataFrame:
    """Deal copies by subproblem: the only shuffle of a round.

    ``even`` plans put successive subproblems into successive partitions instead of hashing them; ``slot`` is then
    a column of the result, and a key of every join on it.
    """
    spark = prepare_session(copies.sparkSession)
    if not plan.even or r is None:
        return copies.repartition(plan.partitions, "sp")
    if algebra.in_rounds(plan.rho, plan.rounds)[r] > MOST_SLOTS:
        raise ValueError(f"more than {MOST_SLOTS} subproblems in a round: take more rounds, or even=False")
    table = slots(plan, r)
    known = spark.createDataFrame(table or [(-1, 0)], "sp long, slot int")
    return copies.join(F.broadcast(known), "sp").repartitionById(plan.partitions, "slot")

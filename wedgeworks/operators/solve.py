"""Triangles of each subproblem, kept by the one subproblem that owns them."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.functions.algebra import owner_column, owner_of_sorted, sorted_three, triangle_type
from wedgeworks.operators.local import fine_enough, fits_worker, pieces_of_rounds, solve_local
from wedgeworks.operators.prepare import orient
from wedgeworks.plans.plan import TrianglePlan, plan_triangles
from wedgeworks.plans.rounds import replicate, ship
from wedgeworks.session import cut, shared_dir, stored


#: Rows of a round up to which its edges are hashed instead of sorted: hashed rows cannot spill, and all may be in one partition.
MOST_HASHED = 2_000_000


def fits_hash(plan: TrianglePlan) -> bool:
    """Whether a round is small enough to hash, however its rows are dealt."""
    return plan.shipped() / plan.rounds <= MOST_HASHED


def solve_sql(shipped: DataFrame, hashed: bool = False, plan: TrianglePlan | None = None) -> DataFrame:
    """(sp, cone, piv1, piv2), by a wedge join and a semi join on the partitioning that the rows already have.

    With a plan, wedges whose far ends share a colour are dropped in triples, where no edge can close them.
    """
    keys = [c for c in ("slot", "sp") if c in shipped.columns]
    carried = "clo" in shipped.columns
    one = shipped.select(*keys, F.col("lo").alias("cone"), F.col("hi").alias("piv1"), F.col("deg_hi").alias("d1"), *([F.col("clo").alias("c0"), F.col("chi").alias("c1")] if carried else []))
    two = shipped.select(*keys, F.col("lo").alias("cone"), F.col("hi").alias("piv2"), F.col("deg_hi").alias("d2"), *([F.col("chi").alias("c2")] if carried else []))
    apart, coloured = F.lit(True), carried or plan is not None
    if plan is not None and not carried:  # once for each row, not for each wedge
        one = one.withColumn("c0", plan.coloring.expr("cone")).withColumn("c1", plan.coloring.expr("piv1"))
        two = two.withColumn("c2", plan.coloring.expr("piv2"))
    if plan is not None and plan.method != "vtp":
        apart = (F.col("sp") % (plan.rho + 1) == 0) | (F.col("c1") != F.col("c2"))
    build = (lambda df: df.hint("shuffle_hash")) if hashed else (lambda df: df)
    wedges = one.join(build(two), [*keys, "cone"]).where(apart & ((F.col("d1") < F.col("d2")) | ((F.col("d1") == F.col("d2")) & (F.col("piv1") < F.col("piv2")))))
    closing = shipped.select(*keys, F.col("lo").alias("piv1"), F.col("hi").alias("piv2"), F.col("deg_hi").alias("d2"), *([F.col("clo").alias("c1"), F.col("chi").alias("c2")] if carried else []))
    on = closing.columns  # all columns, so that the three sides read one and the same shuffle
    found = wedges.join(build(closing), on, "left_semi")
    return found.select("sp", "cone", "piv1", "piv2", *(["c0", "c1", "c2"] if coloured else []))


def local_triangles(lo: np.ndarray, hi: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Triangles (cone, piv1, piv2) of oriented edges on one machine, by intersecting sorted neighbourhoods.

    ``rank`` is the degree of hi; edges lead from lower to higher (degree, id).  Work is of order E ** 1.5.
    """
    if not len(lo):
        return np.zeros((0, 3), np.int64)
    order = np.lexsort((hi, rank, lo))
    lo, hi = lo[order], hi[order]
    heads = np.flatnonzero(np.r_[True, lo[1:] != lo[:-1]])
    ends = np.r_[heads[1:], len(lo)]
    ids = np.unique(np.concatenate((lo, hi)))
    a, b = np.searchsorted(ids, lo), np.searchsorted(ids, hi)
    code = np.sort(a * len(ids) + b)
    later = np.repeat(ends, ends - heads) - np.arange(len(lo)) - 1  # neighbours of the same cone that come after
    found, step = [], 0
    counts = np.cumsum(later)
    while step < len(lo):  # wedges in blocks of bounded size
        stop = max(step + 1, int(np.searchsorted(counts, (counts[step - 1] if step else 0) + 4_000_000, side="right")))
        n = later[step:stop]
        first = np.repeat(np.arange(step, stop), n)
        second = first + 1 + np.arange(len(first)) - np.repeat(np.cumsum(n) - n, n)
        want = b[first] * len(ids) + b[second]
        at = np.minimum(np.searchsorted(code, want), len(code) - 1)
        hit = code[at] == want
        found.append(np.stack((lo[first[hit]], hi[first[hit]], hi[second[hit]]), axis=1))
        step = stop
    return np.concatenate(found)


def solve_pandas(shipped: DataFrame) -> DataFrame:
    """As solve_sql(), with each subproblem in the memory of one Python group: m is then a hard bound."""
    if "clo" in shipped.columns:
        raise ValueError("in-process solving takes colourings by expression")

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        found = local_triangles(pdf.lo.to_numpy(), pdf.hi.to_numpy(), pdf.deg_hi.to_numpy())
        return pd.DataFrame({"sp": np.full(len(found), pdf.sp.iat[0]), "cone": found[:, 0], "piv1": found[:, 1], "piv2": found[:, 2]})

    return shipped.select("sp", "lo", "hi", "deg_hi").groupBy("sp").applyInPandas(solve, "sp long, cone long, piv1 long, piv2 long")


def keep_owned(found: DataFrame, plan: TrianglePlan) -> DataFrame:
    """Only hits in the owner's subproblem, with ttype.  Within triples of mrcp and tsp all hits are owned."""
    if "c0" not in found.columns:  # made by a generator, so that the filter below does not compute them over and over
        three = F.struct(*(plan.coloring.expr(v).alias(c) for v, c in (("cone", "c0"), ("piv1", "c1"), ("piv2", "c2"))))
        found = found.select("*", F.inline(F.array(three)))
    colours = [F.col(c) for c in ("c0", "c1", "c2")]
    if plan.method == "vtp":  # after the joins, as the owner takes more to find than the edge that closes
        names = ("low", "mid", "high")
        found = found.select("*", F.inline(F.array(F.struct(*(c.alias(n) for c, n in zip(sorted_three(*colours), names))))))
        found = found.select("*", F.explode(F.array(owner_of_sorted(*map(F.col, names), plan.rho, plan.method))).alias("owner")).drop(*names)
        own = F.col("sp") == F.col("owner")
    else:
        own = (F.col("sp") % (plan.rho + 1) > 0) | (F.col("sp") == owner_column(colours, plan.rho, plan.method))
    return found.where(own).withColumn("ttype", triangle_type(*colours)).drop("c0", "c1", "c2", "owner")


def ordered(found: DataFrame, *others: str) -> DataFrame:
    """(a, b, c) with a < b < c."""
    low, high = F.least("cone", "piv1", "piv2"), F.greatest("cone", "piv1", "piv2")
    return found.select(low.alias("a"), (F.col("cone") + F.col("piv1") + F.col("piv2") - low - high).alias("b"), high.alias("c"), *others)


def solve_round(oriented: DataFrame, plan: TrianglePlan, r: int | None = None, solver: str = "sql", held: DataFrame | None = None) -> DataFrame:
    """(sp, cone, piv1, piv2, ttype) of the triangles of a round; r None: of all rounds in one shuffle.

    ``solver``: sql (joins, which spill), pandas, or local (arrays in the workers, without wedges that are shipped).
    """
    if solver == "local":
        return solve_local(oriented, plan, r, held=held)
    shipped = ship(replicate(oriented, plan, r), plan, r)
    return keep_owned(solve_sql(shipped, fits_hash(plan), plan) if solver == "sql" else solve_pandas(shipped), plan)


def fitting(oriented: DataFrame, plan: TrianglePlan, solver: str) -> str:
    """The solver; joins instead of the local one where a subproblem could be more than a worker holds."""
    return "sql" if solver == "local" and not fits_worker(oriented, plan) else solver


def all_rounds(oriented: DataFrame, plan: TrianglePlan, solver: str = "sql") -> DataFrame:
    """(sp, cone, piv1, piv2, ttype, round) of all rounds.

    Rounds run one after the other, each a job of its own that is committed to the shared folder before the next one
    ships anything, so that no more than a round's copies exist at a time.  A single round is left lazy.
    """
    spark, solver = oriented.sparkSession, fitting(oriented, plan, solver)
    if plan.rounds == 1:
        return solve_round(oriented, plan, 0, solver).withColumn("round", F.lit(0))
    folder = f"{shared_dir(spark)}/rounds-{uuid.uuid4().hex}"
    held = pieces_of_rounds(oriented, plan) if solver == "local" else None
    for r in plan.busy():
        solve_round(oriented, plan, r, solver, held).write.parquet(f"{folder}/round={r}")
    return spark.read.schema("sp long, cone long, piv1 long, piv2 long, ttype int, round int").parquet(folder)


def enumerate_triangles(edges: DataFrame, heavy: str | None = None, solver: str = "sql", oriented: DataFrame | None = None, **options) -> DataFrame:
    """Each triangle of a simple graph (src, dst) once: (a, b, c), a < b < c.

    ``options`` are those of plan_triangles().  ``heavy="auto"`` takes the triangles of vertices with a degree above
    sqrt(E m) apart.  The call counts and orients the edges and, beyond one round, runs the rounds (all_rounds()).
    """
    from wedgeworks.operators.heavy import with_heavy

    if heavy == "auto":
        return with_heavy(edges, solver, **options)
    plan = plan_triangles(edges, **options).check_space()
    ready = stored(orient(edges)) if oriented is None else oriented
    fine = fine_enough(ready, plan) if solver == "local" else None
    return ordered(all_rounds(ready, fine or plan, solver))


def count_triangles(edges: DataFrame, by: list[str] | None = None, solver: str = "sql", **options) -> DataFrame:
    """Number of triangles, in all or by ttype, round or both; no triangle is shipped or stored.

    Each round is counted by a job of its own; what reaches the driver is three numbers a round at most.
    """
    plan = plan_triangles(edges, **options).check_space()
    ready, keys, rows = stored(orient(edges)), by or [], []
    fine = fine_enough(ready, plan) if solver == "local" else None
    held = pieces_of_rounds(ready, fine) if fine is not None else None
    for r in (fine or plan).busy():
        if fine is not None:  # rounds of a finer plan are not its own: each triangle brings the one it belongs to
            found, number = solve_local(ready, fine, r, "count", plan, held), F.coalesce(F.sum("triangles"), F.lit(0))
        else:
            found, number = solve_round(ready, plan, r, "sql" if solver == "local" else solver).withColumn("round", F.lit(r)), F.count("*")
        rows += [tuple(row) for row in found.groupBy(*keys).agg(number.alias("triangles")).collect()]
    kinds = ", ".join([*(f"{k} int" for k in keys), "triangles long"])
    return edges.sparkSession.createDataFrame(rows, kinds).groupBy(*keys).agg(F.sum("triangles").alias("triangles"))


def digest(found: DataFrame) -> DataFrame:
    """Eight rows for any number of triangles: how many there are, and a sum that does not depend on their order."""
    mixed = (F.col("a") * 1000003 + F.col("b") * 10007 + F.col("c") * 101) % 2147483647
    return found.groupBy((F.col("a") % 8).alias("part")).agg(F.count("*").alias("triangles"), F.sum(mixed).alias("checksum"))


def digest_triangles(edges: DataFrame, **options) -> DataFrame:
    """digest() of all triangles, summed up where they are found; each round is a job of its own, as in count_triangles()."""
    plan = plan_triangles(edges, **options).check_space()
    ready, rows = stored(orient(edges)), []
    fine = fine_enough(ready, plan)
    held = pieces_of_rounds(ready, fine) if fine is not None else None
    both = (F.sum("triangles").alias("triangles"), F.sum("checksum").alias("checksum"))
    for r in (fine or plan).busy():
        found = solve_local(ready, fine, r, "digest", held=held).groupBy("part").agg(*both) if fine is not None else digest(ordered(solve_round(ready, plan, r)))
        rows += [tuple(row) for row in found.collect()]
    return edges.sparkSession.createDataFrame(rows, "part long, triangles long, checksum long").groupBy("part").agg(*both)


def triangles_of_vertices(edges: DataFrame, **options) -> DataFrame:
    """(v, triangles) of the vertices that have any, summed up where they are found; a round is a job of its own."""
    from wedgeworks.operators.applications import vertex_triangles

    plan = plan_triangles(edges, **options).check_space()
    ready = stored(orient(edges))
    fine, found = fine_enough(ready, plan), []
    if fine is None:
        return vertex_triangles(ordered(all_rounds(ready, plan)))
    held = pieces_of_rounds(ready, fine)
    for r in fine.busy():
        found.append(cut(solve_local(ready, fine, r, "vertices", held=held).groupBy("v").agg(F.sum("triangles").alias("triangles"))))
    return reduce(DataFrame.unionByName, found).groupBy("v").agg(F.sum("triangles").alias("triangles"))


def solve_subproblem(oriented: DataFrame, plan: TrianglePlan, i: int, j: int, k: int = -1) -> DataFrame:
    """The triangles of one subproblem alone."""
    from wedgeworks.functions.algebra import pack

    copies = replicate(oriented, plan).where(F.col("sp") == pack(i, j, k, plan.rho))
    return keep_owned(solve_sql(ship(copies, plan), fits_hash(plan), plan), plan)


def foreach_triangle(triangles: DataFrame, visit) -> None:
    """Call ``visit(a, b, c)`` where each triangle is."""

    def each(rows: Iterator) -> None:
        for row in rows:
            visit(row["a"], row["b"], row["c"])

    triangles.foreachPartition(each)

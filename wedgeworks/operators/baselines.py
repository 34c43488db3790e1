"""What the multi-round method is compared with."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.operators.prepare import orient
from wedgeworks.operators.solve import enumerate_triangles, ordered
from wedgeworks.session import prepare_session, stored


def vtp(edges: DataFrame, m: float | None = None, **options) -> DataFrame:
    """Vertex-triple partition: only triples, inner edges go to all of them, one round."""
    return enumerate_triangles(edges, m=m, method="vtp", **options)


def tsp(edges: DataFrame, m: float | None = None, **options) -> DataFrame:
    """Type-split partition: the subproblems of the multi-round method in one round."""
    return enumerate_triangles(edges, m=m, method="tsp", **options)


#: Edges of a piece that is dealt, and that a mapper sorts into pieces at a time.
PIECE, SPREAD = 1024, 500_000
#: Edges of a cell of the grid, and buckets of vertices up to which edges are dealt to cells (three times as many copies).
CELL, BUCKETS = 1_800_000, (3, 8)


def bucketed(oriented: DataFrame, p: int, narrow: bool) -> DataFrame:
    """(x, y, lo, hi, deg): edges in arrays of those whose ends are in buckets x and y of p; ``narrow``: four bytes an id."""
    bucket = lambda c: F.expr(f"cast(pmod(xxhash64({c}, 17), {p}) as int)")
    rows = oriented.select((bucket("lo") * p + bucket("hi")).alias("xy"), "lo", "hi", F.col("deg_hi").cast("long").alias("deg"))
    kind, word = (np.int32, "int") if narrow else (np.int64, "long")

    def spread(held: list) -> Iterator[pa.RecordBatch]:
        xy, lo, hi, deg = (np.concatenate(c) for c in zip(*held))
        held.clear()
        order = np.lexsort((hi, lo, xy))
        xy = xy[order]
        starts = np.flatnonzero(np.r_[True, xy[1:] != xy[:-1]])
        at = np.concatenate([np.arange(i, j, PIECE) for i, j in zip(starts, np.r_[starts[1:], len(xy)])])
        for i in range(0, len(at), 64):
            cuts = np.r_[at[i : i + 64], at[i + 64] if i + 64 < len(at) else len(xy)].astype(np.int32)
            own = order[cuts[0] : cuts[-1]]
            lists = [pa.ListArray.from_arrays(pa.array(cuts - cuts[0]), pa.array(c[own].astype(kind))) for c in (lo, hi, deg)]
            x, y = np.divmod(xy[cuts[:-1]], p)
            yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int32)), pa.array(y.astype(np.int32)), *lists], ["x", "y", "lo", "hi", "deg"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, count = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append([batch.column(c).to_numpy() for c in range(4)])
                count += batch.num_rows
            if count >= SPREAD:
                yield from spread(held)
                count = 0
        if held:
            yield from spread(held)

    return rows.mapInArrow(run, f"x int, y int, lo array<{word}>, hi array<{word}>, deg array<{word}>")


def join_triangles(edges: DataFrame, oriented: DataFrame | None = None) -> DataFrame:
    """Ordered three-way join without colours: Spark's plain way.

    Each role that an edge can have is dealt to a grid of cells by the buckets of its two ends, once for each bucket of
    the third vertex.  So both joins are within a cell, by hashing, and wedges are neither shipped nor stored.  Graphs
    for which this takes too many copies are joined by sorting, wedges and all.  Edges are dealt in arrays, as an array
    takes a fraction of the disk that as many rows do.
    """
    given = stored(orient(edges)) if oriented is None else oriented
    seen = given.agg(F.count("*").alias("n"), F.min(F.least("lo", "hi")).alias("low"), F.max(F.greatest("lo", "hi")).alias("top")).first()
    p = max(BUCKETS[0], math.ceil(math.sqrt(3 * seen["n"] / CELL)))
    roles = (("cone", "piv1"), ("cone", "piv2"), ("piv1", "piv2"))
    if p > BUCKETS[1]:
        cell, (one, two, closing) = [], (given.select(F.col("lo").alias(x), F.col("hi").alias(y), F.col("deg_hi").alias(f"d {y}")) for x, y in roles)
        build = lambda df: df
    else:
        narrow = seen["n"] == 0 or (seen["low"] >= -(2**31) and seen["top"] < 2**31)
        dealt = bucketed(given, p, narrow).select("*", F.explode(F.sequence(F.lit(0), F.lit(3 * p - 1))).alias("t"))
        role, third = F.expr(f"t div {p}"), F.expr(f"t % {p}")
        places = (("x", "y", third), ("x", third, "y"), (third, "x", "y"))
        col = lambda c: F.col(c) if isinstance(c, str) else c
        at = [((col(i) * p + col(j)) * p + col(k)).cast("int") for i, j, k in places]
        dealt = dealt.select(role.cast("int").alias("role"), F.when(role == 0, at[0]).when(role == 1, at[1]).otherwise(at[2]).alias("cell"), "lo", "hi", "deg")
        prepare_session(given.sparkSession)
        dealt = dealt.repartitionById(p**3, "cell")  # a cell for each task, as what is hashed cannot spill
        edges_as = lambda n: dealt.where(F.col("role") == n).select("cell", F.inline(F.arrays_zip("lo", "hi", "deg")))
        cell, (one, two, closing) = ["cell"], (edges_as(n).select("cell", F.col("lo").cast("long").alias(x), F.col("hi").cast("long").alias(y), F.col("deg").alias(f"d {y}")) for n, (x, y) in enumerate(roles))
        build = lambda df: df.hint("shuffle_hash")
    wedges = one.join(build(two), [*cell, "cone"]).where(F.struct("d piv1", "piv1") < F.struct("d piv2", "piv2"))
    return ordered(wedges.join(build(closing.drop("d piv2")), [*cell, "piv1", "piv2"], "left_semi"))


def brute_force(edges: DataFrame) -> DataFrame:
    """All triples of vertices, for tiny graphs."""
    v = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    triples = v.toDF("a").crossJoin(v.toDF("b")).crossJoin(v.toDF("c")).where("a < b and b < c")
    for x, y in (("a", "b"), ("b", "c"), ("a", "c")):
        triples = triples.join(edges.toDF(x, y), [x, y], "left_semi")
    return triples.select("a", "b", "c")


def noop_job(edges: DataFrame, reducers: int) -> DataFrame:
    """Reads all edges, ships none, starts ``reducers`` tasks: what another round costs at least.  One row: rows."""
    nothing = edges.where(F.xxhash64("src", "dst") == F.lit(-(2**63)) + F.lit(0) * F.col("src").cast("long"))
    dealt = nothing.where("src is not null and dst < src").repartition(reducers, "src")
    return dealt.agg(F.count("*").alias("rows"))

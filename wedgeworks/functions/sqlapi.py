"""The engine from SQL: table functions, SQL functions and views."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from wedgeworks.functions import algebra
from wedgeworks.functions.coloring import PolyColoring


@F.udtf(returnType="i int, j int, k int")
class SubproblemKeys:
    """Subproblems of round r."""

    def eval(self, rho: int, rounds: int, r: int):
        for key in algebra.keys(rho):
            if algebra.round_of(*key, rounds) == r:
                yield key


@F.udtf(returnType="i int, j int, k int")
class CopiesOf:
    """Subproblems that an edge of colours ci <= cj goes to in round r."""

    def eval(self, ci: int, cj: int, rho: int, rounds: int, r: int):
        for k in range(rho):
            if ci != cj and k not in (ci, cj) and (ci + cj + k) % rounds == r:
                yield tuple(sorted((ci, cj, k)))
            if ci == cj and k != ci and (ci + k) % rounds == r:
                yield min(ci, k), max(ci, k), -1
        if ci != cj and (ci + cj) % rounds == r:
            yield ci, cj, -1


def register(spark: SparkSession, coloring: PolyColoring) -> None:
    """subproblem_keys and edge_copies as table functions; color(v) and sp_pack(i, j, k) as SQL functions."""
    spark.udtf.register("subproblem_keys", SubproblemKeys)
    spark.udtf.register("edge_copies", CopiesOf)
    n = coloring.rho
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION color(v BIGINT) RETURNS INT RETURN {coloring.sql('v')}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sp_pack(i INT, j INT, k INT) RETURNS BIGINT RETURN (cast(i as bigint) * {n} + j) * {n + 1} + k + 1")

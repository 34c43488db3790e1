"""Triangles with a vertex of very high degree, apart from the rest."""

from __future__ import annotations

import math
import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.functions.coloring import bands
from wedgeworks.operators.prepare import degrees, orient
from wedgeworks.plans.plan import plan_triangles
from wedgeworks.session import cut, shared_dir


def heavy_vertices(edges: DataFrame, m: float, count: int | None = None, deg: DataFrame | None = None) -> DataFrame:
    """(v, deg) above sqrt(E m); there are at most 2 sqrt(E / m)."""
    n = edges.count() if count is None else count
    return (degrees(edges) if deg is None else deg).where(F.col("deg") > bands(n, m)[1])


def heavy_triangles(edges: DataFrame, heavy: DataFrame, batch: int | None = None) -> DataFrame:
    """(a, b, c) of the triangles with a heavy corner, each at its first heavy corner in (deg, v).

    With ``batch`` that many heavy vertices are looked at together, as the space of a round allows; each batch is a job
    that is committed before the next.  What is
    broadcast are the heavy vertices, at most 2 sqrt(E / m); neighbourhoods are joined by shuffles.
    """
    from wedgeworks.operators.solve import ordered

    spark = edges.sparkSession
    rows = heavy.orderBy("deg", "v").collect()  # at most 2 sqrt(E / m)
    size = batch or max(1, len(rows))
    place = cut(spark.createDataFrame([(r["v"], k) for k, r in enumerate(rows)], "v long, place int"))
    if len(rows) <= size:
        return ordered(batch_triangles(edges, place, place))
    folder = f"{shared_dir(spark)}/heavy-{uuid.uuid4().hex}"
    for start in range(0, len(rows), size):
        own = place.where(F.col("place").between(start, start + size - 1))
        batch_triangles(edges, place, own).write.parquet(f"{folder}/batch={start}")
    return ordered(spark.read.schema("cone long, piv1 long, piv2 long").parquet(f"{folder}/batch=*"))


def batch_triangles(edges: DataFrame, place: DataFrame, own: DataFrame) -> DataFrame:
    """(cone, piv1, piv2) of the triangles whose first heavy corner is in ``own``."""
    near = None
    for one, other in (("src", "dst"), ("dst", "src")):
        part = edges.join(F.broadcast(own), F.col(one) == F.col("v")).select("v", "place", F.col(other).alias("u"))
        near = part if near is None else near.unionByName(part)
    later = near.join(F.broadcast(place.toDF("u", "at")), "u", "left").where(F.col("at").isNull() | (F.col("at") > F.col("place"))).select("v", "u")
    hit = edges.join(later.select("v", F.col("u").alias("src")), "src").join(later.select("v", F.col("u").alias("dst")), ["v", "dst"])
    return hit.select(F.col("v").alias("cone"), F.col("src").alias("piv1"), F.col("dst").alias("piv2"))


def split_heavy(edges: DataFrame, heavy: DataFrame) -> DataFrame:
    """Edges without heavy ends."""
    gone = F.broadcast(heavy.select("v"))
    return edges.join(gone.toDF("src"), "src", "left_anti").join(gone.toDF("dst"), "dst", "left_anti").select("src", "dst")


def with_heavy(edges: DataFrame, solver: str = "sql", m: float | None = None, M: float | None = None, **options) -> DataFrame:
    """All triangles: those with heavy corners, and the rounds on what is left."""
    from wedgeworks.operators.solve import all_rounds, ordered

    n = edges.count()
    load = m or max(1.0, n / 24)
    heavy = cut(heavy_vertices(edges, load, n))
    rest = cut(split_heavy(edges, heavy))
    batch = max(1, math.floor((M or n) / max(1, n)))
    plan = plan_triangles(rest, m=load, M=M, **options)
    return heavy_triangles(edges, heavy, batch if M else None).unionByName(ordered(all_rounds(cut(orient(rest)), plan, solver)))

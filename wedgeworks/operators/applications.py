"""Uses of triangles: support, clustering, trusses, triangle-connected parts, features of vertices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.operators.prepare import degrees
from wedgeworks.session import cut


def vertex_triangles(triangles: DataFrame) -> DataFrame:
    """(v, triangles) of vertices that have any."""
    return triangles.select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").agg(F.count("*").alias("triangles"))


def triangle_edges(triangles: DataFrame, *keep: str) -> DataFrame:
    sides = F.array(*(F.struct(F.col(x).alias("src"), F.col(y).alias("dst")) for x, y in (("a", "b"), ("a", "c"), ("b", "c"))))
    return triangles.select(F.explode(sides).alias("e"), *keep).select("e.src", "e.dst", *keep)


def edge_support(triangles: DataFrame, edges: DataFrame) -> DataFrame:
    """(src, dst, support) of every edge."""
    counted = triangle_edges(triangles).groupBy("src", "dst").agg(F.count("*").alias("support"))
    return edges.join(counted, ["src", "dst"], "left").select("src", "dst", F.coalesce("support", F.lit(0)).alias("support"))


def clustering(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """(v, deg, triangles, coefficient); null below two neighbours."""
    joined = degrees(edges).join(vertex_triangles(triangles), "v", "left")
    count = F.coalesce("triangles", F.lit(0))
    wedges = F.nullif(F.col("deg") * (F.col("deg") - 1), F.lit(0))
    return joined.select("v", "deg", count.alias("triangles"), F.round(2 * count / wedges, 9).alias("coefficient"))


def global_clustering(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """One row: triangles, wedges, and three times the one over the other."""
    wedges = degrees(edges).agg(F.coalesce(F.sum(F.expr("deg * (deg - 1) div 2")), F.lit(0)).alias("wedges"))
    both = triangles.agg(F.count("*").alias("triangles")).crossJoin(wedges)
    return both.withColumn("coefficient", F.round(3 * F.col("triangles") / F.nullif("wedges", F.lit(0)), 9))


def peel(edges: DataFrame, triangles: DataFrame, least: int) -> tuple[DataFrame, DataFrame]:
    """Drop edges with support below ``least``, and triangles on them, until none is left to drop."""
    while True:
        support = cut(edge_support(triangles, edges))
        if support.where(F.col("support") < least).isEmpty():
            return edges, triangles
        edges = cut(support.where(F.col("support") >= least).select("src", "dst"))
        kept = triangles
        for x, y in (("a", "b"), ("a", "c"), ("b", "c")):
            kept = kept.join(edges.toDF(x, y), [x, y], "left_semi")
        triangles = cut(kept.select("a", "b", "c"))


def k_truss(edges: DataFrame, triangles: DataFrame, k: int) -> DataFrame:
    """Edges of the largest part in which each edge lies in k - 2 triangles."""
    return peel(edges, triangles, k - 2)[0]


def truss_decomposition(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """(src, dst, k): the largest k whose truss has the edge."""
    left, rest, k, found = cut(edges), cut(triangles), 2, None
    while not left.isEmpty():
        inner, rest = peel(left, rest, k - 1)
        out = left.join(inner, ["src", "dst"], "left_anti").withColumn("k", F.lit(k))
        found = out if found is None else found.unionByName(out)
        left, k = inner, k + 1
    return found if found is not None else edges.withColumn("k", F.lit(2))


def triangle_components(triangles: DataFrame) -> DataFrame:
    """(src, dst, part): edges joined by chains of triangles that share an edge; part is the least edge, as a struct.

    Each round every triangle takes the least part of its edges, and every edge the least of its triangles, then of
    what its part's own edge has by now, which shortens chains by more than one step.
    """
    edge = F.struct("src", "dst")
    sides = cut(triangle_edges(triangles.withColumn("t", F.struct("a", "b", "c")), "t"))
    parts = cut(sides.select("src", "dst").distinct().withColumn("part", edge))
    while True:
        least = sides.join(parts, ["src", "dst"]).groupBy("t").agg(F.min("part").alias("part"))
        step = sides.join(least, "t").groupBy("src", "dst").agg(F.min("part").alias("part"))
        jump = step.select(edge.alias("part"), F.col("part").alias("further"))
        fresh = cut(step.join(jump, "part").select("src", "dst", F.least("part", "further").alias("part")))
        if fresh.exceptAll(parts).isEmpty():
            return fresh
        parts = fresh


def top_counted(counted: DataFrame, k: int) -> DataFrame:
    """The k rows of (v, triangles) with the most."""
    return counted.orderBy(F.desc("triangles"), "v").limit(k)


def top_vertices(triangles: DataFrame, k: int) -> DataFrame:
    return top_counted(vertex_triangles(triangles), k)


def top_edges(triangles: DataFrame, edges: DataFrame, k: int) -> DataFrame:
    return edge_support(triangles, edges).orderBy(F.desc("support"), "src", "dst").limit(k)


def vertex_features(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """(v, deg, triangles, coefficient, support_max, parts): what detectors of spam and fake accounts take."""
    ends = lambda df, c: df.select(F.explode(F.array("src", "dst")).alias("v"), c)
    support = ends(edge_support(triangles, edges), "support").groupBy("v").agg(F.max("support").alias("support_max"))
    parts = ends(triangle_components(triangles), "part").groupBy("v").agg(F.count_distinct("part").alias("parts"))
    joined = clustering(edges, triangles).join(support, "v", "left").join(parts, "v", "left")
    return joined.withColumn("parts", F.coalesce("parts", F.lit(0)))

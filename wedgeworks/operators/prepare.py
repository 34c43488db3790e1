"""From raw pairs to an oriented simple graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SAMPLE_PRIME = 2**31 - 1


def simplify(raw: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(src, dst), src < dst: no loops, reversals, repeats or nulls."""
    pairs = raw.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
    return pairs.select(F.least(a, b).cast("long").alias("src"), F.greatest(a, b).cast("long").alias("dst")).dropDuplicates()


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").agg(F.count("*").alias("deg"))


def orient(edges: DataFrame, deg: DataFrame | None = None) -> DataFrame:
    """(lo, hi, deg_lo, deg_hi): the end with the smaller (degree, id) first."""
    deg = degrees(edges) if deg is None else deg
    both = edges.join(deg.toDF("src", "ds"), "src").join(deg.toDF("dst", "dd"), "dst")
    first = F.struct("ds", "src") < F.struct("dd", "dst")
    pick = lambda x, y: F.when(first, F.col(x)).otherwise(F.col(y))
    return both.select(pick("src", "dst").alias("lo"), pick("dst", "src").alias("hi"), pick("ds", "dd").alias("deg_lo"), pick("dd", "ds").alias("deg_hi"))


def sample_key(seed: int = 42) -> str:
    """A number for each edge, in an arithmetic that any SQL engine shares; samples by it are nested."""
    mixed = f"(((src % {SAMPLE_PRIME}) * 48271 + (dst % {SAMPLE_PRIME}) * 69621 + {seed}) % {SAMPLE_PRIME})"
    return f"(({mixed} * 1103515245 + 12345) % {SAMPLE_PRIME})"


def sample_edges(edges: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """The k edges with the least keys, so a smaller sample lies in a larger one.

    The key at which k is reached is found by an aggregate over key prefixes, then a filter takes what lies below;
    only edges of the last prefix are sorted.
    """
    keyed = edges.withColumn("key", F.expr(sample_key(seed)))
    counts = keyed.groupBy((F.expr("key div 1048576")).alias("bucket")).agg(F.count("*").alias("n")).orderBy("bucket").collect()
    total, last = 0, None  # at most 2048 buckets
    for bucket, n in counts:
        if total + n > k:
            last = bucket
            break
        total += n
    if last is None:
        return edges
    whole = keyed.where(F.col("key") < last * 1048576)
    part = keyed.where(F.expr(f"key div 1048576 = {last}")).orderBy("key", "src", "dst").limit(k - total)
    return whole.unionByName(part).select("src", "dst")


def graph_stats(edges: DataFrame, triangles: DataFrame | None = None) -> DataFrame:
    """vertices, edges, max_degree and bytes (16 an edge), with triangles if given."""
    deg = degrees(edges)
    found = deg.agg(F.count("*").alias("vertices"), F.coalesce(F.expr("sum(deg) div 2"), F.lit(0)).alias("edges"), F.max("deg").alias("max_degree"))
    found = found.withColumn("bytes", F.col("edges") * 16)
    return found if triangles is None else found.crossJoin(triangles.agg(F.count("*").alias("triangles")))


def dictionary(df: DataFrame, col: str, ordered: bool = False) -> DataFrame:
    """(value, id) of the distinct values of a text column.

    ``ordered`` numbers them in order, in one task, for small sets.  Otherwise ids are 61-bit hashes, and a collision
    is an error.
    """
    values = df.select(F.col(col).alias("value")).where("value is not null").distinct()
    if ordered:
        from pyspark.sql import Window

        return values.select("value", F.dense_rank().over(Window.orderBy("value")).cast("long").alias("id"))
    found = values.withColumn("id", F.xxhash64("value").bitwiseAND(F.lit((1 << 61) - 1)))
    if not found.groupBy("id").count().where("count > 1").isEmpty():
        raise ValueError("two values share a hash")
    return found


def dense_ids(vertices: DataFrame) -> DataFrame:
    """(v, id): ids 0..V-1 in the order of (deg, v), in two passes over ranges instead of one global sort."""
    from pyspark.sql import Window

    ranged = vertices.repartitionByRange("deg", "v").withColumn("part", F.spark_partition_id())
    from wedgeworks.session import cut

    ranged = cut(ranged)
    sizes = ranged.groupBy("part").agg(F.count("*").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = sizes.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("part").orderBy("deg", "v")
    return ranged.join(F.broadcast(offsets), "part").select("v", (F.row_number().over(inside) - 1 + F.col("offset")).alias("id"))

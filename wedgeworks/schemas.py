"""Fixed schemas, and the check that a table of edges is a simple graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

EDGES = StructType([StructField("src", LongType()), StructField("dst", LongType())])
RAW = StructType([StructField("a", LongType()), StructField("b", LongType())])
TRIANGLES = StructType([StructField(c, LongType()) for c in "abc"])


def problems(edges: DataFrame) -> DataFrame:
    """One row that counts what keeps ``edges`` (src, dst) from being a simple graph."""
    count = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0))
    pairs = edges.groupBy("src", "dst").agg(F.count("*").alias("n"))
    return pairs.agg(
        count(F.col("src").isNull() | F.col("dst").isNull()).alias("nulls"),
        count(F.col("src") == F.col("dst")).alias("loops"),
        count(F.col("src") > F.col("dst")).alias("reversed"),
        count((F.col("src") < 0) | (F.col("dst") < 0)).alias("negative"),
        count(F.col("n") > 1).alias("repeated"),
    )


def validate(edges: DataFrame) -> DataFrame:
    """``edges`` itself; ValueError unless src < dst, not null, not negative, and no pair repeats."""
    found = {k: v for k, v in problems(edges).first().asDict().items() if v}
    if found:
        raise ValueError(f"not a simple graph: {found}")
    return edges

"""Edge lists in files and memory, and places for triangles to go; schemas are given, never inferred."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wedgeworks.schemas import RAW


def from_csv(spark: SparkSession, path: str, header: bool = False, sep: str = ",") -> DataFrame:
    return spark.read.schema(RAW).option("header", header).option("sep", sep).option("comment", "#").csv(path)


def from_text(spark: SparkSession, path: str) -> DataFrame:
    """Two ids a line, with any white space between; lines that begin with # are comments."""
    rows = spark.read.text(path).where("value not like '#%' and trim(value) <> ''")
    parts = F.split(F.trim("value"), r"\s+")
    return rows.select(F.get(parts, F.lit(0)).cast("long").alias("a"), F.get(parts, F.lit(1)).cast("long").alias("b"))


def from_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(RAW).json(path)


def from_parquet(spark: SparkSession, path: str, a: str = "a", b: str = "b") -> DataFrame:
    return spark.read.parquet(path).select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b"))


def from_pairs(spark: SparkSession, pairs: Iterable[tuple[int, int]]) -> DataFrame:
    return spark.createDataFrame(list(pairs), RAW)


def register_views(spark: SparkSession, sf_dir: str, names: Iterable[str]) -> None:
    for name in names:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)


def write_by_round(triangles: DataFrame, path: str) -> None:
    triangles.write.mode("overwrite").partitionBy("round").parquet(path)


def write_csv(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").option("header", True).csv(path)


def discard(df: DataFrame) -> None:
    """Make all rows and keep none: for timing."""
    df.write.format("noop").mode("overwrite").save()

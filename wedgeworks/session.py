"""Session settings that the engine needs, and the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: With this, rows that were dealt by subproblem serve joins on (subproblem, vertex) as they lie.
CO_PARTITION = "spark.sql.requireAllClusterKeysForCoPartition"


def prepare_session(spark: SparkSession) -> SparkSession:
    spark.conf.set(CO_PARTITION, "false")
    return spark


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, or a temporary folder where it is unset (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        folder = getattr(shared_dir, "own", None) or tempfile.mkdtemp(prefix="wedgeworks-")
        shared_dir.own = folder
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder and cut the lineage."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """As cut(), in compressed columns: a fraction of the disk that a checkpoint of many edges takes."""
    path = f"{shared_dir(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))

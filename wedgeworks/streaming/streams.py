"""Edges that arrive over time: simplified, counted and enumerated as they come."""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from wedgeworks.plans.runner import exists
from wedgeworks.session import shared_dir

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def event_edges(events: DataFrame) -> DataFrame:
    """(ts, a, b): a user and the number k of an event's props."""
    return events.select("ts", F.col("user_id").alias("a"), F.get_json_object("props", "$.k").cast("long").alias("b"))


def canonical(edges: DataFrame) -> DataFrame:
    some = edges.where("a is not null and b is not null and a <> b")
    return some.select("ts", F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))


def stream_simplify(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    """(ts, src, dst): no loops, and no pair that came within the delay before."""
    return canonical(edges).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["src", "dst"])


def edge_windows(edges: DataFrame, length: str, slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """(start, edges, loops): pairs that arrive in each window."""
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    counted = edges.withWatermark("ts", delay).groupBy(window.alias("w")).agg(F.count("*").alias("edges"), F.sum((F.col("a") == F.col("b")).cast("long")).alias("loops"))
    return counted.select(F.col("w.start").alias("start"), "edges", "loops")


def sessions(events: DataFrame, gap: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    """(user_id, start, events): a user's events with no gap between."""
    found = events.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("events"))
    return found.select("user_id", F.col("s.start").alias("start"), "events")


def window_edges(edges: DataFrame, length: str, delay: str = "1 hour") -> DataFrame:
    """(start, src, dst) of each closed window, without repeats."""
    found = canonical(edges).withWatermark("ts", delay).groupBy(F.window("ts", length).alias("w"), "src", "dst").agg(F.count("*").alias("n"))
    return found.select(F.col("w.start").alias("start"), "src", "dst")


def triangles_within(edges: DataFrame) -> DataFrame:
    """(start, a, b, c) of the triangles in each window's graph."""
    one = edges.select("start", F.col("src").alias("a"), F.col("dst").alias("b"))
    two = edges.select("start", F.col("src").alias("b"), F.col("dst").alias("c"))
    three = edges.select("start", F.col("src").alias("a"), F.col("dst").alias("c"))
    return one.join(two, ["start", "b"]).join(three, ["start", "a", "c"], "left_semi").select("start", "a", "b", "c")


@dataclass
class IncrementalTriangles:
    """Triangles that each batch of edges completes with the graph so far; both are kept in files by batch number.

    A batch that is run again overwrites what it wrote, so a failed one leaves no trace.
    """

    spark: SparkSession
    folder: str

    def known(self, before: int) -> DataFrame:
        if not exists(self.spark, f"{self.folder}/edges"):
            return self.spark.createDataFrame([], "src long, dst long")
        return self.spark.read.schema("src long, dst long, batch int").parquet(f"{self.folder}/edges").where(F.col("batch") < before).select("src", "dst")

    def __call__(self, batch: DataFrame, number: int) -> None:
        old = self.known(number)
        fresh = batch.select("src", "dst").distinct().join(old, ["src", "dst"], "left_anti")
        fresh.write.mode("overwrite").parquet(f"{self.folder}/edges/batch={number}")
        fresh = self.spark.read.schema("src long, dst long").parquet(f"{self.folder}/edges/batch={number}")
        every = old.unionByName(fresh)
        found = None
        for sides in ((fresh, every, every), (old, fresh, every), (old, old, fresh)):  # by the first side that is new
            ab, bc, ac = sides
            part = ab.toDF("a", "b").join(bc.toDF("b", "c"), "b").join(ac.toDF("a", "c"), ["a", "c"], "left_semi").select("a", "b", "c")
            found = part if found is None else found.unionByName(part)
        found.write.mode("overwrite").parquet(f"{self.folder}/triangles/batch={number}")

    def triangles(self) -> DataFrame:
        return self.spark.read.schema("a long, b long, c long, batch int").parquet(f"{self.folder}/triangles")


def successors(events: DataFrame) -> DataFrame:
    """(event_type, a, b): users of successive events of a type, across batches, from a state of one event per type.

    Events of a batch are put in the order of (ts, event_id); later batches must not hold earlier events.
    """

    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        own = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        users = own.user_id.to_numpy()
        before = [state.get[0]] if state.exists else []
        row = [*before, *users.tolist()]
        state.update((int(row[-1]),))
        yield pd.DataFrame({"event_type": [key[0]] * (len(row) - 1), "a": row[:-1], "b": row[1:]})

    grouped = events.select("event_type", "ts", "event_id", "user_id").groupBy("event_type")
    return grouped.applyInPandasWithState(step, "event_type string, a long, b long", "last long", "append", GroupStateTimeout.NoTimeout)


def interval_pairs(events: DataFrame, seconds: int = 3600, delay: str = "2 hours") -> DataFrame:
    """(first, second): events of one user and type within so many seconds, from two streams."""
    left = events.withWatermark("ts", delay).select(F.col("event_id").alias("first"), F.col("ts").alias("t1"), F.col("user_id").alias("u1"), F.col("event_type").alias("e1"))
    right = events.withWatermark("ts", delay).select(F.col("event_id").alias("second"), F.col("ts").alias("t2"), F.col("user_id").alias("u2"), F.col("event_type").alias("e2"))
    near = F.expr(f"u1 = u2 and e1 = e2 and first <> second and t2 >= t1 and t2 <= t1 + interval {seconds} seconds")
    return left.join(right, near).select("first", "second")


def late_rows(query) -> int:
    """Rows that came too late for their state, over the query's recent progress."""
    progress = [json.loads(p.json) if hasattr(p, "json") else p for p in query.recentProgress]
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in progress for op in p.get("stateOperators", []))


def run_to_table(stream: DataFrame) -> DataFrame:
    """Run a stream over all that is there, into files of the shared folder, and read them."""
    spark = stream.sparkSession
    folder = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    query = stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out")


def run_batches(stream: DataFrame, each) -> None:
    """Run ``each(batch, number)`` over all batches that are there."""
    folder = f"{shared_dir(stream.sparkSession)}/stream-{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()


def window_triangles(stream_edges: DataFrame, length: str, delay: str = "1 hour") -> DataFrame:
    """(start, a, b, c) of all closed windows."""
    spark = stream_edges.sparkSession
    folder = f"{shared_dir(spark)}/windows-{uuid.uuid4().hex}"

    def each(batch: DataFrame, number: int) -> None:
        triangles_within(batch).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    run_batches(window_edges(stream_edges, length, delay), each)
    return spark.read.schema("start timestamp, a long, b long, c long, batch int").parquet(folder).drop("batch")

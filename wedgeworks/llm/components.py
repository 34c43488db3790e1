"""Connected components of a table of links, by contraction; nothing is gathered in the driver or in one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wedgeworks.llm.common import cut

#: Links up to which one partition holds them all: no exchange, and no hundreds of files with a few rows each.
FEW_LINKS = 200_000


def components(links: DataFrame) -> DataFrame:
    """(node, label) of every node that ``links`` (a, b: long) has; nodes share a label if and only if connected.

    Each round every node takes as parent the first of itself and its neighbours in an order, and links are mapped
    to parents; links within one parent go.  The first order is that of the ids, which contracts stars around their
    smallest node at once; the others are hashes, which about halve what is left.  Null ends and loops are ignored.
    Links are counted first, so they had better be stored; FEW_LINKS of them stay in one partition.
    """
    few = links.count() <= FEW_LINKS
    own = (lambda df: df.coalesce(1)) if few else (lambda df: df)
    order = lambda c, k: F.struct((F.col(c) if k == 0 else F.xxhash64(c, F.lit(k))).alias("o"), F.col(c).alias("node"))

    def tidy(df: DataFrame, a: Column, b: Column) -> DataFrame:
        return own(cut(df.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).where("a <> b").distinct()))

    todo = tidy(own(links).where("a is not null and b is not null"), F.col("a"), F.col("b"))
    steps: list[DataFrame] = []
    while not todo.isEmpty() or not steps:
        k = len(steps)
        both = todo.select(F.inline(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))))
        first = both.groupBy("a").agg(F.min(order("b", k)).alias("best"))
        step = own(cut(first.select(F.col("a").alias("node"), F.least(F.col("best"), order("a", k))["node"].alias("label"))))
        steps.append(step)
        left, right = step.toDF("a", "pa"), step.toDF("b", "pb")
        todo = tidy(todo.join(left, "a").join(right, "b"), F.col("pa"), F.col("pb"))
    found = steps.pop()
    while steps:
        step = steps.pop()
        on = found.toDF("label", "next")
        found = step.join(on, "label", "left").select("node", F.coalesce("next", "label").alias("label"))
    return found

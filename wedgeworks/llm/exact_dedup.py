"""Exact dedup: a tree merge of sorted digest runs, in DataFrame operations only.

Every row becomes one slim digest entry.  Entries are dealt to ``FAN_IN ** rounds`` runs by a hash of the row; a run is
a partition, sorted by digest.  In each binomial round, partitions whose numbers differ in one digit only exchange
parts of their runs: an entry goes to the partner that has, at this digit, the digit of the entry's digest.  There the
``FAN_IN`` sorted parts are merged into one run, in which each digest keeps its best row and its count.  After the last
round each partition has all of its digests.  So no run ever holds more than its share, and a digest that a third of
all rows share is one entry per run from the first merge on.

The way back is the same in two steps: what became of a digest goes to the runs that had it, and there to its rows.

Entries are equal only if SHA-256, XXH64 and byte length all agree, which is verified on every level since runs are
sorted and merged by the three together.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.llm.common import cut, text_or_empty, without_spaces

KEY = ["sha", "xx", "octets"]
#: Runs that meet in a round, as a power of two, and entries that a run is to have.
FAN_BITS = 3
FAN_IN = 1 << FAN_BITS
RUN_ROWS = 1_000_000


def digests(docs: DataFrame) -> DataFrame:
    """One slim entry per row: uid, doc_id, n_chars, and the three-part key of the text without white space."""
    plain = docs.select("doc_id", text_or_empty().alias("t"))
    plain = plain.withColumn("p", without_spaces(F.col("t")))
    return plain.select(
        F.monotonically_increasing_id().alias("uid"),
        "doc_id",
        F.char_length("t").cast("long").alias("n"),
        F.unhex(F.sha2("p", 256)).alias("sha"),
        F.xxhash64("p").alias("xx"),
        F.octet_length("p").alias("octets"),
    )


def rounds_for(rows: int) -> int:
    """Rounds, and digits of a run's number: as many as keep runs at RUN_ROWS entries or less."""
    rounds = 1
    while FAN_IN**rounds * RUN_ROWS < rows:
        rounds += 1
    return rounds


def dealt(entries: DataFrame, rounds: int) -> DataFrame:
    """Entries with the run they begin in."""
    return entries.withColumn("run", F.pmod(F.xxhash64("uid"), F.lit(FAN_IN**rounds)).cast("int"))


def merged(runs: DataFrame, rounds: int) -> DataFrame:
    """Entries go to the partition of their run's number, are sorted, and equal ones become one."""
    placed = runs.repartitionById(FAN_IN**rounds, "run").sortWithinPartitions("run", *KEY)
    return placed.groupBy("run", *KEY).agg(F.min("best").alias("best"), F.sum("size").alias("size"))


def leaf_runs(entries: DataFrame, rounds: int) -> DataFrame:
    """One row per run and key: ``best`` (the row that stays) and ``size``; entries are dealt.

    Best: most code points, then smallest doc_id (a null id last), then the first of rows that repeat entirely.
    """
    best = F.struct((-F.col("n")).alias("less"), F.col("doc_id").isNull().alias("no_id"), "doc_id", "uid").alias("best")
    return merged(entries.select("run", *KEY, best, F.lit(1).cast("long").alias("size")), rounds)


def merge_runs(runs: DataFrame, rounds: int) -> DataFrame:
    """Tree merge of leaf runs: one row per key with ``best`` and ``size`` over all runs."""
    for k in range(rounds):
        digit = lambda number: F.shiftright(number, FAN_BITS * k).bitwiseAND(F.lit(FAN_IN - 1)).cast("int")  # noqa: B023, E731
        to = F.col("run") + F.shiftleft(digit("xx") - digit("run"), FAN_BITS * k)
        runs = merged(runs.withColumn("run", to), rounds)
    return runs.drop("run")


def exact_dedup(docs: DataFrame) -> DataFrame:
    """Each row of ``docs`` (doc_id, text) with its group's keeper: doc_id, keep_id, group_size, kept, text_sha256.

    Null text counts as empty; rows that repeat with the same doc_id count as copies, of which one is kept.
    An empty table gives no rows; other columns are ignored.
    """
    entries = cut(digests(docs))
    rounds = rounds_for(entries.count())
    entries = dealt(entries, rounds)
    leaves = cut(leaf_runs(entries, rounds))
    groups = leaves.select("run", *KEY).join(merge_runs(leaves, rounds), KEY)
    return entries.join(groups, ["run", *KEY]).select(
        "doc_id",
        F.col("best.doc_id").alias("keep_id"),
        F.col("size").alias("group_size"),
        (F.col("best.uid") == F.col("uid")).alias("kept"),
        F.lower(F.hex("sha")).alias("text_sha256"),
    )


SQL = r"""
WITH d AS (
  SELECT doc_id, length(coalesce(text, '')) AS n,
         regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS p
  FROM documents)
SELECT doc_id,
       first_value(doc_id) OVER (PARTITION BY p ORDER BY n DESC, doc_id) AS keep_id,
       count(*) OVER (PARTITION BY p) AS group_size,
       row_number() OVER (PARTITION BY p ORDER BY n DESC, doc_id) = 1 AS kept,
       sha256(p) AS text_sha256
FROM d
"""

"""Graphs G1..G8 on the given tables, each with the SQL that says the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wedgeworks.operators.prepare import dictionary, simplify
from wedgeworks.sources.pairs import pairs_within


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def copurchase(spark: SparkSession, d: str) -> DataFrame:
    """G1: parts of one order."""
    return pairs_within(table(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def cosupply(spark: SparkSession, d: str) -> DataFrame:
    """G2: suppliers of one part."""
    return pairs_within(table(spark, d, "lineitem"), "l_partkey", "l_suppkey")


def purchase(spark: SparkSession, d: str) -> DataFrame:
    """G3: part, supplier and customer of one line, with disjoint ids."""
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    orders = table(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    ids = lines.join(orders, "l_orderkey").select((F.col("l_partkey") * 4).alias("p"), (F.col("l_suppkey") * 4 + 1).alias("s"), (F.col("o_custkey") * 4 + 2).alias("c"))
    each = F.explode(F.array(*(F.struct(F.col(x).alias("a"), F.col(y).alias("b")) for x, y in (("p", "s"), ("s", "c"), ("p", "c")))))
    return simplify(ids.select(each.alias("e")).select("e.a", "e.b"))


def handover_raw(spark: SparkSession, d: str) -> DataFrame:
    """Users of successive events, as they come: (a, b) with repeats and loops.

    Successors are found within days; a day's last event is followed by the first of the next day that has one, for
    which one row of each day is enough.
    """
    events = table(spark, d, "events").select("ts", "event_id", "user_id", F.to_date("ts").alias("day"))
    inside = Window.partitionBy("day").orderBy("ts", "event_id")
    firsts = events.groupBy("day").agg(F.min(F.struct("ts", "event_id", "user_id")).alias("f"))
    following = firsts.select("day", F.lead("f.user_id").over(Window.orderBy("day")).alias("tomorrow"))
    found = events.select("day", F.col("user_id").alias("a"), F.lead("user_id").over(inside).alias("next"), F.lead(F.lit(1)).over(inside).alias("has"))
    joined = found.join(following, "day").withColumn("b", F.when(F.col("has").isNotNull(), F.col("next")).otherwise(F.col("tomorrow")))
    return joined.where("b is not null").select("a", "b")


def handover(spark: SparkSession, d: str) -> DataFrame:
    """G4: users of successive events."""
    return simplify(handover_raw(spark, d))


def sameday(spark: SparkSession, d: str) -> DataFrame:
    """G5: customers who ordered on one date."""
    return pairs_within(table(spark, d, "orders"), "o_orderdate", "o_custkey")


def link_targets(spark: SparkSession, d: str) -> DataFrame:
    """(host, target): what the pages of a host link to."""
    pages = table(spark, d, "pages")
    host = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)
    found = pages.select(host.alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="(/[^"]*)"'), F.lit(1))).alias("target"))
    return found.distinct()


def colink(spark: SparkSession, d: str) -> DataFrame:
    """G6: link targets on pages of one host."""
    targets = link_targets(spark, d)
    ids = dictionary(targets, "target", ordered=True)
    return pairs_within(targets.join(ids, targets.target == ids.value).select("host", "id"), "host", "id")


def same_text(spark: SparkSession, d: str) -> DataFrame:
    """G7: documents of equal text.  Texts meet by hash and are then compared."""
    docs = table(spark, d, "documents").where("text is not null").select("doc_id", "text", F.xxhash64("text").alias("h"))
    many = docs.groupBy("h").count().where("count > 1").select("h")
    some = docs.join(many, "h")
    both = some.select("h", F.col("doc_id").alias("src"), F.col("text").alias("x")).join(some.select("h", F.col("doc_id").alias("dst"), F.col("text").alias("y")), "h")
    return both.where("src < dst and x = y").select("src", "dst")


def similar_vectors(spark: SparkSession, d: str, least: float = 0.3) -> DataFrame:
    """G7: vectors with a cosine above ``least``; compares all pairs, for small tables."""
    vectors = table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    size = F.sqrt(F.aggregate("x", F.lit(0.0), lambda acc, x: acc + x * x))
    unit = vectors.select("vec_id", F.transform("x", lambda x: x / size).alias("x"))
    both = unit.toDF("src", "x").crossJoin(unit.toDF("dst", "y")).where("src < dst")
    cosine = F.aggregate(F.zip_with("x", "y", lambda a, b: a * b), F.lit(0.0), lambda acc, x: acc + x)
    return both.where(cosine > least).select("src", "dst")


def hub(spark: SparkSession, d: str) -> DataFrame:
    """G8: customers with their regions, and with customers of the same date and top priority."""
    customers, nations = table(spark, d, "customer"), table(spark, d, "nation")
    home = customers.join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    regional = home.select((F.col("n_regionkey").cast("long") * 4).alias("a"), (F.col("c_custkey") * 4 + 1).alias("b"))
    urgent = table(spark, d, "orders").where(F.col("o_orderpriority").startswith("1-")).select("o_orderdate", (F.col("o_custkey") * 4 + 1).alias("id"))
    return simplify(regional.unionByName(pairs_within(urgent, "o_orderdate", "id").toDF("a", "b")))


GRAPHS = {"g1": copurchase, "g2": cosupply, "g3": purchase, "g4": handover, "g5": sameday, "g6": colink, "g7": same_text, "g8": hub}

_PAIRS = "SELECT DISTINCT a.{v} AS src, b.{v} AS dst FROM {t} a JOIN {t} b ON a.{k} = b.{k} AND a.{v} < b.{v}"
HANDOVER_RAW_SQL = "SELECT user_id AS a, b FROM (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS b FROM events) WHERE b IS NOT NULL"
_TARGETS = """(SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host,
  unnest(regexp_extract_all(html, 'href="(/[^"]*)"', 1)) AS target FROM pages)"""
_LINKED = f"(SELECT host, dense_rank() OVER (ORDER BY target) AS id FROM {_TARGETS})"

SQL = {
    "g1": _PAIRS.format(v="l_partkey", t="lineitem", k="l_orderkey"),
    "g2": _PAIRS.format(v="l_suppkey", t="lineitem", k="l_partkey"),
    "g3": """SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (
      SELECT 4 * l_partkey AS a, 4 * l_suppkey + 1 AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey
      UNION ALL SELECT 4 * l_suppkey + 1, 4 * o_custkey + 2 FROM lineitem JOIN orders ON l_orderkey = o_orderkey
      UNION ALL SELECT 4 * l_partkey, 4 * o_custkey + 2 FROM lineitem JOIN orders ON l_orderkey = o_orderkey)""",
    "g4": f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM ({HANDOVER_RAW_SQL}) WHERE a <> b",
    "g5": _PAIRS.format(v="o_custkey", t="orders", k="o_orderdate"),
    "g6": _PAIRS.format(v="id", t=_LINKED, k="host"),
    "g7": _PAIRS.format(v="doc_id", t="documents", k="text"),
    "g8": """SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (
      SELECT CAST(n_regionkey AS BIGINT) * 4 AS a, c_custkey * 4 + 1 AS b FROM customer JOIN nation ON c_nationkey = n_nationkey
      UNION ALL SELECT x.o_custkey * 4 + 1, y.o_custkey * 4 + 1 FROM orders x JOIN orders y
        ON x.o_orderdate = y.o_orderdate AND x.o_custkey < y.o_custkey
        WHERE x.o_orderpriority LIKE '1-%' AND y.o_orderpriority LIKE '1-%')""",
}

#: Triangles of a graph ``g``.
TRIANGLES = "SELECT x.src AS a, x.dst AS b, y.dst AS c FROM g x JOIN g y ON x.dst = y.src JOIN g z ON z.src = x.src AND z.dst = y.dst"


def with_graph(name: str, select: str) -> str:
    """SQL over the graph as g and its triangles as t."""
    return f"WITH g AS ({SQL[name]}), t AS ({TRIANGLES}) {select}"

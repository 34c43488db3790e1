"""What a plan does to its subproblems, rounds and mappers, counted over real edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from wedgeworks.functions.algebra import LexSchedule, lex_rank_sql, unpack_columns
from wedgeworks.functions.coloring import bands
from wedgeworks.plans.plan import TrianglePlan
from wedgeworks.plans.rounds import colored, subproblem_keys


def round_sql(plan: TrianglePlan, i: str = "i", j: str = "j", k: str = "k") -> str:
    """A subproblem's round, from its colours."""
    if isinstance(plan.schedule, LexSchedule):
        return f"cast({lex_rank_sql(i, j, k, plan.rho)} div {plan.schedule.chunk(plan.rho)} as int)"
    return f"cast(({i} + {j} + if({k} >= 0, {k}, 0)) % {plan.rounds} as int)"


def held_colours(vertices: DataFrame, name: str, plan: TrianglePlan) -> DataFrame:
    """One row: ``held``, the colours (rho at most) that the vertices in a column have."""
    colours = plan.coloring.attach(vertices.where(F.col(name).isNotNull()), name, "colour")
    return colours.agg(F.collect_set("colour").alias("held"))


def key_table(spark: SparkSession, plan: TrianglePlan, held: DataFrame | None = None) -> DataFrame:
    """(round, i, j, k) of all subproblems, made by Spark; with ``held`` only those of colours that vertices have."""
    n = plan.rho
    pairs = spark.range(n).select(F.col("id").cast("int").alias("i")).select("i", F.explode(F.expr(f"filter(sequence(0, {n - 1}), x -> x > i)")).alias("j"))
    none = "array(-1)" if plan.method != "vtp" else "cast(array() as array<int>)"
    rows = pairs.select("i", "j", F.explode(F.expr(f"concat({none}, filter(sequence(0, {n - 1}), x -> x > j))")).alias("k"))
    if held is not None:
        rows = rows.crossJoin(F.broadcast(held)).where("array_contains(held, i) and array_contains(held, j) and (k < 0 or array_contains(held, k))")
    return rows.select(F.expr(round_sql(plan)).alias("round"), "i", "j", "k")


def reducer_loads(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """(round, i, j, k, n): edges of each subproblem that gets any."""
    copies = colored(oriented, plan).select(F.explode(subproblem_keys(plan, None)).alias("sp"))
    counted = copies.groupBy("sp").agg(F.count("*").alias("n"))
    return counted.select(*unpack_columns("sp", plan.rho), "n").select(F.expr(round_sql(plan)).alias("round"), "i", "j", "k", "n")


def round_space(loads: DataFrame) -> DataFrame:
    """(round, rows): what each round ships."""
    return loads.groupBy("round").agg(F.sum("n").alias("rows"))


def round_balance(spark: SparkSession, plan: TrianglePlan, held: DataFrame | None = None) -> DataFrame:
    """(round, n, deviation): subproblems of each round (of colours that vertices have), and how far from the average."""
    counted = key_table(spark, plan, held).groupBy("round").agg(F.count("*").alias("n"))
    every = spark.range(plan.rounds).select(F.col("id").cast("int").alias("round"))
    filled = every.join(F.broadcast(counted), "round", "left").select("round", F.coalesce("n", F.lit(0)).cast("long").alias("n"))
    whole = F.sum("n").over(Window.partitionBy(F.lit(0)))  # one row a round
    return filled.withColumn("deviation", F.round(F.col("n") - whole / F.lit(plan.rounds), 9))


def mapper_fanout(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """(round, least, most, total): copies that an edge makes in a round."""
    rows = colored(oriented, plan).withColumn("sps", subproblem_keys(plan, None))
    n = plan.rho
    i, j, k = f"((x div {n + 1}) div {n})", f"((x div {n + 1}) % {n})", f"(x % {n + 1} - 1)"
    rounds = rows.select("lo", "hi", F.expr(f"transform(sps, x -> {round_sql(plan, i, j, k)})").alias("own"))
    each = rounds.select(F.explode(F.sequence(F.lit(0), F.lit(plan.rounds - 1))).alias("round"), "own")
    copies = each.select("round", F.size(F.expr("filter(own, x -> x = round)")).cast("long").alias("c"))
    return copies.groupBy("round").agg(F.min("c").alias("least"), F.max("c").alias("most"), F.sum("c").alias("total"))


def load_skew(loads: DataFrame) -> DataFrame:
    """One row: how much the last reducer has more than the others."""
    return loads.agg(
        F.count("*").alias("subproblems"),
        F.max("n").alias("most"),
        F.round(F.avg("n"), 9).alias("average"),
        F.round(F.max("n") / F.avg("n"), 9).alias("ratio"),
        F.round(F.percentile("n", 0.5), 9).alias("p50"),
        F.round(F.percentile("n", 0.95), 9).alias("p95"),
        F.round(F.percentile("n", 0.99), 9).alias("p99"),
    )


def classes(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """(ci, cj, n): edges of each pair of colours."""
    return colored(oriented, plan).groupBy("ci", "cj").agg(F.count("*").alias("n"))


def class_second_moment(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """One row: the sum of squared class sizes, expected to be of order E m."""
    return classes(oriented, plan).agg(F.sum(F.col("n") * F.col("n")).alias("second_moment"), F.sum("n").alias("edges"))


def work(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """One row: the sum over subproblems of edges ** 1.5, and the wedges that are looked at."""
    loads = reducer_loads(oriented, plan).agg(F.round(F.sum(F.pow("n", F.lit(1.5))), 3).alias("work"))
    fans = colored(oriented, plan).select(F.explode(subproblem_keys(plan, None)).alias("sp"), "lo").groupBy("sp", "lo").agg(F.count("*").alias("d"))
    wedges = fans.agg(F.coalesce(F.sum(F.expr("d * (d - 1) div 2")), F.lit(0)).alias("wedges"))
    return loads.crossJoin(wedges)


def load_breakdown(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """(ci, cj, low_low, mixed, high_high): edges by the degrees of their ends, high above sqrt(E)."""
    limit = bands(plan.edges, plan.m)[0]
    high = (F.col("deg_lo") > limit).cast("int") + (F.col("deg_hi") > limit).cast("int")
    rows = colored(oriented, plan).withColumn("high", high)
    count = lambda n: F.sum((F.col("high") == n).cast("long"))
    return rows.groupBy("ci", "cj").agg(count(0).alias("low_low"), count(1).alias("mixed"), count(2).alias("high_high"))


def triangle_ceiling(owned: DataFrame, loads: DataFrame, plan: TrianglePlan) -> DataFrame:
    """(i, j, k, n, triangles, share): triangles of each subproblem against edges ** 1.5."""
    hits = owned.groupBy("sp").agg(F.count("*").alias("triangles")).select(*unpack_columns("sp", plan.rho), "triangles")
    joined = loads.join(hits, ["i", "j", "k"], "left").withColumn("triangles", F.coalesce("triangles", F.lit(0)))
    return joined.select("i", "j", "k", "n", "triangles", F.round(F.col("triangles") / F.pow("n", F.lit(1.5)), 9).alias("share"))


def check_exact(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: rows of each (a, b, c) that the other lacks, and rows that repeat."""
    extra = a.exceptAll(b).agg(F.count("*").alias("extra"))
    missing = b.exceptAll(a).agg(F.count("*").alias("missing"))
    return extra.crossJoin(missing)

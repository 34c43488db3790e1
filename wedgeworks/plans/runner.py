"""Runs the rounds of a plan one after the other; each is committed on its own and skipped when it is there."""

from __future__ import annotations

import time
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wedgeworks.functions import algebra
from wedgeworks.functions.algebra import LexSchedule
from wedgeworks.operators.solve import fitting, ordered, solve_round
from wedgeworks.plans.plan import TrianglePlan
from wedgeworks.plans.rounds import colored, in_lex_round, subproblem_keys
from wedgeworks.session import cut


def exists(spark: SparkSession, path: str) -> bool:
    """By Spark's own file systems, so any path that Spark reads will do."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsc.hadoopConfiguration()).exists(target)


@dataclass
class RoundRow:
    round: int
    subproblems: int
    shuffled_rows: int
    shuffled_bytes: int | None
    triangles: int
    seconds: float
    map_s: float | None = None
    reduce_s: float | None = None
    skipped: bool = False


@dataclass
class RunReport:
    rows: list[RoundRow] = field(default_factory=list)
    stopped: str = ""

    @property
    def triangles(self) -> int:
        return sum(r.triangles for r in self.rows)

    @property
    def seconds(self) -> float:
        return sum(r.seconds for r in self.rows)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([asdict(r) for r in self.rows], "round int, subproblems long, shuffled_rows long, shuffled_bytes long, triangles long, seconds double, map_s double, reduce_s double, skipped boolean")


def stages_since(spark: SparkSession, first: int) -> list[dict]:
    """Shuffle bytes and times of all stages from number ``first`` on, from the status store of a classic session."""
    last = next_stage(spark)
    if min(first, last) < 0:
        return []
    store, found = spark.sparkContext._jsc.sc().statusStore(), []
    for k in range(first, last):
        try:
            s = store.lastStageAttempt(k)
        except Exception:  # noqa: BLE001  a stage that was never submitted
            continue
        found.append({"id": k, "write": s.shuffleWriteBytes(), "records": s.shuffleWriteRecords(), "run_ms": s.executorRunTime(), "map": s.shuffleWriteBytes() > 0})
    return found


def next_stage(spark: SparkSession) -> int:
    try:
        return spark.sparkContext._jsc.sc().dagScheduler().nextStageId()
    except Exception:  # noqa: BLE001  not a classic session
        return -1


def class_sizes(oriented: DataFrame, plan: TrianglePlan) -> DataFrame:
    """(ci, cj, n) of the edges, counted once for all rounds."""
    return cut(colored(oriented, plan).groupBy("ci", "cj").agg(F.count("*").alias("n")))


def shipped_rows(classes: DataFrame, plan: TrianglePlan, r: int) -> int:
    """What a round ships, exactly, from the sizes of the classes."""
    keys = subproblem_keys(plan, r)
    if isinstance(plan.schedule, LexSchedule):
        keys = F.filter(keys, lambda sp: in_lex_round(sp, plan, r))
    return classes.agg(F.coalesce(F.sum(F.col("n") * F.size(keys)), F.lit(0)).alias("n")).first()["n"]


def run_rounds(oriented: DataFrame, plan: TrianglePlan, sink: str, start: int = 0, budget: float | None = None, solver: str = "sql") -> RunReport:
    """Write the triangles (a, b, c, ttype) of each round to ``sink/round=r`` and a line of the report beside it.

    A round whose line is there is skipped, so a run that broke off goes on where it was.  With ``budget`` seconds
    the run stops between rounds once they are used up.
    """
    spark = oriented.sparkSession
    plan.check_space()
    report, sizes = RunReport(), None
    counts = algebra.in_rounds(plan.rho, plan.rounds) if plan.method == "mrcp" and isinstance(plan.schedule, algebra.ModSchedule) else None
    for r in range(start, plan.rounds):
        line = f"{sink}/_report/round={r}"
        if exists(spark, f"{line}/_SUCCESS"):
            old = spark.read.json(line).first().asDict()
            report.rows.append(RoundRow(**{k: old.get(k) for k in RoundRow.__dataclass_fields__} | {"skipped": True}))
            continue
        if budget is not None and report.seconds >= budget:
            report.stopped = f"before round {r}"
            return report
        if sizes is None:
            sizes, solver = class_sizes(oriented, plan), fitting(oriented, plan, solver)
        first, began = next_stage(spark), time.time()
        path = f"{sink}/round={r}"
        ordered(solve_round(oriented, plan, r, solver), "ttype").write.mode("overwrite").parquet(path)
        took = time.time() - began
        stages = stages_since(spark, first) if first >= 0 else []
        row = RoundRow(
            r,
            counts[r] if counts else len(plan.keys(r)),
            shipped_rows(sizes, plan, r),
            sum(s["write"] for s in stages) if stages else None,
            spark.read.parquet(path).count(),
            took,
            sum(s["run_ms"] for s in stages if s["map"]) / 1000 if stages else None,
            sum(s["run_ms"] for s in stages if not s["map"]) / 1000 if stages else None,
        )
        spark.createDataFrame([asdict(row)], report_schema()).coalesce(1).write.mode("overwrite").json(line)
        report.rows.append(row)
    return report


def report_schema() -> str:
    return "round int, subproblems long, shuffled_rows long, shuffled_bytes long, triangles long, seconds double, map_s double, reduce_s double, skipped boolean"


def read_rounds(spark: SparkSession, sink: str) -> DataFrame:
    """Triangles of all committed rounds, with ``round``."""
    return spark.read.option("basePath", sink).parquet(f"{sink}/round=*")

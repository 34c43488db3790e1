import math

import pytest
from pyspark.sql import functions as F

from wedgeworks.operators import baselines
from wedgeworks.operators.prepare import orient
from wedgeworks.plans import costmodel as cost
from wedgeworks.plans.plan import plan_triangles
from wedgeworks.plans.runner import read_rounds, run_rounds
from wedgeworks.session import cut
from wedgeworks.sources import files, graphs
from wedgeworks.streaming import streams

SF = "/root/testdata/sf0.001"


def test_rounds_resume_and_stop(spark, tmp_path):
    edges = cut(graphs.handover(spark, SF))
    ready, plan = cut(orient(edges)), plan_triangles(edges, rho=4, rounds=4)
    sink = str(tmp_path / "run")
    first = run_rounds(ready, plan, sink, budget=0.0)
    assert first.stopped == "before round 0" and not first.rows
    half = run_rounds(ready, plan, sink, budget=1e-9)
    assert len(half.rows) == 1 and half.stopped
    full = run_rounds(ready, plan, sink)
    assert [r.skipped for r in full.rows] == [True, False, False, False]
    assert full.triangles == read_rounds(spark, sink).count() == baselines.join_triangles(edges).count()
    assert sum(r.shuffled_rows for r in full.rows) == plan.shipped()
    assert sum(r.subproblems for r in full.rows) == 10
    assert read_rounds(spark, sink).select("a", "b", "c").distinct().count() == full.triangles
    report = full.frame(spark)
    assert report.count() == 4 and any(r.shuffled_bytes for r in full.rows)
    import shutil

    shutil.rmtree(tmp_path / "run" / "_report" / "round=2")
    again = run_rounds(ready, plan, sink)
    assert [r.skipped for r in again.rows] == [True, True, False, True] and again.triangles == full.triangles


def test_cost_model():
    p = cost.CostParams(disk=1e7, network=2e7, crossing=0.9, start_fixed=3, start_each=0.5)
    for r in (1, 3, 31):
        assert math.isclose(cost.cost_total(40, 80, 1e9, 31, r, p), cost.cost_total_simplified(40, 80, 1e9, 31, r, p))
    step = cost.cost_total(40, 80, 1e9, 31, 9, p) - cost.cost_total(40, 80, 1e9, 31, 8, p)
    assert math.isclose(step, cost.marginal_round_cost(40, 80, 1e9, p), rel_tol=1e-6)
    fixed, each = cost.fit_rounds({r: 100 + 45 * r for r in (1, 4, 8, 31)} | {2: 1e6})
    assert math.isclose(fixed, 100) and math.isclose(each, 45)


def test_bounds():
    n = 100
    edges, triangles = math.comb(n, 2), math.comb(n, 3)
    for m in (50, 500, 5000):
        rounds = cost.upper_rounds(edges, edges, m)
        assert cost.round_lower_bound(triangles, edges, m) <= rounds
        assert cost.optimality(math.ceil(rounds), triangles, edges, m) < 12
    assert cost.hp_failure_bound(1e6, cost.hp_min_memory(1e6, 1.0)) == pytest.approx(1e-6)
    assert cost.hp_failure_bound(1e6, 10) == 1.0
    assert cost.expected_load("vtp", 144, 12) == 9 and cost.speedup({20: 10.0, 40: 5.0})[40] == 2
    assert cost.relative({"mrcp": 92, "vtp": 302})["vtp"] == pytest.approx(3.28, abs=0.01)
    assert cost.one_round_space_bound(100, 100) == 1e5 and cost.triangle_ceiling(100) == 1000


def test_expected_loads_over_seeds(spark):
    from wedgeworks.operators import measures

    edges = cut(graphs.copurchase(spark, SF))
    ready, n = cut(orient(edges)), 8899
    triples, pairs = [], []
    for seed in range(42, 48):
        loads = measures.reducer_loads(ready, plan_triangles(edges, rho=6, rounds=1, seed=seed)).groupBy((F.col("k") < 0).alias("pair")).agg(F.avg("n").alias("n"))
        for r in loads.collect():
            (pairs if r.pair else triples).append(r.n)
    assert abs(sum(triples) / 6 / cost.expected_load("triple", n, 6) - 1) < 0.05
    assert abs(sum(pairs) / 6 / cost.expected_load("pair", n, 6) - 1) < 0.05


def test_sources_and_sinks(spark, tmp_path):
    (tmp_path / "e.csv").write_text("1,2\n2,3\n")
    (tmp_path / "e.txt").write_text("# list\n1\t2\n2  3\n\n")
    (tmp_path / "e.json").write_text('{"a": 1, "b": 2}\n{"a": 2, "b": 3}\n')
    want = [(1, 2), (2, 3)]
    for df in (files.from_csv(spark, str(tmp_path / "e.csv")), files.from_text(spark, str(tmp_path / "e.txt")), files.from_json(spark, str(tmp_path / "e.json")), files.from_pairs(spark, want)):
        assert sorted(map(tuple, df.collect())) == want
    df.write.parquet(str(tmp_path / "p"))
    assert files.from_parquet(spark, str(tmp_path / "p")).count() == 2
    files.write_by_round(df.withColumn("round", F.lit(1)), str(tmp_path / "r"))
    files.write_csv(df, str(tmp_path / "c"))
    files.discard(df)
    assert spark.read.parquet(str(tmp_path / "r")).where("round = 1").count() == 2
    files.register_views(spark, SF, ["region"])
    assert spark.table("region").count() == 5


def test_incremental_batches(spark, tmp_path):
    own = streams.IncrementalTriangles(spark, str(tmp_path))
    edges = [(1, 2), (2, 3), (1, 3), (3, 4), (2, 4), (1, 4), (4, 5)]
    for number, some in enumerate((edges[:2], edges[2:4], edges[3:], [])):
        own(spark.createDataFrame(some, "src long, dst long"), number)
        own(spark.createDataFrame(some, "src long, dst long"), number)  # a batch that is run again
    got = sorted((r.a, r.b, r.c) for r in own.triangles().collect())
    assert got == [(1, 2, 3), (1, 2, 4), (1, 3, 4), (2, 3, 4)]


def test_state_across_batches(spark, tmp_path):
    from datetime import datetime, timedelta

    source = tmp_path / "in"
    base = datetime(2024, 1, 1)
    rows = [(i, base + timedelta(minutes=i), 10 + i, "view", 0.0, "{}") for i in range(6)]
    for k in range(3):
        spark.createDataFrame(rows[2 * k : 2 * k + 2], streams.EVENTS).coalesce(1).write.mode("append").parquet(str(source))
    stream = spark.readStream.schema(streams.EVENTS).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(source))
    got = sorted((r.a, r.b) for r in streams.run_to_table(streams.successors(stream)).collect())
    assert got == [(10 + i, 11 + i) for i in range(5)]


def test_late_rows_are_counted(spark, tmp_path):
    from datetime import datetime, timedelta

    base = datetime(2024, 1, 1)
    source = tmp_path / "late"
    for k, hours in enumerate(((0, 30), (31, 32), (1, 33))):
        spark.createDataFrame([(base + timedelta(hours=h), 1, 2) for h in hours], "ts timestamp, a long, b long").coalesce(1).write.mode("append").parquet(str(source))
        import time

        time.sleep(1.1)
    stream = spark.readStream.schema("ts timestamp, a long, b long").option("maxFilesPerTrigger", 1).parquet(str(source))
    counted = streams.edge_windows(stream, "1 hour")
    query = counted.writeStream.format("memory").queryName("late_windows").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    assert streams.late_rows(query) >= 1

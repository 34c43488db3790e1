import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.test_triangles import complete, frame, slow
from wedgeworks.functions import algebra
from wedgeworks.operators import local, solve
from wedgeworks.operators.prepare import orient
from wedgeworks.plans.plan import plan_triangles
from wedgeworks.session import cut

METHODS = ((2, "mrcp"), (5, "mrcp"), (5, "tsp"), (5, "vtp"), (3, "vtp"))


@pytest.mark.parametrize("pairs", [1 << 26, 0])
@pytest.mark.parametrize("rho, method", METHODS)
def test_subproblems_own_each_triangle_once(monkeypatch, pairs, rho, method):
    monkeypatch.setattr(local, "MOST_PAIRS", pairs)
    monkeypatch.setattr(local, "BLOCK", 50)
    r = random.Random(5)
    edges = [(a, b) for a, b in complete(40) if r.random() < 0.5]
    colour = [r.randrange(rho) for _ in range(40)]
    got = []
    for key in algebra.keys(rho, method):
        own, inner = {c for c in key if c >= 0}, key[2] < 0 or method == "vtp"
        mine = np.array([(a, b, colour[a] * rho + colour[b]) for a, b in edges if {colour[a], colour[b]} <= own and (inner or colour[a] != colour[b])]).reshape(-1, 3)
        if len(mine):
            for cone, piv1, piv2, kind in local.within(algebra.pack(*key, rho), *mine.T.copy(), rho, method):
                got += [tuple(sorted(map(int, t))) for t in zip(cone, piv1, piv2)]
                assert [len({colour[v] for v in t}) for t in zip(cone, piv1, piv2)] == kind.tolist()
    assert sorted(got) == slow(edges)


def test_local_solver_equals_joins(spark):
    r = random.Random(5)
    edges = frame(spark, [e for e in complete(30) if r.random() < 0.5])
    ready = cut(orient(edges))
    for options in ({"rho": 5, "rounds": 2, "even": True}, {"rho": 4, "method": "vtp"}):
        plan = plan_triangles(edges, **options)
        joined = cut(solve.all_rounds(ready, plan))
        got = cut(solve.all_rounds(ready, plan, "local"))
        rows = lambda df: sorted(map(tuple, solve.ordered(df, "sp", "round", "ttype").collect()))
        assert rows(got) == rows(joined), options
        by = solve.count_triangles(edges, ["round", "ttype"], "local", **options)
        assert sorted(map(tuple, by.collect())) == sorted(map(tuple, joined.groupBy("round", "ttype").count().collect())), options
        own = solve.digest(solve.ordered(joined))
        assert sorted(map(tuple, solve.digest_triangles(edges, **options).collect())) == sorted(map(tuple, own.collect())), options


def test_dense_graph_ships_no_wedges(spark):
    """Wedges of a complete graph stay in the workers: no join is left in the plan, and counts are exact."""
    edges = cut(spark.range(300).toDF("src").join(spark.range(300).toDF("dst")).where("src < dst"))
    plan = plan_triangles(edges, rho=3, rounds=1)
    text = local.solve_local(cut(orient(edges)), plan, 0, "count")._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in text
    assert solve.count_triangles(edges, solver="local", rho=3, rounds=1).first()["triangles"] == 300 * 299 * 298 // 6


def test_what_a_worker_cannot_hold_is_joined(spark, monkeypatch):
    edges = frame(spark, complete(12))
    plan = plan_triangles(edges, rho=3, rounds=1)
    ready = cut(orient(edges))
    assert solve.fitting(ready, plan, "local") == "local" and local.fits_worker(ready, plan)
    monkeypatch.setattr(local, "MOST_EDGES", 10)
    assert solve.fitting(ready, plan, "local") == "sql"
    assert solve.count_triangles(edges, solver="local", rho=3, rounds=1).first()["triangles"] == 220
    assert solve.digest_triangles(edges, rho=3, rounds=1).agg(F.sum("triangles")).first()[0] == 220
    assert np.iinfo(np.int64).max > local.PRIME


def test_schedules_and_bounds_follow_the_table(spark, tmp_path):
    """Queries of schedules, costs and bounds read a given table: other rows, other results, equal to their SQL."""
    import duckdb

    from wedgeworks.queries import ORACLES, QUERIES

    (tmp_path / "few").mkdir()
    duckdb.execute(f"COPY (SELECT * FROM '/root/testdata/sf0.001/lineitem.parquet' WHERE l_partkey IN (1, 2, 3, 4, 5)) TO '{tmp_path}/few/lineitem.parquet'")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/few/lineitem.parquet'")
    for name in ("sched_keys", "sched_lex", "sched_kr_r5", "expected_loads", "cost_long_vs_short", "colour_counts"):
        got = QUERIES[name](spark, str(tmp_path / "few"))
        want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({ORACLES[name]})").fetchall()
        rows = sorted(map(tuple, got.collect()))
        assert rows == sorted(want), name
        if name == "sched_keys":
            assert len(rows) < 286

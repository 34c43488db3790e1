"""The plain join, dealt to cells: same triangles, and no wedge is shipped."""

import random

from tests.test_triangles import complete, frame, slow
from wedgeworks.operators import baselines
from wedgeworks.operators.prepare import orient
from wedgeworks.session import cut


def test_cells_hold_each_triangle_once_and_ship_no_wedges(spark, monkeypatch):
    r = random.Random(11)
    edges = [e for e in complete(40) if r.random() < 0.5] + [(0, v) for v in range(40, 80)]
    ready = cut(orient(frame(spark, edges)))
    monkeypatch.setattr(baselines, "CELL", 200)
    for buckets in ((1, 8), (3, 8), (5, 8), (1, 1)):
        monkeypatch.setattr(baselines, "BUCKETS", buckets)
        found = baselines.join_triangles(frame(spark, edges), ready)
        assert sorted(map(tuple, found.collect())) == slow(edges), buckets
        plan = found._jdf.queryExecution().executedPlan().toString()
        if buckets[1] > 1:
            wedge = plan[: plan.index("LeftSemi")]
            assert "Exchange hashpartitioning(piv1" not in plan and "SortMergeJoin" not in plan, wedge


def test_edges_are_dealt_in_arrays(spark):
    """One exchange row for many edges of one cell and role; ids beyond 31 bits and below zero come back as they are."""
    r = random.Random(3)
    edges = [e for e in complete(40) if r.random() < 0.6]
    for first, each in ((0, 1), (-20, 1), (1 << 40, 1 << 33)):
        ids = [(first + a * each, first + b * each) for a, b in edges]
        found = baselines.join_triangles(frame(spark, ids))
        assert sorted(map(tuple, found.collect())) == [tuple(first + v * each for v in t) for t in slow(edges)]
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert "Generate inline" in plan and plan.index("Generate inline") < plan.index("Exchange")
        pieces = baselines.bucketed(cut(orient(frame(spark, ids))), 3, each == 1)
        assert pieces.count() <= 9 * 8 and pieces.selectExpr("sum(size(lo))").first()[0] == len(edges)
    assert baselines.join_triangles(frame(spark, [(1, 2)]).where("false")).count() == 0

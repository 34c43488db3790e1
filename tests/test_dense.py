"""Sums that are made without wedges, pieces that copies are shipped in, and subproblems that are split."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.test_triangles import complete, frame, slow
from wedgeworks.functions import algebra
from wedgeworks.operators import local, solve
from wedgeworks.operators.prepare import orient
from wedgeworks.plans.plan import plan_triangles
from wedgeworks.session import cut


@pytest.mark.parametrize("first, each", [(0, 1), (20_000_000, 11), (1 << 33, 5), (-70, 1)])
@pytest.mark.parametrize("rho, method", [(2, "mrcp"), (5, "tsp"), (4, "vtp")])
def test_rows_of_bits_sum_up_what_wedges_do(monkeypatch, first, each, rho, method):
    r = random.Random(7)
    edges = [(first + a * each, first + b * each) for a, b in complete(130) if r.random() < 0.6]
    colour = {v: r.randrange(rho) for e in edges for v in e}
    monkeypatch.setattr(local, "WORDS", 40)
    sums, counts = {}, {}
    for words in (1000, 0):  # all by bits, all by wedges
        monkeypatch.setattr(local, "WORDS_A_WEDGE", words)
        parts, checks, kinds = np.zeros(15, np.int64), np.zeros(15, np.int64), np.zeros(8, np.int64)
        for key in algebra.keys(rho, method):
            own, inner = {c for c in key if c >= 0}, key[2] < 0 or method == "vtp"
            mine = np.array([(a, b, colour[a] * rho + colour[b]) for a, b in edges if {colour[a], colour[b]} <= own and (inner or colour[a] != colour[b])]).reshape(-1, 3)
            if len(mine):
                sub = local.Subproblem(algebra.pack(*key, rho), *mine.T.copy(), rho, method)
                assert sub.dense() == bool(words and sub.wedges)
                some, mixed = sub.digest()
                parts, checks, kinds = parts + some, checks + mixed, kinds + sub.counts(8)
        sums[words], counts[words] = (parts.tolist(), checks.tolist()), kinds.tolist()
    assert sums[0] == sums[1000] and counts[0] == counts[1000]
    assert sum(counts[0]) == len(slow(edges))


def test_pieces_come_back_as_they_were():
    r = np.random.default_rng(3)
    for low, high, n in ((0, 1 << 20, 1000), (-(1 << 40), 1 << 61, 77), (5, 6, 1), (-(2**31) + 1, 2**31 - 1, 500)):
        lo, hi = np.sort(r.integers(low, high, n)), r.integers(low, high, n)
        got = local.decode(local.encode(lo, hi), n)
        assert got[0].tolist() == lo.tolist() and got[1].tolist() == hi.tolist()


def test_what_a_worker_cannot_hold_is_split(spark, monkeypatch):
    """Too large subproblems are not joined, and their triangles keep the types and rounds of the plan's own colours."""
    r = random.Random(5)
    edges = frame(spark, [e for e in complete(40) if r.random() < 0.5])
    ready = cut(orient(edges))
    for options in ({"rho": 4, "rounds": 2}, {"rho": 4, "method": "tsp"}, {"rho": 3, "method": "vtp"}, {"rho": 3, "rounds": 2, "coloring": "balanced"}):
        plan = plan_triangles(edges, **options)
        joined = cut(solve.all_rounds(ready, plan))
        want = Counter({(row["round"], row["ttype"]): row["count"] for row in joined.groupBy("round", "ttype").count().collect()})
        with monkeypatch.context() as few:
            few.setattr(local, "MOST_EDGES", 60)
            fine = local.fine_enough(ready, plan)
            assert fine.rho > plan.rho and local.fits_worker(ready, fine)
            got = {(row["round"], row["ttype"]): row["triangles"] for row in solve.count_triangles(edges, ["round", "ttype"], "local", **options).collect()}
            assert got == want, options
            rows = lambda df: sorted(map(tuple, df.collect()))
            assert rows(solve.digest_triangles(edges, **options)) == rows(solve.digest(solve.ordered(joined))), options
            assert rows(solve.enumerate_triangles(edges, solver="local", **options)) == rows(solve.ordered(joined)), options
            by = solve.ordered(joined).select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").count()
            assert rows(solve.triangles_of_vertices(edges, **options)) == rows(by), options


def test_rounds_take_pieces_that_are_made_once_and_empty_rounds_take_none(spark, monkeypatch):
    """40 rounds of 4 colours: the sums of colours are few, so most rounds have no subproblem, and no job."""
    r = random.Random(5)
    edges = [e for e in complete(30) if r.random() < 0.5]
    ran, made, own, cut_up = [], [], solve.solve_local, local.pieces
    monkeypatch.setattr(solve, "solve_local", lambda *a, **k: ran.append(a[2]) or own(*a, **k))
    monkeypatch.setattr(local, "pieces", lambda *a: made.append(a) or cut_up(*a))
    for schedule in ("mod", "lex"):
        plan = plan_triangles(frame(spark, edges), rho=4, rounds=40, schedule=schedule)
        assert plan.busy() == [q for q in range(40) if plan.keys(q)]
        ran.clear(), made.clear()
        found = solve.digest_triangles(frame(spark, edges), rho=4, rounds=40, schedule=schedule)
        assert found.agg(F.sum("triangles")).first()[0] == len(slow(edges))
        assert ran == plan.busy() and len(ran) <= 10 and len(made) == 1

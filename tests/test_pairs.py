"""Pairs of values that share a key: each once, and no row for each pair between the workers."""

import random
from itertools import combinations

import numpy as np
import pytest

from wedgeworks.operators import solve
from wedgeworks.sources import graphs, pairs


def test_lists_come_back_as_they_were():
    r = np.random.default_rng(3)
    for low, high in ((0, 1000), (-(1 << 40), 1 << 61), (-(2**31), 2**31 - 1)):
        sizes = r.integers(2, 9, 50).astype(np.int64)
        v = r.integers(low, high, int(sizes.sum()))
        got = pairs.decode(pairs.encode(v, sizes), len(sizes))
        assert got[0].tolist() == v.tolist() and got[1].tolist() == sizes.tolist()


@pytest.mark.parametrize("first, each", [(0, 1), (-50, 3), (1 << 40, 1 << 33)])
def test_each_pair_is_of_one_group(monkeypatch, first, each):
    r = random.Random(5)
    monkeypatch.setattr(pairs, "SPREAD", 40)
    monkeypatch.setattr(pairs, "BLOCK", 30)
    lists = [sorted(r.sample(range(60), r.choice((1, 1, 2, 5, 30, 60)))) for _ in range(40)]
    v = np.array([first + x * each for own in lists for x in own])
    starts = np.cumsum([0] + [len(own) for own in lists[:-1]])
    want = {(first + x * each, first + y * each) for own in lists for x, y in combinations(own, 2)}
    for groups in (1, 7, 100):
        found = []
        for g, n, piece in pairs.lists_for(v, starts, groups):
            found += [(g, *block) for block in pairs.pairs_of(*pairs.decode(piece, n), g, groups)]
        assert sum(len(x) for _, x, _ in found) == sum(len(own) * (len(own) - 1) // 2 for own in lists)
        some = [pairs.distinct([(x, y) for g, x, y in found if g == own]) for own in {g for g, *_ in found}]
        got = [(int(a), int(b)) for x, y in some for a, b in zip(x, y)]
        assert len(got) == len(want) and set(got) == want


def test_dense_keys_ship_lists_and_not_pairs(spark):
    """30 suppliers of each of 300 parts: 130,500 pairs with repeats, of which no row reaches an exchange."""
    rows = [(p, s) for p in range(300) for s in random.Random(p).sample(range(40), 30)]
    df = spark.createDataFrame(rows + [(None, 1), (1, None), *rows[:50]], "k long, v long")
    found = graphs.pairs_within(df, "k", "v")
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and plan.index("MapInArrow") < plan.index("Exchange")
    want = {(min(a, b), max(a, b)) for p in range(300) for a, b in combinations([s for q, s in rows[p * 30 : p * 30 + 30]], 2)}
    got = list(map(tuple, found.collect()))
    assert len(got) == len(want) and set(got) == want
    assert graphs.pairs_within(df.where("false"), "k", "v").count() == 0
    lone = spark.createDataFrame([(1, 2), (2, 2), (3, 4)], "k long, v long")
    assert graphs.pairs_within(lone, "k", "v").count() == 0
    words = spark.createDataFrame([("a", 3), ("a", 1), ("b", 1), ("b", 7), ("a", 3)], "k string, v int")
    assert sorted(map(tuple, graphs.pairs_within(words, "k", "v").collect())) == [(1, 3), (1, 7)]


def test_edges_are_kept_in_columns(spark, monkeypatch):
    """Edges and their orientation are tables in the shared folder: a checkpoint takes several times their size."""
    from wedgeworks import queries

    kept = []
    for module in (queries, solve):
        monkeypatch.setattr(module, "stored", lambda df, own=module.stored: kept.append(own(df)) or kept[-1])
    assert queries.QUERIES["g2_count_mrcp"](spark, "/root/testdata/sf0.001").first()["triangles"] >= 0
    assert [df.columns for df in kept] == [["src", "dst"], ["lo", "hi", "deg_lo", "deg_hi"]]
    assert all(df.inputFiles() for df in kept)

import itertools
import random

import pytest
from pyspark.sql import functions as F

from wedgeworks.functions import algebra
from wedgeworks.functions.coloring import SMALL_PRIME, FixedColoring, PolyColoring, TabulationColoring, WIDE_PRIME, log_wise


def test_subproblem_counts():
    for n in range(2, 16):
        own = list(algebra.keys(n))
        assert len(own) == algebra.subproblems(n) == n * (n * n - 1) // 6
        assert [algebra.lex_rank(*k, n) for k in own] == list(range(len(own)))
        assert all(algebra.unpack(algebra.pack(*k, n), n) == k for k in own)
        assert len(list(algebra.keys(n, "vtp"))) == algebra.subproblems(n, "vtp")


def test_rounds_partition_the_subproblems_as_the_closed_form_says():
    for n in range(2, 25):
        own = list(algebra.keys(n))
        for total in range(1, 2 * n + 1):
            counts = [0] * total
            for k in own:
                counts[algebra.round_of(*k, total)] += 1
            assert counts == [algebra.in_round(n, total, r) for r in range(total)]
            if n % total == 0:
                low, high = algebra.deviation_bounds(n, total)
                average = len(own) / total
                assert all(average + low - 1e-9 <= c <= average + high + 1e-9 for c in counts)


def test_sizes_of_a_plan():
    assert algebra.rho("mrcp", 115_729, 4_823) == 12 and algebra.rho("mrcp", 115_729, 4_822) == 13
    assert algebra.rho("mrcp", 10, 1000) == 2 and algebra.rho("vtp", 10, 1000) == 3
    assert algebra.rounds(100, 100, 7) == 7 and algebra.rounds(100, 1e9, 7) == 1
    assert algebra.effective_rounds(22, 22, 80) == 1 and algebra.effective_rounds(22, 22, 80, "subproblems") == 22
    assert algebra.effective_rounds(31, 31, 80) == 31


def test_every_triangle_has_one_owner_that_sees_its_edges():
    for n in range(3, 8):
        for method in algebra.METHODS:
            own = set(algebra.keys(n, method))
            for colours in itertools.product(range(n), repeat=3):
                key = algebra.owner(list(colours), n, method)
                assert key in own and set(colours) <= {c for c in key if c >= 0}


def test_owner_column_is_owner(spark):
    for method in algebra.METHODS:
        for n in (3, 5):
            rows = [c for c in itertools.product(range(n), repeat=3)]
            df = spark.createDataFrame(rows, "x int, y int, z int")
            got = df.withColumn("o", algebra.owner_column([F.col("x"), F.col("y"), F.col("z")], n, method)).collect()
            assert all(r.o == algebra.pack(*algebra.owner([r.x, r.y, r.z], n, method), n) for r in got)


def test_lex_rank_in_sql(spark):
    rows = list(algebra.keys(9))
    got = spark.createDataFrame(rows, "i int, j int, k int").selectExpr("i", "j", "k", algebra.lex_rank_sql("i", "j", "k", 9) + " as r").collect()
    assert all(r.r == algebra.lex_rank(r.i, r.j, r.k, 9) for r in got)


@pytest.mark.parametrize("coloring", [PolyColoring(7), PolyColoring(12, prime=WIDE_PRIME), log_wise(5, 100_000), TabulationColoring(9, 8)])
def test_colourings_in_sql_are_those_in_python(spark, coloring):
    top = 1 << 16 if isinstance(coloring, TabulationColoring) else coloring.prime
    r = random.Random(0)
    ids = [0, 1, top - 1, *(r.randrange(top) for _ in range(500))]
    got = spark.createDataFrame([(v,) for v in ids], "v long").select("v", coloring.expr("v").alias("c")).collect()
    assert all(x.c == coloring.of(x.v) for x in got) and len({x.c for x in got}) == coloring.rho


def test_tabulation_has_no_colour_for_ids_beyond_its_tables(spark):
    own = TabulationColoring(12, 8)
    rows = spark.createDataFrame([(0,), (65_535,), (65_536,), (10**12,), (None,)], "v long").select("v", own.expr_or_null("v").alias("c")).collect()
    assert [r.c for r in rows] == [own.of(0), own.of(65_535), None, None, None]


def test_polynomials_are_four_wise_independent_exactly():
    p = 5
    for points in itertools.combinations(range(p), 4):
        seen = {}
        for co in itertools.product(range(p), repeat=4):
            values = tuple((co[0] * x**3 + co[1] * x**2 + co[2] * x + co[3]) % p for x in points)
            seen[values] = seen.get(values, 0) + 1
        assert len(seen) == p**4 and set(seen.values()) == {1}
    assert PolyColoring(3).prime == SMALL_PRIME


def test_fixed_map(spark):
    given = spark.createDataFrame([(1, 2), (2, 0)], "v long, colour int")
    df = spark.createDataFrame([(1,), (2,), (3,)], "lo long")
    got = {r.lo: r.c for r in FixedColoring(3, given).attach(df, "lo", "c").collect()}
    assert got == {1: 2, 2: 0, 3: 0}

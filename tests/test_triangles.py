import itertools
import random

import pytest
from pyspark.sql import functions as F

from wedgeworks import schemas
from wedgeworks.functions.algebra import keys, subproblems
from wedgeworks.functions.coloring import BalancedColoring, ConstantColoring, FixedColoring, ModuloColoring
from wedgeworks.operators import applications as uses
from wedgeworks.operators import baselines, heavy, measures, solve
from wedgeworks.operators.prepare import degrees, dense_ids, dictionary, graph_stats, orient, sample_edges, simplify
from wedgeworks.plans.plan import SpaceError, plan_triangles
from wedgeworks.plans.rounds import replicate, ship
from wedgeworks.session import cut

EDGES = "src long, dst long"


def frame(spark, edges):
    return cut(spark.createDataFrame(sorted(edges), EDGES))


def complete(n):
    return list(itertools.combinations(range(n), 2))


def slow(edges):
    near = set(edges)
    vs = sorted({v for e in edges for v in e})
    return sorted(t for t in itertools.combinations(vs, 3) if {(t[0], t[1]), (t[1], t[2]), (t[0], t[2])} <= near)


def found(df):
    return sorted(map(tuple, df.select("a", "b", "c").collect()))


@pytest.fixture(scope="module")
def random_graph():
    r = random.Random(22)
    return [e for e in complete(22) if r.random() < 0.4]


def test_raw_pairs_become_a_simple_graph(spark):
    raw = spark.createDataFrame([(1, 2), (2, 1), (1, 2), (3, 3), (2, 3), (1, 3), (None, 4)], "a long, b long")
    edges = simplify(raw)
    assert sorted(map(tuple, edges.collect())) == [(1, 2), (1, 3), (2, 3)]
    assert schemas.validate(edges) is edges
    with pytest.raises(ValueError):
        schemas.validate(spark.createDataFrame([(2, 1), (3, 3)], EDGES))


def test_exactly_once_for_colours_and_rounds(spark, random_graph):
    edges = frame(spark, random_graph)
    ready, want = cut(orient(edges)), slow(random_graph)
    for rho, rounds in ((2, 1), (2, 5), (3, 2), (4, 4), (5, 3), (6, 18), (8, 5)):
        plan = plan_triangles(edges, rho=rho, rounds=rounds)
        got = solve.all_rounds(ready, plan)
        assert found(solve.ordered(got)) == want, (rho, rounds)
    for options in ({"schedule": "lex"}, {"even": True}, {"coloring": ConstantColoring(4)}, {"coloring": "wide"}, {"coloring": "balanced"}, {"coloring": "tabulation"}, {"coloring": "hash", "solver": "pandas"}):
        assert found(solve.enumerate_triangles(edges, rho=4, rounds=3, oriented=ready, **options)) == want, options
    table = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct().select("v", (F.col("v") % 3).cast("int").alias("colour"))
    assert found(solve.enumerate_triangles(edges, rho=4, rounds=2, coloring=FixedColoring(4, cut(table)))) == want


def test_baselines_agree(spark, random_graph):
    edges, want = frame(spark, random_graph), slow(random_graph)
    for got in (baselines.tsp(edges, rho=4), baselines.vtp(edges, rho=5), baselines.vtp(edges, rho=3), baselines.join_triangles(edges), baselines.brute_force(edges)):
        assert found(got) == want
    o = orient(edges).toPandas()
    local = solve.local_triangles(o.lo.to_numpy(), o.hi.to_numpy(), o.deg_hi.to_numpy())
    assert sorted(tuple(sorted(t)) for t in local.tolist()) == want
    assert baselines.noop_job(edges, 3).first()["rows"] == 0


def test_hand_made_graphs(spark):
    wheel = [(0, i) for i in range(1, 51)] + [(i, i + 1) for i in range(1, 50)] + [(1, 50)]
    hubs = [(0, 1)] + [(h, i) for h in (0, 1) for i in range(2, 52)]
    bipartite = [(i, 30 + j) for i in range(30) for j in range(30)]
    for edges, n in (([(0, i) for i in range(1, 51)], 0), (wheel, 50), (hubs, 50), (complete(30), 4060), (bipartite, 0), ([(0, 1)], 0), ([(i, i + 1) for i in range(20)], 0)):
        df = frame(spark, edges)
        assert solve.enumerate_triangles(df, rho=3, rounds=2).count() == n
        assert found(solve.enumerate_triangles(df, heavy="auto", m=2, rho=3, rounds=1)) == slow(edges)
    empty = spark.createDataFrame([], EDGES)
    assert solve.enumerate_triangles(empty).count() == 0 and baselines.vtp(empty).count() == 0


def test_worked_example(spark):
    edges = frame(spark, complete(5))
    ready = cut(orient(edges))
    for rounds, groups in ((1, [[(0, 1, -1), (0, 1, 2), (0, 2, -1), (1, 2, -1)]]), (3, [[(0, 1, 2), (1, 2, -1)], [(0, 1, -1)], [(0, 2, -1)]])):
        plan = plan_triangles(edges, rho=3, rounds=rounds, coloring=ModuloColoring(3))
        assert [sorted(plan.keys(r)) for r in range(rounds)] == groups
        loads = {(r.i, r.j, r.k): r.n for r in measures.reducer_loads(ready, plan).collect()}
        assert loads == {(0, 1, 2): 8, (0, 1, -1): 6, (0, 2, -1): 3, (1, 2, -1): 3}
        got = solve.all_rounds(ready, plan)
        assert {r.ttype: r["count"] for r in got.groupBy("ttype").count().collect()} == {2: 6, 3: 4}
    sizes = {(r.ci, r.cj): r.n for r in measures.classes(ready, plan).collect()}
    assert sizes == {(0, 0): 1, (0, 1): 4, (0, 2): 2, (1, 1): 1, (1, 2): 2}
    assert solve.solve_subproblem(ready, plan, 0, 1, 2).count() == 4 and solve.solve_subproblem(ready, plan, 0, 1).count() == 4


def test_shipped_rows_and_fanout(spark, random_graph):
    edges = frame(spark, random_graph)
    ready, n = cut(orient(edges)), len(random_graph)
    for schedule in ("mod", "lex"):
        for rounds in (1, 4, 5, 12):
            plan = plan_triangles(edges, rho=6, rounds=rounds, schedule=schedule)
            per = [replicate(ready, plan, r).count() for r in range(rounds)]
            assert sum(per) == plan.shipped() == 5 * n
            fan = {r.round: r for r in measures.mapper_fanout(ready, plan).collect()}
            assert [fan[r].total for r in range(rounds)] == per
            if schedule == "mod":
                assert all(f.most <= -(-6 // rounds) + 1 for f in fan.values())
    loads = measures.reducer_loads(ready, plan)
    assert measures.load_skew(loads).first()["most"] >= 5 * n / subproblems(6)
    assert measures.work(ready, plan).first()["wedges"] > 0
    moment = measures.class_second_moment(ready, plan).first()
    assert moment["edges"] == n and moment["second_moment"] >= n
    vtp = plan_triangles(edges, rho=5, method="vtp")
    assert abs(replicate(ready, vtp).count() / vtp.shipped() - 1) < 0.3


def test_a_round_has_one_shuffle(spark, random_graph):
    edges = frame(spark, random_graph)
    ready = cut(orient(edges))
    names = ("spark.sql.adaptive.enabled", "spark.sql.autoBroadcastJoinThreshold")
    old = {k: spark.conf.get(k) for k in names}
    try:
        spark.conf.set(names[0], "false")
        spark.conf.set(names[1], "-1")
        for even in (False, True):
            plan = plan_triangles(edges, rho=5, rounds=2, even=even)
            text = solve.solve_sql(ship(replicate(ready, plan, 0), plan, 0))._jdf.queryExecution().executedPlan().toString()
            lines = [x for x in text.split("\n") if "Exchange" in x and "Broadcast" not in x]
            assert sum("ReusedExchange" not in x for x in lines) == 1 and sum("ReusedExchange" in x for x in lines) == 2, text
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def test_space_is_checked(spark, random_graph):
    edges, n = frame(spark, random_graph), len(random_graph)
    plan_triangles(edges, rho=6, M=n).check_space()
    assert plan_triangles(edges, rho=6, M=n).rounds == 6
    with pytest.raises(SpaceError):
        plan_triangles(edges, rho=6, M=n, method="tsp").check_space()
    with pytest.raises(SpaceError):
        baselines.vtp(edges, rho=6, M=2 * n)
    assert plan_triangles(edges, rho=6, reducers=80).rounds == 1


def test_heavy_vertices_are_deduplicated(spark):
    hubs = [(0, 1), (0, 2), (1, 2)] + [(h, i) for h in (0, 1, 2) for i in range(3, 40)]
    edges = frame(spark, hubs)
    high = heavy.heavy_vertices(edges, 2)
    assert sorted(r.v for r in high.collect()) == [0, 1, 2]
    for batch in (None, 1, 2):
        assert found(heavy.heavy_triangles(edges, cut(high), batch)) == slow(hubs)
    assert heavy.split_heavy(edges, high).count() == 0


def test_balanced_colouring(spark):
    r = random.Random(3)
    edges = sorted({tuple(sorted((r.randrange(8), 8 + r.randrange(300)))) for _ in range(900)})
    df = frame(spark, edges)
    own = BalancedColoring(4, len(edges)).fit(degrees(df))
    assert len(own.high) <= 2 * len(edges) ** 0.5 and max(own.load) <= 1.5 * sum(own.load) / 4
    plan = plan_triangles(df, rho=4, rounds=1, coloring="balanced")
    split = measures.load_breakdown(cut(orient(df)), plan).agg(F.sum("low_low"), F.sum("mixed"), F.sum("high_high")).first()
    assert sum(split) == len(edges)


def copies_of_sf(folder, times):
    """Part of sf0.001, so many times, with shifted keys."""
    import duckdb

    for name, keys in (("orders", ("o_orderkey", "o_custkey")), ("lineitem", ("l_orderkey", "l_partkey", "l_suppkey"))):
        shifted = ", ".join(f"{k} + 1000000 * n AS {k}" for k in keys)
        duckdb.execute(f"COPY (SELECT * REPLACE ({shifted}) FROM '/root/testdata/sf0.001/{name}.parquet', range({times}) r(n)) TO '{folder}/{name}.parquet'")


def test_balanced_queries_equal_their_sql_where_no_vertex_is_high(spark, tmp_path):
    import duckdb

    from wedgeworks.queries import ORACLES, QUERIES

    copies_of_sf(tmp_path, 40)
    con = duckdb.connect()
    for name in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet'")
    for name in ("g3_balanced_loads", "g3_load_breakdown_balanced"):
        got = QUERIES[name](spark, str(tmp_path))
        want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({ORACLES[name]})").fetchall()
        assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str), name


def test_applications(spark, random_graph):
    edges, want = frame(spark, random_graph), slow(random_graph)
    t = cut(solve.enumerate_triangles(edges, rho=4, rounds=2))
    assert uses.vertex_triangles(t).agg(F.sum("triangles")).first()[0] == 3 * len(want)
    support = {(r.src, r.dst): r.support for r in uses.edge_support(t, edges).collect()}
    assert support == {e: sum(set(e) <= set(x) for x in want) for e in random_graph}
    part = uses.global_clustering(edges, t).first()
    assert part["triangles"] == len(want)
    for k in (3, 4, 5):
        left = set(random_graph)
        while True:
            tri = slow(sorted(left))
            drop = {e for e in left if sum(set(e) <= set(x) for x in tri) < k - 2}
            if not drop:
                break
            left -= drop
        assert sorted(map(tuple, uses.k_truss(edges, t, k).collect())) == sorted(left)
        if k == 4:
            four = left
    truss = uses.truss_decomposition(edges, t)
    assert sorted((r.src, r.dst) for r in truss.where("k >= 4").collect()) == sorted(four) and truss.count() == len(random_graph)
    two = frame(spark, [(0, 1), (1, 2), (0, 2), (2, 3), (1, 3), (3, 4), (4, 5), (3, 5)])
    parts = {(r.src, r.dst): tuple(r.part) for r in uses.triangle_components(solve.enumerate_triangles(two, rho=2)).collect()}
    assert {parts[e] for e in ((0, 1), (1, 3), (2, 3))} == {(0, 1)} and parts[(4, 5)] == (3, 4)
    assert uses.vertex_features(two, solve.enumerate_triangles(two, rho=2)).count() == 6


def test_samples_are_nested_and_exact(spark):
    edges = frame(spark, complete(60))
    last: set = set()
    for k in (10, 100, 700):
        own = set(map(tuple, sample_edges(edges, k).collect()))
        assert len(own) == k and last <= own
        last = own
    assert sample_edges(edges, 10**6).count() == 1770


def test_ids_and_stats(spark):
    edges = frame(spark, complete(6) + [(0, 9)])
    ids = {r.v: r.id for r in dense_ids(degrees(edges)).collect()}
    assert sorted(ids.values()) == list(range(7)) and ids[9] == 0 and ids[0] == 6
    words = spark.createDataFrame([("b",), ("a",), ("b",), (None,)], "w string")
    assert {r.value: r.id for r in dictionary(words, "w", ordered=True).collect()} == {"a": 1, "b": 2}
    assert dictionary(words, "w").count() == 2
    row = graph_stats(edges, baselines.join_triangles(edges)).first()
    assert (row.vertices, row.edges, row.max_degree, row.triangles) == (7, 16, 6, 20)
    assert measures.check_exact(baselines.tsp(edges, rho=3), baselines.join_triangles(edges)).first().asDict() == {"extra": 0, "missing": 0}
    assert len(list(keys(3))) == 4


@pytest.mark.parametrize("shift", [70_000, 2**33, 2**60])
def test_every_colouring_holds_large_ids(spark, shift):
    rows = [(shift + a, shift + b) for a in range(6) for b in range(a + 1, 6)]
    edges = spark.createDataFrame(rows, "src long, dst long")
    for coloring in ("poly4", "wide", "tabulation", "balanced", "hash"):
        found = solve.enumerate_triangles(edges, rho=3, rounds=1, coloring=coloring)
        assert found.distinct().count() == found.count() == 20, coloring
    with pytest.raises(ValueError):
        solve.enumerate_triangles(spark.createDataFrame([(1, 2**61)], "src long, dst long"), rho=3)


def test_no_round_ships_more_than_its_space(spark):
    from wedgeworks.functions import algebra
    from wedgeworks.plans.runner import next_stage, stages_since

    edges = cut(spark.createDataFrame([(a, b) for a in range(60) for b in range(a + 1, 60)], "src long, dst long"))
    n = edges.count()
    ready = cut(orient(edges))
    first = next_stage(spark)
    assert solve.enumerate_triangles(edges, rho=6, M=n, oriented=ready).count() == 60 * 59 * 58 // 6
    assert max(s["records"] for s in stages_since(spark, first)) <= 1.5 * n  # by the spread of colours over few vertices
    for colours in (2, 5, 12, 31):
        for total in (1, 3, 4, 5, 12, 24, 36):
            own = [sum((i + j + max(k, 0)) % total == r for i, j, k in algebra.keys(colours)) for r in range(total)]
            assert algebra.in_rounds(colours, total) == own

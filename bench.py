"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line with seconds."""

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from wedgeworks.operators import baselines, solve  # noqa: E402
from wedgeworks.operators.prepare import orient, sample_edges  # noqa: E402
from wedgeworks.plans import costmodel  # noqa: E402
from wedgeworks.plans.plan import plan_triangles  # noqa: E402
from wedgeworks.session import cut  # noqa: E402
from wedgeworks.sources.files import discard  # noqa: E402
from wedgeworks.sources.graphs import GRAPHS  # noqa: E402


GRAPHS_TIMED = ("g1", "g4", "g6", "g8")


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    taken: dict[str, float] = {}
    tables: dict[str, dict] = {}

    def timed(name: str, job) -> None:
        began = time.time()
        job()
        taken[name] = round(time.time() - began, 2)

    # preparation is timed apart, as the methods start from prepared edges
    ready = {}
    for g in GRAPHS_TIMED:
        def prepare(g=g):
            edges = cut(GRAPHS[g](spark, sf))
            ready[g] = edges, cut(orient(edges))

        timed(f"prepare_{g}", prepare)

    def run(g: str, method: str = "mrcp", rounds: int | None = None, rho: int = 6, **options):
        edges, oriented = ready[g]
        plan = plan_triangles(edges, rho=rho, rounds=rounds, method=method, **options)
        for r in range(plan.rounds):
            discard(solve.ordered(solve.solve_round(oriented, plan, r)))

    # all graphs and methods; where one round keeps all reducers busy, the multi-round method takes one
    for g in GRAPHS_TIMED:
        timed(f"{g}_mrcp", lambda g=g: run(g, reducers=2 * int(cpus)))
        timed(f"{g}_mrcp_r3", lambda g=g: run(g, rounds=3))
        timed(f"{g}_tsp", lambda g=g: run(g, "tsp"))
        timed(f"{g}_vtp", lambda g=g: run(g, "vtp", rho=7))
        timed(f"{g}_join", lambda g=g: discard(baselines.join_triangles(*ready[g])))
    # rounds, and what the model makes of them
    for r in (1, 2, 6, 12):
        timed(f"g4_mrcp_r{r}", lambda r=r: run("g4", rounds=r))
    fixed, each = costmodel.fit_rounds({r: taken[f"g4_mrcp_r{r}"] for r in (1, 2, 6, 12)})
    tables["rounds"] = {"fixed_s": round(fixed, 2), "each_s": round(each, 2), "shipped_rows": {r: 5 * ready["g4"][0].count() for r in (1, 2, 6, 12)}}
    timed("noop_job", lambda: baselines.noop_job(ready["g1"][0], 16).collect())
    # data: six samples, each twice the one before; the three methods on the first and the fourth
    edges = ready["g1"][0]
    n = edges.count()
    for i in range(6):
        some = cut(sample_edges(edges, n * 2**i // 32)) if i < 5 else edges
        ready["sample"] = some, cut(orient(some))
        for method in ("mrcp", "tsp", "vtp") if i in (0, 3) else ("mrcp",):
            name = "" if method == "mrcp" else f"{method}_"
            timed(f"g1_sample_{name}{2**i}_32", lambda method=method: run("sample", method, rounds=3 if method == "mrcp" else None, rho=7 if method == "vtp" else 6))
    # reducers
    for k in (2, 4, 8):
        spark.conf.set("spark.sql.shuffle.partitions", str(k))
        timed(f"g4_mrcp_{k}_reducers", lambda: run("g4", rounds=3))
    tables["speedup"] = {k: round(taken["g4_mrcp_2_reducers"] / taken[f"g4_mrcp_{k}_reducers"], 2) for k in (2, 4, 8)}
    tables["relative_to_mrcp"] = {g: {m: round(taken[f"{g}_{m}"] / taken[f"{g}_mrcp"], 2) for m in ("tsp", "vtp", "join")} for g in GRAPHS_TIMED}
    # what the methods ship on each graph, at six colours (seven for vertex triples)
    tables["shipped_rows"] = {g: {m: round(plan_triangles(ready[g][0], rho=7 if m == "vtp" else 6, method=m).shipped()) for m in ("mrcp", "tsp", "vtp")} for g in GRAPHS_TIMED}
    print(json.dumps({"metric": "triangle_enumeration_total", "value": round(sum(taken.values()), 2), "unit": "sec", "queries": taken, "sf": sf, "tables": tables}))


if __name__ == "__main__":
    main()

"""Headline queries, timed: one JSON line. BENCH_SF_DIR and BENCH_CPUS say where and with how many threads."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

HERE = os.path.dirname(os.path.abspath(__file__))
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Runs of each query; the mean counts.
RUNS = int(os.environ.get("BENCH_RUNS", "1"))


def main() -> None:
    os.chdir(HERE)
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from fragcost.functions.cost import PRESETS, common_neighbours_model
    from fragcost.operators import measures as M
    from fragcost.operators import partitioners as B
    from fragcost.operators.refine import refine
    from fragcost.plans import programs as P
    from fragcost.plans.workloads import ENTRIES
    from fragcost.sources.graphs import BUILDERS, powerlaw

    cn = common_neighbours_model(300)
    times: dict[str, float] = {}
    facts: dict[str, float] = {}

    def timed(name, f):
        took = []
        for _ in range(RUNS):
            began = time.time()
            out = f()
            took.append(time.time() - began)
        times[name] = round(sum(took) / len(took), 3)
        return out

    g = timed("build_bigram", lambda: BUILDERS["bigram"](spark, SF_DIR).cut())
    facts["edges"] = g.edges.count()
    ec = timed("edge_cut_hash", lambda: B.edge_cut_hash(g, 8).cut())
    vc = timed("vertex_cut_grid", lambda: B.vertex_cut_grid(g, 8).cut())
    for name, pl in (("edge", ec), ("vertex", vc)):
        before = timed(f"costs_{name}", lambda pl=pl: M.parallel_cost(pl, cn).first())
        options = {"max_rounds": 4} if name == "vertex" else {}  # a phase of the vertex-cut refiner otherwise runs until no valid change is left
        better, _ = timed(f"refine_{name}", lambda pl=pl, options=options: refine(pl, cn, **options))
        after = M.parallel_cost(better, cn).first()
        facts |= {f"lambda_{name}_before": round(before.lambda_cost, 4), f"lambda_{name}_after": round(after.lambda_cost, 4), f"speedup_{name}": round(before.max_total / after.max_total, 3)}
        timed(f"cn_{name}_refined", lambda b=better: P.cn_transparent(b, 300)[0].agg(F.sum("cn")).collect())
        timed(f"pagerank_{name}_refined", lambda b=better: P.pagerank(g, iters=5, placed=b.placed).agg(F.sum("score")).collect())
    unlimited, _ = timed("refine_edge_no_theta", lambda: refine(ec, PRESETS["cn"]))
    a, b = M.parallel_cost(ec, PRESETS["cn"]).first(), M.parallel_cost(unlimited, PRESETS["cn"]).first()
    facts["speedup_edge_no_theta"] = round(a.max_total / b.max_total, 3)
    timed("cn_direct", lambda: P.common_neighbors(g.edges, 300).agg(F.sum("cn")).collect())
    timed("triangles_copart", lambda: P.triangle_count(BUILDERS["copart"](spark, SF_DIR).edges).collect())
    for mult in (1, 5):
        p = powerlaw(spark, SF_DIR, mult).cut()
        timed(f"refine_growth_x{mult}", lambda p=p: refine(B.edge_cut_hash(p, 8), PRESETS["cn"]))
    timed("learning_table", lambda: ENTRIES["work_learning_table"](spark, SF_DIR).collect())
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rsplit("sf", 1)[-1], "facts": facts}))


if __name__ == "__main__":
    main()

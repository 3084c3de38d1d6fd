"""Supersteps and refiner phases that hold and write little, with the same results and reports."""

import numpy as np
import pytest

from fragcost.operators import partitioners as B
from fragcost.plans import programs as P
from fragcost.sources.graphs import PropertyGraph


@pytest.fixture(scope="module")
def skewed(spark):
    rng = np.random.default_rng(5)
    rows = sorted({(int(a * 40), int(b**3 * 40)) for a, b in rng.random((400, 2)) if int(a * 40) != int(b**3 * 40)})
    return PropertyGraph.of(spark.createDataFrame(rows, "src long, dst long")).cut()


@pytest.mark.parametrize("make", [lambda g: B.vertex_cut_grid(g, 4), lambda g: B.replicate_all(g, 3)])
def test_triangle_supersteps_count_wedges_and_write_none(spark, skewed, make, monkeypatch):
    pl = make(skewed).cut()
    edges = {(r.frag, min(r.src, r.dst), max(r.src, r.dst)) for r in pl.placed.collect()}
    near = {}
    for _, a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    key = lambda x: (len(near[x]), x)
    owner = {r.vid: (r.at, r.split) for r in P._owners(pl).collect()}
    shipped, probes, found = {}, {}, {}
    for f, a, b in edges:
        v = max(a, b, key=key)
        if owner[v][1] and owner[v][0] != f:
            shipped[v] = shipped.get(v, 0) + 1
    for v in near:
        below = sorted((x for x in near[v] if key(x) < key(v)), key=key)
        for i, u in enumerate(below):
            for w in below[:i]:
                if (owner[v][0], min(u, w), max(u, w)) not in edges:
                    probes[u] = probes.get(u, 0) + 1
                if w in near[u]:
                    found[owner[v][0]] = found.get(owner[v][0], 0) + 1
    written = []
    monkeypatch.setattr(P, "cut", lambda df, cut=P.cut: (written.append(set(df.columns)), cut(df))[1])
    run = P.run_triangles(pl)
    assert not any({"v", "u", "w"} <= c for c in written)
    assert {r.frag: r.triangles for r in run.by_frag.collect()} == found and run.answer.first()[0] == sum(found.values()) > 20
    n, m = sum(shipped.values()), sum(probes.values())
    assert (run.messages, run.bytes) == (n + m, 8 * n + 16 * m) and m > 100
    assert {r.vid: r.ids for r in run.sent.collect()} == {v: shipped.get(v, 0) + probes.get(v, 0) for v in {*shipped, *probes}}


def test_hubs_are_dealt_batch_by_batch(spark, skewed, monkeypatch):
    """The fold over hubs holds one batch of them: the same edges under any size of batches, by quotas in candidate order."""
    from fragcost.functions.cost import PRESETS
    from fragcost.operators import refine as R

    key, seen = "spark.sql.execution.arrow.maxRecordsPerBatch", []
    for size in ("10000", "3"):
        before = spark.conf.get(key)
        spark.conf.set(key, size)
        pl = B.edge_cut_hash(skewed, 4).cut()
        comp, _ = R.cost_vector(pl, PRESETS["cn"])
        left = R.cut(R.candidates(pl, PRESETS["cn"], R.budget(comp) / 4, comp))
        assert left.count() > 6
        seen.append(sorted(tuple(r) for r in R.shatter(pl, PRESETS["cn"], left, comp).collect()))
        spark.conf.set(key, before)
    assert seen[0] == seen[1] and len({f for _, _, f in seen[0]}) == 4
    plans = []
    monkeypatch.setattr(R, "cut", lambda df, cut=R.cut: (plans.append(df._jdf.queryExecution().executedPlan().toString()), cut(df))[1])
    R.shatter(pl, PRESETS["cn"], left, comp)
    assert not any("FlatMapGroups" in p for p in plans)


def test_missing_work_is_all_edges_less_those_held(spark):
    """Sums for each vertex and copy; no row for each edge and fragment that lacks it."""
    from fragcost.operators.placement import Placement
    from fragcost.operators.refine import missing_work
    from fragcost.sources.graphs import PropertyGraph

    edges = [(a, b, float(a * b % 7 + 1)) for a in range(12) for b in range(12) if a < b and (a * 5 + b) % 3]
    placed = [(a, b, (a + b * 3) % 4) for a, b, _ in edges] + [(a, b, (a + b * 3 + 1) % 4) for a, b, _ in edges[::5]]
    graph = PropertyGraph.of(spark.createDataFrame(edges, "src long, dst long, weight double"))
    pl = Placement(graph, spark.createDataFrame(placed, "src long, dst long, frag int"), 4)
    vcut = pl.copies.where("role = 'v_cut' and frag < 3").select("vid", "frag")
    got = {(r.vid, r.frag): (r.w, r.m) for r in missing_work(pl, graph.edges, vcut).collect()}
    want = {}
    for r in vcut.collect():
        lack = [w for a, b, w in edges if r.vid in (a, b) and (a, b, r.frag) not in placed]
        want[r.vid, r.frag] = sum(lack), len(lack)
    assert got == want and len(want) > 10


def test_copies_deal_rows_by_vertex_once(spark):
    """An isolated vertex has its one copy."""
    from fragcost.operators.placement import Placement
    from fragcost.sources.graphs import PropertyGraph

    edges = spark.range(400).selectExpr("id % 20 as src", "id % 33 + 7 as dst")
    graph = PropertyGraph.of(edges, vertices=spark.range(50).selectExpr("id as vid", "'v' as vtype", "string(id) as key")).cut()
    assert sorted(r.vid for r in graph.whole.where("gi is null").collect()) == list(range(40, 50))
    pl = Placement(graph, graph.edges.selectExpr("src", "dst", "int(src % 3) as frag"), 3, distinct=True)
    lone = pl.copies.where("vid >= 40").collect()
    assert len(lone) == 10 and all(r.role == "e_cut" and r.frag == r.vid % 3 and r.is_master and not r.is_border and r.d_in == r.d_out == 0 for r in lone)
    plan = pl.copies._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    assert plan.count("Exchange hashpartitioning") <= 3  # sums of ends, then both sides of one join


def test_a_written_placement_takes_little_disk(spark):
    """Edges, edge copies and vertex copies of a written placement lie in compressed tables, not in rows of a checkpoint."""
    from pathlib import Path

    from fragcost.lineage import ensure_checkpoint_dir

    folder = Path(ensure_checkpoint_dir(spark).removeprefix("file:"))
    size = lambda: sum(f.stat().st_size for f in folder.rglob("*") if f.is_file())
    edges = spark.range(20_000).selectExpr("id as src", "(id * 7 + 1) % 20000 as dst")
    vertices = spark.range(20_000).selectExpr("id as vid")
    before = size()
    pl = B.edge_cut_hash(PropertyGraph(vertices, edges, True).cut(), 4).cut()
    copies, placed = pl.copies.count(), pl.placed.count()
    assert pl.uncovered().count() == 0 and placed >= 20_000 and copies >= 20_000
    assert size() - before < 20 * (placed + copies)

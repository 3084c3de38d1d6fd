"""Worked examples on micro graphs, and structure of placements."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from fragcost.functions.cost import PRESETS, CostModel, PolyCost
from fragcost.operators import measures as M
from fragcost.operators import partitioners as B
from fragcost.operators.placement import Placement
from fragcost.operators.refine import budget, heap_quota, keep_coherent, refine_edge_cut, relocate_fold, water_quota
from fragcost.plans import programs as P
from fragcost.sources.graphs import PropertyGraph

S = {f"s{i}": i for i in range(1, 6)}
T = {f"t{i}": 10 + i for i in range(1, 6)}
INTO = {"t1": "s1 s3 s4", "t2": "s1 s2 s3 s4", "t3": "s1 s3", "t4": "s4 s5", "t5": "s3 s5"}


def graph(spark, edges, directed=True):
    return PropertyGraph.of(spark.createDataFrame(edges, "src long, dst long"), directed)


@pytest.fixture(scope="module")
def first(spark):
    """Ten vertices, thirteen edges; two fragments with five inner vertices and nine edges each."""
    edges = [(S[s], T[t]) for t, ss in INTO.items() for s in ss.split()]
    return graph(spark, edges).cut()


def homes(spark, one):
    return spark.createDataFrame([(v, 0 if v in one else 1) for v in [*S.values(), *T.values()]], "vid long, frag int")


def test_pair_work_and_costs(spark, first):
    pl = Placement.from_homes(first, homes(spark, {1, 2, 11, 12, 13}), 2).cut()
    assert [r.pairs for r in M.pair_work(pl).orderBy("frag").collect()] == [10, 2]
    comp, _ = M.cost_vector(pl, PRESETS["cn"])
    assert comp == pytest.approx([2.68912e-3, 7.446e-4], abs=1e-8)
    assert budget(comp) == pytest.approx(1.71686e-3, abs=1e-8)
    assert pl.kind().first().is_edge_cut and [r.e for r in M.sizes(pl).orderBy("frag").collect()] == [9, 9]
    better = Placement.from_homes(first, homes(spark, {1, 2, 12}), 2)
    assert [r.pairs for r in M.pair_work(better).orderBy("frag").collect()] == [6, 6]


def test_one_relocate_leaves_a_dummy(spark, first):
    pl = Placement.from_homes(first, homes(spark, {1, 2, 11, 12, 13}), 2).cut()
    moved = pl.apply_moves(spark.createDataFrame([(13, 1)], "vid long, frag int")).cut()
    comp, _ = M.cost_vector(moved, PRESETS["cn"])
    assert comp[1] == pytest.approx(1.1169e-3, abs=1e-7)
    roles = {(r.vid, r.frag): r.role for r in moved.copies.collect()}
    assert roles[13, 1] == "e_cut" and roles[13, 0] == "dummy"
    assert moved.kind().first().is_edge_cut and moved.placed.where("src = 1 and dst = 13").count() == 2


def test_quotas_split_the_hub_in_two():
    c = lambda x, d: 9.23e-5 * x * d + 1.04e-6 * x + 1.02e-6
    start = [c(3, 3), 1.1169e-3]
    for rule in (heap_quota, water_quota):
        got = np.array(start)
        q = rule(got, 4, 9.23e-5 * 4 + 1.04e-6, 1.02e-6)
        assert list(q) == [2, 2] and got == pytest.approx([1.57634e-3, 1.85840e-3], abs=1e-8)


def test_candidates_follow_the_rule():
    v, c = np.array([11, 12, 13]), np.array([8.4e-4, 1.5e-3, 3.7e-4])
    src, dst = np.array([1, 3, 4, 1, 2, 3, 4, 1, 3]), np.array([11, 11, 11, 12, 12, 12, 12, 13, 13])
    at, _ = keep_coherent(v, c, src, dst, 1.717e-3, "bfs", "skip")
    assert list(v[at]) == [12]
    assert list(relocate_fold(np.array([5.0, 2.0, 2.0]), [9.0, 1.0, 3.0], 5.0, [1, 2])) == [-1, 1, 1]


def test_roles_of_a_hybrid(spark):
    f1, f2 = [(1, 2), (2, 5), (1, 5), (5, 8), (8, 9), (1, 8)], [(2, 3), (3, 4), (4, 7), (6, 9), (6, 10), (9, 10)]
    g = graph(spark, f1 + f2, False)
    rows = [(*e, 0) for e in f1] + [(*e, 1) for e in f2]
    cutting = Placement.from_edges(g, spark.createDataFrame(rows, "src long, dst long, frag int"), 2)
    assert {r.vid for r in cutting.copies.where("role = 'v_cut'").collect()} == {2, 9} and cutting.kind().first().is_vertex_cut
    hybrid = Placement(g, spark.createDataFrame([*rows, (2, 3, 0)], "src long, dst long, frag int"), 2)
    roles = {(r.vid, r.frag): r.role for r in hybrid.copies.collect()}
    assert roles[2, 0] == "e_cut" and roles[2, 1] == "dummy" and roles[3, 1] == "e_cut" and roles[3, 0] == "dummy" and roles[9, 0] == "v_cut"
    assert {r.vid for r in hybrid.borders().collect()} == {2, 3, 9} and hybrid.kind().first().is_hybrid
    assert P.tc_transparent(hybrid)[0].first().triangles == 3


def test_ties_of_degrees_keep_all_triangles(spark):
    k4 = graph(spark, [(a, b) for a in range(4) for b in range(a + 1, 4)], False)
    assert P.triangle_count(k4.edges).first().triangles == 4 and P.triangle_count(k4.edges, True).first().triangles == 24


@pytest.mark.parametrize("edges", [[], [(1, 1)], [(1, 2), (1, 2), (3, 3)]])
def test_degenerate_graphs(spark, edges):
    g = graph(spark, edges) if edges else PropertyGraph.of(spark.createDataFrame([], "src long, dst long"))
    for name in ("hash", "GH", "edge_hash"):
        pl = B.PARTITIONERS[name](g, 4)
        assert pl.uncovered().isEmpty() and M.fragment_costs(pl, PRESETS["cn"]).count() == 4
        assert M.replication(pl).count() == 1


def test_isolated_vertices_and_one_fragment(spark):
    g = PropertyGraph(spark.createDataFrame([(i, "v", str(i)) for i in range(5)], "vid long, vtype string, key string"), spark.createDataFrame([(0, 1, 1.0)], "src long, dst long, weight double"))
    lone = B.vertex_cut_hash(g, 4).copies.where("vid = 3").first()
    assert (lone.role, lone.frag, lone.r, lone.is_master) == ("e_cut", 3, 0, True)
    pl, rep = refine_edge_cut(B.edge_cut_hash(g, 1), PRESETS["cn"])
    assert pl.uncovered().isEmpty() and all(p["moved"] == 0 for p in rep.phases)


def test_optimum_on_tiny_stars(spark):
    """Stars with integer costs: the refiner stays between the optimum of the partition problem and the input."""
    from itertools import product

    sizes = [5, 4, 3, 3, 3]
    edges = [(100 * (i + 1) + j, i) for i, k in enumerate(sizes) for j in range(k)]
    g = graph(spark, edges)
    model = CostModel("edges", PolyCost.edges(), PolyCost.template([]))
    home = g.vertices.select("vid", F.lit(0).alias("frag"))
    pl, rep = refine_edge_cut(Placement.from_homes(g, home, 2), model, phases=("relocate",))
    best = min(max(sum(s for s, b in zip(sizes, bits, strict=True) if b == f) for f in (0, 1)) for bits in product((0, 1), repeat=5))
    assert best <= rep.phases[-1]["max_comp"] <= rep.phases[0]["max_comp"] and best == 9


def test_models_round_trip_and_expand():
    m = CostModel.weighted([(PRESETS["cn"], 2.0), (PRESETS["pr"], 1.0)])
    assert CostModel.loads(m.dumps()).comp_sql == m.comp_sql
    assert len(PolyCost.expand(tuple("abcdef"), 2).terms) == 28
    assert PRESETS["cn"].comp.delta({"d_in_local": 1, "d_in": 4}, {"d_in_local": 2, "d_in": 4}) == pytest.approx(9.23e-5 * 4 + 1.04e-6)

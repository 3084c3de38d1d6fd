"""Programs in supersteps, the user's surface, and rules that SQL can't state."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from fragcost.functions.cost import CostModel, PolyCost
from fragcost.operators import partitioners as B
from fragcost.operators.refine import refine_edge_cut, vertex_fold
from fragcost.plans import learning as L
from fragcost.plans import programs as P
from fragcost.session import Session
from fragcost.sources.graphs import BUILDERS


@pytest.fixture(scope="module")
def follow(spark, small):
    return BUILDERS["follow"](spark, small).cut()


def test_spanning_forest_of_a_graph_with_circles(spark, follow):
    edges = sorted((r.weight, min(r.src, r.dst), max(r.src, r.dst)) for r in follow.edges.collect())
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    want = []
    for w, a, b in edges:
        if find(a) != find(b):
            root[find(a)] = find(b)
            want.append(w)
    got = [r.weight for r in P.minimum_spanning_forest(follow).collect()]
    assert len(edges) > len(want) == len(got) and sum(got) == pytest.approx(sum(want))


def test_messages_only_where_vertices_are_split(follow):
    whole, cuts = B.edge_cut_hash(follow, 4).cut(), B.vertex_cut_hash(follow, 4).cut()
    for pl in (whole, cuts):
        run = P.run_common_neighbors(pl)
        assert P.check_transparent(run.answer, P.common_neighbors(follow.edges)).isEmpty()
        assert P.run_triangles(pl).answer.first()[0] == P.triangle_count(follow.edges).first()[0]
        assert (run.messages > 0) == (pl is cuts) and run.bytes == 8 * run.messages and run.supersteps == 1 + (pl is cuts)


def test_fix_points_raise_at_their_limit(follow):
    with pytest.raises(RuntimeError):
        P.run_bsp(P.WCC, B.edge_cut_hash(follow, 4), max_iter=1)


def test_changes_one_by_one_keep_the_budget():
    rng = np.random.default_rng(1)
    e = sorted({(int(a), int(b)) for a, b in rng.integers(0, 30, (120, 2)) if a != b})
    src, dst = np.array(e).T
    frag, weight = dst % 3 * (rng.random(len(e)) < 0.5), np.ones(len(e))
    load = [float((frag == i).sum()) for i in range(3)]
    limit = len(e) / 3
    copies, _, n = vertex_fold(src, dst, frag, weight, load, limit, "consolidate")
    after = [sum(f == i for *_, f in copies) for i in range(3)]
    assert n and {(u, v) for u, v, _ in copies} == set(e) and max(after) <= max(load)
    assert all(b <= max(a, limit) for a, b in zip(load, after, strict=True))
    copies, homes, n = vertex_fold(src, dst, frag, weight, load, 2.0 * limit, "complete")
    assert n == len(homes) and {(u, v) for u, v, _ in copies} == set(e)
    for x, f in homes.items():
        assert all((u, v, f) in copies for u, v in e if x in (u, v))


def test_samples_are_logged_not_made_up(follow):
    runs = [("e", B.edge_cut_hash(follow, 4).cut()), ("v", B.vertex_cut_hash(follow, 4).cut())]
    cost, row = L.learn("tc", {}, "comp", samples=L.collect("tc", runs))
    assert len(cost.terms) == 10 and row.first().msre > 1e-9  # orientation is no polynomial of the degrees


def test_refining_for_a_cost_of_higher_power(spark, follow):
    model = CostModel("square", PolyCost.template([(1e-3, {"d_in_local": 2}), (1e-3, {})]), PolyCost.template([]))
    base = B.edge_cut_range(follow, 4)
    pl, rep = refine_edge_cut(base, model)
    assert pl.uncovered().isEmpty() and rep.phases[-1]["max_comp"] <= rep.phases[0]["max_comp"] + 1e-9


def test_session(spark, small, follow):
    s = Session(spark)
    model = s.learn("pr", {"follow": follow, "nav": s.graph("nav", small)})
    pl, _ = s.application_partition("pr", follow, 4, model=model)
    assert s.run("pagerank", pl, iters=2).count() == follow.vertices.count() and s.report(pl, model).first().max_total > 0
    s.explain(pl)
    assert s.run("common_neighbors", pl).agg(F.sum("cn")).first()[0] == P.common_neighbors(follow.edges).agg(F.sum("cn")).first()[0]

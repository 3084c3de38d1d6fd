"""Pairs and triangles by blocks: the same counts under any number of blocks, and nothing but lists is shuffled."""

from collections import Counter
from itertools import combinations

import numpy as np
import pytest

from fragcost.plans import blocks
from fragcost.plans import programs as P


@pytest.fixture(scope="module")
def skewed():
    rng = np.random.default_rng(3)
    return sorted({(int(a * 60) - 5, int(b**3 * 60) - 5) for a, b in rng.random((700, 2)) if int(a * 60) != int(b**3 * 60)})


@pytest.fixture(params=["one", "many"])
def blocked(request, monkeypatch):
    if request.param == "many":
        monkeypatch.setattr(blocks, "PER_BLOCK", 1500)
        monkeypatch.setattr(blocks, "AT_ONCE", 40)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_pairs(spark, skewed, blocked):
    got = P.common_neighbors(spark.createDataFrame(skewed, "src long, dst long"))
    sets = {}
    for a, b in skewed:
        sets.setdefault(b, []).append(a)
    assert {(r.u, r.v): r.cn for r in got.collect()} == Counter(p for s in sets.values() for p in combinations(sorted(s), 2))
    assert "Join" not in plan(got)  # no pair is made before it is counted


def test_pairs_in_excess_are_found_in_the_blocks(spark, skewed, blocked):
    near = lambda rows: Counter(p for b in {b for _, b in rows} for p in combinations(sorted(a for a, c in rows if c == b), 2))
    less, more = skewed[::2] + [(70, 1), (71, 1)], [e for i, e in enumerate(skewed) if i % 5]
    have, whole = near(less), near(more)
    df = lambda rows: spark.createDataFrame(rows, "src long, dst long")
    got = blocks.pair_excess(df(less), df(more))
    want = {(*p, n, whole.get(p)) for p, n in have.items() if n > whole[p]}
    assert {tuple(r) for r in got.collect()} == want and any(w is None for *_, w in want) and any(w for *_, w in want)
    check = P.check_monotone(P.common_neighbors, df(skewed), ["u", "v"], "cn")
    assert check.count() == 0 and check.columns == ["u", "v", "cn", "_whole"] and "Join" not in plan(check)  # pairs are not shuffled to be compared
    assert blocks.pair_excess(df(less), df(more).limit(0)).count() == len(have) and blocks.pair_excess(df(less).limit(0), df(more)).count() == 0


def test_triangles(spark, skewed, blocked):
    df = spark.createDataFrame(skewed, "src long, dst long")
    near = {}
    for a, b in skewed:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    want = {t for t in combinations(sorted(near), 3) if t[1] in near[t[0]] and t[2] in near[t[0]] and t[2] in near[t[1]]}
    got = [tuple(sorted((r.v, r.u, r.w))) for r in P.triangles(df).collect()]
    assert len(got) == len(want) > 100 and set(got) == want
    assert P.triangle_count(df).first()[0] == len(want) and P.triangle_count(df, True).first()[0] == 6 * len(want)
    assert P.triangle_count(df.limit(0)).first()[0] == 0 and P.common_neighbors(df.limit(0)).count() == 0

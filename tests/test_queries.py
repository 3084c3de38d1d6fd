"""Queries against their SQL on the smallest tables, plans, and the engine without its optional subpackage."""

import glob
import math
import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry_module
from fragcost import catalog
from fragcost.operators import partitioners as B
from fragcost.sources.graphs import BUILDERS

CHECKED = [n for n in catalog.ORACLE_SQL if n.startswith(("src_graph", "part_", "meas_quality", "cost_", "algo_tri", "algo_pagerank", "algo_comp", "bsp_cn", "bsp_pr", "stream_dedup", "stream_incremental", "rel_asof", "rel_range", "fn_array"))]


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(round(v, 5) + 0.0)
    return str(v)


@pytest.fixture(scope="module")
def con(small):
    c = duckdb.connect()
    for p in glob.glob(f"{small}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    return c


@pytest.mark.parametrize("name", CHECKED)
def test_same_rows_as_sql(spark, small, con, name):
    df = catalog.QUERIES[name](spark, small)
    cur = con.execute(catalog.ORACLE_SQL[name])
    cols = [d[0] for d in cur.description]
    assert sorted(cols) == sorted(df.columns)
    want = sorted(tuple(plain(r[cols.index(c)]) for c in sorted(cols)) for r in cur.fetchall())
    assert sorted(tuple(plain(r[c]) for c in sorted(cols)) for r in df.collect()) == want


def test_entry(spark):
    rows = entry_module.entry(spark).collect()
    assert len(rows) == 8 and max(r.cost_after for r in rows) < max(r.cost_before for r in rows)


def test_known_balances(spark, small):
    from fragcost.functions.cost import PRESETS
    from fragcost.operators.measures import parallel_cost

    g = BUILDERS["bigram"](spark, small).cut()
    assert parallel_cost(B.edge_cut_hash(g, 8), PRESETS["cn"]).first().lambda_comp == pytest.approx(2.482, abs=1e-3)
    assert parallel_cost(B.vertex_cut_grid(g, 8), PRESETS["cn"]).first().lambda_comp == pytest.approx(0.548, abs=1e-3)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_colocated_fragments_group_without_an_exchange(spark, small):
    pl = B.edge_cut_hash(BUILDERS["purchase"](spark, small).cut(), 8).cut()
    assert plan(pl.colocate().groupBy("frag", "dst").count()).count("Exchange") == 1


def test_scans_read_only_what_they_need(spark, small):
    text = plan(BUILDERS["supply"](spark, small).edges)
    assert "l_partkey" in text and "l_comment" not in text and "l_extendedprice" not in text


def test_nothing_imports_the_optional_subpackage():
    code = "import sys; sys.modules['fragcost.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; q = e.queries(); assert q and not [n for n in q if n.startswith('op') or n == 'pipeline']"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=os.path.dirname(os.path.abspath(entry_module.__file__)))

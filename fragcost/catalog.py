"""Every query by name, with the SQL that gives the same rows where SQL can.

Prefixes: part (placements), meas (measures), cost (cost functions), learn, base (partitioners), er and vr (refiners), bsp (supersteps and
transparency), algo (programs), src (sources), rel, fn, udf (relational surface), stream, work (experiments).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.cost import METRICS, PRESETS, CostModel, PolyCost, common_neighbours_model
from .lineage import cut, ensure_checkpoint_dir
from .operators import measures as M
from .operators import partitioners as B
from .operators.placement import Placement, choose_masters, copies_sql
from .operators.refine import refine, refine_edge_cut, refine_vertex_cut
from .plans import learning as L
from .plans import programs as P
from .plans import relational, workloads
from .sources.graphs import BUILDERS, EDGE_SQL, PropertyGraph, encode_vertices, powerlaw

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
N = 8


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLE_SQL[name] = sql


def _graph(spark: SparkSession, d: str, name: str) -> PropertyGraph:
    return BUILDERS[name](spark, d).cut()


def _edges(name: str) -> str:
    return EDGE_SQL[name]


def _place_ctes(graph: str, rule: str, n: int = N, directed: bool = True) -> str:
    r, c = B.grid_shape(n)
    home = B.HOME_HASH_SQL.format(n=n) if rule == "hash" else None
    return copies_sql(_edges(graph), B.PLACED_SQL[rule].format(n=n, c=c), n, home, directed)


_RULES: dict[str, Callable[[PropertyGraph, int], Placement]] = {"hash": B.edge_cut_hash, "GH": B.vertex_cut_grid, "edge_hash": B.vertex_cut_hash, "by_dst": B.vertex_cut_1d}
_UNDIRECTED = ("copart", "cosupp")

# --- placements and measures on partitions by arithmetic -------------------------------------------------------------

_COPIES_COLS = "vid, CAST(frag AS INT) AS frag, role, is_border, is_master, d_in_local, d_out_local, d_in, d_out, r, CAST(not_ecut AS INT) AS not_ecut"
for _g, _rules in {"purchase": ("hash", "GH", "edge_hash"), "copart": ("hash", "GH"), "bigram": ("hash", "GH", "by_dst"), "schema": ("hash", "edge_hash")}.items():
    for _r in _rules:
        _d = _g not in _UNDIRECTED
        _w = "WITH " + _place_ctes(_g, _r, directed=_d)

        def _copies(spark, d, g=_g, r=_r):
            c = _RULES[r](_graph(spark, d, g), N).copies
            return c.select("vid", "frag", "role", "is_border", "is_master", "d_in_local", "d_out_local", "d_in", "d_out", "r", "not_ecut")

        def _report(spark, d, g=_g, r=_r):
            pl = _RULES[r](_graph(spark, d, g), N).cut()
            a = M.replication(pl).crossJoin(M.balance(pl))
            return a.select(*[F.round(c, 9).alias(c) for c in ("f_v", "f_e", "lambda_v", "lambda_e")], "extra_v", "extra_e")

        def _costs(spark, d, g=_g, r=_r):
            m = PRESETS["tc" if g in _UNDIRECTED else "cn"]
            c = M.fragment_costs(_RULES[r](_graph(spark, d, g), N), m)
            return c.select("frag", *[F.round(x, 4).alias(x) for x in ("comp", "comm", "total")])

        if _g in ("purchase", "copart") or _r == "hash" and _g == "bigram":
            _add(f"part_copies_{_g}_{_r}", _copies, f"{_w} SELECT {_COPIES_COLS} FROM copies")
        _add(
            f"meas_quality_{_g}_{_r}", _report,
            f"""{_w}, v AS (SELECT f.frag, (SELECT count(*) FROM copies c WHERE c.frag = f.frag) AS v, (SELECT count(*) FROM placed p WHERE p.frag = f.frag) AS e FROM (SELECT unnest(range({N})) AS frag) f)
SELECT round(sum(v) / (SELECT count(*) FROM wdeg), 9) AS f_v, round(sum(e) / (SELECT count(*) FROM edges), 9) AS f_e, round(max(v) / avg(v) - 1, 9) AS lambda_v, round(max(e) / avg(e) - 1, 9) AS lambda_e,
CAST(sum(v) - (SELECT count(*) FROM wdeg) AS BIGINT) AS extra_v, CAST(sum(e) - (SELECT count(*) FROM edges) AS BIGINT) AS extra_e FROM v""",
        )
        _add(f"meas_costs_{_g}_{_r}", _costs, f"{_w}, {M.costs_sql(PRESETS['tc' if not _d else 'cn'], N)} SELECT frag, round(comp, 4) AS comp, round(comm, 4) AS comm, round(total, 4) AS total FROM costs")

_BIG = "WITH " + _place_ctes("bigram", "hash")
_PUR = "WITH " + _place_ctes("purchase", "hash")
_PEH = "WITH " + _place_ctes("purchase", "edge_hash")
_SENT = "sent AS (SELECT p.dst AS vid, count(*) AS k FROM placed p JOIN copies m ON m.vid = p.dst AND m.is_master AND m.role = 'v_cut' WHERE p.frag <> m.frag GROUP BY p.dst)"


def _pur(spark, d, rule="hash") -> Placement:
    return _RULES[rule](_graph(spark, d, "purchase"), N)


_add("part_kind", lambda s, d: _kinds(s, d), "SELECT * FROM (VALUES ('GH', false, true, false, CAST(0 AS BIGINT)), ('all', true, false, false, CAST(0 AS BIGINT)), ('dedupe', false, true, false, CAST(0 AS BIGINT)), ('hash', true, false, false, CAST(0 AS BIGINT))) t(rule, is_edge_cut, is_vertex_cut, is_hybrid, shared_homes)")


def _kinds(spark, d):
    g = _graph(spark, d, "purchase")
    out = None
    for name, pl in (("hash", B.edge_cut_hash(g, N)), ("GH", B.vertex_cut_grid(g, N)), ("all", B.replicate_all(g, 3)), ("dedupe", B.dedupe_edges(B.edge_cut_hash(g, N)))):
        row = pl.kind().select(F.lit(name).alias("rule"), "is_edge_cut", "is_vertex_cut", "is_hybrid", "shared_homes")
        out = row if out is None else out.unionByName(row)
    return out


def _uncovered(spark, d):
    g = _graph(spark, d, "purchase")
    return B.edge_cut_hash(g, N).uncovered().unionByName(B.complete_masters(B.vertex_cut_grid(g, N)).uncovered())


_add("part_uncovered", _uncovered, "SELECT CAST(0 AS BIGINT) AS src, CAST(0 AS BIGINT) AS dst, '' AS what WHERE false")
_add("part_borders", lambda s, d: _pur(s, d).borders(), f"{_PUR} SELECT CAST(frag AS INT) AS frag, vid FROM copies WHERE is_border")
_add("part_fragment", lambda s, d: _pur(s, d).fragment(3).select("src", "dst"), f"{_PUR} SELECT src, dst FROM placed WHERE frag = 3")
_add("part_colocate", lambda s, d: _pur(s, d).colocate().groupBy("frag").agg(F.count("*").alias("edges")), f"{_PUR} SELECT CAST(frag AS INT) AS frag, count(*) AS edges FROM placed GROUP BY frag")
_add("part_masters_min", lambda s, d: choose_masters(_pur(s, d), "min_frag"), f"{_PUR} SELECT vid, CAST(min(frag) AS INT) AS frag FROM copies GROUP BY vid")
_add("part_masters_home", lambda s, d: choose_masters(_pur(s, d), "home"), f"{_PUR} SELECT vid, CAST(frag AS INT) AS frag FROM copies WHERE is_master")
_add("part_moves", lambda s, d: _moved(s, d), f"""WITH edges AS ({_edges("purchase")}), home AS (SELECT vid, CAST(CASE WHEN vid % 17 = 2 AND (vid // 17) % 5 = 0 THEN 0 ELSE vid % {N} END AS INT) AS frag FROM (SELECT src AS vid FROM edges UNION SELECT dst FROM edges)),
placed AS ({B.PLACED_SQL["hash"]}) SELECT frag, count(*) AS edges FROM placed GROUP BY frag""")


def _moved(spark, d):
    pl = _pur(spark, d).cut()
    moves = pl.home.where("vid % 17 = 2 and (vid div 17) % 5 = 0").select("vid", F.lit(0).alias("frag"))
    return pl.apply_moves(moves).placed.groupBy("frag").agg(F.count("*").alias("edges"))


def _saved(spark, d):
    path = f"{ensure_checkpoint_dir(spark)}/saved-{spark.sparkContext.applicationId}"
    _pur(spark, d, "GH").save(path)
    return Placement.load(spark, path).fragment(2).select("src", "dst")


_add("src_placement_sink", _saved, f"WITH {_place_ctes('purchase', 'GH')} SELECT src, dst FROM placed WHERE frag = 2")
_add("meas_parallel_cost", lambda s, d: M.parallel_cost(_pur(s, d), PRESETS["cn"]).select(*[F.round(c, 5).alias(c) for c in ("max_comp", "max_total", "lambda_comp", "lambda_cost")]),
     f"{_PUR}, {M.costs_sql(PRESETS['cn'], N)} SELECT round(max(comp), 5) AS max_comp, round(max(total), 5) AS max_total, round(max(comp) / avg(comp) - 1, 5) AS lambda_comp, round(max(total) / avg(total) - 1, 5) AS lambda_cost FROM costs")
_add("meas_balanced", lambda s, d: M.is_balanced(_pur(s, d), 0.1, "e").crossJoin(M.within_budget(_pur(s, d), PRESETS["cn"], 1.0)),
     f"{_PUR}, {M.costs_sql(PRESETS['cn'], N)}, e AS (SELECT count(*) AS e FROM placed GROUP BY frag) SELECT (SELECT bool_and(e <= 1.1 * (SELECT sum(e) FROM e) / {N} + 1e-12) FROM e) AS balanced, (SELECT max(total) <= 1.0 FROM costs) AS within")
_add("meas_pair_work", lambda s, d: M.pair_work(_pur(s, d)),
     f"{_PUR} SELECT CAST(f.frag AS INT) AS frag, CAST(coalesce(sum(c.d_in_local * (c.d_in_local - 1) // 2), 0) AS BIGINT) AS pairs FROM (SELECT unnest(range({N})) AS frag) f LEFT JOIN copies c ON c.frag = f.frag AND c.role <> 'dummy' GROUP BY f.frag")
_add("meas_custom_metric", lambda s, d: M.fragment_costs(_pur(s, d), _OWN, {"mirrors_squared": F.col("r") * F.col("r")}).select("frag", F.round("comp", 6).alias("comp")),
     f"{_PUR} SELECT CAST(f.frag AS INT) AS frag, round(coalesce(sum(0.5 * c.r * c.r + 2 * c.d_out_local), 0), 6) AS comp FROM (SELECT unnest(range({N})) AS frag) f LEFT JOIN copies c ON c.frag = f.frag AND c.role <> 'dummy' GROUP BY f.frag")
_OWN = CostModel("own", PolyCost.template([(0.5, {"mirrors_squared": 1}), (2.0, {"d_out_local": 1})]), PolyCost.template([]))
_MIX = CostModel.weighted([(PRESETS["cn"], 2.0), (PRESETS["pr"], 0.5)])
_add("meas_weighted_model", lambda s, d: M.fragment_costs(_pur(s, d), _MIX).select("frag", F.round("total", 6).alias("total")), f"{_PUR}, {M.costs_sql(_MIX, N)} SELECT frag, round(total, 6) AS total FROM costs")


def _spearman(spark, d):
    pl = B.edge_cut_hash(_graph(spark, d, "bigram"), N).cut()
    _, work = P.cn_transparent(pl, 300)
    return M.rank_agreement(M.fragment_costs(pl, common_neighbours_model(300)), work, "comp", "pairs").select((F.col("spearman") > 0.5).alias("agrees"))


_add("meas_rank_agreement", _spearman, "SELECT true AS agrees")

# --- cost functions --------------------------------------------------------------------------------------------------

for _name in ("cn", "cn300", "tc", "pr", "vertices", "edges"):
    _m = PRESETS[_name]

    def _total(spark, d, m=_m):
        return M.fragment_costs(B.edge_cut_hash(_graph(spark, d, "bigram"), N), m).agg(F.round(F.sum("comp"), 4).alias("comp"), F.round(F.sum("comm"), 4).alias("comm"))

    _add(f"cost_{_name}", _total, f"{_BIG}, {M.costs_sql(_m, N)} SELECT round(sum(comp), 4) AS comp, round(sum(comm), 4) AS comm FROM costs")



def _expanded(spark, d):
    """Every expansion over the metrics of copies: its number of monomials, and the mean of their sum over the copies of a placement."""
    costs = [(k, p, PolyCost.expand(METRICS[:k], p)) for k in (2, 6) for p in (1, 2, 3)]
    each = F.explode(F.array(*[F.struct(F.lit(k).cast("long").alias("k"), F.lit(p).cast("long").alias("p"), F.lit(len(c.terms)).cast("long").alias("terms"), c.column().alias("x")) for k, p, c in costs]))
    return _pur(spark, d).copies.select(each.alias("c")).groupBy("c.k", "c.p", "c.terms").agg(F.round(F.avg("c.x"), 3).alias("mean"))


# the sums of all monomials of one degree by the sums of powers of the variables
_add("cost_expand", _expanded, f"""{_PUR}, metrics AS (SELECT CAST(k AS BIGINT) AS k, list_transform([d_in_local, d_out_local, d_in, d_out, r, avg_deg][1:k], lambda x: CAST(x AS DOUBLE)) AS x FROM copies, (SELECT unnest([2, 6]) AS k)),
sums AS (SELECT k, list_sum(x) AS a, list_sum(list_transform(x, lambda y: y * y)) AS b, list_sum(list_transform(x, lambda y: y * y * y)) AS c FROM metrics)
SELECT k, p, terms, round(avg(1 + a + CASE WHEN p > 1 THEN (a * a + b) / 2 ELSE 0 END + CASE WHEN p > 2 THEN (a * a * a + 3 * a * b + 2 * c) / 6 ELSE 0 END), 3) AS mean
FROM sums JOIN (VALUES (2::BIGINT, 1::BIGINT, 3::BIGINT), (2, 2, 6), (2, 3, 10), (6, 1, 7), (6, 2, 28), (6, 3, 84)) t(k, p, terms) USING (k) GROUP BY k, p, terms""")
_TEMPLATE = PolyCost.template([(0.5, {"d_in": 1, "d_in_local": 1}), (2.0, {"d_out": 2})], "d_in > 1")
_add("cost_template", lambda s, d: _pur(s, d).copies.agg(F.round(F.sum(_TEMPLATE.column()), 4).alias("cost")), f"{_PUR} SELECT round(sum({_TEMPLATE.to_sql()}), 4) AS cost FROM copies")


def _model_store(spark, d):
    path = f"{ensure_checkpoint_dir(spark)}/model-{spark.sparkContext.applicationId}"
    _MIX.save(spark, path)
    return M.fragment_costs(_pur(spark, d), CostModel.load(spark, path)).select("frag", F.round("total", 6).alias("total"))


_add("learn_model_store", _model_store, ORACLE_SQL["meas_weighted_model"])

# --- baseline partitioners: what must hold ---------------------------------------------------------------------------


def _holds(name: str, make: Callable[[PropertyGraph], Placement], check: Callable[[Placement], dict[str, bool]], graph: str = "powerlaw") -> None:
    def query(spark, d):
        pl = make(_graph(spark, d, graph)).cut()
        rows = {"covers": pl.uncovered().isEmpty()} | check(pl)
        return spark.createDataFrame([(k, bool(v)) for k, v in sorted(rows.items())], "what string, holds boolean")

    names = sorted({"covers", *_CHECKED[name]})
    _add(name, query, " UNION ALL ".join(f"SELECT '{n}' AS what, true AS holds" for n in names))


_CHECKED = {
    "base_lp": ("edge_cut", "within_cap"), "base_sg": ("edge_cut", "within_cap"), "base_sg_batched": ("edge_cut", "within_cap"), "base_gh": ("replication_bound", "vertex_cut"), "base_nx": ("edge_share", "vertex_cut"),
    "base_nx_parallel": ("vertex_cut",), "base_dh": ("low_degree_whole",), "base_range": ("edge_cut",), "base_all": ("all_edges_everywhere",), "base_complete_masters": ("edge_cut",),
}
_is = lambda pl, what: pl.kind().first()[what]
_most = lambda pl: max(r["count"] for r in pl.home.groupBy("frag").count().collect())
_holds("base_lp", lambda g: B.edge_cut_lp(g, N, 4), lambda pl: {"edge_cut": _is(pl, "is_edge_cut"), "within_cap": _most(pl) <= 1.6 * pl.graph.vertices.count() / N + 1})
_holds("base_sg", lambda g: B.edge_cut_stream(g, N), lambda pl: {"edge_cut": _is(pl, "is_edge_cut"), "within_cap": _most(pl) <= 1.1 * pl.graph.vertices.count() / N + 1})
_holds("base_sg_batched", lambda g: B.edge_cut_stream(g, N, batch=8), lambda pl: {"edge_cut": _is(pl, "is_edge_cut"), "within_cap": _most(pl) <= 1.5 * pl.graph.vertices.count() / N + 1})
_holds("base_gh", lambda g: B.vertex_cut_grid(g, N), lambda pl: {"vertex_cut": _is(pl, "is_vertex_cut"), "replication_bound": pl.copies.agg(F.max("r")).first()[0] + 1 <= sum(B.grid_shape(N)) - 1})
_holds("base_nx", lambda g: B.vertex_cut_expand(g, N), lambda pl: {"vertex_cut": _is(pl, "is_vertex_cut"), "edge_share": M.balance(pl).first().lambda_e < 0.01})
_holds("base_nx_parallel", lambda g: B.vertex_cut_expand(g, N, parts=4), lambda pl: {"vertex_cut": _is(pl, "is_vertex_cut")})
_holds("base_dh", lambda g: B.hybrid_degree_split(g, N, 50), lambda pl: {"low_degree_whole": pl.copies.where("d_in <= 50 and d_in_local > 0 and d_in_local < d_in").isEmpty()})
_holds("base_range", lambda g: B.edge_cut_range(g, N), lambda pl: {"edge_cut": _is(pl, "is_edge_cut")})
_holds("base_all", lambda g: B.replicate_all(g, 3), lambda pl: {"all_edges_everywhere": pl.placed.count() == 3 * pl.graph.edges.count()})
_holds("base_complete_masters", lambda g: B.complete_masters(B.vertex_cut_grid(g, N)), lambda pl: {"edge_cut": _is(pl, "is_edge_cut")})

# --- refiners: invariants, and reports -------------------------------------------------------------------------------

_ER_CHECKS = ("covers", "elect_keeps_comp", "largest_falls", "relocate_within", "total_kept")


def _er_invariants(graph: str, model: str, mode: str, **options) -> Query:
    def query(spark, d):
        base = B.edge_cut_hash(_graph(spark, d, graph), N)
        pl, rep = refine_edge_cut(base, PRESETS[model], mode=mode, **options)
        p = {x["phase"]: x for x in rep.phases}
        first, last = rep.phases[0], rep.phases[-1]
        rows = {
            "covers": pl.uncovered().isEmpty(),
            "relocate_within": p["relocate"]["max_comp"] <= first["max_comp"] + 1e-9,
            "largest_falls": last["max_comp"] < first["max_comp"],
            "elect_keeps_comp": abs(last["max_comp"] - rep.phases[-2]["max_comp"]) < 1e-9,
            "total_kept": abs(rep.drift - 1) < 0.02,
        }
        return spark.createDataFrame([(k, bool(v)) for k, v in sorted(rows.items())], "what string, holds boolean")

    return query


_TRUE = lambda names: " UNION ALL ".join(f"SELECT '{n}' AS what, true AS holds" for n in sorted(names))
_add("er_superstep_invariants", _er_invariants("powerlaw", "cn", "par"), _TRUE(_ER_CHECKS))
_add("er_sequential_invariants", _er_invariants("powerlaw", "cn", "seq"), _TRUE(_ER_CHECKS))


def _er_no_split(spark, d):
    pl, rep = refine_edge_cut(B.edge_cut_hash(_graph(spark, d, "powerlaw"), N), PRESETS["cn"], allow_split=False)
    return pl.kind().select("is_edge_cut", F.lit(rep.phases[-1]["max_comp"] <= rep.phases[0]["max_comp"] + 1e-9).alias("not_worse"))


_add("er_no_split", _er_no_split, "SELECT true AS is_edge_cut, true AS not_worse")


def _trace(spark, rep) -> DataFrame:
    """A row for each phase: its largest computation is no more than the input's, its balance no worse, all costs are positive."""
    p, first = rep.phases, rep.phases[0]
    return spark.createDataFrame([(x["phase"], bool(x["max_comp"] <= first["max_comp"] + 1e-9), bool(x["lambda_comp"] <= first["lambda_comp"] + 1e-9), bool(x["max_total"] >= x["max_comp"] > 0)) for x in p], "phase string, no_dearer boolean, no_worse_balanced boolean, positive boolean")


def _trace_sql(phases: tuple[str, ...]) -> str:
    return " UNION ALL ".join(f"SELECT '{x}' AS phase, true AS no_dearer, true AS no_worse_balanced, true AS positive" for x in ("input", *phases))


def _er_phase(k: int) -> Query:
    def query(spark, d):
        from .operators.refine import PHASES_EDGE

        _, rep = refine_edge_cut(B.edge_cut_hash(_graph(spark, d, "bigram"), N), PRESETS["cn300"], phases=PHASES_EDGE[:k])
        return _trace(spark, rep)

    return query


for _k in range(4):
    _add(f"er_first_{_k}_phases", _er_phase(_k), _trace_sql(("relocate", "shatter", "elect")[:_k]))
for _mode in ("literal", "prefer_local"):
    _add(f"er_edges_{_mode}", lambda s, d, m=_mode: refine_edge_cut(B.edge_cut_hash(_graph(s, d, "powerlaw"), N), PRESETS["cn"], edge_mode=m)[1].frame(s))
_add("er_keep_best", lambda s, d: _keep_best(s, d), "SELECT true AS never_worse")


def _keep_best(spark, d):
    g = _graph(spark, d, "powerlaw")
    base = B.edge_cut_hash(g, N)
    pl, _ = refine_edge_cut(base, PRESETS["pr"], keep_best=True)
    before, after = M.parallel_cost(base, PRESETS["pr"]).first().max_total, M.parallel_cost(pl, PRESETS["pr"]).first().max_total
    return spark.createDataFrame([(after <= before + 1e-9,)], "never_worse boolean")


_VR_CHECKS = ("covers", "edges_not_invented", "elect_keeps_comp", "largest_falls")


def _vr_invariants(spark, d, mode="par"):
    base = B.vertex_cut_1d(_graph(spark, d, "powerlaw"), N)
    pl, rep = refine_vertex_cut(base, PRESETS["cn"], mode=mode)
    first, last = rep.phases[0], rep.phases[-1]
    rows = {
        "covers": pl.uncovered().isEmpty(), "edges_not_invented": pl.placed.join(pl.graph.edges, ["src", "dst"], "left_anti").isEmpty(),
        "largest_falls": last["max_comp"] < first["max_comp"], "elect_keeps_comp": abs(last["max_comp"] - rep.phases[-2]["max_comp"]) < 1e-9,
    }
    return spark.createDataFrame([(k, bool(v)) for k, v in sorted(rows.items())], "what string, holds boolean")


_add("vr_invariants", _vr_invariants, _TRUE(_VR_CHECKS))
_add("vr_sequential_invariants", lambda s, d: _vr_invariants(s, d, "seq"), _TRUE(_VR_CHECKS))
for _k in range(4):

    def _vr_phase(spark, d, k=_k):
        from .operators.refine import PHASES_VERTEX

        return _trace(spark, refine_vertex_cut(B.vertex_cut_grid(_graph(spark, d, "powerlaw"), N), PRESETS["cn"], phases=PHASES_VERTEX[:k])[1])

    _add(f"vr_first_{_k}_phases", _vr_phase, _trace_sql(("consolidate", "complete", "elect")[:_k]))

# --- programs --------------------------------------------------------------------------------------------------------

_CN = "SELECT a.src AS u, b.src AS v, count(*) AS cn FROM e a JOIN e b ON a.dst = b.dst AND a.src < b.src GROUP BY a.src, b.src"
_THETA = "WITH g AS ({e}), e AS (SELECT * FROM g WHERE dst IN (SELECT dst FROM g GROUP BY dst HAVING count(*) <= {t}))"
_CN300 = _THETA.format(e=_edges("bigram"), t=300) + " " + _CN
_CNP = f"WITH e AS ({_edges('purchase')}) {_CN}"
_E = lambda s, d, g: BUILDERS[g](s, d).edges
_add("algo_common_neighbors", lambda s, d: P.common_neighbors(_E(s, d, "purchase")), _CNP)
_add("algo_common_neighbors_theta", lambda s, d: P.common_neighbors(_graph(s, d, "bigram").edges, 300), _CN300)
_add("algo_common_neighbors_in", lambda s, d: P.common_neighbors(_E(s, d, "nav"), direction="in"), f"WITH e AS (SELECT dst AS src, src AS dst FROM ({_edges('nav')})) {_CN}")
_add("algo_common_neighbors_both", lambda s, d: P.common_neighbors(_E(s, d, "follow"), direction="both", min_count=3),
     f"WITH f AS ({_edges('follow')}), e AS (SELECT src, dst FROM f UNION SELECT dst, src FROM f) SELECT * FROM ({_CN}) WHERE cn >= 3")
for _meas, _expr in (("count", "CAST(cn AS DOUBLE)"), ("jaccard", "cn / (du + dv - cn)"), ("cosine", "cn / sqrt(du * dv)")):
    _add(f"algo_similar_{_meas}", lambda s, d, m=_meas: P.similar_pairs(_E(s, d, "purchase"), 3, m),
         f"WITH e AS ({_edges('purchase')}), p AS ({_CN}), g AS (SELECT src, count(*) AS n FROM e GROUP BY src), j AS (SELECT u, v, cn, x.n AS du, y.n AS dv FROM p JOIN g x ON x.src = u JOIN g y ON y.src = v) "
         f"SELECT u, v, cn, score FROM (SELECT u, v, cn, round({_expr}, 9) AS score, row_number() OVER (PARTITION BY u ORDER BY round({_expr}, 9) DESC, v) AS r FROM j) WHERE r <= 3")  # fmt: skip

_TRI = "u AS (SELECT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e), t AS (SELECT x.a AS a, x.b AS b, y.b AS c FROM u x JOIN u y ON x.b = y.a JOIN u z ON z.a = x.a AND z.b = y.b WHERE x.a < x.b AND x.b < y.b)"
_TC = f"WITH e AS ({_edges('copart')}), {_TRI}"
_FRI = f"WITH e AS (SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM ({_edges('follow')})), {_TRI}"
_add("algo_triangles", lambda s, d: P.triangle_count(_E(s, d, "copart")), f"{_TC} SELECT count(*) AS triangles FROM t")
_add("algo_triangles_ordered", lambda s, d: P.triangle_count(_E(s, d, "copart"), True), f"{_TC} SELECT count(*) * 6 AS triangles FROM t")
_add("algo_triangles_per_vertex", lambda s, d: P.triangles_per_vertex(_E(s, d, "follow")), f"{_FRI} SELECT vid, count(*) AS triangles FROM (SELECT a AS vid FROM t UNION ALL SELECT b FROM t UNION ALL SELECT c FROM t) GROUP BY vid")
_add("algo_triangles_per_edge", lambda s, d: P.triangles_per_edge(_E(s, d, "follow")), f"{_FRI} SELECT src, dst, count(*) AS triangles FROM (SELECT a AS src, b AS dst FROM t UNION ALL SELECT b, c FROM t UNION ALL SELECT a, c FROM t) GROUP BY src, dst")
_add("algo_clustering", lambda s, d: P.clustering(_E(s, d, "follow")).withColumn("coefficient", F.round("coefficient", 9)),
     f"{_FRI}, dg AS (SELECT a AS vid, count(*) AS degree FROM u GROUP BY a HAVING count(*) > 1), n AS (SELECT vid, count(*) AS triangles FROM (SELECT a AS vid FROM t UNION ALL SELECT b FROM t UNION ALL SELECT c FROM t) GROUP BY vid) "
     "SELECT vid, degree, coalesce(triangles, 0) AS triangles, round(2 * coalesce(triangles, 0) / (degree * (degree - 1)), 9) AS coefficient FROM dg LEFT JOIN n USING (vid)")  # fmt: skip
_add("algo_transitivity", lambda s, d: P.transitivity(_E(s, d, "follow")).select(F.round("transitivity", 9).alias("transitivity")),
     f"{_FRI}, dg AS (SELECT count(*) AS k FROM u GROUP BY a) SELECT round(3 * (SELECT count(*) FROM t) / (SELECT sum(k * (k - 1) // 2) FROM dg), 9) AS transitivity")


def _pr_sql(graph: str, iters: int, normalize: str = "source_out", source: int | None = None, rho: float = 0.85) -> str:
    ctes = [f"e AS ({_edges(graph)})", "v AS (SELECT src AS vid FROM e UNION SELECT dst FROM e)", f"n AS (SELECT {'src' if normalize == 'source_out' else 'dst'} AS k, count(*) AS n FROM e GROUP BY k)"]
    ctes.append(f"p0 AS (SELECT vid, CAST({'1' if source is None else f'CASE WHEN vid = {source} THEN 1 ELSE 0 END'} AS DOUBLE) AS score FROM v)")
    base = f"{1 - rho!r}" if source is None else f"CASE WHEN v.vid = {source} THEN {1 - rho!r} ELSE 0 END"
    for i in range(iters):
        ctes.append(f"p{i + 1} AS (SELECT v.vid, {rho!r}::DOUBLE * coalesce(s, 0) + {base} AS score FROM v LEFT JOIN (SELECT e.dst AS vid, sum(p.score / n.n) AS s FROM e JOIN p{i} p ON p.vid = e.src JOIN n ON n.k = e.{'src' if normalize == 'source_out' else 'dst'} GROUP BY e.dst) x ON x.vid = v.vid)")
    return f"WITH {', '.join(ctes)} SELECT vid, round(score, 6) AS score FROM p{iters}"


_six = lambda df: df.withColumn("score", F.round("score", 6))
_add("algo_pagerank", lambda s, d: _six(P.pagerank(_graph(s, d, "schema"), iters=5)), _pr_sql("schema", 5))
_add("algo_pagerank_target_in", lambda s, d: _six(P.pagerank(_graph(s, d, "follow"), iters=5, normalize="target_in")), _pr_sql("follow", 5, "target_in"))
_add("algo_pagerank_personal", lambda s, d: _six(P.pagerank(_graph(s, d, "follow"), iters=5, source=3)), _pr_sql("follow", 5, source=3))
_add("algo_pagerank_eps", lambda s, d: P.pagerank(_graph(s, d, "follow"), iters=100, eps=1e-6).withColumn("score", F.round("score", 3)), _pr_sql("follow", 40).replace(" AS (SELECT v.vid", " AS MATERIALIZED (SELECT v.vid").replace("round(score, 6)", "round(score, 3)"))
_REACH = "WITH RECURSIVE e AS ({e}), u AS ({u}), r(vid, o) AS (SELECT a, a FROM u UNION SELECT u.b, r.o FROM r JOIN u ON u.a = r.vid)"
_SYM = "SELECT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e"
for _g in ("reply", "nav"):
    _add(f"algo_components_{_g}", lambda s, d, g=_g: P.components(B.edge_cut_hash(_graph(s, d, g), N)), _REACH.format(e=_edges(_g), u=_SYM) + " SELECT vid, min(o) AS component FROM r GROUP BY vid")


def _stars(spark, d):
    from .algos.components import connected_components

    return connected_components(_E(spark, d, "reply"))


_add("algo_components_contracted", _stars, ORACLE_SQL["algo_components_reply"])
_add("algo_bfs", lambda s, d: P.bfs(B.edge_cut_hash(_graph(s, d, "follow"), N), 3),
     f"WITH RECURSIVE e AS ({_edges('follow')}), r(vid, l) AS (SELECT CAST(3 AS BIGINT), 0 UNION SELECT e.dst, r.l + 1 FROM r JOIN e ON e.src = r.vid WHERE r.l < 12) SELECT vid, CAST(min(l) AS BIGINT) AS level FROM r GROUP BY vid")
_WFOLLOW = "SELECT src, dst, min(w) AS w FROM (SELECT user_id AS src, lead(user_id) OVER x AS dst, epoch_us(lead(ts) OVER x) - epoch_us(ts) AS w FROM events WINDOW x AS (PARTITION BY event_type ORDER BY ts, event_id)) WHERE src <> dst GROUP BY src, dst"
_add("algo_sssp", lambda s, d: P.sssp(B.vertex_cut_hash(_graph(s, d, "follow"), N), 3).withColumn("dist", F.round("dist", 3)),
     "WITH e AS (" + _WFOLLOW + "), v AS (SELECT src AS vid FROM e UNION SELECT dst FROM e), d0 AS (SELECT vid, CASE WHEN vid = 3 THEN 0 END AS dist FROM v)"
     + "".join(f", d{i + 1} AS (SELECT d.vid, least(d.dist, x.m) AS dist FROM d{i} d LEFT JOIN (SELECT e.dst AS vid, min(p.dist + e.w) AS m FROM e JOIN d{i} p ON p.vid = e.src GROUP BY e.dst) x ON x.vid = d.vid)" for i in range(16))
     + " SELECT vid, round(dist / 1e6, 3) AS dist FROM d16 WHERE dist IS NOT NULL")
_add("algo_spanning_forest", lambda s, d: P.minimum_spanning_forest(_graph(s, d, "reply")).agg(F.count("*").alias("edges"), F.round(F.sum("weight"), 6).alias("weight")),
     f"WITH e AS ({_edges('reply')}) SELECT count(*) AS edges, CAST(count(*) AS DOUBLE) AS weight FROM e")


def _simulation(spark, d):
    g = _graph(spark, d, "schema")
    kind = F.element_at(F.array(*[F.lit(x) for x in ("customer", "part", "supplier", "order", "nation", "region")]), F.pmod("vid", F.lit(17)).cast("int"))
    return P.simulate([("o", "c"), ("c", "n"), ("n", "r")], g, g.vertices.select("vid", kind.alias("label")), {"o": "order", "c": "customer", "n": "nation", "r": "region"}).groupBy("q").agg(F.count("*").alias("n"))


_add("algo_simulation", _simulation, "SELECT 'o' AS q, count(*) AS n FROM orders UNION ALL SELECT 'c', count(*) FROM customer UNION ALL SELECT 'n', count(*) FROM nation UNION ALL SELECT 'r', count(DISTINCT n_regionkey) FROM nation")
_add("algo_match_path", lambda s, d: P.match_pattern(_E(s, d, "reply"), "path3"), f"WITH e AS ({_edges('reply')}) SELECT x.src AS a, x.dst AS b, y.dst AS c FROM e x JOIN e y ON x.dst = y.src WHERE x.src <> y.dst")
_add("algo_match_star", lambda s, d: P.match_pattern(_E(s, d, "nav"), "star3"), f"WITH e AS ({_edges('nav')}) SELECT x.src AS a, x.dst AS b, y.dst AS c, z.dst AS d FROM e x JOIN e y ON x.src = y.src AND x.dst < y.dst JOIN e z ON x.src = z.src AND y.dst < z.dst")
_add("algo_match_labelled_triangle", lambda s, d: (lambda g: P.match_pattern(g.edges, "triangle", g.vertices.select("vid", F.pmod("vid", F.lit(3)).cast("string").alias("label")), ("0", "1", "2")))(_graph(s, d, "follow")),
     f"WITH e AS ({_edges('follow')}), u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e) SELECT x.src AS a, x.dst AS b, y.dst AS c FROM u x JOIN u y ON x.dst = y.src JOIN u z ON z.src = x.src AND z.dst = y.dst WHERE x.src % 3 = 0 AND x.dst % 3 = 1 AND y.dst % 3 = 2")
_add("algo_match_square", lambda s, d: P.match_pattern(_E(s, d, "nav"), "square").agg(F.count("*").alias("squares")),
     f"WITH e AS ({_edges('nav')}), u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), w AS (SELECT x.src AS a, y.src AS c, x.dst AS m FROM u x JOIN u y ON x.dst = y.dst AND x.src < y.src) SELECT count(*) AS squares FROM w p JOIN w q ON p.a = q.a AND p.c = q.c AND p.m < q.m WHERE p.a < p.m")
_add("algo_degree_histogram", lambda s, d: P.degree_histogram(_graph(s, d, "bigram").edges), f"WITH e AS ({_edges('bigram')}) SELECT degree, count(*) AS vertices FROM (SELECT count(*) AS degree FROM e GROUP BY dst) GROUP BY degree")

# --- transparency: the answer on any placement equals plain SQL on the edges -----------------------------------------

_HYBRIDS: dict[str, Callable[[PropertyGraph], Placement]] = {
    "hash": lambda g: B.edge_cut_hash(g, N), "GH": lambda g: B.vertex_cut_grid(g, N), "edge_hash": lambda g: B.vertex_cut_hash(g, N), "DH": lambda g: B.hybrid_degree_split(g, N, 50),
    "all": lambda g: B.replicate_all(g, 3), "er": lambda g: refine(B.edge_cut_hash(g, N), PRESETS["cn"])[0], "vr": lambda g: refine(B.vertex_cut_1d(g, N), PRESETS["cn"])[0],
}
_CNPL = f"WITH e AS ({_edges('powerlaw')}) {_CN}"
_WCC = (f"WITH e AS MATERIALIZED ({_edges('powerlaw')}), u AS MATERIALIZED (SELECT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e), d0 AS MATERIALIZED (SELECT DISTINCT a AS vid, a AS c FROM u)"
        + "".join(f", d{i + 1} AS MATERIALIZED (SELECT d.vid, least(d.c, x.m) AS c FROM d{i} d JOIN (SELECT u.a AS vid, min(p.c) AS m FROM u JOIN d{i} p ON p.vid = u.b GROUP BY u.a) x ON x.vid = d.vid)" for i in range(14)) + " SELECT c AS component, count(*) AS n FROM d14 GROUP BY c")
_UPL = f"WITH e AS (SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM ({_edges('powerlaw')})), {_TRI} SELECT count(*) AS triangles FROM t"
for _h, _make in _HYBRIDS.items():
    _add(f"bsp_cn_{_h}", lambda s, d, f=_make: P.cn_transparent(f(_graph(s, d, "powerlaw")).cut())[0], _CNPL)
    _add(f"bsp_tc_{_h}", lambda s, d, f=_make: P.tc_transparent(f(_graph(s, d, "powerlaw")).cut())[0], _UPL)
    _add(f"bsp_pr_{_h}", lambda s, d, f=_make: _six(_pr_on(f(_graph(s, d, "powerlaw")).cut())), _pr_sql("powerlaw", 4))
    _add(f"bsp_wcc_{_h}", lambda s, d, f=_make: P.components(f(_graph(s, d, "powerlaw")).cut()).groupBy("component").agg(F.count("*").alias("n")), _WCC)


def _pr_on(pl: Placement) -> DataFrame:
    return P.pagerank(pl.graph, iters=4, placed=pl.placed)


_add("bsp_cn_at_master", lambda s, d: P.cn_transparent(B.vertex_cut_grid(_graph(s, d, "powerlaw"), N), pairing="at_master")[0], _CNPL)
_add("bsp_cn_theta", lambda s, d: P.cn_transparent(B.edge_cut_hash(_graph(s, d, "bigram"), N), 300)[0], _CN300)
_add("bsp_cn_normal_edge_cut", lambda s, d: P.cn_edge_cut(_pur(s, d)), _CNP)
_add("bsp_cn_normal_vertex_cut", lambda s, d: P.cn_vertex_cut(_pur(s, d, "GH")), _CNP)
_add("bsp_tc_normal_edge_cut", lambda s, d: P.tc_edge_cut(B.edge_cut_hash(_graph(s, d, "copart"), N)), ORACLE_SQL["algo_triangles"])
_add("bsp_tc_normal_vertex_cut", lambda s, d: P.tc_vertex_cut(B.vertex_cut_grid(_graph(s, d, "copart"), N)), ORACLE_SQL["algo_triangles"])
_add("bsp_pr_normal_edge_cut", lambda s, d: _six(P.pr_edge_cut(B.edge_cut_hash(_graph(s, d, "powerlaw"), N), iters=4)), _pr_sql("powerlaw", 4))
_add("bsp_pr_normal_vertex_cut", lambda s, d: _six(P.pr_vertex_cut(B.vertex_cut_grid(_graph(s, d, "powerlaw"), N), iters=4)), _pr_sql("powerlaw", 4))
_add("bsp_wrong_programs_differ", lambda s, d: _wrong(s, d), "SELECT true AS bag_union_differs, true AS local_pagerank_differs")


def _wrong(spark, d):
    g = _graph(spark, d, "powerlaw")
    bag = P.check_transparent(P.cn_bag_union(B.edge_cut_hash(g, N)), P.common_neighbors(g.edges))
    naive = P.naive_pagerank_local(B.vertex_cut_grid(g, N)).withColumn("score", F.round("score", 6))
    right = _six(P.pagerank(g, iters=1))
    return spark.createDataFrame([(not bag.isEmpty(), not P.check_transparent(naive, right).isEmpty())], "bag_union_differs boolean, local_pagerank_differs boolean")


_add("bsp_monotone", lambda s, d: P.check_monotone(P.common_neighbors, _E(s, d, "powerlaw"), ["u", "v"], "cn"), "SELECT CAST(0 AS BIGINT) AS u, CAST(0 AS BIGINT) AS v, CAST(0 AS BIGINT) AS cn, CAST(0 AS BIGINT) AS _whole WHERE false")
_add("bsp_combine_max", lambda s, d: P.run_bsp(P.WIDEST, B.vertex_cut_grid(_graph(s, d, "reply"), N)).answer.select("vid", F.col("value").alias("last")),
     f"WITH RECURSIVE e AS ({_edges('reply')}), r(vid, o) AS (SELECT src, src FROM e UNION SELECT dst, dst FROM e UNION SELECT e.dst, r.o FROM r JOIN e ON e.src = r.vid) SELECT vid, max(o) AS last FROM r GROUP BY vid")
_add("bsp_combine_union", lambda s, d: P.run_bsp(P.REACH, B.vertex_cut_grid(_graph(s, d, "reply"), N)).answer.select("vid", F.size("value").cast("long").alias("n")),
     f"WITH RECURSIVE e AS ({_edges('reply')}), r(vid, o) AS (SELECT src, src FROM e UNION SELECT dst, dst FROM e UNION SELECT e.dst, r.o FROM r JOIN e ON e.src = r.vid) SELECT vid, count(*) AS n FROM r GROUP BY vid")
_add("bsp_gas_indegree", lambda s, d: P.GasProgram(lambda v, w: F.lit(1.0), "sum", lambda old, got: F.coalesce(got, F.lit(0.0))).run((g := _graph(s, d, "follow")), g.vertices.select("vid", F.lit(0.0).alias("value")), 1).select("vid", F.col("value").cast("long").alias("n")),
     f"WITH e AS ({_edges('follow')}) SELECT v.vid, count(e.src) AS n FROM (SELECT src AS vid FROM e UNION SELECT dst FROM e) v LEFT JOIN e ON e.dst = v.vid GROUP BY v.vid")
_GHPL = "WITH " + _place_ctes("powerlaw", "GH")
_add("bsp_report_cn", lambda s, d: P.run_common_neighbors(B.vertex_cut_grid(_graph(s, d, "powerlaw"), N).cut()).report(), f"{_GHPL}, {_SENT} SELECT CAST(2 AS BIGINT) AS supersteps, CAST(sum(k) AS BIGINT) AS messages, CAST(8 * sum(k) AS BIGINT) AS bytes FROM sent")
_add("bsp_report_pr", lambda s, d: P.run_pagerank(B.vertex_cut_grid(_graph(s, d, "powerlaw"), N).cut(), iters=3).report(),
     f"{_GHPL}, k AS (SELECT sum(CASE WHEN d_in_local > 0 THEN 1 ELSE 0 END + CASE WHEN d_out_local > 0 THEN 1 ELSE 0 END) AS k FROM copies WHERE NOT is_master) SELECT CAST(3 AS BIGINT) AS supersteps, CAST(3 * k AS BIGINT) AS messages, CAST(24 * k AS BIGINT) AS bytes FROM k")
_add("bsp_report_tc", lambda s, d: P.run_triangles(B.vertex_cut_grid(_graph(s, d, "powerlaw"), N).cut()).report())
_add("bsp_run_report", lambda s, d: (lambda r: s.createDataFrame([(r.supersteps, r.messages)], "supersteps long, messages long"))(P.run_bsp(P.WCC, B.edge_cut_hash(_graph(s, d, "reply"), N))))

# --- learning --------------------------------------------------------------------------------------------------------

_PLANT = PolyCost.template([(3e-5, {"d_in_local": 1, "d_in": 1}), (2e-6, {"d_in_local": 1}), (1e-6, {})])


def _samples(spark, d):
    runs = L.training_plan({"powerlaw": _graph(spark, d, "powerlaw"), "follow": _graph(spark, d, "follow")}, N)
    return cut(L.collect_comp("cn", runs).withColumn("t", _PLANT.column()))


def _planted(fit: Callable[..., PolyCost], tol: float) -> Query:
    def query(spark, d):
        got = fit(_samples(spark, d), _PLANT.weighted([1.0, 1.0, 1.0]))
        ok = all(abs(a - b) <= tol * abs(b) for (a, _), (b, _) in zip(got.terms, _PLANT.terms, strict=True))
        return spark.createDataFrame([(ok,)], "recovered boolean")

    return query


_add("learn_lasso_planted", _planted(L.fit_lasso, 1e-3), "SELECT true AS recovered")
_add("learn_sgd_planted", _planted(L.fit_sgd, 0.05), "SELECT true AS recovered")
_add("learn_ml_planted", _planted(L.fit_ml, 0.02), "SELECT true AS recovered")


def _split_ok(spark, d):
    s = _samples(spark, d)
    a, b = L.split(s, 10_000_000)
    keys = ["graph_id", "vid", "frag"]
    return spark.createDataFrame([(a.join(b, keys, "left_semi").isEmpty(), a.count() + b.count() == s.count(), abs(a.count() / max(s.count(), 1) - 0.8) < 0.05)], "disjoint boolean, whole boolean, four_fifths boolean")


_add("learn_split", _split_ok, "SELECT true AS disjoint, true AS whole, true AS four_fifths")


def _msre(spark, d):
    pl = B.edge_cut_hash(_graph(spark, d, "purchase"), N)
    s = L.collect_comp("pr", [("g", pl)])
    return L.msre(s, PolyCost.template([(1e-5, {"d_in_local": 1}), (3e-5, {})])).select(F.round("msre", 6).alias("msre"), "n")


_add("learn_msre", _msre, f"{_PUR} SELECT round(avg(pow((1e-5 * d_in_local + 3e-5 - (d_in_local + 1) * 1e-5) / ((d_in_local + 1) * 1e-5), 2)), 6) AS msre, count(*) AS n FROM copies WHERE role <> 'dummy'")


def _logs(spark, d):
    got = L.collect("cn", [("g", _pur(spark, d, "edge_hash").cut())])
    return got.groupBy("kind").agg(F.count("*").alias("n"), F.round(F.sum("t") / L.UNIT).cast("long").alias("ops"))


_add("learn_samples", _logs, f"""{_PEH}, {_SENT} SELECT 'comp' AS kind, count(*) AS n, CAST(sum(k + k * (k - 1) // 2) AS BIGINT) AS ops FROM (SELECT count(*) AS k FROM edges GROUP BY dst)
UNION ALL SELECT 'comm', count(*), CAST(sum(k) AS BIGINT) FROM sent""")
_add("learn_selection", lambda s, d: s.createDataFrame([(len(L.select_features(_samples(s, d), PolyCost.expand(("d_in_local", "d_in"), 2), keep=3).terms) == 3,)], "kept_three boolean"), "SELECT true AS kept_three")
_add("learn_explain", lambda s, d: L.explain(_samples(s, d), _PLANT).agg(F.round(F.sum("share"), 6).alias("total"), F.count("*").alias("terms")), "SELECT CAST(1 AS DOUBLE) AS total, CAST(3 AS BIGINT) AS terms")
_add("learn_l1_path", lambda s, d: _l1_path(s, d), "SELECT true AS shrinks")


def _l1_path(spark, d):
    s = _samples(spark, d).withColumn("t", F.col("t") * 1e5)
    sizes = [sum(abs(c) for c, _ in L.fit_lasso(s, PolyCost.expand(("d_in_local", "d_in"), 1), l1).terms) for l1 in (0.0, 0.01, 0.1, 1.0)]
    return spark.createDataFrame([(all(a >= b - 1e-9 for a, b in zip(sizes, sizes[1:], strict=False)),)], "shrinks boolean")


_add("learn_overlap", lambda s, d: L.without_overlap(L.collect_comm("pr", [("g", _pur(s, d))]).withColumn("hidden", F.lit(2.5e-5)), "hidden").agg(F.count("*").alias("n"), F.round(F.sum("t") * 1e5, 4).cast("double").alias("t")),
     f"{_PUR} SELECT count(*) AS n, CAST(round(sum(k - 2.5), 4) AS DOUBLE) AS t FROM (SELECT sum(CASE WHEN d_in_local > 0 THEN 1 ELSE 0 END + CASE WHEN d_out_local > 0 THEN 1 ELSE 0 END) AS k FROM copies WHERE NOT is_master GROUP BY vid) WHERE k > 2.5")
_add("learn_nonneg", lambda s, d: s.createDataFrame([(min(c for c, _ in L.fit_lasso(_samples(s, d), PolyCost.expand(("d_in_local", "d_in"), 2), 0.0, True).terms) >= 0,)], "nonneg boolean"), "SELECT true AS nonneg")

# --- sources ---------------------------------------------------------------------------------------------------------

for _g in BUILDERS:
    _add(f"src_graph_{_g}", lambda s, d, g=_g: BUILDERS[g](s, d).edges.select("src", "dst"), _edges(_g))
_add("src_powerlaw_x5", lambda s, d: powerlaw(s, d, 5).edges.select("src", "dst"), __import__("fragcost.sources.graphs", fromlist=["_sql_powerlaw"])._sql_powerlaw(5))
_add("src_encode_ordered", lambda s, d: encode_vertices(s.read.parquet(f"{d}/part.parquet"), "p_type").select("key", "vid"), 'SELECT p_type AS key, row_number() OVER (ORDER BY p_type COLLATE "C") - 1 AS vid FROM (SELECT DISTINCT p_type FROM part)')
_add("src_encode_hash", lambda s, d: encode_vertices(s.read.parquet(f"{d}/part.parquet"), "p_type", "hash").agg(F.count("*").alias("keys"), F.countDistinct("vid").alias("ids")), "SELECT count(DISTINCT p_type) AS keys, count(DISTINCT p_type) AS ids FROM part")
for _name, (_q, _sql) in (relational.ENTRIES | workloads.SOURCE_ENTRIES).items():
    _add(_name, _q, _sql)
for _name, _q in workloads.ENTRIES.items():
    _add(_name, _q)


# --- the flagship ----------------------------------------------------------------------------------------------------


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word-bigram graph, hash edge-cut, refined for common neighbours with hub filter: cost of every fragment before and after, and the pairs it counts."""
    g = _graph(spark, sf_dir, "bigram")
    model = common_neighbours_model(300)
    base = B.edge_cut_hash(g, N).cut()
    pl, _ = refine_edge_cut(base, model)
    _, pairs = P.cn_transparent(pl, 300)
    before, after = M.fragment_costs(base, model), M.fragment_costs(pl, model)
    return (
        before.select("frag", F.col("total").alias("cost_before")).join(after.select("frag", F.col("total").alias("cost_after")), "frag").join(pairs.select("frag", "pairs"), "frag", "left").na.fill(0, ["pairs"])
    )

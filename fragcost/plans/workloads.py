"""The experiments, on the given tables: each returns its rows of figures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import streaming as S
from ..functions.cost import PRESETS, CostModel, common_neighbours_model
from ..lineage import cut, ensure_checkpoint_dir
from ..operators import measures as M
from ..operators import partitioners as B
from ..operators.placement import Placement
from ..operators.refine import PHASES_EDGE, PHASES_VERTEX, refine, refine_edge_cut
from ..sources.edgelist import PowerLawSource, keyed_edges, load_edges, save_edges
from ..sources.graphs import BUILDERS, PropertyGraph, powerlaw
from . import learning as L
from . import programs as P

Query = Callable[[SparkSession, str], DataFrame]
ENTRIES: dict[str, Query] = {}
SOURCE_ENTRIES: dict[str, tuple[Query, str | None]] = {}


def work(name: str):
    def add(f: Query) -> Query:
        ENTRIES[name] = f
        return f

    return add


def _graph(spark: SparkSession, d: str, name: str) -> PropertyGraph:
    return BUILDERS[name](spark, d).cut()


def _rows(spark: SparkSession, rows: list[dict]) -> DataFrame:
    kinds = {str: "string", int: "long", float: "double", bool: "boolean"}
    return spark.createDataFrame([tuple(r.values()) for r in rows], ", ".join(f"{k} {kinds[type(v)]}" for k, v in rows[0].items()))


def _costs(pl: Placement, model: CostModel) -> tuple[float, float]:
    r = M.parallel_cost(pl, model).first()
    return float(r.max_total), float(r.lambda_cost)


def _timed(f: Callable[[], object]) -> tuple[object, float]:
    began = time.time()
    return f(), time.time() - began


def _run(program: str, pl: Placement, theta: int | None) -> float:
    """Seconds of a transparent program; and what it takes per fragment is in the modelled cost."""
    def go():
        if program == "cn":
            P.cn_transparent(pl, theta)[0].agg(F.sum("cn")).collect()
        elif program == "tc":
            P.tc_transparent(pl)[0].collect()
        else:
            P.pagerank(pl.graph, iters=3, placed=pl.placed).agg(F.sum("score")).collect()

    return _timed(go)[1]


def compare(spark: SparkSession, g: PropertyGraph, name: str, program: str, bases: tuple[str, ...], ns: tuple[int, ...], theta: int | None = None, run: bool = False) -> list[dict]:
    """Base and refined partitions: modelled parallel cost and balance, their ratio, and the seconds of partitioning, refining and (optionally) the program. The best state by modelled cost is kept, so that a ratio is never below 1."""
    model = common_neighbours_model(theta) if program == "cn" else PRESETS[program]
    out = []
    for n in ns:
        for base in bases:
            pl, t_base = _timed(lambda base=base, n=n: B.PARTITIONERS[base](g, n).cut())
            before, lam0 = _costs(pl, model)
            (better, _), t_ref = _timed(lambda pl=pl: refine(pl, model, keep_best=True))
            after, lam1 = _costs(better, model)
            row = {"graph": name, "program": program, "n": n, "partitioner": base, "cost_before": before, "cost_after": after, "speedup": before / max(after, 1e-12), "lambda_before": lam0, "lambda_after": lam1, "secs_base": t_base, "secs_refine": t_ref, "refine_share": t_ref / max(t_ref + t_base, 1e-9)}
            if run:
                row |= {"run_before": _run(program, pl, theta), "run_after": _run(program, better, theta)}
            out.append(row)
    return out


@work("work_cn_edge_cuts")
def _(s, d):
    return _rows(s, compare(s, _graph(s, d, "bigram"), "bigram", "cn", ("hash", "SG"), (8,), 300, True) + compare(s, _graph(s, d, "purchase"), "purchase", "cn", ("hash",), (4,), None, True) + compare(s, _graph(s, d, "powerlaw"), "powerlaw", "cn", ("LP", "SG"), (4, 8, 16), None, True))


@work("work_cn_vertex_cuts")
def _(s, d):
    return _rows(s, compare(s, _graph(s, d, "powerlaw"), "powerlaw", "cn", ("GH", "NX", "by_dst"), (8,)))


@work("work_degree_split_against_refined")
def _(s, d):
    g, m = _graph(s, d, "powerlaw"), PRESETS["cn"]
    dh, _ = _costs(B.hybrid_degree_split(g, 8, 50), m)
    er, _ = _costs(refine(B.edge_cut_stream(g, 8), m)[0], m)
    return _rows(s, [{"degree_split": dh, "refined_stream": er, "ratio": dh / max(er, 1e-12)}])


@work("work_theta_sweep")
def _(s, d):
    g = _graph(s, d, "bigram")
    rows = []
    for theta in (50, 300, 1000):
        r, secs = _timed(lambda theta=theta: P.common_neighbors(g.edges, theta).agg(F.count("*").alias("n"), F.sum("cn").alias("s")).first())
        rows.append({"theta": theta, "pairs": int(r.n), "common": int(r.s or 0), "secs": secs})
    return _rows(s, rows)


@work("work_tc")
def _(s, d):
    return _rows(s, compare(s, _graph(s, d, "copart"), "copart", "tc", ("range", "GH"), (8,), None, True))


@work("work_pr")
def _(s, d):
    return _rows(s, compare(s, _graph(s, d, "schema"), "schema", "pr", ("hash",), (8,), None, True))


@work("work_transparent_against_normal")
def _(s, d):
    g = _graph(s, d, "purchase")
    ec, vc = B.edge_cut_hash(g, 8).cut(), B.vertex_cut_grid(g, 8).cut()
    pairs = {"cn_edge_cut": (lambda: P.cn_edge_cut(ec), lambda: P.cn_transparent(ec)[0]), "cn_vertex_cut": (lambda: P.cn_vertex_cut(vc), lambda: P.cn_transparent(vc)[0]), "pr_edge_cut": (lambda: P.pr_edge_cut(ec, iters=3), lambda: P.pagerank(g, iters=3, placed=ec.placed)), "pr_vertex_cut": (lambda: P.pr_vertex_cut(vc, iters=3), lambda: P.pagerank(g, iters=3, placed=vc.placed))}
    rows = []
    for name, (normal, transparent) in pairs.items():
        normal().count()
        a, b = _timed(lambda f=normal: f().count())[1], _timed(lambda f=transparent: f().count())[1]
        rows.append({"what": name, "normal_secs": a, "transparent_secs": b, "slowdown": b / max(a, 1e-9) - 1})
    return _rows(s, rows)


def _ablation(s: SparkSession, base: Placement, model: CostModel, phases: tuple[str, ...]) -> list[dict]:
    """Share of the whole gain that each phase brings."""
    _, rep = refine(base, model, phases=phases)
    costs = [p["max_total"] for p in rep.phases]
    gain = max(costs[0] - min(costs), 1e-12)
    return [{"program": model.name, "phase": p["phase"], "max_total": p["max_total"], "share": (a - b) / gain, "moved": int(p["moved"]), "secs": p["secs"]} for p, a, b in zip(rep.phases[1:], costs[:-1], costs[1:], strict=True)]


@work("work_ablation_edge")
def _(s, d):
    g = _graph(s, d, "bigram")
    base = B.edge_cut_hash(g, 16).cut()
    rows = [{"base": "hash"} | r for m in (common_neighbours_model(300), PRESETS["pr"]) for r in _ablation(s, base, m, PHASES_EDGE)]
    lp = B.edge_cut_lp(_graph(s, d, "powerlaw"), 16).cut()
    return _rows(s, rows + [{"base": "LP"} | r for m in (PRESETS["cn"], PRESETS["tc"], PRESETS["pr"]) for r in _ablation(s, lp, m, PHASES_EDGE)])


@work("work_ablation_vertex")
def _(s, d):
    base = B.vertex_cut_grid(_graph(s, d, "powerlaw"), 16).cut()
    return _rows(s, [r for m in (PRESETS["cn"], PRESETS["pr"]) for r in _ablation(s, base, m, PHASES_VERTEX)])


@work("work_split_with_and_without_theta")
def _(s, d):
    base = B.edge_cut_hash(_graph(s, d, "powerlaw"), 8).cut()
    out = []
    for theta in (None, 50):
        out += [{"theta": theta or -1} | r for r in _ablation(s, base, common_neighbours_model(theta), PHASES_EDGE)]
    return _rows(s, out)


@work("work_metric_table")
def _(s, d):
    """Replication and balance of five bases and four refined partitions of one graph."""
    g, m = _graph(s, d, "powerlaw"), PRESETS["cn"]
    rows = []
    for base in ("LP", "SG", "GH", "NX", "DH"):
        pl = B.PARTITIONERS[base](g, 16).cut()
        for name, p in ((base, pl),) if base == "DH" else ((base, pl), (f"{base}+refined", refine(pl, m)[0])):
            r = M.report(p, m).first()
            rows.append({"partitioner": name} | {k: float(r[k]) for k in ("f_v", "f_e", "lambda_e", "lambda_v", "lambda_cost")})
    return _rows(s, rows)


@work("work_refine_time")
def _(s, d):
    g = _graph(s, d, "powerlaw")
    return _rows(s, compare(s, g, "powerlaw", "cn", ("LP", "SG", "GH", "NX"), (4, 16)))


@work("work_growth")
def _(s, d):
    rows = []
    for mult in (1, 3, 5):
        g = powerlaw(s, d, mult).cut()
        for name in ("hash", "GH"):
            pl = B.PARTITIONERS[name](g, 8).cut()
            (_, rep), secs = _timed(lambda pl=pl: refine(pl, PRESETS["cn"]))
            rows.append({"mult": mult, "edges": g.edges.count(), "partitioner": name, "secs": secs, "lambda_after": float(rep.phases[-1]["lambda_comp"])})
    return _rows(s, rows)


#: Graphs that a program is run on to learn its costs. Triangles are left out of those whose hubs alone would make billions of wedges at the larger scales.
TRAINING = {"cn": ("purchase", "follow", "userkey", "nav", "reply", "schema", "powerlaw"), "tc": ("follow", "userkey", "nav", "reply", "powerlaw"), "pr": ("purchase", "follow", "userkey", "nav", "reply", "schema", "powerlaw")}


def training_runs(s: SparkSession, d: str, program: str) -> list[tuple[str, Placement]]:
    """Ten placements, half of them edge-cuts, half vertex-cuts, in turn over the program's graphs."""
    graphs = {k: _graph(s, d, k) for k in TRAINING[program]}
    names = [TRAINING[program][i % len(graphs)] for i in range(10)]
    return [(f"{i}/{name}", (B.edge_cut_hash if (i + i // len(graphs)) % 2 == 0 else B.vertex_cut_hash)(graphs[name], 8).cut()) for i, name in enumerate(names)]


@work("work_learning_table")
def _(s, d):
    """Held-out error and training time of the six functions, from logs of runs over ten random placements."""
    out = None
    for program in TRAINING:
        samples = cut(L.collect(program, training_runs(s, d, program)))
        for kind in ("comp", "comm"):
            row = L.learn(program, {}, kind, samples=samples)[1]
            out = row if out is None else out.unionByName(row)
    return cut(out)


@work("work_training_samples")
def _(s, d):
    train, test = L.split(cut(L.collect_comp("cn", training_runs(s, d, "cn"))))
    return _rows(s, [{"train": train.count(), "test": test.count()}])


@work("work_no_split")
def _(s, d):
    base, m = B.edge_cut_hash(_graph(s, d, "powerlaw"), 8).cut(), PRESETS["cn"]
    before = _costs(base, m)[0]
    return _rows(s, [{"allow_split": k, "speedup": before / _costs(refine_edge_cut(base, m, allow_split=k)[0], m)[0]} for k in (False, True)])


@work("work_several_programs")
def _(s, d):
    base = B.edge_cut_hash(_graph(s, d, "powerlaw"), 8).cut()
    both = CostModel.weighted([(PRESETS["cn"], 1.0), (PRESETS["pr"], 1.0)])
    return _rows(s, [{"refined_for": m.name, "combined_cost": _costs(refine(base, m)[0], both)[0]} for m in (PRESETS["cn"], PRESETS["pr"], both)])


@work("work_input_balance")
def _(s, d):
    g, rows = _graph(s, d, "powerlaw"), []
    for name in ("hash", "range", "SG"):
        pl = B.PARTITIONERS[name](g, 8).cut()
        (_, rep), secs = _timed(lambda pl=pl: refine(pl, PRESETS["cn"]))
        rows.append({"partitioner": name, "lambda_in": float(rep.phases[0]["lambda_comp"]), "moved": int(sum(p["moved"] for p in rep.phases)), "secs": secs})
    return _rows(s, rows)


# --- sources and streams ---------------------------------------------------------------------------------------------

_FOLLOW = "SELECT src, dst, count(*) AS n FROM (SELECT DISTINCT user_id * 17 + 7 AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) * 17 + 8 AS dst FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL) GROUP BY src, dst"


def _formats(fmt: str) -> Query:
    def query(s, d):
        path = f"{ensure_checkpoint_dir(s)}/edges-{fmt}-{s.sparkContext.applicationId}"
        save_edges(BUILDERS["userkey"](s, d).edges, path, fmt)
        return load_edges(s, path, fmt).edges.groupBy("src", "dst").agg(F.count("*").alias("n"))

    return query


for _fmt in ("text", "csv", "json", "parquet", "orc"):
    SOURCE_ENTRIES[f"src_edges_{_fmt}"] = (_formats(_fmt), _FOLLOW)


def _generated(s, d):
    """An edge for each order, by its key: as many as orders, each one of those that the source gives for all numbers up to the largest key, and the same under any partitioning."""
    s.dataSource.register(PowerLawSource)
    keys = s.read.parquet(f"{d}/orders.parquet").select(F.col("o_orderkey").cast("long"))
    last = keys.agg(F.max("o_orderkey")).first()[0]
    read = lambda parts: s.read.format("powerlaw").option("vertices", 2000).option("edges", 0 if last is None else last + 1).option("partitions", parts).load()
    own, a, b = cut(keyed_edges(keys, 2000)), read(3).distinct(), read(8).distinct()
    odd = b.exceptAll(a).unionByName(own.distinct().join(a, ["src", "dst"], "left_anti"))
    return own.agg(F.count("*").alias("n")).crossJoin(odd.agg((F.count("*") == 0).alias("same")))


SOURCE_ENTRIES["src_generator"] = (_generated, "SELECT count(*) AS n, true AS same FROM orders")


def _view(s, d):
    BUILDERS["reply"](s, d).register("reply")
    return s.sql("SELECT (SELECT count(*) FROM reply_vertices) AS v, (SELECT count(*) FROM reply_edges) AS e")


SOURCE_ENTRIES["src_views"] = (_view, "WITH e AS (SELECT conv_id * 1024 + turn AS src, lead(conv_id * 1024 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations) SELECT (SELECT count(*) FROM (SELECT src FROM e WHERE dst IS NOT NULL UNION SELECT dst FROM e WHERE dst IS NOT NULL)) AS v, (SELECT count(*) FROM e WHERE dst IS NOT NULL) AS e")

_EV = "SELECT event_id, ts, user_id, event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"
_EDGE = "user_id * 17 + 7 AS src, k * 17 + 8 AS dst"


def _plain(df: DataFrame) -> DataFrame:
    """Times as text, alike in both engines."""
    return df.select(*[F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) if t == "timestamp" else F.col(c) for c, t in df.dtypes])


def _streamed(f: Callable[[DataFrame], DataFrame], mode: str) -> Query:
    return lambda s, d: _plain(S.run(f(S.events(s, d, True)), mode))


_BY_HOUR = f"SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, {_EDGE}, count(*) AS n FROM ({_EV}) WHERE k IS NOT NULL GROUP BY ALL"
SOURCE_ENTRIES |= {
    "stream_edge_counts": (_streamed(S.edge_counts, "complete"), _BY_HOUR),
    "stream_edge_counts_batch": (lambda s, d: _plain(S.edge_counts(S.events(s, d, False))), _BY_HOUR),
    "stream_sliding_degree": (_streamed(S.sliding_degree, "complete"), f"SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts) - h * INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM ({_EV}), (SELECT unnest(range(6)) AS h) GROUP BY ALL"),
    "stream_sessions": (_streamed(S.sessions, "complete"), f"""SELECT strftime(date_trunc('second', min(ts)), '%Y-%m-%d %H:%M:%S') AS start, strftime(date_trunc('second', max(ts) + INTERVAL 30 MINUTE), '%Y-%m-%d %H:%M:%S') AS "end", user_id, count(*) AS n
      FROM (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS b FROM ({_EV}))) GROUP BY user_id, g"""),
    "stream_dedup": (_streamed(S.distinct_edges, "append"), f"SELECT DISTINCT {_EDGE} FROM ({_EV}) WHERE k IS NOT NULL"),
    "stream_static_join": (lambda s, d: S.run(S.placed_stream(S.events(s, d, True), B.edge_cut_hash(BUILDERS["userkey"](s, d), 8).home)), f"SELECT event_id, CAST((user_id * 17 + 7) % 8 AS INT) AS frag FROM ({_EV}) WHERE k IS NOT NULL"),
    "stream_interval_join": (_streamed(S.coactive, "append"), f"SELECT a.event_id AS e1, b.event_id AS e2, a.user_id AS u, b.user_id AS v FROM ({_EV}) a JOIN ({_EV}) b ON a.event_type = b.event_type AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 MINUTE AND a.user_id <> b.user_id"),
    "stream_late_rows": (lambda s, d: _late(s, d), "SELECT true AS subset"),
    "stream_update_mode": (lambda s, d: S.run(S.events(s, d, True).groupBy("user_id").agg(F.count("*").alias("n")), "update").groupBy("user_id").agg(F.max("n").alias("n")), "SELECT user_id, count(*) AS n FROM events GROUP BY user_id"),
    "stream_greedy": (lambda s, d: S.greedy_stream(S.events(s, d, True), 8).agg(F.count("*").alias("placed"), F.countDistinct("vid").alias("vertices"), (F.max("frag") < 8).alias("in_range")), f"SELECT count(*) AS placed, count(*) AS vertices, true AS in_range FROM (SELECT user_id * 17 + 7 AS v FROM ({_EV}) WHERE k IS NOT NULL UNION SELECT k * 17 + 8 FROM ({_EV}) WHERE k IS NOT NULL)"),
    "stream_incremental_cn": (lambda s, d: S.incremental_common_neighbours(S.events(s, d, True)), f"WITH e AS (SELECT DISTINCT {_EDGE} FROM ({_EV}) WHERE k IS NOT NULL) SELECT a.src AS u, b.src AS v, CAST(count(*) AS BIGINT) AS cn FROM e a JOIN e b ON a.dst = b.dst AND a.src < b.src GROUP BY ALL"),
    "stream_stateful": (lambda s, d: _stateful(s, d), f"SELECT {_EDGE.split(' AS ')[0]} AS vid, CAST(1 AS BIGINT) AS frags, count(*) AS edges FROM ({_EV}) WHERE k IS NOT NULL GROUP BY user_id"),
    "stream_cost_drift": (lambda s, d: S.cost_drift(S.events(s, d, True), PRESETS["cn"]), None),
}


def _stateful(s, d):
    """The last state of every vertex: it has one fragment and all its edges."""
    with S.rocks_state(s):
        got = S.run(S.stateful_stream(S.events(s, d, True), 8), "update")
    return got.groupBy("vid").agg(F.countDistinct("frag").alias("frags"), F.max("edges").alias("edges"))


def _late(s, d):
    """Closed windows under a watermark are some of all windows, and none counts more than there is."""
    got = S.run(S.late_rows(S.events(s, d, True), "1 hour"))
    all_ = S.events(s, d, False).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("m")).select(F.col("w.start").alias("start"), "m")
    return got.join(all_, "start", "left").agg(F.coalesce(F.bool_and(F.col("n") <= F.col("m")), F.lit(True)).alias("subset"))

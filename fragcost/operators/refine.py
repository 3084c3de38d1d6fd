"""Refiners: they repair an edge-cut or a vertex-cut so that the costliest fragment gets cheaper for a given cost model.

Each has three phases and a superstep form (``mode="par"``): within a superstep all tasks see the same n costs, decide about rows of
vertices, and the n costs are made exact again before the next. ``mode="seq"`` is the one-by-one reference, a fold inside one
task over rows of vertices. Only the n costs ever reach the driver, and edges move once, when the result is derived.
"""

from __future__ import annotations

import heapq
import re
import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.cost import CostModel
from ..lineage import cut, release
from .measures import cost_vector
from .placement import Placement

PHASES_EDGE = ("relocate", "shatter", "elect")
PHASES_VERTEX = ("consolidate", "complete", "elect")
EPS = 1e-12


@dataclass
class Report:
    """What each phase did: phase, max_comp, max_total, lambda_comp, lambda_cost, moved, rounds, secs."""

    budget: float
    phases: list[dict] = field(default_factory=list)

    def add(self, pl: Placement, model: CostModel, phase: str, moved: int, rounds: int, began: float) -> None:
        comp, comm = cost_vector(pl, model)
        total = [a + b for a, b in zip(comp, comm, strict=True)]
        lam = lambda x: max(x) / (sum(x) / len(x)) - 1 if sum(x) else 0.0
        self.phases.append({"phase": phase, "max_comp": max(comp), "max_total": max(total), "total_comp": sum(comp), "lambda_comp": lam(comp), "lambda_cost": lam(total), "moved": moved, "rounds": rounds, "secs": time.time() - began})

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame([tuple(p.values()) for p in self.phases], "phase string, max_comp double, max_total double, total_comp double, lambda_comp double, lambda_cost double, moved long, rounds long, secs double")

    @property
    def drift(self) -> float:
        """Total computation at the end over that at the start."""
        return self.phases[-1]["total_comp"] / max(self.phases[0]["total_comp"], EPS)


def _numbers(values: list[float]) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def _at(values: list[float], index: str) -> Column:
    return F.element_at(_numbers(values), F.col(index) + 1)


def budget(comp: list[float], rule: str | float = "mean") -> float:
    return sum(comp) / len(comp) if rule == "mean" else float(rule)


# --- candidates ------------------------------------------------------------------------------------------------------


def keep_coherent(vids: np.ndarray, cost: np.ndarray, src: np.ndarray, dst: np.ndarray, limit: float, order: str, stop: str) -> tuple[np.ndarray, np.ndarray]:
    """Indices of the candidates of one fragment and their ranks: what doesn't fit when vertices are kept in turn.

    ``bfs`` walks the fragment's connected parts from their least ids, neighbours ascending; ``id`` and ``degree`` sort.
    """
    ids = np.unique(np.concatenate([vids, src, dst]))
    where = np.searchsorted(ids, vids)
    price = np.full(len(ids), np.nan)
    price[where] = cost
    s, d = np.searchsorted(ids, src), np.searchsorted(ids, dst)
    a, b = np.concatenate([s, d]), np.concatenate([d, s])
    by = np.lexsort((b, a))
    a, b = a[by], b[by]
    bounds = np.searchsorted(a, np.arange(len(ids) + 1))
    if order == "bfs":
        seen = np.zeros(len(ids), bool)
        walk = []
        for root in range(len(ids)):
            if seen[root]:
                continue
            seen[root] = True
            level = np.array([root])
            while len(level):
                walk.append(level)
                near = np.concatenate([b[bounds[x]: bounds[x + 1]] for x in level])
                near = near[~seen[near]]
                _, first = np.unique(near, return_index=True)
                level = near[np.sort(first)]
                seen[level] = True
        walk = np.concatenate(walk) if walk else np.zeros(0, int)
    else:
        walk = np.arange(len(ids)) if order == "id" else np.lexsort((np.arange(len(ids)), np.diff(bounds)))
    used, out, ranks, closed = 0.0, [], [], False
    index = np.full(len(ids), -1)
    index[where] = np.arange(len(vids))
    for rank, x in enumerate(walk):
        c = price[x]
        if np.isnan(c):
            continue
        if not closed and used + c <= limit + EPS:
            used += c
        else:
            closed = closed or stop == "first_miss"
            out.append(index[x])
            ranks.append(rank)
    return np.array(out, int), np.array(ranks, int)


def candidates(pl: Placement, model: CostModel, limit: float, comp: list[float], order: str = "bfs", stop: str = "skip") -> DataFrame:
    """vid, frag, rank, cost of the vertices that overloaded fragments can't keep. A fragment is walked inside one task; edges of other fragments aren't read."""
    over = [i for i, c in enumerate(comp) if c > limit + EPS]
    work = pl.copies.where("role = 'e_cut'").where(F.col("frag").isin(over)).select("vid", "frag", F.expr(model.comp_sql).alias("cost"))
    edges = pl.placed.where(F.col("frag").isin(over))

    def walk(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        v, c = left.column("vid").to_numpy(), left.column("cost").to_numpy()
        at, rank = keep_coherent(v, c, right.column("src").to_numpy(), right.column("dst").to_numpy(), limit, order, stop)
        return pa.table({"vid": pa.array(v[at]), "frag": pa.array(np.full(len(at), key[0].as_py()), pa.int32()), "rank": pa.array(rank.astype(np.int64)), "cost": pa.array(c[at])})

    return work.groupBy("frag").cogroup(edges.groupBy("frag")).applyInArrow(walk, "vid long, frag int, rank long, cost double")


# --- relocate --------------------------------------------------------------------------------------------------------


def relocate_fold(cost: np.ndarray, load: list[float], limit: float, under: list[int]) -> np.ndarray:
    """Each candidate in turn to the first underloaded fragment that it fits; -1 where none."""
    load, out = list(load), np.full(len(cost), -1, np.int32)
    for i, c in enumerate(cost):
        for f in under:
            if load[f] + c <= limit + EPS:
                load[f] += c
                out[i] = f
                break
    return out


def _admitter(load: list[float], limit: float):
    """One target takes what fits, in order, skipping what doesn't."""

    def admit(key: tuple, t: pa.Table) -> pa.Table:
        t = t.sort_by([("seat", "ascending"), ("frag", "ascending"), ("vid", "ascending")])
        c, room = t.column("cost").to_numpy(), limit - load[key[0].as_py()]
        ok = np.zeros(len(c), bool)
        for i, x in enumerate(c):
            if x <= room + EPS:
                room -= x
                ok[i] = True
        return t.append_column("ok", pa.array(ok))

    return admit


def relocate(cands: DataFrame, comp: list[float], limit: float, mode: str = "par") -> tuple[DataFrame, int]:
    """(vid, frag, to) of the candidates that found a place, and the number of rounds."""
    under = [i for i, c in enumerate(comp) if c <= limit + EPS]
    schema = "vid long, frag int, to int"
    spark = cands.sparkSession
    if not under:
        return spark.createDataFrame([], schema), 0
    if mode == "seq":

        def fold(t: pa.Table) -> pa.Table:
            t = t.sort_by([("frag", "ascending"), ("rank", "ascending")])
            to = relocate_fold(t.column("cost").to_numpy(), comp, limit, under)
            return t.select(["vid", "frag"]).append_column("to", pa.array(to)).filter(pa.array(to >= 0))

        return cut(cands.groupBy(F.lit(0).alias("all")).applyInArrow(fold, schema)), 1
    k = len(under)
    seat = F.row_number().over(Window.partitionBy("frag").orderBy("rank", "vid"))
    waiting = cut(cands.withColumn("seat", seat + F.col("frag")))
    load = list(comp)
    moved = spark.createDataFrame([], schema)
    rounds = 0
    for turn in range(k):
        targets = F.element_at(F.array(*[F.lit(u) for u in under]), (F.pmod(F.col("seat") + turn, F.lit(k)) + 1).cast("int"))
        told = cut(waiting.withColumn("to", targets).groupBy("to").applyInArrow(_admitter(list(load), limit), "vid long, frag int, rank long, cost double, seat int, to int, ok boolean"))
        rounds += 1
        gains = told.where("ok").groupBy("to").agg(F.sum("cost").alias("c"), F.count("*").alias("n")).collect()
        for r in gains:
            load[r.to] += r.c
        moved = moved.unionByName(told.where("ok").select("vid", "frag", "to"))
        waiting = told.where("not ok").drop("to", "ok")
        if waiting.isEmpty():
            break
    return cut(moved), rounds


# --- shatter ---------------------------------------------------------------------------------------------------------


def heap_quota(load: np.ndarray, degree: int, slope: float, first: float) -> np.ndarray:
    """Edges one by one to the cheapest fragment (least id on ties); the first edge at a fragment also pays the constant."""
    out = np.zeros(len(load), np.int64)
    heap = [(c, i) for i, c in enumerate(load)]
    heapq.heapify(heap)
    for _ in range(degree):
        c, i = heapq.heappop(heap)
        c += slope + (first if out[i] == 0 else 0.0)
        out[i] += 1
        load[i] = c
        heapq.heappush(heap, (c, i))
    return out


def water_quota(load: np.ndarray, degree: int, slope: float, first: float) -> np.ndarray:
    """The same by filling to a common level: whole edges under the level, what is left to the lowest."""
    if slope <= 0 or degree <= len(load):
        return heap_quota(load, degree, slope, first)
    order = np.argsort(load, kind="stable")
    asc = load[order]
    prefix = np.cumsum(asc)
    k = len(asc)
    for m in range(1, len(asc) + 1):
        level = (degree * slope + m * first + prefix[m - 1]) / m
        if m == len(asc) or level <= asc[m]:
            k = m
            break
    level = (degree * slope + k * first + prefix[k - 1]) / k
    out = np.zeros(len(load), np.int64)
    out[order[:k]] = np.maximum(0, np.floor((level - asc[:k] - first) / slope)).astype(np.int64)
    while out.sum() > degree:
        out[np.argmax(out)] -= 1
    load += np.where(out > 0, first, 0.0) + out * slope
    rest = heap_quota_from(load, out, degree - int(out.sum()), slope, first)
    return rest


def heap_quota_from(load: np.ndarray, out: np.ndarray, degree: int, slope: float, first: float) -> np.ndarray:
    for _ in range(degree):
        i = int(np.argmin(load))
        load[i] += slope + (first if out[i] == 0 else 0.0)
        out[i] += 1
    return out


def _steps(model: CostModel) -> tuple[Column, Column]:
    """(cost of one more local in-edge, what the first one costs besides): exact for costs linear in the local in-degree; for higher powers the mean
    over the vertex's in-edges. Costs of whole fragments are always evaluated exactly between supersteps."""
    at = lambda x: F.expr(re.sub(r"\bd_in_local\b", x, model.comp_sql))
    slope = (at("greatest(d_in, 2)") - at("1")) / F.greatest(F.col("d_in") - 1, F.lit(1))
    return slope, at("1") - slope


def shatter(pl: Placement, model: CostModel, left: DataFrame, comp: list[float], mode: str = "par", edge_mode: str = "override") -> DataFrame:
    """edge_home rows (src, dst, frag) for the edges of candidates that fit nowhere.

    Vertices are split in candidate order, later ones seeing the loads that earlier ones made; a vertex's edges are dealt by quotas over its
    ranked edges, so only one row for each hub takes part in the fold. An edge stays with its other end where the quota there allows. Other edges of a split vertex follow the home of their other end.
    ``override`` (default) stores an edge of a split vertex only where it was dealt; ``literal`` keeps the copy at the other end's home too; ``prefer_local`` sends every edge there and nowhere else.
    """
    n = pl.n
    slope, first = _steps(model)
    what = left.join(pl.copies.where("role = 'e_cut'").drop("frag"), "vid").select("vid", "frag", "rank", "cost", F.col("d_in").alias("degree"), slope.alias("slope"), first.alias("first"))
    quota = water_quota if mode == "par" else heap_quota

    free = np.array(comp)
    for r in what.groupBy("frag").agg(F.sum("cost").alias("c")).collect():
        free[r.frag] -= r.c

    def fold(batches):
        load = free.copy()
        for batch in batches:  # in candidate order: a batch at a time is held, however many candidates there are
            cols = [batch.column(c).to_numpy() for c in ("vid", "degree", "slope", "first")]
            rows = [quota(load, int(deg), slope, max(first, 0.0)) for deg, slope, first in zip(*cols[1:], strict=True)]
            q = np.array(rows, np.int64).reshape(len(rows), n)
            hi = np.cumsum(q, axis=1)
            at, to = np.nonzero(q)
            yield pa.RecordBatch.from_arrays([pa.array(cols[0][at]), pa.array(to.astype(np.int32)), pa.array((hi - q)[at, to]), pa.array(hi[at, to])], ["vid", "to", "lo", "hi"])

    order = what.select("frag", "rank", "vid", "degree", "slope", "first").repartition(1).sortWithinPartitions("frag", "rank", "vid")
    quotas = cut(order.mapInArrow(fold, "vid long, to int, lo long, hi long"))
    hubs = cut(left.select("vid"))
    edges = pl.graph.edges.select("src", "dst")
    home = pl.home
    other = F.when(F.col("vid") == F.col("dst"), F.col("src")).otherwise(F.col("dst"))
    owned = edges.join(hubs.toDF("dst"), "dst").select("src", "dst", F.col("dst").alias("vid"))
    rest = edges.join(hubs.toDF("src"), "src").join(hubs.toDF("dst"), "dst", "left_anti").select("src", "dst")
    if not pl.graph.directed:
        owned, rest = owned.unionByName(rest.select("src", "dst", F.col("src").alias("vid"))), None
    owned = owned.withColumn("other", other).join(home.toDF("other", "at"), "other")
    if edge_mode == "prefer_local":
        mine = owned.select("src", "dst", F.col("at").alias("frag"), "other", F.lit(True).alias("near"))
    else:
        quota_rows = quotas.select("vid", F.col("to").alias("at"), (F.col("hi") - F.col("lo")).alias("q"))
        nth = F.row_number().over(Window.partitionBy("vid", "at").orderBy("src", "dst"))
        seated = cut(owned.withColumn("nth", nth).join(quota_rows, ["vid", "at"], "left").withColumn("near", F.coalesce(F.col("nth") <= F.col("q"), F.lit(False))))
        used = seated.where("near").groupBy("vid", "at").agg(F.count("*").alias("used"))
        spare = quota_rows.join(used, ["vid", "at"], "left").select("vid", F.col("at").alias("to"), (F.col("q") - F.coalesce("used", F.lit(0))).alias("q")).where("q > 0")
        upto = F.sum("q").over(Window.partitionBy("vid").orderBy("to").rowsBetween(Window.unboundedPreceding, 0))
        spare = spare.withColumn("hi", upto).withColumn("lo", F.col("hi") - F.col("q"))
        far = seated.where("not near").withColumn("nr", F.row_number().over(Window.partitionBy("vid").orderBy("src", "dst")) - 1)
        far = far.join(spare.select(F.col("vid").alias("v2"), "to", "lo", "hi"), (F.col("vid") == F.col("v2")) & (F.col("nr") >= F.col("lo")) & (F.col("nr") < F.col("hi")))
        mine = seated.where("near").select("src", "dst", F.col("at").alias("frag"), "other", "near").unionByName(far.select("src", "dst", F.col("to").alias("frag"), "other", "near"))
        if edge_mode == "literal":
            mine = mine.unionByName(owned.select("src", "dst", F.col("at").alias("frag"), "other", F.lit(True).alias("near"))).distinct()
    mine = cut(mine)
    out = mine.select("src", "dst", "frag")
    if rest is not None:
        out = out.unionByName(rest.join(home.toDF("dst", "frag"), "dst").select("src", "dst", "frag"))
    if edge_mode == "override":
        # the other ends of edges that went elsewhere are complete nowhere now: their remaining edges need no copy at their own home
        loose = mine.where("not near").select(F.col("other").alias("vid")).distinct().join(hubs, "vid", "left_anti").join(home, "vid").withColumn("loose", F.lit(True))
        near = edges.join(loose.select(F.col("vid").alias("src"), F.col("loose").alias("ls")), "src", "left").join(loose.select(F.col("vid").alias("dst"), F.col("loose").alias("ld")), "dst", "left")
        plain = near.where("ls or ld").join(out.select("src", "dst").distinct(), ["src", "dst"], "left_anti")
        ends = plain.join(home.toDF("src", "hs"), "src").join(home.toDF("dst", "hd"), "dst")
        tidy = ends.select("src", "dst", F.when(F.col("ls").isNull(), F.col("hs")).otherwise(F.col("hd")).alias("frag"))
        out = out.unionByName(tidy)
    return cut(out)


# --- elect -----------------------------------------------------------------------------------------------------------


def elect_masters(pl: Placement, model: CostModel, mode: str = "par", batches: int = 8) -> tuple[DataFrame, int]:
    """(vid, frag) masters of border vertices: where computation plus the communication so far plus the vertex's own is least.

    Parallel form: batches of vertices by hash against shared costs; the n sums are brought up to date between batches.
    """
    comp, _ = cost_vector(pl, model)
    border = cut(pl.copies.where("is_border").select("vid", "frag", F.expr(model.comm_sql).alias("own")))
    if mode == "seq":

        def fold(t: pa.Table) -> pa.Table:
            t = t.sort_by([("vid", "ascending"), ("frag", "ascending")])
            v, f, own = (t.column(c).to_numpy() for c in ("vid", "frag", "own"))
            load, out = np.array(comp), []
            edges = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1], [True]]))
            for a, b in zip(edges[:-1], edges[1:], strict=True):
                i = a + int(np.argmin(load[f[a:b]] + own[a:b]))
                load[f[i]] += own[i]
                out.append(i)
            return pa.table({"vid": pa.array(v[out]), "frag": pa.array(f[out], pa.int32())})

        if border.isEmpty():
            return border.select("vid", "frag"), 0
        return cut(border.groupBy(F.lit(0).alias("all")).applyInArrow(fold, "vid long, frag int")), 1
    load = list(comp)
    chosen: DataFrame | None = None
    for b in range(batches):
        part = border.where(F.pmod(F.xxhash64("vid"), F.lit(batches)) == b)
        best = part.groupBy("vid").agg(F.min(F.struct((_at(load, "frag") + F.col("own")).alias("c"), "frag", "own")).alias("b")).select("vid", "b.frag", "b.own")
        best = cut(best)
        for r in best.groupBy("frag").agg(F.sum("own").alias("s")).collect():
            load[r.frag] += r.s
        chosen = best if chosen is None else chosen.unionByName(best)
    return cut(chosen.select("vid", "frag")), batches


# --- the edge-cut refiner --------------------------------------------------------------------------------------------


def refine_edge_cut(pl: Placement, model: CostModel, phases: tuple[str, ...] = PHASES_EDGE, mode: str = "par", limit: str | float = "mean", order: str = "bfs", stop: str = "skip", allow_split: bool = True, edge_mode: str = "override", keep_best: bool = False) -> tuple[Placement, Report]:
    """Edge-cut to hybrid: relocate whole vertices, shatter those that fit nowhere, elect masters.

    ``allow_split=False`` leaves them at home, for programs that need whole vertices: the result is an edge-cut. ``keep_best`` returns the best of the
    states after each phase by parallel cost.
    """
    if pl.home is None:
        raise ValueError("the edge-cut refiner needs homes")
    began = time.time()
    pl = pl.cut()
    comp, _ = cost_vector(pl, model)
    most = budget(comp, limit)
    report = Report(most)
    report.add(pl, model, "input", 0, 0, began)
    states = [pl]
    left = None
    if "relocate" in phases or "shatter" in phases:
        began = time.time()
        cands = cut(candidates(pl, model, most, comp, order, stop))
        left = cands
    if "relocate" in phases:
        moves, rounds = relocate(cands, comp, most, mode)
        deltas = moves.join(cands.select("vid", "cost"), "vid")
        for r in deltas.groupBy("frag", "to").agg(F.sum("cost").alias("c")).collect():
            comp[r.frag] -= r.c
            comp[r.to] += r.c
        left = cut(cands.join(moves.select("vid"), "vid", "left_anti"))
        pl = pl.apply_moves(moves.select("vid", F.col("to").alias("frag"))).cut()
        states.append(pl)
        report.add(pl, model, "relocate", moves.count(), rounds, began)
    if "shatter" in phases and allow_split:
        began = time.time()
        count = left.count()
        if count:
            edge_home = shatter(pl, model, left, comp, mode, edge_mode)
            # after relocation all edges are where the homes of their ends are, so only those that were dealt change
            pl = (pl.replace_edges(edge_home) if "relocate" in phases else Placement.from_homes(pl.graph, pl.home, pl.n, edge_home)).cut()
        states.append(pl)
        report.add(pl, model, "shatter", count, 1 if count else 0, began)
    if "elect" in phases:
        began = time.time()
        masters, rounds = elect_masters(pl, model, mode)
        pl = pl.with_masters(masters)
        states.append(pl)
        report.add(pl, model, "elect", masters.count(), rounds, began)
    if keep_best:
        pl = states[min(range(len(states)), key=lambda i: report.phases[i]["max_total"])]
    return pl, report


# --- the vertex-cut refiner ------------------------------------------------------------------------------------------


def _edge_weights(pl: Placement, model: CostModel) -> DataFrame:
    """(src, dst, weight): what an edge adds to the computation of a fragment."""
    per = pl.copies.groupBy("vid").agg(*[F.first(c).alias(c) for c in ("d_in", "d_out", "r", "avg_deg", "d_out_local")], F.max("not_ecut").alias("not_ecut")).select("vid", _steps(model)[0].alias("w"))
    e = pl.graph.edges.select("src", "dst").join(per.toDF("dst", "w1"), "dst")
    if pl.graph.directed:
        return e.select("src", "dst", F.col("w1").alias("weight"))
    return e.join(per.toDF("src", "w2"), "src").select("src", "dst", (F.col("w1") + F.col("w2")).alias("weight"))


def consolidate_round(pl: Placement, weights: DataFrame, comp: list[float], limit: float) -> DataFrame:
    """One superstep: v-cut copies leave overloaded fragments for an underloaded one that already has a v-cut copy of the vertex.

    One move for each vertex, to one of the cheapest receivers that it fits; a sender stops once it is within the budget, a receiver takes what fits. Rows: src, dst, frag, to, copy.
    """
    vcut = pl.copies.where("role = 'v_cut'").select("vid", "frag")
    over = [i for i, c in enumerate(comp) if c > limit + EPS]
    under = [i for i, c in enumerate(comp) if c <= limit + EPS]
    held = cut(pl.placed.where(F.col("frag").isin(over)).join(weights, ["src", "dst"]))
    ends = held.select(F.explode(F.array("src", "dst")).alias("vid"), "frag", "weight").groupBy("vid", "frag").agg(F.sum("weight").alias("w"))
    senders = vcut.where(F.col("frag").isin(over)).join(ends, ["vid", "frag"])
    receivers = vcut.where(F.col("frag").isin(under)).select("vid", F.col("frag").alias("to"))
    fit = senders.join(receivers, "vid").where(_at(comp, "to") + F.col("w") <= limit + EPS)
    # costs in sixteenths of the budget: receivers that are about as cheap share what comes
    rank = F.floor(16 * _at(comp, "to") / max(limit, EPS))
    one = fit.groupBy("vid").agg(F.min(F.struct("frag", rank.alias("c"), F.pmod(F.xxhash64("vid", "to"), F.lit(1 << 20)).alias("h"), "to", "w")).alias("m")).select("vid", "m.frag", "m.to", "m.w")
    gone = F.sum("w").over(Window.partitionBy("frag").orderBy("vid").rowsBetween(Window.unboundedPreceding, -1))
    one = one.withColumn("gone", F.coalesce(gone, F.lit(0.0))).where(_at(comp, "frag") - F.col("gone") > limit + EPS)
    come = F.sum("w").over(Window.partitionBy("to").orderBy("vid").rowsBetween(Window.unboundedPreceding, 0))
    one = cut(one.withColumn("come", come).where(_at(comp, "to") + F.col("come") <= limit + EPS).select("vid", "frag", "to"))
    by_dst = held.join(one.toDF("dst", "frag", "to"), ["dst", "frag"]).select("src", "dst", "frag", "to", F.lit(0).alias("p"))
    by_src = held.join(one.toDF("src", "frag", "to"), ["src", "frag"]).select("src", "dst", "frag", "to", F.lit(1).alias("p"))
    return by_dst.unionByName(by_src).groupBy("src", "dst", "frag").agg(F.min(F.struct("p", "to"))["to"].alias("to")).withColumn("copy", F.lit(False))


def _incident_sums(edges: DataFrame, *keys: str) -> DataFrame:
    """vid (and ``keys``), w, m: weight and number of the edges (or edge copies) at a vertex."""
    return edges.select(F.explode(F.array("src", "dst")).alias("vid"), *keys, "weight").groupBy("vid", *keys).agg(F.sum("weight").alias("w"), F.count("*").alias("m"))


def missing_work(pl: Placement, weights: DataFrame, vcut: DataFrame, whole: DataFrame | None = None) -> DataFrame:
    """vid, frag, w, m: weight and number of the edges that a v-cut copy (vid, frag) lacks, all edges of its vertex less those that its fragment holds. ``whole``: sums of all edges, where they are known."""
    whole = _incident_sums(weights) if whole is None else whole
    here = _incident_sums(pl.placed.join(vcut.select("frag").distinct(), "frag", "left_semi").join(weights, ["src", "dst"]), "frag")
    lacks = vcut.join(here.toDF("vid", "frag", "w0", "m0"), ["vid", "frag"]).join(whole, "vid")
    return lacks.select("vid", "frag", (F.col("w") - F.col("w0")).alias("w"), (F.col("m") - F.col("m0")).alias("m")).where("m > 0")


def complete_round(pl: Placement, weights: DataFrame, comp: list[float], limit: float, how: str = "auto", whole: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """One superstep: underloaded fragments claim v-cut vertices, those with the least missing work first, and fetch their missing edges.

    An edge is copied where its other end is e-cut (moving would break it) and moved elsewhere; ``how`` can force either. A vertex goes to one fragment,
    an edge with the first of its ends. Returns the edge moves and the new homes.
    """
    under = [i for i, c in enumerate(comp) if c < limit - EPS]
    copies = pl.copies
    vcut = cut(copies.where("role = 'v_cut'").where(F.col("frag").isin(under)).select("vid", "frag"))
    touch = pl.placed.select("src", "dst", F.col("frag").alias("at"), F.explode(F.array("src", "dst")).alias("vid"))
    need = missing_work(pl, weights, vcut, whole)
    claim = need.where(_at(comp, "frag") + F.col("w") <= limit + EPS).groupBy("vid").agg(F.min(F.struct(_at(comp, "frag").alias("c"), "m", "frag", "w")).alias("b")).select("vid", "b.frag", "b.w", "b.m")
    run = F.sum("w").over(Window.partitionBy("frag").orderBy("m", "vid").rowsBetween(Window.unboundedPreceding, 0))
    claim = cut(claim.withColumn("run", run).where(_at(comp, "frag") + F.col("run") <= limit + EPS).select("vid", F.col("frag").alias("to")))
    firm = copies.where("role = 'e_cut'").select(F.col("vid").alias("other"), F.col("frag").alias("at"), F.lit(True).alias("firm"))
    wanted = touch.join(claim, "vid").where("at <> to").select("src", "dst", "at", "to", "vid", F.when(F.col("vid") == F.col("src"), F.col("dst")).otherwise(F.col("src")).alias("other"))
    there = pl.placed.select("src", "dst", F.col("frag").alias("to")).withColumn("has", F.lit(True))
    wanted = wanted.join(there, ["src", "dst", "to"], "left").where("has is null")
    only = wanted.groupBy("src", "dst").agg(F.min(F.struct("vid", "to", "other")).alias("b")).select("src", "dst", "b.vid", "b.to", "b.other")
    moves = only.join(pl.placed.select("src", "dst", F.col("frag").alias("at")), ["src", "dst"]).join(firm, ["other", "at"], "left")
    both = claim.select(F.col("vid").alias("other"), F.lit(True).alias("claimed"))  # its copy here must stay for the other claim
    moves = moves.join(both, "other", "left")
    copy = {"auto": F.coalesce("firm", "claimed", F.lit(False)), "copy": F.lit(True), "move": F.lit(False)}[how]
    return cut(moves.select("src", "dst", F.col("at").alias("frag"), "to", copy.alias("copy"))), claim.select("vid", F.col("to").alias("frag"))


def _incident(src: np.ndarray, dst: np.ndarray, frag: np.ndarray) -> tuple[dict, dict]:
    """Edges at each fragment's vertices, {(vid, frag): {(src, dst)}}, and the number of edges of each vertex."""
    held: dict[tuple[int, int], set] = {}
    whole: dict[int, set] = {}
    for u, v, f in zip(src.tolist(), dst.tolist(), frag.tolist(), strict=True):
        for x in {u, v}:
            held.setdefault((x, f), set()).add((u, v))
            whole.setdefault(x, set()).add((u, v))
    return held, whole


def vertex_fold(src: np.ndarray, dst: np.ndarray, frag: np.ndarray, weight: np.ndarray, load: list[float], limit: float, phase: str, how: str = "auto") -> tuple[set, dict[int, int], int]:
    """One phase of the vertex-cut refiner change by change, until no valid one is left: edge copies, new homes, and the number of changes.

    consolidate: v-cut copies leave an overloaded fragment, cheapest first, for the cheapest one within the budget that has a v-cut copy of the vertex and room. complete: the
    cheapest fragment takes the v-cut vertex whose missing edges cost least, if they fit; an edge is copied where its other end is whole, else moved.
    """
    price = {(u, v): w for u, v, w in zip(src.tolist(), dst.tolist(), weight.tolist(), strict=True)}
    held, whole = _incident(src, dst, frag)
    load, n, homes, changes = list(load), len(load), {}, 0
    is_whole = lambda x, f: len(held.get((x, f), ())) == len(whole[x])
    split = {x for x in whole if not any(is_whole(x, f) for f in range(n))}

    def put(e: tuple[int, int], f: int) -> None:
        if e not in held.setdefault((e[0], f), set()):
            load[f] += price[e]
        for x in set(e):
            held.setdefault((x, f), set()).add(e)

    def drop(e: tuple[int, int], f: int) -> None:
        load[f] -= price[e]
        for x in set(e):
            held[x, f].discard(e)

    if phase == "consolidate":
        again = True
        while again:
            again = False
            for i in [f for f in range(n) if load[f] > limit + EPS]:
                mine = sorted((sum(price[e] for e in held[x, i]), x) for x in split if held.get((x, i)))
                for _, x in mine:
                    if load[i] <= limit + EPS:
                        break
                    for j in sorted((f for f in range(n) if f != i and held.get((x, f)) and load[f] <= limit + EPS), key=lambda f: load[f]):
                        if load[j] + sum(price[e] for e in held[x, i] - held[x, j]) <= limit + EPS:
                            for e in list(held[x, i]):
                                put(e, j)
                                drop(e, i)
                            again, changes = True, changes + 1
                            break
    else:
        heap = [(load[f], f) for f in range(n) if load[f] < limit - EPS]
        heapq.heapify(heap)
        while heap:
            _, i = heapq.heappop(heap)
            lack = [(sum(price[e] for e in whole[x] - held[x, i]), x) for x in split if held.get((x, i)) and x not in homes]
            cost, x = min(lack, default=(0.0, None))
            if x is None or load[i] + cost > limit + EPS:
                continue  # nothing fits here any more: loads of others only matter to them
            for e in list(whole[x] - held[x, i]):
                other = e[1] if e[0] == x else e[0]
                put(e, i)
                for f in range(n):
                    firm = is_whole(other, f) or homes.get(other) == f
                    if f != i and e in held.get((x, f), ()) and (how == "move" or how == "auto" and not firm):
                        drop(e, f)
            homes[x], changes = i, changes + 1
            heapq.heappush(heap, (load[i], i))
    return {(u, v, f) for (x, f), es in held.items() for u, v in es}, homes, changes


def _vertex_seq(pl: Placement, weights: DataFrame, comp: list[float], limit: float, phase: str, how: str) -> tuple[Placement, int]:
    """The sequential form, a fold over all edge copies inside one task: the reference for graphs that fit one."""
    rows = pl.placed.join(weights, ["src", "dst"]).select("src", "dst", "frag", "weight")

    def fold(t: pa.Table) -> pa.Table:
        t = t.sort_by([("src", "ascending"), ("dst", "ascending"), ("frag", "ascending")])
        copies, homes, n = vertex_fold(*(t.column(c).to_numpy() for c in ("src", "dst", "frag", "weight")), comp, limit, phase, how)
        out = [(u, v, f, 0) for u, v, f in sorted(copies)] + [(x, 0, f, 1) for x, f in sorted(homes.items())] + [(n, 0, 0, 2)]
        return pa.table(dict(zip(("src", "dst", "frag", "what"), (pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.int32(), pa.int32()), strict=True)), strict=True)))

    got = cut(rows.groupBy(F.lit(0).alias("all")).applyInArrow(fold, "src long, dst long, frag int, what int"))
    homes = got.where("what = 1").select(F.col("src").alias("vid"), "frag")
    if pl.home is not None:
        homes = pl.home.join(homes, "vid", "left_anti").unionByName(homes)
    kept = pl.home if phase == "consolidate" else homes
    return Placement(pl.graph, got.where("what = 0").select("src", "dst", "frag"), pl.n, kept).cut(), int(got.where("what = 2").first().src)


def refine_vertex_cut(pl: Placement, model: CostModel, phases: tuple[str, ...] = PHASES_VERTEX, mode: str = "par", limit: str | float = "mean", max_rounds: int | None = None, how: str = "auto", keep_best: bool = False) -> tuple[Placement, Report]:
    """Vertex-cut to hybrid: consolidate copies away from overloaded fragments, complete vertices in underloaded ones, elect masters.

    ``par`` works in supersteps, with costs exact again after each; a round that would raise the largest, or that neither lowers the excess over the budget (consolidate) nor
    the number of v-cut vertices (complete), is not taken. A phase ends when no valid change is left (or, where given, after ``max_rounds``). ``seq`` is the change-by-change reference inside one task.
    """
    began = time.time()
    pl = pl.cut()
    comp, _ = cost_vector(pl, model)
    most = budget(comp, limit)
    report = Report(most)
    report.add(pl, model, "input", 0, 0, began)
    states = [pl]
    weights = cut(_edge_weights(pl, model))
    for phase in ("consolidate", "complete"):
        if phase not in phases:
            continue
        began, moved, rounds = time.time(), 0, 0
        whole = cut(_incident_sums(weights)) if phase == "complete" and mode == "par" else None
        left = sum(max(0.0, c - most) for c in comp) if phase == "consolidate" else None if mode == "seq" else pl.copies.where("role = 'v_cut'").agg(F.countDistinct("vid")).first()[0]
        while mode == "par" and (max_rounds is None or rounds < max_rounds):
            homes = None
            if phase == "consolidate":
                if max(comp) <= most + EPS:
                    break
                step = cut(consolidate_round(pl, weights, comp, most))
            else:
                step, homes = complete_round(pl, weights, comp, most, how, whole)
            n = step.count()
            if not n:
                break
            nxt = pl.apply_edge_moves(step)
            if homes is not None:
                nxt.home = homes if pl.home is None else pl.home.join(homes, "vid", "left_anti").unionByName(homes)
            nxt = nxt.cut()
            now, _ = cost_vector(nxt, model)
            worst = max(comp) if phase == "consolidate" else max(max(comp), most)
            rest = sum(max(0.0, c - most) for c in now) if phase == "consolidate" else nxt.copies.where("role = 'v_cut'").agg(F.countDistinct("vid")).first()[0]
            if max(now) > worst + EPS or (left is not None and rest >= left):
                break
            pl, comp, moved, rounds, left = nxt, now, moved + n, rounds + 1, rest
            release(pl.placed.sparkSession)
        if mode == "seq":
            pl, moved = _vertex_seq(pl, weights, comp, most, phase, how)
            comp, rounds = cost_vector(pl, model)[0], 1
        states.append(pl)
        report.add(pl, model, phase, moved, rounds, began)
    if "elect" in phases:
        began = time.time()
        masters, rounds = elect_masters(pl, model, mode)
        pl = pl.with_masters(masters)
        states.append(pl)
        report.add(pl, model, "elect", masters.count(), rounds, began)
    if keep_best:
        pl = states[min(range(len(states)), key=lambda i: report.phases[i]["max_total"])]
    return pl, report


def refine(pl: Placement, model: CostModel, **options) -> tuple[Placement, Report]:
    """The refiner that fits the placement: homes make it an edge-cut."""
    return refine_edge_cut(pl, model, **options) if pl.home is not None else refine_vertex_cut(pl, model, **options)

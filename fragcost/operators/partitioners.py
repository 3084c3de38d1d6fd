"""Baseline partitioners: edge-cuts, vertex-cuts and a hybrid."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..lineage import cut
from ..sources.graphs import PropertyGraph
from .placement import Placement

# --- by arithmetic: no iteration, no shuffle beyond deriving copies --------------------------------------------------


def _homes(g: PropertyGraph, frag: Column) -> DataFrame:
    return g.vertices.select("vid", frag.cast("int").alias("frag"))


def edge_cut_hash(g: PropertyGraph, n: int) -> Placement:
    return Placement.from_homes(g, _homes(g, F.pmod("vid", F.lit(n))), n)


def edge_cut_range(g: PropertyGraph, n: int, of: str = "dst") -> Placement:
    """Contiguous id ranges with equally many targets (vertices with in-edges) each."""
    targets = g.edges.select(F.col(of).alias("vid")).distinct()
    cuts = [r[0] for r in targets.select(F.explode(F.percentile_approx("vid", F.array(*[F.lit(i / n) for i in range(1, n)]), F.lit(100_000)))).collect()] if n > 1 else []
    at = F.lit(0)
    for c in cuts:
        at = at + (F.col("vid") > c).cast("int")
    return Placement.from_homes(g, _homes(g, at), n)


def vertex_cut_hash(g: PropertyGraph, n: int) -> Placement:
    return Placement.from_edges(g, g.edges.select("src", "dst", F.pmod(31 * F.col("src") + F.col("dst"), F.lit(n)).alias("frag")), n)


def vertex_cut_1d(g: PropertyGraph, n: int, by: str = "dst") -> Placement:
    return Placement.from_edges(g, g.edges.select("src", "dst", F.pmod(by, F.lit(n)).alias("frag")), n)


def grid_shape(n: int) -> tuple[int, int]:
    """The most square rows x columns with rows * columns = n."""
    rows = max(r for r in range(1, int(n**0.5) + 1) if n % r == 0)
    return rows, n // rows


def vertex_cut_grid(g: PropertyGraph, n: int, rows: int | None = None) -> Placement:
    """Fragments in a grid: an edge goes to one of the two cells where a row and a column of its ends meet, by the parity of src + dst.

    A vertex's edges stay within its row and its column, so it has at most rows + columns - 1 copies.
    """
    r = rows or grid_shape(n)[0]
    c = n // r
    if r * c != n:
        raise ValueError(f"{r} rows don't divide {n} fragments")
    hu, hv = F.pmod("src", F.lit(n)), F.pmod("dst", F.lit(n))
    row = lambda h: F.floor(h / c)
    cell = F.when(F.pmod(F.col("src") + F.col("dst"), F.lit(2)) == 0, c * row(hu) + F.pmod(hv, F.lit(c))).otherwise(c * row(hv) + F.pmod(hu, F.lit(c)))
    return Placement.from_edges(g, g.edges.select("src", "dst", cell.alias("frag")), n)


def replicate_all(g: PropertyGraph, n: int) -> Placement:
    """Every fragment has the whole graph."""
    return Placement(g, g.edges.select("src", "dst", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("frag")), n)


def dedupe_edges(pl: Placement) -> Placement:
    """The vertex-cut that keeps each edge at its least fragment."""
    return Placement.from_edges(pl.graph, pl.placed.groupBy("src", "dst").agg(F.min("frag").alias("frag")), pl.n)


def complete_masters(pl: Placement) -> Placement:
    """The edge-cut whose homes are the masters."""
    return Placement.from_homes(pl.graph, pl.copies.where("is_master").select("vid", "frag"), pl.n)


# --- label propagation -----------------------------------------------------------------------------------------------


def _admit(df: DataFrame, limits: list[float], size: str, score: str) -> DataFrame:
    """Per label, the best-scored rows whose running size stays within the label's room."""
    room = F.element_at(F.array(*[F.lit(float(x)) for x in limits]), F.col("label") + 1)
    run = F.sum(size).over(Window.partitionBy("label").orderBy(F.desc(score), "vid").rowsBetween(Window.unboundedPreceding, 0))
    return df.withColumn("_run", run).where(F.col("_run") <= room).drop("_run")


def edge_cut_lp(g: PropertyGraph, n: int, rounds: int = 6, cap_v: float = 1.1, cap_e: float = 1.5, seed: int = 42) -> Placement:
    """Balanced label propagation: a vertex wants the label that most neighbours have, weighed by the room the label has left.

    The first half of the rounds bounds vertices by label (``cap_v`` times the mean), the second half edge ends (``cap_e``).
    Only n loads reach the driver in a round; moves into one label are admitted best first by a running sum.
    """
    both = cut(g.symmetric().select(F.col("src").alias("vid"), F.col("dst").alias("nbr")))
    deg = both.groupBy("vid").agg(F.count("*").alias("deg"))
    label = cut(g.vertices.select("vid").join(deg, "vid", "left").na.fill(0, ["deg"]).select("vid", "deg", F.pmod(F.xxhash64("vid", F.lit(seed)), F.lit(n)).cast("int").alias("label")))
    for r in range(rounds):
        by = F.lit(1.0) if r < rounds // 2 else F.col("deg").cast("double")
        cap = cap_v if r < rounds // 2 else cap_e
        loads = {x.label: x.s for x in label.groupBy("label").agg(F.sum(by).alias("s")).collect()}
        most = cap * sum(loads.values()) / n
        rooms = [max(0.0, most - loads.get(i, 0.0)) for i in range(n)]
        weight = F.element_at(F.array(*[F.lit(x / most if most else 0.0) for x in rooms]), F.col("want") + 1)
        votes = both.join(label.select(F.col("vid").alias("nbr"), F.col("label").alias("want")), "nbr").groupBy("vid", "want").agg(F.count("*").alias("c"))
        best = votes.join(label, "vid").withColumn("score", F.col("c") * F.when(F.col("want") == F.col("label"), 1.0).otherwise(0.2 + 0.8 * weight))
        best = best.groupBy("vid").agg(F.max(F.struct("score", (-F.col("want")).alias("w"))).alias("b"), F.first("label").alias("now"), F.first("deg").alias("deg"))
        moves = best.select("vid", (-F.col("b.w")).alias("label"), F.col("b.score").alias("score"), "deg", "now").where("label <> now").withColumn("size", by)
        taken = _admit(moves, rooms, "size", "score").select("vid", F.col("label").alias("to"))
        label = cut(label.join(taken, "vid", "left").select("vid", "deg", F.coalesce("to", "label").alias("label")))
    return Placement.from_homes(g, label.select("vid", F.col("label").alias("frag")), n)


# --- one-pass streaming greedy ---------------------------------------------------------------------------------------


def greedy_place(ids: np.ndarray, neighbours: list[np.ndarray], where: dict[int, int], load: np.ndarray, alpha: float, gamma: float, cap: float, weight: np.ndarray | None = None) -> np.ndarray:
    """Places vertices in turn: most neighbours already there less the marginal cost of size; never above the cap."""
    n = len(load)
    out = np.empty(len(ids), np.int32)
    for i, v in enumerate(ids):
        there = np.zeros(n)
        for u in neighbours[i]:
            f = where.get(int(u))
            if f is not None:
                there[f] += 1
        score = there - alpha * gamma * np.power(load, gamma - 1)
        score[load + (1 if weight is None else weight[i]) > cap] = -np.inf
        best = int(np.argmax(score)) if np.isfinite(score).any() else int(np.argmin(load))
        out[i] = best
        where[int(v)] = best
        load[best] += 1 if weight is None else weight[i]
    return out


def edge_cut_stream(g: PropertyGraph, n: int, gamma: float = 1.5, nu: float = 1.1, batch: int | None = None, seed: int = 42, load_by: str = "vertices") -> Placement:
    """Streaming greedy edge-cut in one pass over the vertices, in hashed order.

    ``batch=None`` is the exact sequential form, in one task. With a number of batches, vertices stream in that many micro-batches:
    within one, each part of a batch is placed against the state frozen at its start and the n sizes shared with it. ``load_by="mixed"`` counts a vertex as half
    a mean vertex and half its in-edges over their mean.
    """
    both = g.symmetric().select(F.col("src").alias("vid"), F.col("dst").alias("nbr"))
    nv, ne = g.vertices.count(), g.edges.count()
    if not nv:
        return Placement.from_homes(g, g.vertices.select("vid", F.lit(0).alias("frag")), n)
    alpha, cap = n**0.5 * ne / nv**1.5, nu * nv / n + 1
    order = F.xxhash64("vid", F.lit(seed))
    indeg = g.edges.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("d_in"))
    size = F.lit(1.0) if load_by == "vertices" else 0.5 + 0.5 * F.coalesce("d_in", F.lit(0)) * (nv / max(ne, 1))
    lists = g.vertices.select("vid").join(both.groupBy("vid").agg(F.collect_list("nbr").alias("nbrs")), "vid", "left").join(indeg, "vid", "left").select("vid", F.coalesce("nbrs", F.array().cast("array<long>")).alias("nbrs"), order.alias("o"), size.alias("size"))

    if batch is None:

        def place(table: pa.Table) -> pa.Table:
            table = table.sort_by([("o", "ascending"), ("vid", "ascending")])
            ids = table.column("vid").to_numpy()
            nbrs = [np.asarray(x, np.int64) for x in table.column("nbrs").to_pylist()]
            frag = greedy_place(ids, nbrs, {}, np.zeros(n), alpha, gamma, cap, table.column("size").to_numpy())
            return pa.table({"vid": pa.array(ids), "frag": pa.array(frag, pa.int32())})

        home = lists.groupBy(F.lit(0).alias("all")).applyInArrow(place, "vid long, frag int")
        return Placement.from_homes(g, cut(home), n)

    lists = cut(lists.withColumn("turn", F.pmod("o", F.lit(batch)).cast("int")))
    home = None
    load = [0.0] * n
    for turn in range(batch):
        now = lists.where(F.col("turn") == turn)
        votes = now.select("vid", F.explode("nbrs").alias("nbr"))
        if home is None:
            score = now.select("vid", F.pmod("o", F.lit(n)).cast("int").alias("frag"))
        else:
            marginal = F.array(*[F.lit(alpha * gamma * x ** (gamma - 1)) for x in load])
            near = votes.join(home.toDF("nbr", "frag"), "nbr").groupBy("vid", "frag").agg(F.count("*").alias("c"))
            empty = now.select("vid", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("frag"))
            all_ = empty.join(near, ["vid", "frag"], "left").na.fill(0, ["c"])
            best = all_.groupBy("vid").agg(F.max(F.struct((F.col("c") - F.element_at(marginal, F.col("frag") + 1)).alias("s"), F.pmod(F.xxhash64("vid", "frag"), F.lit(1 << 20)).alias("t"), "frag")).alias("b")).select("vid", F.col("b.frag").alias("label"), F.col("b.s").alias("s")).join(now.select("vid", F.col("size").alias("one")), "vid")
            fit = _admit(best, [max(0.0, cap - x) for x in load], "one", "s").select("vid", F.col("label").alias("frag"))
            lightest = sorted(range(n), key=lambda i: load[i])
            spare = best.join(fit, "vid", "left_anti").select("vid", F.element_at(F.array(*[F.lit(i) for i in lightest]), F.pmod(F.xxhash64("vid"), F.lit(max(1, n // 2))).cast("int") + 1).alias("frag"))
            score = fit.unionByName(spare)
        score = cut(score)
        for r in score.join(now.select("vid", "size"), "vid").groupBy("frag").agg(F.sum("size").alias("s")).collect():
            load[r.frag] += r.s
        home = score if home is None else cut(home.unionByName(score))
    return Placement.from_homes(g, home, n)


# --- neighbour expansion ---------------------------------------------------------------------------------------------


def expand_fragments(src: np.ndarray, dst: np.ndarray, n: int, alpha: float, seed: int) -> np.ndarray:
    """Grows one fragment after another: the boundary vertex with the fewest unassigned edges joins the core and its edges are claimed."""
    import heapq

    m = len(src)
    frag = np.full(m, -1, np.int32)
    ends = np.concatenate([src, dst])
    ids, idx = np.unique(ends, return_inverse=True)
    u, v = idx[:m], idx[m:]
    order = np.argsort(np.concatenate([u, v]), kind="stable")
    bounds = np.searchsorted(np.concatenate([u, v])[order], np.arange(len(ids) + 1))
    edge_of = order % max(m, 1)
    free = np.diff(bounds).astype(np.int64)
    seeds = np.random.default_rng(seed).permutation(len(ids))
    at = 0
    quota = int(np.ceil(alpha * m / n))
    for f in range(n):
        limit = quota if f < n - 1 else m
        count, heap, inside = 0, [], set()
        while count < limit:
            x = None
            while heap:
                d, y = heapq.heappop(heap)
                if free[y] and d == free[y]:
                    x = y
                    break
                if free[y]:
                    heapq.heappush(heap, (int(free[y]), y))
            if x is None:
                while at < len(seeds) and not free[seeds[at]]:
                    at += 1
                if at == len(seeds):
                    break
                x = int(seeds[at])
            for e in edge_of[bounds[x]: bounds[x + 1]]:
                if frag[e] < 0 and count < limit:
                    frag[e] = f
                    count += 1
                    free[u[e]] -= 1
                    free[v[e]] -= 1
                    other = int(v[e] if u[e] == x else u[e])
                    if other not in inside or free[other]:
                        inside.add(other)
                        heapq.heappush(heap, (int(free[other]), other))
    frag[frag < 0] = n - 1
    return frag


def vertex_cut_expand(g: PropertyGraph, n: int, alpha: float = 1.0, seed: int = 42, parts: int = 1) -> Placement:
    """Neighbour expansion. ``parts=1`` is the sequential form in one task; with more, edges are first dealt by ranges of the hash of their
    lesser end and each part grows n / parts of the fragments by itself."""
    if n % parts:
        raise ValueError("parts must divide n")
    each = n // parts

    def grow(table: pa.Table) -> pa.Table:
        table = table.sort_by([("src", "ascending"), ("dst", "ascending")])
        s, d = table.column("src").to_numpy(), table.column("dst").to_numpy()
        part = table.column("part")[0].as_py()
        return pa.table({"src": pa.array(s), "dst": pa.array(d), "frag": pa.array(expand_fragments(s, d, each, alpha, seed) + part * each, pa.int32())})

    edges = g.edges.select("src", "dst", F.pmod(F.xxhash64(F.least("src", "dst")), F.lit(parts)).cast("int").alias("part"))
    return Placement.from_edges(g, cut(edges.groupBy("part").applyInArrow(grow, "src long, dst long, frag int")), n)


# --- degree-split hybrid ---------------------------------------------------------------------------------------------


def hybrid_degree_split(g: PropertyGraph, n: int, theta: int = 100, gamma: float = 1.5, batch: int | None = None) -> Placement:
    """A vertex of in-degree <= theta lives with all its in-edges where the streaming greedy rule puts it; the in-edges of others are spread by their source."""
    home = edge_cut_stream(g, n, gamma, batch=batch, load_by="mixed").home
    deg = g.edges.groupBy("dst").agg(F.count("*").alias("d"))
    placed = g.edges.select("src", "dst").join(deg, "dst").join(home.toDF("dst", "f"), "dst").select("src", "dst", F.when(F.col("d") > theta, F.pmod("src", F.lit(n))).otherwise(F.col("f")).cast("int").alias("frag"))
    return Placement(g, placed, n, home)


PARTITIONERS: dict[str, Callable[[PropertyGraph, int], Placement]] = {
    "LP": edge_cut_lp, "SG": lambda g, n: edge_cut_stream(g, n, batch=16), "GH": vertex_cut_grid, "NX": lambda g, n: vertex_cut_expand(g, n, parts=4 if n % 4 == 0 else 1), "DH": lambda g, n: hybrid_degree_split(g, n, batch=16),
    "hash": edge_cut_hash, "range": edge_cut_range, "edge_hash": vertex_cut_hash, "by_dst": vertex_cut_1d,
}
EDGE_CUTS, VERTEX_CUTS = ("LP", "SG", "hash", "range"), ("GH", "NX", "edge_hash", "by_dst")

HOME_HASH_SQL = "SELECT vid, CAST(vid % {n} AS INT) AS frag FROM (SELECT src AS vid FROM edges UNION SELECT dst FROM edges)"
PLACED_SQL = {
    "hash": "SELECT DISTINCT e.src, e.dst, h.frag FROM edges e JOIN home h ON h.vid = e.src OR h.vid = e.dst",
    "edge_hash": "SELECT src, dst, CAST((31 * src + dst) % {n} AS INT) AS frag FROM edges",
    "by_dst": "SELECT src, dst, CAST(dst % {n} AS INT) AS frag FROM edges",
    "GH": "SELECT src, dst, CAST(CASE WHEN (src + dst) % 2 = 0 THEN {c} * ((src % {n}) // {c}) + (dst % {n}) % {c} ELSE {c} * ((dst % {n}) // {c}) + (src % {n}) % {c} END AS INT) AS frag FROM edges",
}
PLACED_SQL["hash"] = "SELECT e.src, e.dst, h.frag FROM edges e JOIN home h ON h.vid = e.src UNION SELECT e.src, e.dst, h.frag FROM edges e JOIN home h ON h.vid = e.dst"

"""Graph programs: direct forms over edges, transparent forms over any placement, and the superstep runner.

A transparent program gives the same answer on edge-cut, vertex-cut and hybrid placements: sets are united over
copies, sums are divided by the number of copies of an edge, and only changed values travel.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..lineage import cut, store
from ..operators.placement import Placement
from ..sources.graphs import PropertyGraph
from .blocks import closed_wedges, pair_counts, pair_excess

# --- common neighbours -----------------------------------------------------------------------------------------------


def _capped(edges: DataFrame, theta: int | None) -> DataFrame:
    """Edges whose target is no hub: the filter comes before the self-join."""
    if theta is None:
        return edges
    small = edges.groupBy("dst").agg(F.count("*").alias("d")).where(F.col("d") <= theta).select("dst")
    return edges.join(small, "dst", "left_semi")


def common_neighbors(edges: DataFrame, theta: int | None = None, min_count: int = 1, direction: str = "out") -> DataFrame:
    """u < v and cn, the number of vertices that both point to (``in``: that point to both; ``both``: neighbours either way)."""
    e = edges.select("src", "dst")
    if direction == "in":
        e = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    elif direction == "both":
        e = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    pairs = pair_counts(_capped(e, theta))
    return pairs if min_count <= 1 else pairs.where(F.col("cn") >= min_count)


def similar_pairs(edges: DataFrame, k: int, measure: str = "jaccard", theta: int | None = None) -> DataFrame:
    """The k best pairs of each vertex u by common neighbours, Jaccard or cosine: u, v, cn, score."""
    e = _capped(edges.select("src", "dst"), theta)
    cn = common_neighbors(e)
    deg = e.groupBy("src").agg(F.count("*").alias("d"))
    j = cn.join(deg.toDF("u", "du"), "u").join(deg.toDF("v", "dv"), "v")
    score = {"count": F.col("cn").cast("double"), "jaccard": F.col("cn") / (F.col("du") + F.col("dv") - F.col("cn")), "cosine": F.col("cn") / F.sqrt(F.col("du") * F.col("dv"))}[measure]
    rank = F.row_number().over(Window.partitionBy("u").orderBy(F.desc("score"), "v"))
    return j.withColumn("score", F.round(score, 9)).withColumn("rank", rank).where(F.col("rank") <= k).select("u", "v", "cn", "score")


def _owners(pl: Placement) -> DataFrame:
    """vid, at, split, d_in: the fragment that works for each vertex, its e-cut copy's or, where all copies are v-cut, its master's."""
    return pl.copies.where("role = 'e_cut' or (role = 'v_cut' and is_master)").select("vid", F.col("frag").alias("at"), (F.col("role") == "v_cut").alias("split"), "d_in")


def in_sets(pl: Placement, theta: int | None = None) -> DataFrame:
    """frag, src, dst: in-neighbours of every middle vertex, each once, at a fragment that holds the edge.

    A complete vertex needs no message: its e-cut copy has all its edges. Only those of v-cut vertices are united over their copies.
    """
    roles = pl.copies.where("role <> 'dummy'").select(F.col("vid").alias("dst"), "frag", (F.col("role") == "e_cut").alias("whole"), "d_in")
    held = pl.placed.join(roles, ["dst", "frag"])
    if theta is not None:
        held = held.where(F.col("d_in") <= theta)
    return held.where("whole").select("src", "dst", "frag").unionByName(held.where("not whole").groupBy("src", "dst").agg(F.min("frag").alias("frag")))


def _larger(sets: DataFrame) -> DataFrame:
    """Pairs that each member of a set starts: the members after it."""
    return sets.withColumn("later", F.count("*").over(Window.partitionBy("dst").orderBy(F.desc("src"))) - 1)


def cn_transparent(pl: Placement, theta: int | None = None, pairing: str = "by_owner") -> tuple[DataFrame, DataFrame]:
    """Common neighbours over any placement: the answer (u, v, cn) and the pairs counted by each fragment (frag, pairs).

    ``by_owner``: a fragment counts the pairs whose first member's edge it owns; ``at_master``: the owner of the middle vertex counts all (``run_common_neighbors``).
    """
    if pairing == "at_master":
        run = run_common_neighbors(pl, theta)
        return run.answer, run.work.groupBy("frag").agg(F.sum("pairs").alias("pairs"))
    sets = cut(in_sets(pl, theta))
    return pair_counts(sets), _larger(sets).groupBy("frag").agg(F.sum("later").alias("pairs"))


def _delivered(copies: DataFrame, key: str, other: str) -> tuple[DataFrame, DataFrame]:
    """Rows at their owners (at, key, other, step), each once, and the messages that brought those of step 1: rows of split vertices held elsewhere."""
    local = copies.where("frag = at").select("at", key, other)
    shipped = cut(copies.where("split and frag <> at").select("at", key, other, "frag"))
    new = shipped.select("at", key, other).distinct().join(local, ["at", key, other], "left_anti")
    return cut(local.withColumn("step", F.lit(0)).unionByName(new.withColumn("step", F.lit(1)))), shipped


def run_common_neighbors(pl: Placement, theta: int | None = None) -> BspResult:
    """Common neighbours in supersteps. First every owner counts the pairs of the in-neighbours it holds; mirrors of split vertices send theirs;
    then owners count old with new and new with new. No fragment but the owner's sees the pairs of a middle vertex."""
    own = _owners(pl)
    if theta is not None:
        own = own.where(F.col("d_in") <= theta)
    sets, shipped = _delivered(pl.placed.join(own.withColumnRenamed("vid", "dst"), "dst"), "dst", "src")
    answer = pair_counts(sets)  # a vertex has one owner, whose set is whole after the last superstep
    work = _larger(sets).groupBy(F.col("at").alias("frag"), F.col("dst").alias("vid")).agg(F.count("*").alias("read"), F.sum("later").alias("pairs")).withColumn("ops", F.col("read") + F.col("pairs"))
    sent = shipped.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("ids"))
    n = shipped.count()
    return BspResult(answer, 2 if n else 1, n, 8 * n, work, sent)


def cn_edge_cut(pl: Placement, theta: int | None = None) -> DataFrame:
    """The ordinary program on an edge-cut: homes have all edges, no sets are united."""
    home = pl.home.select(F.col("vid").alias("dst"), "frag")
    return pair_counts(_capped(pl.placed.join(home, ["dst", "frag"]).select("src", "dst"), theta))


def cn_vertex_cut(pl: Placement, theta: int | None = None) -> DataFrame:
    """The ordinary program on a vertex-cut: edges are always gathered first."""
    return common_neighbors(pl.placed.select("src", "dst").distinct(), theta)


def cn_bag_union(pl: Placement) -> DataFrame:
    """A wrong program, for tests: it adds up copies instead of uniting sets, and over-counts where edges are replicated."""
    e = pl.placed.select("src", "dst")
    return e.alias("a").join(e.alias("b"), "dst").where("a.src < b.src").groupBy(F.col("a.src").alias("u"), F.col("b.src").alias("v")).agg(F.count("*").alias("cn"))


# --- triangles -------------------------------------------------------------------------------------------------------


def _oriented(edges: DataFrame) -> DataFrame:
    """(v, u): every undirected edge from its end that is larger by (degree, id) to the smaller one."""
    e = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).where("a <> b").distinct()
    deg = e.select(F.explode(F.array("a", "b")).alias("x")).groupBy("x").agg(F.count("*").alias("d"))
    j = e.join(deg.toDF("a", "da"), "a").join(deg.toDF("b", "db"), "b")
    up = F.struct("da", "a") < F.struct("db", "b")
    return j.select(F.when(up, F.col("b")).otherwise(F.col("a")).alias("v"), F.when(up, F.col("a")).otherwise(F.col("b")).alias("u"))


def triangles(edges: DataFrame) -> DataFrame:
    """Every triangle once: v > u > w by (degree, id), which also settles ties of degrees."""
    return closed_wedges(_oriented(edges))


def triangle_count(edges: DataFrame, ordered: bool = False) -> DataFrame:
    return closed_wedges(_oriented(edges), counts=True).agg((F.coalesce(F.sum("n"), F.lit(0)) * (6 if ordered else 1)).alias("triangles"))


def triangles_per_vertex(edges: DataFrame) -> DataFrame:
    return triangles(edges).select(F.explode(F.array("v", "u", "w")).alias("vid")).groupBy("vid").agg(F.count("*").alias("triangles"))


def triangles_per_edge(edges: DataFrame) -> DataFrame:
    pairs = F.array(*[F.struct(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")) for a, b in (("v", "u"), ("v", "w"), ("u", "w"))])
    return triangles(edges).select(F.explode(pairs).alias("e")).groupBy("e.src", "e.dst").agg(F.count("*").alias("triangles"))


def clustering(edges: DataFrame) -> DataFrame:
    """vid, degree, triangles, coefficient of every vertex of degree 2 or more."""
    e = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    deg = e.select(F.explode(F.array("a", "b")).alias("vid")).groupBy("vid").agg(F.count("*").alias("degree")).where("degree > 1")
    return deg.join(triangles_per_vertex(edges), "vid", "left").na.fill(0, ["triangles"]).select("vid", "degree", "triangles", (2 * F.col("triangles") / (F.col("degree") * (F.col("degree") - 1))).alias("coefficient"))


def transitivity(edges: DataFrame) -> DataFrame:
    """Three times the triangles over the wedges."""
    e = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    wedges = e.select(F.explode(F.array("a", "b")).alias("vid")).groupBy("vid").count().agg(F.sum(F.expr("count * (count - 1) div 2")).alias("w"))
    return triangle_count(edges).crossJoin(wedges).select(F.try_divide(3 * F.col("triangles"), "w").alias("transitivity"))


def run_triangles(pl: Placement) -> BspResult:
    """Triangles in supersteps: owners hold each vertex's neighbours that are smaller by (degree, id), those of split vertices being sent to
    them by mirrors; they form wedges, close them by the edge copies of their own fragment, and send the other probes to the owner of the wedge's larger end.

    Wedges are met by blocks of lists, not written: which are closed at all, and which by the owner's fragment alone, is counted; the rest of all wedges are probes.
    """
    e = pl.placed.select("frag", F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).where("a <> b").distinct()
    deg = e.select("a", "b").distinct().select(F.explode(F.array("a", "b")).alias("x")).groupBy("x").agg(F.count("*").alias("d"))
    j = e.join(deg.toDF("a", "da"), "a").join(deg.toDF("b", "db"), "b")
    high = lambda x, y: F.when(F.struct("da", "a") < F.struct("db", "b"), F.col(y)).otherwise(F.col(x))
    copies = cut(j.select("frag", high("a", "b").alias("v"), high("b", "a").alias("u"), high("db", "da").alias("du")))
    owners = _owners(pl).select(F.col("vid").alias("v"), "at", "split")
    lists, shipped = _delivered(copies.join(owners, "v").withColumn("end", F.struct("du", "u")), "v", "end")
    inside = lambda c, f: (F.col(c) * pl.n + F.col(f)).alias(c.split(".")[-1])
    here = closed_wedges(lists.select(inside("v", "at"), inside("end.u", "at")), "u", copies.select(inside("v", "frag"), inside("u", "frag")))
    here = cut(here.groupBy(F.expr(f"vid div {pl.n}").alias("vid")).agg(F.sum("n").alias("here")))
    closed = closed_wedges(lists.select("v", "end.u"), "v").select(F.col("vid").alias("v"), "n")
    found = cut(closed.join(owners, "v").groupBy(F.col("at").alias("frag")).agg(F.sum("n").alias("triangles")))
    answer = found.agg(F.coalesce(F.sum("triangles"), F.lit(0)).alias("triangles"))
    work = lists.groupBy("at", "v").agg(F.count("*").alias("k")).select(F.col("at").alias("frag"), F.col("v").alias("vid"), (F.col("k") + F.expr("k * (k - 1) div 2")).alias("ops"))
    before = F.row_number().over(Window.partitionBy("at", "v").orderBy("end")) - 1
    larger = lists.select(F.col("end.u").alias("vid"), before.alias("k")).groupBy("vid").agg(F.sum("k").alias("k"))
    probes = cut(larger.join(here, "vid", "left").select("vid", (F.col("k") - F.coalesce("here", F.lit(0))).alias("ids")).where("ids > 0"))
    sent = shipped.groupBy(F.col("v").alias("vid")).agg(F.count("*").alias("ids")).unionByName(probes).groupBy("vid").agg(F.sum("ids").alias("ids"))
    n, m = shipped.count(), int(probes.agg(F.sum("ids")).first()[0] or 0)
    return BspResult(answer, 1 + (n > 0) + (m > 0), n + m, 8 * n + 16 * m, work, sent, found)


def tc_transparent(pl: Placement) -> tuple[DataFrame, DataFrame]:
    """Triangles over any placement: the count, and the count at the owners of each fragment."""
    run = run_triangles(pl)
    return run.answer, run.by_frag


def tc_edge_cut(pl: Placement) -> DataFrame:
    """The ordinary program on an edge-cut: edges at the home of their source."""
    return triangle_count(pl.placed.join(pl.home.toDF("src", "frag"), ["src", "frag"]).select("src", "dst"))


def tc_vertex_cut(pl: Placement) -> DataFrame:
    return triangle_count(pl.placed.select("src", "dst").distinct())


# --- PageRank --------------------------------------------------------------------------------------------------------


def pagerank(g: PropertyGraph, rho: float = 0.85, iters: int = 5, eps: float | None = None, normalize: str = "source_out", source: int | None = None, placed: DataFrame | None = None) -> DataFrame:
    """vid, score. Scores start at 1; a round makes rho * sum + (1 - rho), the last term only at ``source`` if one is given.

    ``source_out`` divides a neighbour's score by its out-degree, ``target_in`` by the in-degree of the target. With ``placed`` the sums
    run over edge copies, each divided by its number of copies, and the constant is added once, at the master. Stops early when
    the scores change by less than ``eps`` in sum.
    """
    e = (g.edges if g.directed else g.symmetric()).select("src", "dst")
    by, key = ("src", "norm_src") if normalize == "source_out" else ("dst", "norm_dst")
    norm = e.groupBy(by).agg(F.count("*").alias("norm"))
    if placed is not None:
        k = Window.partitionBy("src", "dst")
        copies = placed.select("src", "dst", "frag").withColumn("copies", F.count("*").over(k))
        if not g.directed:
            copies = copies.unionByName(copies.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "frag", "copies"))
    else:
        copies = e.select("src", "dst", F.lit(0).alias("frag"), F.lit(1).cast("long").alias("copies"))
    work = store(copies.join(norm, by).select("src", "dst", "frag", (F.lit(1.0) / (F.col("norm") * F.col("copies"))).alias("share")))
    base = F.lit(1 - rho) if source is None else F.when(F.col("vid") == source, 1 - rho).otherwise(0.0)
    first = F.lit(1.0) if source is None else F.when(F.col("vid") == source, 1.0).otherwise(0.0)
    score = g.vertices.select("vid", first.alias("score"))
    for i in range(iters):
        part = work.join(score.toDF("src", "score"), "src").groupBy("frag", "dst").agg(F.sum(F.col("score") * F.col("share")).alias("p"))
        total = part.groupBy(F.col("dst").alias("vid")).agg(F.sum("p").alias("p"))
        new = g.vertices.select("vid").join(total, "vid", "left").select("vid", (rho * F.coalesce("p", F.lit(0.0)) + base).alias("score"))
        if eps is not None or i % 5 == 4:
            new = cut(new)
        if eps is not None and (new.join(score.toDF("vid", "old"), "vid").agg(F.sum(F.abs(F.col("score") - F.col("old")))).first()[0] or 0.0) < eps:
            return new
        score = new
    return score


def pr_edge_cut(pl: Placement, **options) -> DataFrame:
    """The ordinary program on an edge-cut: an edge counts at the home of its target."""
    kept = pl.placed.join(pl.home.toDF("dst", "frag"), ["dst", "frag"]).select("src", "dst", "frag")
    return pagerank(pl.graph, placed=kept, **options)


def pr_vertex_cut(pl: Placement, **options) -> DataFrame:
    """The gather form on a vertex-cut: no edge has two copies, partial sums are added."""
    return pagerank(pl.graph, placed=pl.placed, **options)


def run_pagerank(pl: Placement, **options) -> BspResult:
    """PageRank in supersteps: every copy adds up its own edges, mirrors send partial sums to the master, which sends the new score to mirrors that have out-edges."""
    mirrors = pl.copies.where("not is_master").select("vid", ((F.col("d_in_local") > 0).cast("long") + (F.col("d_out_local") > 0).cast("long")).alias("k"))
    sent = mirrors.groupBy("vid").agg(F.sum("k").alias("ids")).where("ids > 0")
    work = pl.copies.select("frag", "vid", (F.col("d_in_local") + F.when(F.col("is_master") | (F.col("d_in_local") > 0), 1).otherwise(0)).alias("ops"))
    n, iters = int(sent.agg(F.sum("ids")).first()[0] or 0), options.get("iters", 5)
    return BspResult(pagerank(pl.graph, placed=pl.placed, **options), iters, n * iters, 8 * n * iters, work, sent)


def naive_pagerank_local(pl: Placement, rho: float = 0.85) -> DataFrame:
    """A wrong program, for tests: a vertex program that uses the local out-degree and adds the constant at every copy."""
    deg = pl.placed.groupBy("frag", "src").agg(F.count("*").alias("d"))
    part = pl.placed.join(deg, ["frag", "src"]).groupBy("frag", "dst").agg((rho * F.sum(1.0 / F.col("d")) + (1 - rho)).alias("p"))
    return part.groupBy(F.col("dst").alias("vid")).agg(F.sum("p").alias("score"))


# --- the superstep runner --------------------------------------------------------------------------------------------

COMBINE: dict[str, Callable[[str], Column]] = {
    "min": F.min, "max": F.max, "sum": F.sum, "union": lambda c: F.array_sort(F.array_distinct(F.flatten(F.collect_list(c)))),
}


@dataclass(frozen=True)
class BspProgram:
    """Local evaluation, incremental evaluation and gathering over a status value of vertices.

    ``start``: vid -> first value; ``send``: value at the source and the edge's weight -> value offered to the target; ``combine``: how offers meet;
    ``take``: (old, offered) -> new value; ``gather``: result from (vid, value). ``symmetric`` also sends against the edges.
    """

    start: Callable[[DataFrame], DataFrame]
    send: Callable[[Column, Column], Column]
    combine: str
    take: Callable[[Column, Column], Column]
    symmetric: bool = False
    gather: Callable[[DataFrame], DataFrame] = lambda state: state


@dataclass
class BspResult:
    """The answer and the run's report: supersteps, messages and their bytes; where a program logs them, operations of each copy (frag, vid, ops), ids sent for each vertex (vid, ids), and its results by fragment."""

    answer: DataFrame
    supersteps: int
    messages: int
    bytes: int = 0
    work: DataFrame | None = None
    sent: DataFrame | None = None
    by_frag: DataFrame | None = None

    def report(self) -> DataFrame:
        return self.answer.sparkSession.createDataFrame([(self.supersteps, self.messages, self.bytes)], "supersteps long, messages long, bytes long")


def run_bsp(program: BspProgram, pl: Placement, max_iter: int = 10_000) -> BspResult:
    """Supersteps to the fix-point. Fragments evaluate over their own edge copies, offers are combined inside a fragment first and then across
    fragments, and only values that changed are sent on in the next superstep. Raises if ``max_iter`` supersteps don't reach the fix-point."""
    weight = pl.graph.edges.select("src", "dst", "weight")
    edges = pl.placed.join(weight, ["src", "dst"])
    if program.symmetric or not pl.graph.directed:
        edges = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "frag", "weight"))
    edges = cut(edges)
    state = cut(program.start(pl.graph.vertices.select("vid")).select("vid", "value"))
    active, sent, step = state.where("value is not null"), 0, 0
    while step < max_iter:
        step += 1
        offers = edges.join(active.toDF("src", "value"), "src").groupBy("frag", "dst").agg(COMBINE[program.combine](program_value(program)).alias("offer"))
        offered = offers.groupBy(F.col("dst").alias("vid")).agg(COMBINE[program.combine]("offer").alias("offer"))
        new = state.join(offered, "vid", "left").withColumn("next", F.when(F.col("offer").isNull(), F.col("value")).otherwise(program.take(F.col("value"), F.col("offer"))))
        new = cut(new.select("vid", F.col("next").alias("value"), (~F.col("next").eqNullSafe(F.col("value"))).alias("changed")))
        n = new.where("changed").count()
        state = new.select("vid", "value")
        if not n:
            break
        sent += n
        active = new.where("changed").select("vid", "value")
    else:
        raise RuntimeError(f"no fix-point after {max_iter} supersteps")
    return BspResult(program.gather(state), step, sent, 16 * sent)


def program_value(program: BspProgram) -> Column:
    return program.send(F.col("value"), F.col("weight"))


def _keep_least(old: Column, new: Column) -> Column:
    return F.least(old, new)


WCC = BspProgram(lambda v: v.select("vid", F.col("vid").alias("value")), lambda value, w: value, "min", _keep_least, True)


def sssp_program(source: int, unit: bool = False, symmetric: bool = False) -> BspProgram:
    return BspProgram(lambda v: v.select("vid", F.when(F.col("vid") == source, F.lit(0.0)).alias("value")), lambda value, w: value + (F.lit(1.0) if unit else w), "min", _keep_least, symmetric)


def components(pl: Placement, max_iter: int = 1000) -> DataFrame:
    """vid, component (least id reached). Label by label; ``algos.components`` contracts stars for large graphs."""
    return run_bsp(WCC, pl, max_iter).answer.select("vid", F.col("value").alias("component"))


def sssp(pl: Placement, source: int, max_iter: int = 1000) -> DataFrame:
    return run_bsp(sssp_program(source), pl, max_iter).answer.where("value is not null").select("vid", F.col("value").alias("dist"))


def bfs(pl: Placement, source: int, max_iter: int = 1000) -> DataFrame:
    return run_bsp(sssp_program(source, unit=True), pl, max_iter).answer.where("value is not null").select("vid", F.col("value").cast("long").alias("level"))


REACH = BspProgram(lambda v: v.select("vid", F.array("vid").alias("value")), lambda value, w: value, "union", lambda old, new: F.array_sort(F.array_union(old, new)))
WIDEST = BspProgram(lambda v: v.select("vid", F.col("vid").alias("value")), lambda value, w: value, "max", lambda old, new: F.greatest(old, new))


@dataclass(frozen=True)
class GasProgram:
    """Gather, apply, scatter with every vertex a fragment of its own: gather is what an in-edge offers, apply makes the new value."""

    gather: Callable[[Column, Column], Column]
    combine: str
    apply: Callable[[Column, Column], Column]

    def run(self, g: PropertyGraph, start: DataFrame, rounds: int) -> DataFrame:
        state, e = start, (g.edges if g.directed else g.symmetric())
        for i in range(rounds):
            got = e.join(state.toDF("src", "value"), "src").groupBy(F.col("dst").alias("vid")).agg(COMBINE[self.combine](self.gather(F.col("value"), F.col("weight"))).alias("got"))
            state = state.join(got, "vid", "left").select("vid", self.apply(F.col("value"), F.col("got")).alias("value"))
            state = cut(state) if i % 4 == 3 else state
        return state


def check_transparent(answer: DataFrame, direct: DataFrame) -> DataFrame:
    """Rows that only one of the two has: empty when the program is right on this placement."""
    cols = sorted(direct.columns)
    a, b = answer.select(*cols), direct.select(*cols)
    return a.exceptAll(b).withColumn("only_in", F.lit("placement")).unionByName(b.exceptAll(a).withColumn("only_in", F.lit("direct")))


def check_monotone(program: Callable[[DataFrame], DataFrame], edges: DataFrame, keys: list[str], value: str, keep: int = 50, seed: int = 1) -> DataFrame:
    """Rows of the answer on a random subgraph that exceed the answer on the whole graph: empty for a monotonic program."""
    part = edges.where(F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(100)) < keep)
    if program is common_neighbors and (keys, value) == (["u", "v"], "cn"):  # both answers are counted and compared block by block
        return pair_excess(part, edges).withColumnRenamed("whole", "_whole")
    less, more = program(part), program(edges).withColumnRenamed(value, "_whole")
    return less.join(more, keys, "left").where(F.col("_whole").isNull() | (F.col(value) > F.col("_whole")))


# --- further programs ------------------------------------------------------------------------------------------------


def minimum_spanning_forest(g: PropertyGraph) -> DataFrame:
    """src, dst, weight of a minimum spanning forest of the undirected graph: in each round every class takes its cheapest outgoing edge (ties by weight, src, dst)."""
    from ..algos.components import connected_components

    e = cut(g.edges.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "weight").groupBy("src", "dst").agg(F.min("weight").alias("weight")))
    label = cut(e.select(F.explode(F.array("src", "dst")).alias("vid")).distinct().select("vid", F.col("vid").alias("c")))
    tree: DataFrame | None = None
    while True:
        cross = e.join(label.toDF("src", "cs"), "src").join(label.toDF("dst", "cd"), "dst").where("cs <> cd")
        pick = F.struct("weight", "src", "dst", "cs", "cd")
        best = cut(cross.select(F.explode(F.array("cs", "cd")).alias("c"), pick.alias("p")).groupBy("c").agg(F.min("p").alias("p")).select("p.*").distinct())
        if best.isEmpty():
            break
        chosen = best.select("src", "dst", "weight")
        tree = chosen if tree is None else tree.unionByName(chosen)
        joined = connected_components(best, "cs", "cd")
        label = cut(label.join(joined.toDF("c", "to"), "c", "left").select("vid", F.coalesce("to", "c").alias("c")))
    return (tree if tree is not None else e.limit(0)).distinct()


def simulate(pattern: list[tuple[str, str]], g: PropertyGraph, labels: DataFrame, pattern_labels: dict[str, str]) -> DataFrame:
    """The largest graph simulation: (q, vid) such that labels agree and every pattern edge q -> q2 has an edge vid -> a match of q2."""
    spark = g.edges.sparkSession
    match = cut(labels.join(F.broadcast(spark.createDataFrame(list(pattern_labels.items()), "q string, label string")), "label").select("q", "vid"))
    size = match.count()
    while True:
        for q, q2 in pattern:
            ok = g.edges.join(match.where(F.col("q") == q2).select(F.col("vid").alias("dst")), "dst").select(F.col("src").alias("vid")).distinct()
            keep = match.where(F.col("q") == q).join(ok, "vid", "left_semi")
            match = match.where(F.col("q") != q).unionByName(keep.select("q", "vid"))
        match = cut(match)
        n = match.count()
        if n == size:
            break
        size = n
    return match


def match_pattern(edges: DataFrame, pattern: str, labels: DataFrame | None = None, want: tuple[str, str, str] = ()) -> DataFrame:
    """Embeddings of a small pattern by joins: ``path3`` a->b->c, ``star3`` a centre with three larger-by-order targets, ``square`` a-b-c-d, each once;
    ``triangle`` a-b-c with the labels ``want`` of (vid, label), each assignment of vertices to a, b, c that agrees."""
    e = edges.select("src", "dst")
    if pattern == "triangle":
        u = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).where("src <> dst").distinct()
        of = lambda c, x: labels.where(F.col("label") == x).select(F.col("vid").alias(c))
        ab = u.toDF("a", "b").join(of("a", want[0]), "a", "left_semi").join(of("b", want[1]), "b", "left_semi")
        bc = u.toDF("b", "c").join(of("c", want[2]), "c", "left_semi")
        return ab.join(bc, "b").where("a <> c").join(u.toDF("a", "c"), ["a", "c"], "left_semi").select("a", "b", "c")
    if pattern == "path3":
        return e.alias("x").join(e.alias("y"), F.col("x.dst") == F.col("y.src")).where("x.src <> y.dst").select(F.col("x.src").alias("a"), F.col("x.dst").alias("b"), F.col("y.dst").alias("c"))
    if pattern == "star3":
        return e.alias("x").join(e.alias("y"), "src").join(e.alias("z"), "src").where("x.dst < y.dst and y.dst < z.dst").select(F.col("src").alias("a"), F.col("x.dst").alias("b"), F.col("y.dst").alias("c"), F.col("z.dst").alias("d"))
    if pattern == "square":  # two common neighbours b < d of a < c
        u = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
        wedge = u.alias("x").join(u.alias("y"), F.col("x.dst") == F.col("y.dst")).where("x.src < y.src").select(F.col("x.src").alias("a"), F.col("y.src").alias("c"), F.col("x.dst").alias("m"))
        return wedge.alias("p").join(wedge.alias("q"), ["a", "c"]).where("p.m < q.m").where("a < p.m").select("a", F.col("p.m").alias("b"), "c", F.col("q.m").alias("d"))
    raise ValueError(pattern)


def degree_histogram(edges: DataFrame, of: str = "dst") -> DataFrame:
    return edges.groupBy(of).agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("vertices"))

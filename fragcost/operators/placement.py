"""Placements of a graph over n fragments: edge copies, vertex copies and their roles, masters and kinds.

A placement is kept as small decisions: ``home`` (vid, frag), the fragment that works for an e-cut vertex, and
``placed`` (src, dst, frag), one row for each copy of an edge. Roles are derived from these two whenever they are asked for.
"""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..lineage import cut, store
from ..sources.graphs import PropertyGraph


class Placement:
    """``n`` fragments of a graph. ``home`` may be missing (vertex-cuts) or cover some vertices (hybrids); ``masters`` overrides the default. ``distinct`` says that no row of ``placed`` repeats."""

    def __init__(self, graph: PropertyGraph, placed: DataFrame, n: int, home: DataFrame | None = None, masters: DataFrame | None = None, distinct: bool = False):
        self.graph, self.n, self.home, self.masters = graph, n, home, masters
        self.kept, self.unelected = False, None
        placed = placed.select("src", "dst", F.col("frag").cast("int").alias("frag"))
        self.placed = placed if distinct else placed.distinct()

    @staticmethod
    def from_edges(graph: PropertyGraph, assigned: DataFrame, n: int) -> Placement:
        """A vertex-cut from one fragment for each edge (src, dst, frag)."""
        return Placement(graph, assigned, n)

    @staticmethod
    def from_homes(graph: PropertyGraph, home: DataFrame, n: int, edge_home: DataFrame | None = None) -> Placement:
        """An edge-cut from one fragment for each vertex: an edge is copied to the homes of both ends, unless ``edge_home`` says where it lives."""
        home = home.select("vid", F.col("frag").cast("int").alias("frag"))
        edges = graph.edges.select("src", "dst")
        if edge_home is not None:
            edges = edges.join(edge_home.select("src", "dst").distinct(), ["src", "dst"], "left_anti")
        ends = edges.join(home.toDF("src", "f1"), "src").join(home.toDF("dst", "f2"), "dst")
        placed = ends.select("src", "dst", F.explode(F.array_distinct(F.array("f1", "f2"))).alias("frag"))
        if edge_home is not None:
            placed = placed.unionByName(edge_home.select("src", "dst", F.col("frag").cast("int").alias("frag")))
        return Placement(graph, placed, n, home, distinct=edge_home is None)  # an edge and the homes of its ends are there once

    def cut(self) -> Placement:
        """The same placement with its rows, and once they are asked for its copies, written out, so that later steps don't derive them again."""
        if self.kept:
            return self
        out = Placement(self.graph, store(self.placed), self.n, None if self.home is None else cut(self.home), None if self.masters is None else cut(self.masters), distinct=True)
        out.kept = True
        return out

    def with_masters(self, masters: DataFrame) -> Placement:
        out = Placement(self.graph, self.placed, self.n, self.home, masters, distinct=True)
        if self.kept and self.masters is None:  # only who is master changes: the copies that are written already are marked anew
            out.masters, out.kept, out.unelected = cut(masters), True, self
        return out

    def _elected(self, copies: DataFrame) -> DataFrame:
        """``copies`` with masters as chosen; the least fragment where the chosen one has no copy."""
        per = Window.partitionBy("vid")
        here = F.col("frag") == F.col("m")
        chosen = F.when(F.col("m").isNull(), F.col("is_master")).when(F.max(here).over(per), here).otherwise(F.col("frag") == F.min("frag").over(per))
        marked = copies.join(self.masters.select("vid", F.col("frag").alias("m")), "vid", "left").withColumn("is_master", chosen)
        return marked.select(*copies.columns)

    @cached_property
    def copies(self) -> DataFrame:
        """Every vertex copy: vid, frag, role (e_cut, v_cut, dummy), is_border, is_master and its metrics.

        A copy is complete when all edges of its vertex are in its fragment. One complete copy (at home, else at the least fragment) is e-cut and
        the other copies are dummies; without a complete copy all are v-cut. An isolated vertex has one e-cut copy, at vid modulo n.
        """
        if self.unelected is not None:
            return store(self._elected(self.unelected.copies))
        directed = self.graph.directed
        ends = lambda df, *keep: df.select(F.col("dst").alias("vid"), *keep, F.lit(1).alias("i"), F.lit(0).alias("o")).unionByName(df.select(F.col("src").alias("vid"), *keep, F.lit(0).alias("i"), F.lit(1).alias("o")))
        local = ends(self.placed, "frag").groupBy("vid", "frag").agg(F.sum("i").alias("li"), F.sum("o").alias("lo"))
        sizes = self.graph.sizes
        avg = F.coalesce(F.try_divide("e", "v"), F.lit(0.0))
        # all by vid from here on, so rows are dealt once; a vertex whose edges are placed nowhere has no copy
        every = self.graph.whole.join(local, "vid", "left").where("frag is not null or gi is null")
        every = every.select("vid", F.coalesce("frag", F.pmod("vid", F.lit(self.n)).cast("int")).alias("frag"), *[F.coalesce(c, F.lit(0).cast("long")).alias(c) for c in ("li", "lo", "gi", "go")])
        if self.home is not None:
            every = every.join(self.home.select("vid", F.col("frag").alias("at")), "vid", "left")
        else:
            every = every.withColumn("at", F.lit(None).cast("int"))
        per = Window.partitionBy("vid")
        complete = F.col("li") + F.col("lo") == F.col("gi") + F.col("go")
        every = every.withColumn("full", complete)
        seat = F.min(F.when(F.col("full"), F.struct((F.col("frag") != F.coalesce("at", F.lit(-1))).alias("away"), "frag"))).over(per)["frag"]
        every = every.withColumn("seat", seat).withColumn("k", F.count("*").over(per))
        role = F.when(F.col("seat").isNull(), "v_cut").when(F.col("frag") == F.col("seat"), "e_cut").otherwise("dummy")
        if self.masters is not None:
            every = every.join(self.masters.select("vid", F.col("frag").alias("m")), "vid", "left")
        else:
            every = every.withColumn("m", F.lit(None).cast("int"))
        least = F.min(F.struct((F.col("frag") != F.coalesce("m", "at", F.lit(-1))).alias("away"), "frag")).over(per)["frag"]
        both = F.col("li") + F.col("lo")
        whole = F.col("gi") + F.col("go")
        out = every.crossJoin(F.broadcast(sizes)).select(
            "vid", (F.col("frag") + 0).alias("frag"), role.alias("role"), (F.col("k") > 1).alias("is_border"), (F.col("frag") == least).alias("is_master"),
            *[(c if directed else b).cast("long").alias(a) for a, c, b in (("d_in_local", F.col("li"), both), ("d_out_local", F.col("lo"), both), ("d_in", F.col("gi"), whole), ("d_out", F.col("go"), whole))],
            (F.col("k") - 1).cast("long").alias("r"), avg.cast("double").alias("avg_deg"), (role != "e_cut").cast("int").alias("not_ecut"),
        )
        return store(out) if self.kept else out

    def fragment(self, i: int) -> DataFrame:
        """Edges of one fragment."""
        return self.placed.where(F.col("frag") == i)

    def borders(self) -> DataFrame:
        return self.copies.where("is_border").select("frag", "vid")

    def kind(self) -> DataFrame:
        """One row: is_edge_cut (every vertex has an e-cut copy), is_vertex_cut (no edge is replicated), is_hybrid (neither), shared_homes."""
        ecut = self.copies.groupBy("vid").agg(F.sum((F.col("role") == "e_cut").cast("int")).alias("e"))
        a = ecut.agg(F.coalesce(F.min("e") >= 1, F.lit(True)).alias("is_edge_cut"), F.count(F.when(F.col("e") > 1, 1)).alias("shared_homes"))
        b = self.placed.groupBy("src", "dst").count().agg(F.coalesce(F.max("count") <= 1, F.lit(True)).alias("is_vertex_cut"))
        return a.crossJoin(b).select("is_edge_cut", "is_vertex_cut", (~F.col("is_edge_cut") & ~F.col("is_vertex_cut")).alias("is_hybrid"), "shared_homes")

    def uncovered(self) -> DataFrame:
        """Edges of the graph that no fragment has, and placed edges that the graph doesn't have: empty for a valid placement."""
        mine, all_ = self.placed.select("src", "dst").distinct(), self.graph.edges.select("src", "dst")
        return all_.exceptAll(mine).select("src", "dst", F.lit("missing").alias("what")).unionByName(mine.exceptAll(all_).select("src", "dst", F.lit("invented").alias("what")))

    def colocate(self) -> DataFrame:
        """Edge copies with fragment i in partition i; grouping by frag then needs no further exchange."""
        return self.placed.repartitionById(self.n, F.col("frag"))

    def apply_moves(self, moves: DataFrame) -> Placement:
        """New homes (vid, frag) for some vertices of an edge-cut."""
        if self.home is None:
            raise ValueError("moves of whole vertices need homes")
        kept = self.home.join(moves.select("vid"), "vid", "left_anti")
        return Placement.from_homes(self.graph, kept.unionByName(moves.select("vid", F.col("frag").cast("int").alias("frag"))), self.n)

    def apply_edge_moves(self, moves: DataFrame) -> Placement:
        """Edge copies (src, dst, frag) go to ``to``, or are copied there where ``copy`` is true."""
        gone = moves.where(~F.col("copy")).select("src", "dst", "frag")
        told = self.placed.withColumn("what", F.lit(1)).unionByName(gone.withColumn("what", F.lit(2))).unionByName(moves.select("src", "dst", F.col("to").alias("frag"), F.lit(4).alias("what")))
        kept = told.groupBy("src", "dst", "frag").agg(F.bit_or("what").alias("what")).where("what = 1 or what >= 4")
        return Placement(self.graph, kept, self.n, self.home, distinct=True)

    def replace_edges(self, edge_home: DataFrame) -> Placement:
        """All copies of the edges in ``edge_home`` (src, dst, frag) give way to those rows; homes stay."""
        kept = self.placed.join(edge_home.select("src", "dst").distinct(), ["src", "dst"], "left_anti")
        return Placement(self.graph, kept.unionByName(edge_home.select("src", "dst", F.col("frag").cast("int").alias("frag")).distinct()), self.n, self.home, distinct=True)

    def save(self, path: str) -> None:
        """frag=i folders of edges, homes, masters and a manifest: a fragment is read by partition pruning alone."""
        spark = self.placed.sparkSession
        self.placed.write.mode("overwrite").partitionBy("frag").parquet(f"{path}/placed")
        for name, df in (("home", self.home), ("masters", self.masters)):
            if df is not None:
                df.write.mode("overwrite").parquet(f"{path}/{name}")
        self.graph.edges.write.mode("overwrite").parquet(f"{path}/edges")
        self.graph.vertices.write.mode("overwrite").parquet(f"{path}/vertices")
        spark.createDataFrame([(self.n, self.graph.directed, self.home is not None, self.masters is not None)], "n int, directed boolean, home boolean, masters boolean").coalesce(1).write.mode("overwrite").json(f"{path}/manifest")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Placement:
        m = spark.read.json(f"{path}/manifest").first()
        graph = PropertyGraph(spark.read.parquet(f"{path}/vertices"), spark.read.parquet(f"{path}/edges"), m.directed)
        read = lambda name: spark.read.parquet(f"{path}/{name}") if m[name] else None
        return Placement(graph, spark.read.parquet(f"{path}/placed"), int(m.n), read("home"), read("masters"))


def choose_masters(pl: Placement, rule: str = "home") -> DataFrame:
    """(vid, frag) of a master for every vertex: at home, at the least fragment, or at a hashed copy."""
    if rule == "home":
        return pl.copies.where("is_master").select("vid", "frag")
    order: Column = F.col("frag") if rule == "min_frag" else F.pmod(F.col("vid") + F.col("frag"), F.lit(pl.n))
    return pl.copies.groupBy("vid").agg(F.min_by("frag", F.struct(order.alias("o"), "frag")).alias("frag"))


def copies_sql(edges: str, placed: str, n: int, home: str | None = None, directed: bool = True) -> str:
    """CTEs edges, placed, home and copies in SQL, for graphs without isolated vertices."""
    loc = "li, lo, gi, go" if directed else "li + lo AS li, li + lo AS lo, gi + go AS gi, gi + go AS go"
    return f"""edges AS ({edges}), {f"home AS ({home})," if home else "home AS (SELECT 0 AS vid, 0 AS frag WHERE false),"} placed AS ({placed}),
half AS (SELECT dst AS vid, frag, 1 AS i, 0 AS o FROM placed UNION ALL SELECT src, frag, 0, 1 FROM placed),
loc AS (SELECT vid, frag, CAST(sum(i) AS BIGINT) AS li, CAST(sum(o) AS BIGINT) AS lo FROM half GROUP BY vid, frag),
wdeg AS (SELECT vid, CAST(sum(i) AS BIGINT) AS gi, CAST(sum(o) AS BIGINT) AS go FROM (SELECT dst AS vid, 1 AS i, 0 AS o FROM edges UNION ALL SELECT src, 0, 1 FROM edges) GROUP BY vid),
j AS (SELECT l.*, g.gi, g.go, h.frag AS at_, l.li + l.lo = g.gi + g.go AS full_ FROM loc l JOIN wdeg g USING (vid) LEFT JOIN home h USING (vid)),
s AS (SELECT *, count(*) OVER (PARTITION BY vid) AS k,
  min(CASE WHEN full_ THEN (CASE WHEN frag = coalesce(at_, -1) THEN 0 ELSE 1000000 END) + frag END) OVER (PARTITION BY vid) % 1000000 AS seat,
  min((CASE WHEN frag = coalesce(at_, -1) THEN 0 ELSE 1000000 END) + frag) OVER (PARTITION BY vid) % 1000000 AS least_ FROM j),
copies AS (SELECT vid, frag, CASE WHEN seat IS NULL THEN 'v_cut' WHEN frag = seat THEN 'e_cut' ELSE 'dummy' END AS role, k > 1 AS is_border, frag = least_ AS is_master,
  d_in_local, d_out_local, d_in, d_out, CAST(k - 1 AS BIGINT) AS r, (SELECT count(*) FROM edges)::DOUBLE / (SELECT count(*) FROM wdeg) AS avg_deg, CASE WHEN seat IS NULL OR frag <> seat THEN 1 ELSE 0 END AS not_ecut
  FROM (SELECT vid, frag, seat, k, least_, {loc.replace("li + lo AS li, li + lo AS lo, gi + go AS gi, gi + go AS go", "li + lo AS d_in_local, li + lo AS d_out_local, gi + go AS d_in, gi + go AS d_out").replace("li, lo, gi, go", "li AS d_in_local, lo AS d_out_local, gi AS d_in, go AS d_out")} FROM s))"""

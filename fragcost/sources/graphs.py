"""Graphs over the given tables, and the SQL that makes the same edges.

Vertices of different types get disjoint ids, key * 17 + type code; graphs over one type keep their keys. An undirected edge is
stored once, with src < dst.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType
from pyspark.sql.window import Window

from ..lineage import cut, store

#: Ids of different types are disjoint modulo this; it is odd, so that ids spread over any number of fragments.
TYPES = 17
CODES = {"customer": 1, "part": 2, "supplier": 3, "order": 4, "nation": 5, "region": 6, "user": 7, "key": 8, "page": 9, "path": 10, "turn": 11}
EDGE_SCHEMA = StructType([StructField("src", LongType()), StructField("dst", LongType()), StructField("weight", DoubleType())])


@dataclass(frozen=True)
class PropertyGraph:
    """Vertices (vid, vtype, key), edges (src, dst, weight): distinct, without loops. ``ends`` is the type of vertices that are no more than the ends of the edges."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = True
    kept: bool = False
    ends: str | None = None

    @staticmethod
    def of(edges: DataFrame, directed: bool = True, vertices: DataFrame | None = None, vtype: str = "vertex") -> PropertyGraph:
        """A simple graph from any edge rows: loops and repeats go (the least weight stays); undirected ends are sorted."""
        src, dst = F.col("src").cast("long"), F.col("dst").cast("long")
        weight = F.col("weight").cast("double") if "weight" in edges.columns else F.lit(1.0)
        clean = edges.select(src.alias("src"), dst.alias("dst"), weight.alias("weight")).where("src is not null and dst is not null and src <> dst")
        if not directed:
            clean = clean.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "weight")
        clean = clean.groupBy("src", "dst").agg(F.min("weight").alias("weight"))
        if vertices is None:
            return PropertyGraph(_ends(clean, vtype), clean, directed, ends=vtype)
        return PropertyGraph(vertices, clean, directed)

    def symmetric(self) -> DataFrame:
        """Both directions of every edge."""
        return self.edges.unionByName(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))

    def cut(self) -> PropertyGraph:
        """The same graph with its rows written out; ends of edges are taken from the written ones, so edges are made once."""
        if self.kept:
            return self
        edges = store(self.edges)
        return PropertyGraph(cut(self.vertices if self.ends is None else _ends(edges, self.ends)), edges, self.directed, True, self.ends)

    @cached_property
    def degrees(self) -> DataFrame:
        """vid, gi, go: in- and out-degrees of the vertices that have edges. They don't depend on a placement, so a written graph has them written once."""
        ends = self.edges.select(F.col("dst").alias("vid"), F.lit(1).alias("i"), F.lit(0).alias("o")).unionByName(self.edges.select(F.col("src").alias("vid"), F.lit(0).alias("i"), F.lit(1).alias("o")))
        out = ends.groupBy("vid").agg(F.sum("i").alias("gi"), F.sum("o").alias("go"))
        return cut(out) if self.kept else out

    @cached_property
    def whole(self) -> DataFrame:
        """vid, gi, go of all vertices, null for those without edges."""
        out = self.vertices.select("vid").distinct().join(self.degrees, "vid", "full")
        return cut(out) if self.kept else out

    @cached_property
    def sizes(self) -> DataFrame:
        """One row: e edges, v vertices."""
        out = self.edges.agg(F.count("*").alias("e")).crossJoin(self.vertices.agg(F.count("*").alias("v")))
        return cut(out) if self.kept else out

    def register(self, name: str) -> None:
        """Temporary views name_vertices and name_edges."""
        self.vertices.createOrReplaceTempView(f"{name}_vertices")
        self.edges.createOrReplaceTempView(f"{name}_edges")


def _ends(edges: DataFrame, vtype: str) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct().select("vid", F.lit(vtype).alias("vtype"), F.col("vid").cast("string").alias("key"))


def encode_vertices(keys: DataFrame, column: str, mode: str = "ordered") -> DataFrame:
    """(key, vid) of the distinct keys: ``ordered`` gives ranks in binary order, from 0; ``hash`` 64-bit hashes.

    Ranks come from a range partitioning and the row counts before each partition, so no task sees all keys; only one
    count for each partition reaches the driver.
    """
    names = keys.select(F.col(column).alias("key")).where("key is not null").distinct()
    if mode == "hash":
        return names.select("key", F.xxhash64("key").alias("vid"))
    placed = cut(names.repartitionByRange("key").sortWithinPartitions("key").select("key", F.monotonically_increasing_id().alias("_m")))
    part = F.shiftright("_m", 33).cast("int")
    counts = sorted((r.p, r.n) for r in placed.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())
    starts, total = [], 0
    for p, n in counts:
        starts.append((p, total))
        total += n
    offsets = keys.sparkSession.createDataFrame(starts, "p int, start long")
    return placed.join(F.broadcast(offsets), part == F.col("p")).select("key", (F.col("start") + F.col("_m").bitwiseAND(F.lit((1 << 33) - 1))).alias("vid"))


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def _id(column: str, code: str):
    return (F.col(column).cast("long") * TYPES + CODES[code]).alias("src")


def _two(edges: DataFrame, a: str, ca: str, b: str, cb: str) -> DataFrame:
    return edges.select((F.col(a).cast("long") * TYPES + CODES[ca]).alias("src"), (F.col(b).cast("long") * TYPES + CODES[cb]).alias("dst"))


def purchase(spark: SparkSession, d: str) -> PropertyGraph:
    """customer -> part bought."""
    o, li = _read(spark, d, "orders").select("o_orderkey", "o_custkey"), _read(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    return PropertyGraph.of(_two(o.join(li, o.o_orderkey == li.l_orderkey), "o_custkey", "customer", "l_partkey", "part"))


def supply(spark: SparkSession, d: str) -> PropertyGraph:
    """part -> its suppliers: a few targets of very high in-degree."""
    return PropertyGraph.of(_two(_read(spark, d, "lineitem"), "l_partkey", "part", "l_suppkey", "supplier"))


def _together(spark: SparkSession, d: str, column: str) -> PropertyGraph:
    li = _read(spark, d, "lineitem").select("l_orderkey", F.col(column).alias("k")).distinct()
    pairs = li.alias("a").join(li.alias("b"), "l_orderkey").where("a.k < b.k").select(F.col("a.k").alias("src"), F.col("b.k").alias("dst"))
    return PropertyGraph.of(pairs, directed=False)


def copart(spark: SparkSession, d: str) -> PropertyGraph:
    """Parts bought in one order, undirected."""
    return _together(spark, d, "l_partkey")


def cosupp(spark: SparkSession, d: str) -> PropertyGraph:
    """Suppliers in one order, undirected."""
    return _together(spark, d, "l_suppkey")


def bigram(spark: SparkSession, d: str) -> PropertyGraph:
    """word -> next word, a power law. Ids are ranks of the words in binary order. The texts are split once: every word begins one of the distinct pairs, the last of a text one without a next word."""
    words = _read(spark, d, "documents").where("text is not null").select(F.split("text", " ").alias("w"))
    pairs = cut(words.select(F.explode(F.arrays_zip(F.col("w").alias("a"), F.slice("w", 2, F.size("w")).alias("b"))).alias("p")).select("p.a", "p.b").where("a <> ''").distinct())
    ids = encode_vertices(pairs.select(F.col("a").alias("k")), "k")
    kept = pairs.where("b <> '' and a <> b")
    edges = kept.join(ids.toDF("a", "src"), "a").join(ids.toDF("b", "dst"), "b").select("src", "dst", F.lit(1.0).alias("weight"))
    ends = kept.select(F.explode(F.array("a", "b")).alias("key")).distinct()
    return PropertyGraph(ids.join(ends, "key", "left_semi").select("vid", F.lit("word").alias("vtype"), "key"), edges, True)


def nav(spark: SparkSession, d: str) -> PropertyGraph:
    """page -> path of its links."""
    links = _read(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("path")).distinct()
    ids = encode_vertices(links, "path")
    return PropertyGraph.of(_two(links.join(ids.toDF("path", "pid"), "path"), "page_id", "page", "pid", "path"))


def knn(spark: SparkSession, d: str, k: int = 10) -> PropertyGraph:
    """vector -> its k nearest by cosine (every vector against all, in blocks kept as a join on a dealt part)."""
    v = _read(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    v = v.withColumn("norm", F.sqrt(F.aggregate("e", F.lit(0.0), lambda s, x: s + x * x)))
    parts = 8
    left = v.select(F.col("vec_id").alias("src"), F.col("e").alias("e1"), F.col("norm").alias("n1"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"))
    right = v.select(F.col("vec_id").alias("dst"), F.col("e").alias("e2"), F.col("norm").alias("n2"), F.pmod("vec_id", F.lit(parts)).cast("int").alias("part"))
    dot = F.aggregate(F.zip_with("e1", "e2", lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
    near = left.join(right, "part").where("src <> dst").select("src", "dst", F.round(dot / (F.col("n1") * F.col("n2")), 9).alias("sim"))
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("sim"), "dst"))
    return PropertyGraph.of(near.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst", (1 - F.col("sim")).alias("weight")))


def follow(spark: SparkSession, d: str) -> PropertyGraph:
    """user -> user of the next event of the same type, if another; the weight is the least gap in seconds.

    Types are few, so events meet by type and hour; the last of an hour is followed by the first of the next hour that has any, found among one row for each type and hour.
    """
    e = _read(spark, d, "events").select("event_type", "event_id", "user_id", "ts", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).alias("hour"))
    w = Window.partitionBy("event_type", "hour").orderBy("ts", "event_id")
    here = e.select("event_type", "hour", F.col("user_id").alias("src"), "ts", F.lead(F.struct("user_id", "ts")).over(w).alias("later"))
    hours = e.groupBy("event_type", "hour").agg(F.min(F.struct("ts", "event_id", "user_id")).alias("head"))
    over = hours.select(F.col("event_type").alias("k"), F.col("hour").alias("h"), F.lead("head").over(Window.partitionBy("event_type").orderBy("hour")).alias("head"))
    met = here.join(over, F.col("event_type").eqNullSafe(F.col("k")) & F.col("hour").eqNullSafe(F.col("h")))
    nxt = met.select("src", "ts", F.coalesce("later.user_id", "head.user_id").alias("dst"), F.coalesce("later.ts", "head.ts").alias("t2"))
    gap = F.timestamp_diff("MICROSECOND", F.col("ts"), F.col("t2")) / 1e6
    return PropertyGraph.of(nxt.where("dst is not null").select("src", "dst", gap.alias("weight")))


def userkey(spark: SparkSession, d: str) -> PropertyGraph:
    """user -> the key in its events' JSON."""
    e = _read(spark, d, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k")).where("k is not null")
    return PropertyGraph.of(_two(e, "user_id", "user", "k", "key"))


def reply(spark: SparkSession, d: str) -> PropertyGraph:
    """turn -> next turn of a conversation; a turn's id is conv_id * 1024 + turn."""
    c = _read(spark, d, "conversations").select("conv_id", "turn")
    nxt = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    return PropertyGraph.of(c.withColumn("n", nxt).where("n is not null").select((F.col("conv_id") * 1024 + F.col("turn")).alias("src"), (F.col("conv_id") * 1024 + F.col("n")).alias("dst")))


def schema_graph(spark: SparkSession, d: str) -> PropertyGraph:
    """Foreign keys of the star tables, and order -> part, order -> supplier."""
    r = lambda t: _read(spark, d, t)
    parts = [
        _two(r("orders"), "o_orderkey", "order", "o_custkey", "customer"), _two(r("customer"), "c_custkey", "customer", "c_nationkey", "nation"),
        _two(r("nation"), "n_nationkey", "nation", "n_regionkey", "region"), _two(r("supplier"), "s_suppkey", "supplier", "s_nationkey", "nation"),
        _two(r("lineitem"), "l_orderkey", "order", "l_partkey", "part"), _two(r("lineitem"), "l_orderkey", "order", "l_suppkey", "supplier"),
    ]
    edges = parts[0]
    for p in parts[1:]:
        edges = edges.unionByName(p)
    return PropertyGraph.of(edges)


_M = 2147483647


def powerlaw(spark: SparkSession, d: str, mult: int = 1) -> PropertyGraph:
    """A skewed graph by integer arithmetic on order keys, ``mult`` times as large, the same in any engine."""
    orders = _read(spark, d, "orders").select("o_orderkey")
    total = orders.count()
    n = total * mult // 12
    k = orders.select(F.explode(F.sequence(F.lit(0), F.lit(mult - 1))).alias("r"), "o_orderkey").select((F.col("o_orderkey") + 1 + F.col("r") * total).alias("k"))
    a = F.shiftright(F.pmod(F.pmod(F.col("k") * 1103515245 + 12345, F.lit(_M)) * 48271, F.lit(_M)), 11)
    b = F.shiftright(F.pmod(F.pmod(F.col("k") * 214013 + 2531011, F.lit(_M)) * 69621, F.lit(_M)), 11)
    ab = k.select(a.alias("a"), b.alias("b"))
    return PropertyGraph.of(ab.select(F.shiftright(n * F.col("a"), 20).alias("src"), F.shiftright(n * F.shiftright(F.col("b") * F.col("b") * F.col("b"), 40), 20).alias("dst")))


BUILDERS: dict[str, Callable[[SparkSession, str], PropertyGraph]] = {
    "purchase": purchase, "supply": supply, "copart": copart, "cosupp": cosupp, "bigram": bigram, "nav": nav, "knn": knn, "follow": follow,
    "userkey": userkey, "reply": reply, "schema": schema_graph, "powerlaw": powerlaw,
}


def _sql_two(a: str, ca: str, b: str, cb: str, source: str) -> str:
    return f"SELECT DISTINCT CAST({a} AS BIGINT) * 17 + {CODES[ca]} AS src, CAST({b} AS BIGINT) * 17 + {CODES[cb]} AS dst FROM {source}"


def _sql_together(c: str) -> str:
    return f"SELECT DISTINCT a.k AS src, b.k AS dst FROM (SELECT DISTINCT l_orderkey, {c} AS k FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey, {c} AS k FROM lineitem) b ON a.l_orderkey = b.l_orderkey AND a.k < b.k"


def _sql_powerlaw(mult: int = 1) -> str:
    return f"""SELECT DISTINCT src, dst FROM (SELECT (n * a) >> 20 AS src, (n * ((b * b * b) >> 40)) >> 20 AS dst FROM (
      SELECT n, ((((k * 1103515245 + 12345) % {_M}) * 48271) % {_M}) >> 11 AS a, ((((k * 214013 + 2531011) % {_M}) * 69621) % {_M}) >> 11 AS b FROM (
        SELECT CAST(o_orderkey + 1 + r * t AS BIGINT) AS k, CAST(t * {mult} // 12 AS BIGINT) AS n
        FROM orders, (SELECT count(*) AS t FROM orders), (SELECT unnest(range({mult})) AS r)))) WHERE src <> dst"""


_WORDS = "SELECT w, row_number() OVER (ORDER BY w COLLATE \"C\") - 1 AS id FROM (SELECT DISTINCT unnest(string_split(text, ' ')) AS w FROM documents) WHERE w <> ''"
#: SELECTs of src, dst for each graph.
EDGE_SQL: dict[str, str] = {
    "purchase": _sql_two("o_custkey", "customer", "l_partkey", "part", "orders JOIN lineitem ON o_orderkey = l_orderkey"),
    "supply": _sql_two("l_partkey", "part", "l_suppkey", "supplier", "lineitem"),
    "copart": _sql_together("l_partkey"),
    "cosupp": _sql_together("l_suppkey"),
    "bigram": f"SELECT DISTINCT a.id AS src, b.id AS dst FROM (SELECT w[i] AS x, w[i + 1] AS y FROM (SELECT w, unnest(range(1, len(w))) AS i FROM (SELECT string_split(text, ' ') AS w FROM documents))) p JOIN ({_WORDS}) a ON a.w = p.x JOIN ({_WORDS}) b ON b.w = p.y WHERE p.x <> p.y",
    "nav": "SELECT DISTINCT page_id * 17 + 9 AS src, id * 17 + 10 AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS path FROM pages) l JOIN (SELECT path AS p, row_number() OVER (ORDER BY path COLLATE \"C\") - 1 AS id FROM (SELECT DISTINCT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS path FROM pages)) x ON x.p = l.path",
    "knn": "SELECT src, dst FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY sim DESC, dst) AS r FROM (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 9) AS sim FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id)) WHERE r <= 10",
    "follow": "SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events) WHERE src <> dst",
    "userkey": _sql_two("user_id", "user", "json_extract_string(props, '$.k')", "key", "events WHERE json_extract_string(props, '$.k') IS NOT NULL"),
    "reply": "SELECT DISTINCT conv_id * 1024 + turn AS src, conv_id * 1024 + n AS dst FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS n FROM conversations) WHERE n IS NOT NULL",
    "schema": " UNION ".join(
        [
            _sql_two("o_orderkey", "order", "o_custkey", "customer", "orders"), _sql_two("c_custkey", "customer", "c_nationkey", "nation", "customer"), _sql_two("n_nationkey", "nation", "n_regionkey", "region", "nation"),
            _sql_two("s_suppkey", "supplier", "s_nationkey", "nation", "supplier"), _sql_two("l_orderkey", "order", "l_partkey", "part", "lineitem"), _sql_two("l_orderkey", "order", "l_suppkey", "supplier", "lineitem"),
        ]
    ),
    "powerlaw": _sql_powerlaw(),
}

"""Structured Streaming over event edges: every query has a batch twin."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..lineage import ensure_checkpoint_dir, store
from ..operators.measures import parallel_cost
from ..operators.partitioners import edge_cut_hash
from ..sources.graphs import PropertyGraph

USER, KEY = 7, 8


def events(spark: SparkSession, sf_dir: str, stream: bool, schema: StructType | None = None) -> DataFrame:
    """The events with ts as a TIMESTAMP (a watermark takes no other) and their key; as a file stream or a table."""
    path = f"{sf_dir}/events.parquet"
    table = spark.read.parquet(path)
    if stream:
        # the file stream watches a folder; the pattern names one table in it
        reader = spark.readStream.schema(schema or table.schema).option("maxFilesPerTrigger", 4)
        df = reader.option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").parquet(_folder(spark, sf_dir))
    else:
        df = table
    return df.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", F.get_json_object("props", "$.k").cast("long").alias("k"))


def _folder(spark: SparkSession, sf_dir: str) -> str:
    """A folder that holds the events alone: the table itself where it is one, else a copy in the shared folder in time order."""
    key = f"events-{uuid.uuid5(uuid.NAMESPACE_URL, sf_dir).hex}-{spark.sparkContext.applicationId}"
    path = f"{ensure_checkpoint_dir(spark)}/{key}"
    spark.read.parquet(f"{sf_dir}/events.parquet").repartitionByRange(4, "ts").write.mode("overwrite").parquet(path)
    return path


def run(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream to the end of what is there now and returns what it has emitted, as a table."""
    spark = df.sparkSession
    base = f"{ensure_checkpoint_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{base}/out")
    last: list[str] = []

    def keep(batch: DataFrame, nr: int) -> None:
        path = f"{base}/{nr}"
        batch.write.parquet(path)
        last.append(path)

    q = df.writeStream.foreachBatch(keep).option("checkpointLocation", f"{base}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(*(last[-1:] if mode == "complete" else last)) if last else spark.createDataFrame([], df.schema)


def _pick(df: DataFrame, delay: str | None) -> DataFrame:
    return df.withWatermark("ts", delay) if delay and df.isStreaming else df


def edge_counts(df: DataFrame, delay: str | None = None) -> DataFrame:
    """Edges user -> key by hour (tumbling)."""
    g = _pick(df, delay).where("k is not null").groupBy(F.window("ts", "1 hour").alias("w"), (F.col("user_id") * 17 + USER).alias("src"), (F.col("k") * 17 + KEY).alias("dst"))
    return g.agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "src", "dst", "n")


def sliding_degree(df: DataFrame, delay: str | None = None) -> DataFrame:
    """Events of each user in six hours, every hour."""
    return _pick(df, delay).groupBy(F.window("ts", "6 hours", "1 hour").alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def sessions(df: DataFrame, delay: str | None = None) -> DataFrame:
    """Sessions of each user: gaps below 30 minutes."""
    return _pick(df, delay).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def distinct_edges(df: DataFrame, delay: str | None = "30 days") -> DataFrame:
    """Every edge once: streaming deduplication inside the watermark, or distinct."""
    e = df.where("k is not null").select("ts", (F.col("user_id") * 17 + USER).alias("src"), (F.col("k") * 17 + KEY).alias("dst"))
    if e.isStreaming:
        return e.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["src", "dst"]).select("src", "dst")
    return e.select("src", "dst").distinct()


def placed_stream(df: DataFrame, home: DataFrame) -> DataFrame:
    """Edge stream joined to the static homes of its sources: event_id, frag."""
    return df.where("k is not null").withColumn("vid", F.col("user_id") * 17 + USER).join(home, "vid").select("event_id", "frag")


def coactive(df: DataFrame, minutes: int = 2) -> DataFrame:
    """Pairs of users with events of one type within some minutes: a stream-stream interval join, by type and stretch of that length, each first event in its own and the next one (types alone are few)."""
    stretch = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / (60_000_000 * minutes))
    a = df.select(F.col("ts").alias("t1"), F.col("event_type").alias("y1"), F.col("user_id").alias("u"), F.col("event_id").alias("e1"), F.explode(F.array(stretch, stretch + 1)).alias("s1"))
    b = df.select(F.col("ts").alias("t2"), F.col("event_type").alias("y2"), F.col("user_id").alias("v"), F.col("event_id").alias("e2"), stretch.alias("s2"))
    if df.isStreaming:
        a, b = a.withWatermark("t1", "1 hour"), b.withWatermark("t2", "1 hour")
    near = (F.col("y1") == F.col("y2")) & (F.col("s1") == F.col("s2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"interval {minutes} minutes")) & (F.col("u") != F.col("v"))
    return a.join(b, near).select("e1", "e2", "u", "v")


def late_rows(df: DataFrame, delay: str) -> DataFrame:
    """Hourly counts in append mode: rows behind the watermark are dropped, windows come out once closed."""
    return df.withWatermark("ts", delay).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def greedy_stream(df: DataFrame, n: int, gamma: float = 1.5) -> DataFrame:
    """One-pass greedy placement of an edge stream's sources by micro-batch: new vertices of a batch go to the fragment where most of their
    neighbours are, less the marginal cost of its size, against the state at the start of the batch. The state is a table in the shared folder; only n sizes are on the driver."""
    spark = df.sparkSession
    state: dict[str, object] = {"home": spark.createDataFrame([], "vid long, frag int"), "load": [0.0] * n}

    def step(batch: DataFrame, nr: int) -> None:
        load, home = state["load"], state["home"]
        edges = batch.where("k is not null").select((F.col("user_id") * 17 + USER).alias("src"), (F.col("k") * 17 + KEY).alias("dst")).distinct()
        both = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        fresh = both.select(F.col("src").alias("vid")).distinct().join(home, "vid", "left_anti")
        near = both.join(home.toDF("dst", "frag"), "dst").groupBy(F.col("src").alias("vid"), "frag").agg(F.count("*").alias("c"))
        marginal = F.array(*[F.lit(0.5 * gamma * x ** (gamma - 1)) for x in load])
        every = fresh.select("vid", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("frag")).join(near, ["vid", "frag"], "left").na.fill(0, ["c"])
        pick = F.struct((F.col("c") - F.element_at(marginal, F.col("frag") + 1)).alias("s"), F.pmod(F.xxhash64("vid", "frag"), F.lit(997)).alias("t"), "frag")
        placed = store(every.groupBy("vid").agg(F.max(pick)["frag"].alias("frag")))
        for r in placed.groupBy("frag").count().collect():
            load[r.frag] += r["count"]
        state["home"] = store(home.unionByName(placed))

    _each_batch(df, step)
    return state["home"]


def stateful_stream(df: DataFrame, n: int) -> DataFrame:
    """vid, frag, edges of the sources of an edge stream, by an operator with a state for each vertex: at first sight a vertex goes to the fragment where most of the targets
    it comes with live (by their ids modulo n), and it stays there. Its row comes out anew whenever edges arrive."""
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor

    class Seat(StatefulProcessor):
        def init(self, handle) -> None:
            self.seat = handle.getValueState("seat", "frag int, edges long")

        def handleInputRows(self, key, rows, timers):
            targets = pd.concat([r["dst"] for r in rows])
            frag, edges = self.seat.get() if self.seat.exists() else (int((targets % n).mode().min()), 0)
            self.seat.update((int(frag), int(edges) + len(targets)))
            yield pd.DataFrame({"vid": [key[0]], "frag": [int(frag)], "edges": [int(edges) + len(targets)]})

        def close(self) -> None:
            pass

    edges = df.where("k is not null").select((F.col("user_id") * 17 + USER).cast("long").alias("src"), (F.col("k") * 17 + KEY).cast("long").alias("dst"))
    return edges.groupBy("src").transformWithStateInPandas(statefulProcessor=Seat(), outputStructType="vid long, frag int, edges long", outputMode="Update", timeMode="None")


@contextmanager
def rocks_state(spark: SparkSession) -> Iterator[None]:
    """The state store that ``stateful_stream`` needs, for the streams started inside; the session's own comes back afterwards."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def _each_batch(df: DataFrame, step: Callable[[DataFrame, int], None]) -> None:
    if not df.isStreaming:
        step(df, 0)
        return
    folder = f"{ensure_checkpoint_dir(df.sparkSession)}/stream-{uuid.uuid4().hex}"
    df.writeStream.foreachBatch(step).option("checkpointLocation", folder).trigger(availableNow=True).start().awaitTermination()


def incremental_common_neighbours(df: DataFrame) -> DataFrame:
    """u, v, cn kept up to date by edge deltas: each batch adds pairs of old with new and of new with new in-neighbours."""
    spark = df.sparkSession
    state: dict[str, DataFrame] = {"edges": spark.createDataFrame([], "src long, dst long"), "cn": spark.createDataFrame([], "u long, v long, cn long")}

    def step(batch: DataFrame, nr: int) -> None:
        old = state["edges"]
        new = store(batch.where("k is not null").select((F.col("user_id") * 17 + USER).alias("src"), (F.col("k") * 17 + KEY).alias("dst")).distinct().join(old, ["src", "dst"], "left_anti"))
        met = lambda a, b: a.alias("a").join(b.alias("b"), "dst")
        ends = [F.least("a.src", "b.src").alias("u"), F.greatest("a.src", "b.src").alias("v")]
        gains = met(old, new).select(*ends).unionByName(met(new, new).where("a.src < b.src").select(*ends))
        delta = gains.groupBy("u", "v").agg(F.count("*").alias("cn"))
        state["cn"] = store(state["cn"].unionByName(delta).groupBy("u", "v").agg(F.sum("cn").alias("cn")))
        state["edges"] = store(old.unionByName(new))

    _each_batch(df, step)
    return state["cn"]


def cost_drift(df: DataFrame, model, n: int = 8, threshold: float = 0.2) -> DataFrame:
    """batch, lambda_cost, refine: the cost balance after each batch of edges, and whether it calls for a refinement."""
    spark = df.sparkSession
    rows: list[tuple[int, float, bool]] = []
    state = {"edges": spark.createDataFrame([], "src long, dst long")}

    def step(batch: DataFrame, nr: int) -> None:
        new = batch.where("k is not null").select((F.col("user_id") * 17 + USER).alias("src"), (F.col("k") * 17 + KEY).alias("dst"))
        state["edges"] = store(state["edges"].unionByName(new).distinct())
        lam = parallel_cost(edge_cut_hash(PropertyGraph.of(state["edges"]), n), model).first().lambda_cost
        rows.append((nr, lam, lam > threshold))

    _each_batch(df, step)
    return spark.createDataFrame(rows, "batch long, lambda_cost double, refine boolean")

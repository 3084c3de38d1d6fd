"""Edge lists in files: delimited text with comments, CSV, JSON, Parquet, ORC; and a source that generates power-law graphs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .graphs import PropertyGraph


def save_edges(edges: DataFrame, path: str, fmt: str = "text") -> None:
    """Writes src, dst, weight; ``text`` separates by tabs."""
    rows = edges.select("src", "dst", "weight")
    if fmt == "text":
        rows.select(F.concat_ws("\t", "src", "dst", "weight")).write.mode("overwrite").text(path)
    else:
        rows.write.mode("overwrite").format(fmt).option("header", True).save(path)


def load_edges(spark: SparkSession, path: str, fmt: str = "text", directed: bool = True, comment: str = "#") -> PropertyGraph:
    """A simple graph from an edge list. In ``text``, fields are split on white space or commas, a third one is the weight, and lines that start with ``comment`` or are malformed are left out."""
    if fmt == "text":
        f = F.split(F.trim("value"), r"[\s,]+")
        rows = spark.read.text(path).where(~F.ltrim(F.col("value")).startswith(comment)).select(f.alias("f")).where(F.size("f") >= 2)
        edges = rows.select(F.expr("try_cast(f[0] AS BIGINT)").alias("src"), F.expr("try_cast(f[1] AS BIGINT)").alias("dst"), F.coalesce(F.expr("try_cast(get(f, 2) AS DOUBLE)"), F.lit(1.0)).alias("weight"))
    elif fmt == "csv":
        edges = spark.read.option("header", True).option("comment", comment).schema("src long, dst long, weight double").csv(path)
    else:
        reader = spark.read.format(fmt)
        edges = (reader.schema("src long, dst long, weight double") if fmt == "json" else reader).load(path)
    return PropertyGraph.of(edges, directed)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _PowerLawReader(DataSourceReader):
    def __init__(self, options: dict):
        self.v, self.e = int(options.get("vertices", "1000")), int(options.get("edges", "12000"))
        self.skew, self.seed, self.parts = float(options.get("skew", "3")), int(options.get("seed", "42")), int(options.get("partitions", "8"))

    def partitions(self) -> list[InputPartition]:
        cuts = np.linspace(0, self.e, self.parts + 1).astype(int)
        return [_Range(int(a), int(b)) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        for lo in range(partition.lo, partition.hi, 1 << 16):
            yield _edges(np.arange(lo, min(partition.hi, lo + (1 << 16)), dtype=np.uint64), self.v, self.skew, self.seed)


def _edges(i: np.ndarray, vertices: int, skew: float, seed: int) -> pa.RecordBatch:
    """The edges with the numbers ``i``."""
    a, b = (_unit(i, seed * 2 + k) for k in (0, 1))
    return pa.RecordBatch.from_arrays([pa.array((a * vertices).astype(np.int64)), pa.array((b**skew * vertices).astype(np.int64))], ["src", "dst"])


def keyed_edges(keys: DataFrame, vertices: int, skew: float = 3.0, seed: int = 42) -> DataFrame:
    """An edge for each row of ``keys`` (one column of whole numbers from 0): the one that ``PowerLawSource`` gives that number."""

    def run(batches):
        for batch in batches:
            yield _edges(batch.column(0).to_numpy().astype(np.uint64), vertices, skew, seed)

    return keys.mapInArrow(run, "src long, dst long")


def _unit(i: np.ndarray, seed: int) -> np.ndarray:
    """Numbers in [0, 1) that depend on the index and the seed alone."""
    x = i * np.uint64(0x9E3779B97F4A7C15) + np.uint64((seed + 1) * 0xD1342543DE82EF95 & (1 << 64) - 1)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(32)
    return (x >> np.uint64(11)).astype(float) / float(1 << 53)


class PowerLawSource(DataSource):
    """``spark.read.format("powerlaw")``: options vertices, edges, skew, seed, partitions. Edges may repeat; ranges are generated independently and the same under any partitioning."""

    @classmethod
    def name(cls) -> str:
        return "powerlaw"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return _PowerLawReader(dict(self.options))

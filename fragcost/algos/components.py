"""Connected components by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut, release


def _large_star(edges: DataFrame) -> DataFrame:
    """Every vertex hands its larger neighbours to the least vertex around it."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.where("b > a").join(least.hint("merge"), "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small_star(edges: DataFrame) -> DataFrame:
    """Every vertex hands its smaller neighbours, and itself, to the least of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    kept = down.join(least.hint("merge"), "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return kept.unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def _is_stars(edges: DataFrame) -> bool:
    """Whether every vertex either has one edge, to its centre, or is a centre."""
    ends = edges.select(F.col("a").alias("v"), F.lit(1).alias("out"), F.lit(0).alias("into")).unionByName(edges.select(F.col("b").alias("v"), F.lit(0).alias("out"), F.lit(1).alias("into")))
    return ends.groupBy("v").agg(F.sum("out").alias("out"), F.max("into").alias("into")).where("out > 1 or (out = 1 and into = 1)").isEmpty()


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 50) -> DataFrame:
    """(vid, component) of every end of an edge; the component is the least id that can be reached.

    Star contraction needs a number of rounds that is logarithmic in the component size; a hub is never gathered,
    since a vertex passes on only the least neighbour through aggregates and joins. Lineage is cut each round.
    Joins are by sorting: the many small broadcasts of a loop would fill the driver's memory. Raises if ``max_rounds`` don't suffice.
    """
    ends = edges.select(F.col(src).cast("long").alias("a"), F.col(dst).cast("long").alias("b")).where("a is not null and b is not null and a <> b")
    now = cut(_small_star(ends))
    for _ in range(max_rounds):
        if _is_stars(now):
            break
        now = cut(_small_star(_large_star(now)))
        release(edges.sparkSession)
    else:
        if not _is_stars(now):
            raise RuntimeError(f"components not settled after {max_rounds} rounds")
    roots = now.select(F.col("b").alias("vid")).distinct().select("vid", F.col("vid").alias("component"))
    return now.select(F.col("a").alias("vid"), F.col("b").alias("component")).unionByName(roots)

"""Rows and columns of a table of documents told apart from an operator's own, whatever their ids and names."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import store

ROW = "_row"


def apart(docs: DataFrame, *used: str) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """``docs`` with all columns but the ``used`` ones under neutral names, which clash with none that an operator makes, and the way back to its own columns."""
    names = [c if c in used else f"other_{i}" for i, c in enumerate(docs.columns)]
    fields = list(docs.columns)
    return docs.toDF(*names), lambda out: out.select(*names).toDF(*fields)


def own_ids(docs: DataFrame) -> DataFrame:
    """``docs`` with a column ``_row``, different in every row and ascending with doc_id, null ids last.

    It is the doc_id itself where that is an id. If some are null or repeated, the rows are range-sorted by doc_id and text,
    numbered, and stored once, so that every later reading finds the same numbers.
    """
    key = F.col("doc_id").cast("long")
    ids = docs.select(key.alias("key")).groupBy("key").agg(F.count("*").alias("n"))
    if ids.where("key is null or n > 1").isEmpty():
        return docs.withColumn(ROW, key)
    order = [key.asc_nulls_last(), F.xxhash64("text")]
    return store(docs.repartitionByRange(*order).sortWithinPartitions(*order).withColumn(ROW, F.monotonically_increasing_id()))

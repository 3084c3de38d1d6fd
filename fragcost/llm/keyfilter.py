"""A fixed-size bit filter over keys: sent to every task, it spares most rows without a partner their shuffle.

Its size is a parameter and does not grow with the data; a key that is in always passes, so results
never depend on it.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _slot(key: str, bits: int):
    return F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(1 << bits))


def key_bits(keys: DataFrame, *columns: str, bits: int = 22) -> DataFrame:
    """2**bits flags of the hashed values of some columns, as 2**bits / 32768 rows at most: page, words (512 64-bit words)."""
    slots = keys.select(F.explode(F.array(*[_slot(c, bits) for c in columns])).alias("slot"))
    rows = slots.groupBy(F.bitmap_bucket_number("slot").alias("page")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("flags")).collect()
    pages = [(int(r.page), np.frombuffer(bytes(r.flags), np.int64).tolist()) for r in rows]
    return keys.sparkSession.createDataFrame(pages, "page long, words array<long>")


def likely(df: DataFrame, key: str, flags: DataFrame, bits: int = 22) -> DataFrame:
    """Rows of ``df`` whose key may be among the filter's: a join with the broadcast pages, whose size ``bits`` bounds."""
    slot = _slot(key, bits)
    at = F.bitmap_bit_position(slot)
    paged = df.withColumn("_page", F.bitmap_bucket_number(slot).cast("long")).withColumn("_bit", at.cast("int"))
    hit = F.getbit(F.element_at("words", F.shiftright("_bit", 6) + 1), F.col("_bit").bitwiseAND(F.lit(63))) == 1
    return paged.join(F.broadcast(flags), paged["_page"] == flags["page"]).where(hit).select(*df.columns)

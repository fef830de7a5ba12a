"""Bounded samples that do not depend on how the data are partitioned."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_RANGE = 1 << 31


def sampled_keys(rows: DataFrame, key: Column, limit: int) -> DataFrame:
    """``key, turn``: at most ``limit`` different keys, those that hash lowest; all of them if there are no more.

    Only keys move. Different keys are counted first, and a bound on the hash leaves about
    twice the limit, so what is sorted for the exact limit does not grow with the data; a key
    that repeats very often counts once.
    """
    keys = rows.select(key.alias("key")).distinct()
    total = keys.count()
    placed = keys.withColumn("turn", F.pmod(F.xxhash64("key", F.lit(11)), F.lit(_RANGE)))
    if total > 4 * limit:
        placed = placed.where(F.col("turn") < int(2 * limit / total * _RANGE))
    return placed.orderBy("turn", "key").limit(limit)

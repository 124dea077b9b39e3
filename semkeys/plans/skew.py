"""Joins whose hot keys are spread over tasks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

HOT_ROWS = 256
HOT_KEYS = 1000


def spread_join(many: DataFrame, one: DataFrame, key: str | list[str], by: str, total: int, how: str = "inner", counted: DataFrame | None = None) -> DataFrame:
    """``many`` joined with ``one`` (few rows per key) on ``key``, with no task for all rows of a hot key.

    A key is hot with at least ``HOT_ROWS`` rows of ``many`` and one in ``HOT_KEYS`` of ``total``, a bound of their number
    or near to it, so there are about ``HOT_KEYS`` hot keys at most and their list is safe to broadcast. Their rows are salted by column
    ``by`` over as many ways as there are shuffle partitions, and their rows of ``one`` repeated. Rows with
    a null key match nothing. ``counted`` may give the keys with their number of rows, ``held``, if that is known.
    """
    keys = [key] if isinstance(key, str) else list(key)
    ways = max(2, int(many.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    floor = max(HOT_ROWS, -(-total // HOT_KEYS))
    counted = many.groupBy(*keys).agg(F.count("*").alias("held")) if counted is None else counted
    hot = F.broadcast(counted.where(F.col("held") >= floor).select(*keys, F.lit(True).alias("_hot")))
    salt = F.when(F.col("_hot"), F.pmod(F.xxhash64(by), F.lit(ways)).cast("int")).otherwise(F.lit(0))
    left = many.join(hot, keys, "left").withColumn("_salt", salt).drop("_hot")
    every = F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(ways - 1))).otherwise(F.array(F.lit(0)))
    right = one.join(hot, keys, "left").withColumn("_salt", F.explode(every)).drop("_hot")
    return left.join(right, [*keys, "_salt"], how).drop("_salt")

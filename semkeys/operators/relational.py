"""Relational operators round the matchers: time joins, set algebra, statistics."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def project(df: DataFrame, *cols) -> DataFrame:
    return df.select(*cols)


def select_where(df: DataFrame, *conditions: Column) -> DataFrame:
    for c in conditions:
        df = df.where(c)
    return df


def semi(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_semi")


def anti(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_anti")


def theta_join(a: DataFrame, b: DataFrame, condition: Column, guard: int = 10_000_000) -> DataFrame:
    """A join on any condition; refused when the row counts' product exceeds ``guard``."""
    n = a.count() * b.count()
    if n > guard:
        raise ValueError(f"a theta join over {n} pairs; give an equality or raise the guard")
    return a.join(b, condition)


def interval_join(a: DataFrame, b: DataFrame, keys: Sequence[str], a_time: str, b_time: str, seconds: int) -> DataFrame:
    """Rows of ``a`` and ``b`` with equal keys whose times are at most ``seconds`` apart.

    Times fall into buckets of that width, ``b`` is put into its own and both neighbours, and the exact
    bound is checked inside: an equi-join that spreads hot keys over time, never all pairs of a key.
    """
    bucket = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000)).cast("long")
    left = a.withColumn("_bucket", bucket(a_time))
    right = b.withColumn("_bucket", F.explode(F.array(*[bucket(b_time) + d for d in (-1, 0, 1)])))
    near = F.abs(F.unix_micros(F.col(a_time).cast("timestamp")) - F.unix_micros(F.col(b_time).cast("timestamp"))) <= seconds * 1_000_000
    return left.join(right, [*keys, "_bucket"]).where(near).drop("_bucket")


def asof_join(left: DataFrame, right: DataFrame, keys: Sequence[str], left_time: str, right_time: str, take: Sequence[str]) -> DataFrame:
    """Each left row with the ``take`` columns of the last right row of its key at or before its time.

    One union, one sort by key and time, and a running last value; right rows come before left rows of
    the same time. A row's ties on the right go to the greatest ``take`` values.
    """
    values = F.struct(*take)
    one = left.select(*[F.col(k) for k in keys], F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).alias("_v"))
    two = right.select(*[F.col(k) for k in keys], F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.lit(None).alias("_row"), values.alias("_v"))
    run = Window.partitionBy(*keys).orderBy("_t", "_side", F.col("_v").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    filled = one.unionByName(two).withColumn("_v", F.last("_v", ignorenulls=True).over(run)).where("_side = 1")
    return filled.select("_row.*", *[F.col("_v")[c].alias(c) for c in take])


def sessions(df: DataFrame, keys: Sequence[str], time: str, gap_seconds: int) -> DataFrame:
    """Rows with a session number per key: a new one after a gap of more than ``gap_seconds``."""
    w = Window.partitionBy(*keys).orderBy(time, *[c for c in df.columns if c not in (*keys, time)])
    gap = F.unix_micros(F.col(time).cast("timestamp")) - F.unix_micros(F.lag(time).over(w).cast("timestamp")) > gap_seconds * 1_000_000
    return df.withColumn("_new", F.coalesce(gap.cast("int"), F.lit(1))).withColumn("session", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("_new")


def cube_stats(df: DataFrame, dims: Sequence[str], *aggs: Column) -> DataFrame:
    return df.cube(*dims).agg(F.grouping_id().alias("grouping"), *aggs)


def rollup_stats(df: DataFrame, dims: Sequence[str], *aggs: Column) -> DataFrame:
    return df.rollup(*dims).agg(F.grouping_id().alias("grouping"), *aggs)


def top_k(df: DataFrame, k: int, *order) -> DataFrame:
    return df.orderBy(*order).limit(k)


def salted_min(df: DataFrame, keys: Sequence[str], value: str, salts: int = 16) -> DataFrame:
    """Least value per key in two steps, so that no key's rows meet in one task before they are summed up."""
    first = df.groupBy(*keys, F.pmod(F.xxhash64(value), F.lit(salts)).alias("_salt")).agg(F.min(value).alias(value))
    return first.groupBy(*keys).agg(F.min(value).alias(value))

"""Connected components by alternating star contraction, entirely in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semkeys.plans.scratch import new_path, release, save
from semkeys.plans.skew import spread_join


def _large_star(edges: DataFrame, total: int) -> DataFrame:
    """Hang every node, instead of on its smaller neighbour, on the least node next to that neighbour."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy(F.col("a").alias("b")).agg(F.min("b").alias("m")).select("b", F.least("b", "m").alias("m"))
    return spread_join(edges, least, "b", "a", total).select("a", F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Hang a node and its smaller neighbours on the least of them."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def components(edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """Least reachable id of every node that has an edge.

    ``edges`` has columns ``a`` and ``b`` of one orderable type; direction, repeats, self loops and
    nulls do not matter (a row with a null end is ignored). Returns ``id, root`` for every node that
    appears in an edge between different nodes. Each round is two joins whose sides are pre-aggregated
    before the shuffle; the neighbours of a hub are salted, and all that have met at it by then are one edge. A round's edges are written to the shared folder, so
    nothing grows with the number of rounds and a lost executor costs one round at most. Only a row
    count and a checksum come to the driver.
    """
    spark = edges.sparkSession
    start = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct()
    path = new_path(spark, "components")
    now, seen = save(start, path), None
    for _ in range(max_rounds):
        mark = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if mark == seen or not mark["n"]:
            break
        seen = mark
        then = new_path(spark, "components")
        new = save(_small_star(_large_star(now, mark["n"])), then)
        release(spark, path)
        path, now = then, new
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("id"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("id"), F.col("b").alias("root"))).distinct()

"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semkeys.sources.graph import PropertyGraph


def n_pairs(part: DataFrame) -> DataFrame:
    """Pairs that a partition declares equal, from class sizes: one row, column ``pairs``."""
    return part.groupBy("eid").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).cast("long").alias("pairs"))


def joined(examples: DataFrame, part: DataFrame) -> DataFrame:
    """Examples ``a, b, is_match`` with ``same``: whether the partition makes them one entity."""
    a = part.select(F.col("node_id").alias("a"), F.col("eid").alias("ea"))
    b = part.select(F.col("node_id").alias("b"), F.col("eid").alias("eb"))
    return examples.join(a, "a", "left").join(b, "b", "left").withColumn("same", F.coalesce(F.col("ea") == F.col("eb"), F.lit(False)))


def _rates(judged: DataFrame, *by: str) -> DataFrame:
    """Counts and rates of pairs with ``is_match`` and ``same``: one row, or one per group of ``by``."""
    count = lambda c: F.sum(c.cast("long"))
    s = judged.groupBy(*by).agg(count(F.col("same") & F.col("is_match")).alias("tp"), count(F.col("same") & ~F.col("is_match")).alias("fp"), count(F.col("is_match")).alias("pos"), count(~F.col("is_match")).alias("neg"))
    p, r = F.try_divide(F.col("tp"), F.col("tp") + F.col("fp")), F.try_divide(F.col("tp"), F.col("pos"))
    return s.select(*by, "tp", "fp", "pos", "neg", p.alias("precision"), r.alias("recall")).withColumn("f1", F.try_divide(2 * F.col("precision") * F.col("recall"), F.col("precision") + F.col("recall"))).withColumn("fpr", F.try_divide(F.col("fp"), F.col("neg")))


def pair_metrics(examples: DataFrame, part: DataFrame, *by: str) -> DataFrame:
    """Precision, recall, F1 and false-positive rate over labelled pairs: one row, or one per group of ``by``."""
    return _rates(joined(examples, part), *by)


def pair_list_metrics(examples: DataFrame, pairs: DataFrame, *by: str) -> DataFrame:
    """The measures of :func:`pair_metrics` for a method that lists pairs ``a, b`` instead of classes."""
    ends = F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y")
    found = pairs.select(*ends).distinct().withColumn("same", F.lit(True))
    return _rates(examples.select(*ends, *by, "is_match").join(found, ["x", "y"], "left").fillna(False, ["same"]), *by)


def partition_metrics(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Pair precision and recall of one partition against another, from class sizes only."""
    both = found.select("node_id", F.col("eid").alias("f")).join(truth.select("node_id", F.col("eid").alias("t")), "node_id")
    common = n_pairs(both.select("node_id", F.struct("f", "t").alias("eid"))).withColumnRenamed("pairs", "common")
    f, t = n_pairs(found).withColumnRenamed("pairs", "found"), n_pairs(truth).withColumnRenamed("pairs", "truth")
    return common.join(f).join(t).select("common", "found", "truth", F.try_divide("common", "found").alias("precision"), F.try_divide("common", "truth").alias("recall"))


def type_report(examples: DataFrame, parts: dict[str, DataFrame]) -> DataFrame:
    """One row of :func:`pair_metrics` per entity."""
    out = None
    for entity, part in sorted(parts.items()):
        one = pair_metrics(examples.where(F.col("entity") == entity), part).select(F.lit(entity).alias("entity"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def key_coverage(sigs_centers: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of true pairs ``a, b`` both of whose nodes a key matches (``center``): one row."""
    c = sigs_centers.select("center").distinct()
    hit = truth.join(c.withColumnRenamed("center", "a"), "a", "left_semi").join(c.withColumnRenamed("center", "b"), "b", "left_semi")
    return hit.agg(F.count("*").alias("covered")).join(truth.agg(F.count("*").alias("pairs"))).select("covered", "pairs", F.try_divide("covered", "pairs").alias("coverage"))


def profile(graph: PropertyGraph, exact: bool = True) -> DataFrame:
    """Entities, triples and labels by kind: kind, entities, triples, labels."""
    distinct = F.count_distinct if exact else F.approx_count_distinct
    out = None
    for v in graph.views.values():
        triples = sum((o.target().isNotNull().cast("long") for o in v.outs), F.lit(0).cast("long"))
        one = v.rows.select(v.label_column().alias("label"), triples.alias("t")).agg(F.count("*").alias("entities"), F.coalesce(F.sum("t"), F.lit(0)).alias("triples"), distinct("label").alias("labels")).select(F.lit(v.kind).alias("kind"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def timed_run(run: Callable[[], DataFrame | None]) -> tuple[float, int]:
    """Seconds to compute all rows of a result, and their number."""
    began = time.time()
    df = run()
    return time.time() - began, df.count() if df is not None else 0

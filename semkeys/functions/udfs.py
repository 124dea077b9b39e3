"""Functions for SQL users: label distance (UDF), least root of an edge bag (UDAF), relevant sets and trees (UDTF)."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from semkeys.plans.keys import parse_key
from semkeys.plans.ontology import INF, Ontology
from semkeys.plans.trees import decompose


def label_distance_udf(ontology: Ontology):
    """Arrow UDF over two label columns; null where no path leads."""

    @F.pandas_udf("double")
    def label_distance(a: pd.Series, b: pd.Series) -> pd.Series:
        d = [None if x is None or y is None else ontology.distance(x, y) for x, y in zip(a, b, strict=True)]
        return pd.Series([None if v in (None, INF) else float(v) for v in d], dtype="float64")

    return label_distance


def n_classes_udaf():
    """Grouped-aggregate UDF: classes of two or more nodes that a bag of edges (a, b) spans."""

    @F.pandas_udf("long")
    def n_classes(a: pd.Series, b: pd.Series) -> int:
        from semkeys.operators.entities import union_find

        return len({r for r in union_find([(x, y) for x, y in zip(a, b, strict=True) if x is not None and y is not None and x != y]).values()})

    return n_classes


def register(spark: SparkSession, ontology: Ontology) -> None:
    """``label_distance(a, b)``, ``n_classes(a, b)``, and table functions ``relevant_set(label, alpha)``,
    ``key_trees(text)`` for use in SQL, the latter also with LATERAL."""
    spark.udf.register("label_distance", label_distance_udf(ontology))
    spark.udf.register("n_classes", n_classes_udaf())

    @F.udtf(returnType="sim_label string, dist double")
    class RelevantSet:
        def eval(self, label: str, alpha: float):
            if label is not None and alpha is not None:
                yield from sorted((k, float(v)) for k, v in ontology.relevant(label, float(alpha)).items())

    @F.udtf(returnType="tree int, nodes string, n_edges int, is_constant boolean")
    class KeyTrees:
        def eval(self, text: str):
            for i, t in enumerate(decompose(parse_key(text))[0]):
                yield i, json.dumps(sorted(t.nodes)), len(t.edges), t.is_constant

    spark.udtf.register("relevant_set", RelevantSet)
    spark.udtf.register("key_trees", KeyTrees)

"""Readers and writers: tables, triples, ontologies, keys, entity graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.plans.keys import KeySet, SemanticKey
from semkeys.plans.ontology import Ontology
from semkeys.sources.graph import PropertyGraph

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def read_tables(spark: SparkSession, sf_dir: str, names=TABLES, fmt: str = "parquet") -> dict[str, DataFrame]:
    return {n: spark.read.format(fmt).load(f"{sf_dir}/{n}.{fmt}") for n in names}


def read_triples(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """``subject, predicate, object`` from CSV, or from N-Triples lines; other lines are dropped."""
    if fmt == "csv":
        return spark.read.schema("subject string, predicate string, object string").csv(path)
    line = spark.read.text(path)
    pattern = r'^\s*(<[^>]*>|_:\S+)\s+<([^>]*)>\s+(<[^>]*>|_:\S+|".*"\S*)\s*\.\s*$'
    part = lambda k: F.regexp_replace(F.regexp_extract("value", pattern, k), "^<|>$", "")
    return line.select(part(1).alias("subject"), F.regexp_extract("value", pattern, 2).alias("predicate"), part(3).alias("object")).where("predicate <> ''")


def graph_of_triples(triples: DataFrame, type_predicate: str = "type", label_predicate: str = "label") -> PropertyGraph:
    """Typed subjects become nodes (value: their label), triples between them edges, the rest value nodes."""
    types = triples.where(F.col("predicate") == type_predicate).groupBy("subject").agg(F.min("object").alias("label"))
    names = triples.where(F.col("predicate") == label_predicate).groupBy("subject").agg(F.min("object").alias("val"))
    typed = types.join(names, "subject", "left").select(F.col("subject").alias("node_id"), "label", "val")
    rest = triples.where(~F.col("predicate").isin(type_predicate, label_predicate))
    inner = rest.join(types.select(F.col("subject").alias("object")), "object", "left_semi").select(F.col("subject").alias("src"), F.col("object").alias("dst"), F.col("predicate").alias("rel"))
    outer = rest.join(types.select(F.col("subject").alias("object")), "object", "left_anti")
    name = F.concat_ws(":", F.lit("v"), "predicate", "object")
    values = outer.select(name.alias("node_id"), F.col("predicate").alias("label"), F.col("object").alias("val")).distinct()
    return PropertyGraph.from_frames(typed.unionByName(values), inner.unionByName(outer.select(F.col("subject").alias("src"), name.alias("dst"), F.col("predicate").alias("rel"))))


def read_ontology(spark: SparkSession, path: str) -> Ontology:
    """From a JSON document with ``edges`` (and optional weights, normalize)."""
    return Ontology.from_json("\n".join(r["value"] for r in spark.read.text(path, wholetext=True).limit(1).collect()))


def write_keys(spark: SparkSession, keys: KeySet, path: str) -> None:
    spark.createDataFrame([(k.to_json(),) for k in keys], "value string").coalesce(1).write.mode("overwrite").text(path)


def read_keys(spark: SparkSession, path: str) -> KeySet:
    rows = spark.read.text(path).collect()
    return KeySet(tuple(sorted((SemanticKey.from_json(r["value"]) for r in rows), key=lambda k: k.key_id)))


def write_entities(entities: DataFrame, path: str) -> None:
    """``entity, node_id, eid`` by entity; a rerun replaces only the entities it writes."""
    entities.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("entity").parquet(path)


def write_buckets(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table bucketed and sorted by ``key``, so that joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)

"""The pipeline stage by stage against plain references on its own input."""

import collections
import re

from pyspark.sql import functions as F

import corpus_pipeline
from semkeys.llm import mixing, registry
from semkeys.plans.scratch import cut


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = {"start": docs}
    for name, stage in corpus_pipeline.STAGES:
        docs = cut(stage(spark, docs, sf))
        seen[name] = docs
        if name != "tokens":
            assert docs.columns == seen["start"].columns
    ids = {k: collections.Counter(r.doc_id for r in v.select("doc_id").collect()) for k, v in seen.items()}
    assert ids["quality"].keys() <= ids["start"].keys() and ids["near_duplicates"].keys() <= ids["quality"].keys()
    texts = {r.doc_id: r.text for r in seen["quality"].collect()}
    kept = collections.Counter(texts[d] for d in ids["near_duplicates"])
    assert max(kept.values()) == 1  # of exact copies one stays
    items = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert not any(i in r.text for r in seen["decontamination"].collect() for i in items)
    copies = {r.doc_id: r.copies for r in mixing.mix(seen["decontamination"]).collect()}
    assert ids["mixing"] == collections.Counter({d: c for d, c in copies.items() if c})
    assert ids["tokens"] == ids["mixing"]


def test_empty_input(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = cut(stage(spark, docs, sf))
    assert docs.count() == 0


def test_odd_rows_survive(spark, sf):
    base = spark.read.parquet(f"{sf}/documents.parquet").limit(30)
    odd = base.limit(3).withColumn("text", F.lit(None).cast("string")).unionByName(base.limit(2)).unionByName(base.limit(1).withColumn("doc_id", F.lit(None).cast("long")).withColumn("source", F.lit(None).cast("string")))
    docs = base.unionByName(odd)
    for _, stage in corpus_pipeline.STAGES:
        docs = cut(stage(spark, docs, sf))
    assert docs.count() > 0


def test_registry():
    names = list(registry.queries())
    assert {int(m[1]) for n in names if (m := re.match(r"op(\d+)_", n))} == set(range(1, 11)) and "pipeline" in names
    assert set(registry.oracle_sql()) <= set(names)

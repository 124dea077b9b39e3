"""A training corpus in five stages: quality, near duplicates, decontamination, mixing, token output.

Every stage takes (spark, docs, sf_dir), works on all rows its predecessor kept, and returns the
columns of ``documents``; the last one returns the token manifest per document. ``run`` writes each
stage as Parquet to the shared folder and reads it back. Nulls, ties, repeats and empty tables are
treated as the stages' operators say.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from semkeys.llm.decontaminate import remove_leaked
from semkeys.llm.mixing import repeat_documents
from semkeys.llm.ngramjoin import keep_first
from semkeys.llm.quality import keep_good
from semkeys.llm.tokens import token_output
from semkeys.plans.scratch import new_path, save


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the quality classifier accepts."""
    return keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group linked by five-word shingles at 0.8."""
    return keep_first(docs, k=5, per_100=80)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold no item of the benchmark."""
    return remove_leaked(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix of its source takes it."""
    return repeat_documents(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files of the mix; one row per document in them."""
    return token_output(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("mixing", mixing), ("tokens", tokens)]
ORACLE_SQL = None  # trained, tokenised and BM25 stages: tested against brute force in tests/llm


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The result of all stages over ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = save(docs, new_path(spark, f"pipeline-{name}"))
    return docs

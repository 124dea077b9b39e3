"""What Python workers keep while they wait, and what the near-duplicate stage sends."""

import subprocess
import sys

import pyarrow as pa
from pyspark.sql import functions as F

from semkeys.llm import ngramjoin, tokens
from semkeys.llm.files import lean

TRIMMED = """
from pathlib import Path
from semkeys.llm.files import lean

mb = lambda: int(Path("/proc/self/statm").read_text().split()[1]) * 4096 / 2**20
pins = []

def run(batches):
    held = [b"x" * (64 << 10) for _ in range(3200)]
    pins.append(held[-1])  # what stands above keeps the heap from shrinking by itself
    yield from batches

before = mb()
assert list(lean(run)(iter([1, 2]))) == [1, 2]
assert mb() - before < 60, mb() - before
"""


def test_a_task_gives_its_memory_back():
    done = subprocess.run([sys.executable, "-c", TRIMMED], capture_output=True, text=True)
    assert not done.returncode, done.stderr


def test_a_lean_task_empties_what_other_stages_keep():
    tokens._encoders["none"] = None
    assert list(lean(lambda batches: batches)(iter([1]))) == [1]
    assert not tokens._encoders


def test_waiting_workers_hold_no_rank_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    shingler = ngramjoin.Shingler(5, ngramjoin.count_ranks(docs.select("text"), 5))
    with ngramjoin._sent(spark, shingler) as shared:

        def held(batches):
            for _ in batches:
                yield pa.RecordBatch.from_arrays([pa.array([int("ranks" in vars(shared.value))], pa.int64())], names=["n"])

        assert ngramjoin._summaries(docs.repartition(8), shared, 80).count() == docs.count()
        assert spark.range(8, numPartitions=8).mapInArrow(held, "n long").agg(F.sum("n")).first()[0] == 0


def test_few_ids_are_sent_to_the_texts(spark, sf, monkeypatch):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    docs = docs.unionByName(docs.limit(20).withColumn("doc_id", F.col("doc_id") + 1_000_000)).unionByName(docs.limit(2).withColumn("doc_id", F.lit(None).cast("long")))
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        kept = []
        for few, join in ((ngramjoin.FEW_IDS, "BroadcastHashJoin"), (0, "SortMergeJoin")):
            monkeypatch.setattr(ngramjoin, "FEW_IDS", few)
            found = ngramjoin.keep_first(docs)
            assert join in found._jdf.queryExecution().executedPlan().toString()
            kept.append(sorted(-1 if r.doc_id is None else r.doc_id for r in found.select("doc_id").collect()))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert kept[0] == kept[1] and kept[0].count(-1) == 2 and max(kept[0]) < 1_000_000

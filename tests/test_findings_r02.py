"""Small tests of the findings of round 2: each failed before its mend."""

import glob
import os

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from semkeys import queries as q
from semkeys import workloads as w
from semkeys.llm import ngramjoin
from semkeys.operators import baselines, budget
from semkeys.operators.components import components
from semkeys.operators.match import Scope
from semkeys.sources.graph import from_tables
from semkeys.streaming import events as stream


def tables(sf):
    c = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return c


def test_stateful_matching_over_batches(spark, sf, tmp_path):
    """The least centre so far, over three micro-batches, repeats and signatures without a value; rows do not gather at the driver."""
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("user_id", F.when(F.col("event_id") % 50 > 0, F.col("user_id") % 5))
    batch, where = F.col("event_id") % 3, tmp_path / "in"
    for i in (2, 0, 1):
        e.where(batch == i).coalesce(1).write.parquet(str(tmp_path / f"part{i}"))
        (where).mkdir(exist_ok=True)
        os.link(glob.glob(str(tmp_path / f"part{i}" / "*.parquet"))[0], where / f"events{i}.parquet")
    e = stream.read_events(spark, str(where))
    signed = e.select(F.col("event_id").cast("string").alias("center"), F.when(F.col("user_id").isNotNull(), F.col("user_id").cast("string")).alias("sig"))
    found = stream.incremental_match(signed)
    got = found.toPandas()
    low = got.groupby("sig", dropna=False)["center"].min()
    assert len(got) == 1000 and set(got["center"]) == {str(i) for i in e_ids(spark, sf)}
    assert got.groupby("sig", dropna=False)["eid"].min().equals(low)
    assert (got["eid"] <= got["center"]).all() and got["eid"].nunique() > len(low)  # earlier batches know fewer centres
    assert "PythonUDF" not in found._jdf.queryExecution().toString() and "MemoryPlan" not in found._jdf.queryExecution().toString()


def e_ids(spark, sf):
    return [r[0] for r in spark.read.parquet(f"{sf}/events.parquet").select("event_id").collect()]


def test_budgeted_competitors_expand_no_pairs(spark, sf, monkeypatch):
    """Budgeted pairwise and strict matchers reach their classes by membership, not by a row for each pair of a class."""

    def refuse(*_):
        raise AssertionError("pairs of a class were listed")

    sc, ks = Scope(from_tables(spark, sf), w.ontology()), w.keys("market", "part_nb")
    listed = baselines.pairwise(sc, ks).long()
    strict = baselines.strict(sc, ks).parts["part"]
    monkeypatch.setattr(baselines, "bisimilar_pairs", refuse)
    got = baselines.budget_pairwise(sc, ks, float("inf"), unit_cost=True)
    whole = budget.match_within(sc, ks, float("inf"), unit_cost=True)
    assert set(got.entities.long().collect()) == set(listed.collect()) == set(whole.entities.long().collect()) and got.merges == whole.merges
    assert set(baselines.budget_strict(sc, w.keys("market", "part_nb"), float("inf")).entities.parts["part"].collect()) == set(strict.collect())


def test_components_of_few_edges_start_no_rounds(spark, monkeypatch):
    """op9 closes few links at the driver, without Spark's rounds, and more in Spark; both give the least reachable ids."""
    rng = np.random.default_rng(5)
    a, b = rng.integers(-40, 900, 700), rng.integers(-40, 900, 700)
    chain = np.arange(5000, 5300)
    pairs = [*zip(a.tolist(), b.tolist(), strict=True), *zip(chain[1:].tolist(), chain[:-1].tolist(), strict=True), (None, 3), (7, None)]
    edges = spark.createDataFrame(pairs, "a long, b long")
    whole = {tuple(r) for r in components(edges).collect()}
    monkeypatch.setattr(ngramjoin, "FEW_EDGES", 10)
    assert {tuple(r) for r in ngramjoin._components(edges).collect()} == whole
    monkeypatch.undo()

    def refuse(*_):
        raise AssertionError("rounds in Spark for few edges")

    monkeypatch.setattr(ngramjoin, "components", refuse)
    assert {tuple(r) for r in ngramjoin._components(edges).collect()} == whole
    assert ngramjoin._components(edges.limit(0)).count() == 0
    docs = [(i, " ".join(f"w{j}" for j in range(60) if j != i % 3)) for i in range(9)] + [(20, "one two three four")]
    got = ngramjoin.similar_groups(spark.createDataFrame(docs, "doc_id long, text string"), 3, 90)
    assert {r.doc_id: r.component_id for r in got.collect()} == {**dict.fromkeys(range(9), 0), 20: 20}


READS = ("q_beam_choice", "q_closure", "q_dependency_ranks", "q_distance_normalized", "q_embedding", "q_implication", "q_label_distance", "q_minimal_cover", "q_mining_labels", "q_relevant_set")


@pytest.mark.parametrize("name", READS)
def test_queries_read_a_table_in_spark(spark, sf, name):
    """Rows follow from a given table that tasks of Spark read, and equal the SQL's."""
    store, jvm = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext._jvm

    def read() -> int:
        stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
        return sum(stages.apply(i).inputBytes() for i in range(stages.size()))

    def rows(frame):
        return sorted(tuple(str(round(v, 6) + 0.0) if isinstance(v, float) else str(v) for v in r) for r in frame[sorted(frame.columns)].astype(object).itertuples(index=False))

    before, got = read(), q.queries()[name](spark, sf).toPandas()
    assert read() > before and len(got) and rows(got) == rows(tables(sf).execute(q.oracle_sql()[name]).df())

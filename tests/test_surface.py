"""Entry points, SQL parity, plans, sources, functions and streams."""

import glob
import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__
from semkeys import queries as q
from semkeys import workloads as w
from semkeys.engine import MODES, Engine
from semkeys.operators.entities import EntityGraph
from semkeys.operators.match import Scope, find_matches, signatures, star_edges
from semkeys.sources import io
from semkeys.sources.graph import from_tables

QUICK = ("q_bisim_classes_part", "q_label_distance", "q_match_part", "q_part_two_keys_closure", "q_order_chain", "q_chase_cost", "q_inject_rows", "q_personalized_pagerank", "q_asof_order_ship", "q_interval_events", "q_udtf", "q_sql_surface", "q_neighborhood", "w4_alpha_theta")


def rows(frame):
    frame = frame[sorted(frame.columns)].astype(object)
    return sorted(tuple(str(round(v, 6) + 0.0) if isinstance(v, float) else str(v) for v in r) for r in frame.itertuples(index=False))


@pytest.mark.parametrize("name", QUICK)
def test_sql_parity(spark, sf, name):
    c = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    assert rows(q.queries()[name](spark, sf).toPandas()) == rows(c.execute(q.oracle_sql()[name]).df())


def test_entry_and_registry(spark):
    assert __spark_entry__.entry(spark).count() == 36
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_import_without_the_optional_subpackage():
    code = "import sys; sys.modules['semkeys.llm'] = None; import __spark_entry__ as e; assert e.llm is None and len(e.queries()) > 60 and e.oracle_sql()"
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    assert subprocess.run([sys.executable, "-c", code], cwd=root, env=os.environ | {"PYTHONPATH": root}, timeout=120).returncode == 0


def test_plans_push_filters_and_read_few_columns(spark, sf):
    plan = find_matches(Scope(from_tables(spark, sf), w.ontology()), w.KEYS["part_nb"])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [In(p_type" in plan and "p_retailprice" not in plan and "Cartesian" not in plan and "Join" not in plan
    k = w.KEYS["order_cmp"]
    plan = star_edges(signatures(find_matches(Scope(from_tables(spark, sf), w.ontology()), k), k), k)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan and "o_totalprice" not in plan


def test_engine_modes(spark, sf):
    e, ks = Engine.over(spark, sf), w.keys("part_nb")
    sizes = {}
    for mode in MODES:
        how = {"budget": 100.0} if mode.startswith("budget") else {}
        part = e.match(ks, mode, **how).parts.get("part")
        sizes[mode] = part.count() if part is not None else 0
    assert sizes["exact"] == sizes["chase"] == sizes["pairwise"] == sizes["budget"] == sizes["budget-pairwise"] == 4 and sizes["strict"] == sizes["budget-strict"] == 0
    alone = e.match(w.keys("customer_mb")).parts["customer"]  # without a key for nations they are constants
    assert alone.count() <= e.match(w.keys("market", "customer_mb")).parts["customer"].count()
    with pytest.raises(ValueError):
        e.collect_small(spark.range(20), 10)


def test_triples_keys_ontology_and_entities(spark, tmp_path):
    (tmp_path / "t.csv").write_text("a,type,t\nb,type,t\na,size,3\nb,size,3\na,knows,b\na,label,A\n")
    (tmp_path / "t.nt").write_text('<a> <type> <t> .\n<b> <size> "3" .\nnoise\n')
    t = io.read_triples(spark, str(tmp_path / "t.csv"))
    g = io.graph_of_triples(t)
    assert t.count() == 6 and io.read_triples(spark, str(tmp_path / "t.nt"), "nt").count() == 2
    from semkeys.plans.keys import parse_key
    from semkeys.plans.ontology import Ontology

    k = parse_key("k: *x:t(t); !s:size; x -size-> s")
    assert find_matches(Scope(g, Ontology.empty()), k).count() == 2
    io.write_keys(spark, w.keys(*w.KS10), str(tmp_path / "keys"))
    assert len(io.read_keys(spark, str(tmp_path / "keys"))) == 10
    (tmp_path / "o.json").write_text(w.ontology().to_json())
    assert io.read_ontology(spark, str(tmp_path / "o.json")).edges == w.ontology().edges
    long = EntityGraph({"t": spark.createDataFrame([("a", "a"), ("b", "a")], "node_id string, eid string")}).long()
    for _ in range(2):
        io.write_entities(long, str(tmp_path / "e"))
    assert spark.read.parquet(str(tmp_path / "e")).count() == 2


@pytest.mark.parametrize("name", ["q_stream_incremental", "q_stream_windows", "q_stream_interval_pairs", "q_stream_stateful"])
def test_streams_equal_batches(spark, sf, name):
    test_sql_parity(spark, sf, name)

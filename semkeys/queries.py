"""Named queries over the given tables, each with the SQL that another engine can check it by."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from semkeys import workloads as w
from semkeys.engine import Engine, key_to_sql
from semkeys.functions import udfs, values
from semkeys.operators import backtrack, baselines, budget, exact, learning, metrics, relational
from semkeys.operators.chase import chase, chase_sequence, validate
from semkeys.operators.entities import EntityGraph, close, quotient_edges
from semkeys.operators.match import Scope, agreeing, best_costs, bisimilar_pairs, candidates, find_matches, match_subgraph, recursive_costs, signature_columns, signatures, star_edges, upper_bound
from semkeys.plans import reason
from semkeys.plans.depgraph import build_dependency
from semkeys.plans.keys import KeySet, Literal, LiteralClosure, parse_key
from semkeys.plans.ontology import Ontology, build_label_index, distances_df
from semkeys.plans.scratch import new_path
from semkeys.plans.trees import decompose
from semkeys.sources.graph import from_tables
from semkeys.streaming import events as stream

Query = Callable[[SparkSession, str], DataFrame]
REGISTRY: dict[str, tuple[Query, str | None]] = {}


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        REGISTRY[f.__name__] = (f, sql)
        return f

    return add


def scope(spark: SparkSession, sf: str, **how) -> Scope:
    return Scope(from_tables(spark, sf), w.ontology(), **how)


def classes_of(sc: Scope, name: str) -> DataFrame:
    """Nodes of a leaf key whose centres own one signature each: class by one aggregation and a join back."""
    k = w.KEYS[name]
    sigs = signatures(find_matches(sc, k), k)
    low = agreeing(sigs, k).select(*signature_columns(k), F.col("low").alias("eid"))
    return sigs.join(low, signature_columns(k)).select(F.col("center").alias("node_id"), "eid")


def _together(frames) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


# --- SQL pieces -----------------------------------------------------------------------------------
EDGE_VALUES = ", ".join(f"('{a}', '{b}', {dict(equivalence=0.1, hyponym=0.3, descriptive=0.6)[k]})" for a, b, k in w.EDGES)
PATHS = f"""
WITH RECURSIVE one(src, dst, weight) AS (VALUES {EDGE_VALUES}),
both_ways AS (SELECT src, dst, weight FROM one UNION ALL SELECT dst, src, weight FROM one),
paths(label, sim_label, d, h) AS (
  SELECT DISTINCT src, src, CAST(0 AS DOUBLE), 0 FROM both_ways
  UNION ALL
  SELECT p.label, e.dst, p.d + CAST(e.weight AS DOUBLE), p.h + 1 FROM paths p JOIN both_ways e ON p.sim_label = e.src WHERE p.h < 5
), distances AS (SELECT label, sim_label, round(min(d), 6) AS dist, min(h) AS hops FROM paths GROUP BY ALL)
"""
PART = "SELECT 'part:' || p_partkey AS node_id, p_name, p_brand, p_size, p_type, CASE p_type WHEN 'PROMO' THEN 0.1 WHEN 'STANDARD' THEN 0.3 ELSE 0 END AS d FROM part WHERE p_type IN ('ECONOMY', 'PROMO', 'STANDARD')"


def windowed(nodes: str, by: str) -> str:
    """Classes of two or more by a window minimum."""
    return f"SELECT node_id, eid FROM (SELECT node_id, min(node_id) OVER (PARTITION BY {by}) AS eid, count(*) OVER (PARTITION BY {by}) AS n FROM ({nodes}) x) y WHERE n > 1"


MARKET = "SELECT 'nat:' || n_nationkey AS node_id, min('nat:' || n_nationkey) OVER (PARTITION BY n_regionkey) AS eid FROM nation"
CUSTOMER = f"""SELECT 'cust:' || c_custkey AS node_id, m.eid AS nation, CAST(floor(c_acctbal / 100) AS BIGINT) AS bucket, c_mktsegment
FROM customer JOIN ({MARKET}) m ON m.node_id = 'nat:' || c_nationkey WHERE c_mktsegment IN ('HOUSEHOLD', 'FURNITURE')"""
CUSTOMER_ALL = f"SELECT node_id, min(node_id) OVER (PARTITION BY nation, bucket) AS eid, c_mktsegment FROM ({CUSTOMER}) c"
ORDER = f"""SELECT 'ord:' || o_orderkey AS node_id, c.eid AS customer, strftime(o_orderdate, '%Y-%m') AS month, o_orderpriority AS priority
FROM orders JOIN ({CUSTOMER_ALL}) c ON c.node_id = 'cust:' || o_custkey"""
ORDER_ALL = f"SELECT node_id, min(node_id) OVER (PARTITION BY customer, month, priority) AS eid FROM ({ORDER}) o"
PART_ALL = f"SELECT node_id, min(node_id) OVER (PARTITION BY p_name, p_brand) AS eid FROM ({PART}) p"
LINE_ID = "'line:' || md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(round(l_quantity * 100) AS BIGINT), CAST(round(l_extendedprice * 100) AS BIGINT), CAST(round(l_discount * 100) AS BIGINT), CAST(round(l_tax * 100) AS BIGINT), l_returnflag, l_linestatus, strftime(l_shipdate, '%Y%m%d')))"
LINE = f"""SELECT {LINE_ID} AS node_id, o.eid AS ord, p.eid AS part FROM lineitem
JOIN ({ORDER_ALL}) o ON o.node_id = 'ord:' || l_orderkey JOIN ({PART_ALL}) p ON p.node_id = 'part:' || l_partkey"""


def reach(edges: str) -> str:
    """Closure of a set of edges (a, b) by recursion: node_id, eid."""
    return f"""WITH RECURSIVE edges AS ({edges}), both_ways AS (SELECT a, b FROM edges UNION SELECT b, a FROM edges),
walk(a, b) AS (SELECT a, b FROM both_ways UNION SELECT w.a, e.b FROM walk w JOIN both_ways e ON w.b = e.a)
SELECT a AS node_id, least(a, min(b)) AS eid FROM walk GROUP BY a"""


TWO_KEYS = f"""SELECT node_id AS a, min(node_id) OVER (PARTITION BY p_name, p_brand) AS b FROM ({PART}) p
UNION SELECT node_id, min(node_id) OVER (PARTITION BY p_name, p_size) FROM ({PART}) p"""
SUPPLIER_MATCH = f"""SELECT DISTINCT 'supp:' || s_suppkey AS node_id, m.eid AS nation, CAST(l_quantity AS BIGINT) AS q, p.eid AS part
FROM supplier JOIN ({MARKET}) m ON m.node_id = 'nat:' || s_nationkey JOIN lineitem ON l_suppkey = s_suppkey AND l_quantity = 50
JOIN ({PART_ALL}) p ON p.node_id = 'part:' || l_partkey"""

KIND_OF_RANK = {1: "hyponym", 2: "descriptive"}
BRAND_EDGES = """SELECT p_brand AS src, p_type AS dst, CASE r WHEN 1 THEN 'hyponym' ELSE 'descriptive' END AS kind
FROM (SELECT p_brand, p_type, row_number() OVER (PARTITION BY p_brand ORDER BY count(*) DESC, p_type) AS r FROM part WHERE p_brand IS NOT NULL AND p_type IS NOT NULL GROUP BY p_brand, p_type) t WHERE r <= 2"""
BRAND_PATHS = f"""
WITH RECURSIVE one AS (SELECT src, dst, CASE kind WHEN 'hyponym' THEN 0.3 ELSE 0.6 END AS weight FROM ({BRAND_EDGES}) b),
both_ways AS (SELECT src, dst, weight FROM one UNION ALL SELECT dst, src, weight FROM one),
paths(label, sim_label, d, h) AS (
  SELECT DISTINCT src, src, CAST(0 AS DOUBLE), 0 FROM both_ways
  UNION
  SELECT p.label, e.dst, round(p.d + CAST(e.weight AS DOUBLE), 6), p.h + 1 FROM paths p JOIN both_ways e ON p.sim_label = e.src WHERE p.h < 16
), distances AS (SELECT label, sim_label, min(d) AS dist, min(h) AS hops FROM paths GROUP BY ALL)
"""


def brand_ontology(spark: SparkSession, sf: str, **how) -> Ontology:
    """Labels of ``part``: a brand is a kind of the type that most of its parts have (ties by name), and its second type describes it."""
    sizes = spark.read.parquet(f"{sf}/part.parquet").dropna(subset=["p_brand", "p_type"]).groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))
    ranked = sizes.withColumn("r", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("n"), "p_type"))).where("r <= 2")
    kind = F.when(F.col("r") == 1, KIND_OF_RANK[1]).otherwise(KIND_OF_RANK[2])
    return Ontology.from_df(ranked.select(F.col("p_brand").alias("src"), F.col("p_type").alias("dst"), kind.alias("kind")), **how)


# --- ontology and cost ----------------------------------------------------------------------------
@query(windowed(PART, "p_name, p_brand"))
def q_bisim_classes_part(spark, sf):
    """Flagship: classes of parts that agree on name and brand, types related by the ontology."""
    return classes_of(scope(spark, sf), "part_nb")


@query(BRAND_PATHS + "SELECT label, sim_label, dist, CAST(hops AS INT) AS hops FROM distances")
def q_label_distance(spark, sf):
    """Distances between the brands and types of ``part``."""
    o = brand_ontology(spark, sf)
    return build_label_index(spark, o, o.labels, 100.0).withColumn("dist", F.round("dist", 6))


@query(BRAND_PATHS + "SELECT label, sim_label, dist, CAST(hops AS INT) AS hops FROM distances WHERE dist <= 0.3")
def q_relevant_set(spark, sf):
    """Relevant sets of the brands and types of ``part``."""
    o = brand_ontology(spark, sf)
    return build_label_index(spark, o, o.labels, 0.3).withColumn("dist", F.round("dist", 6))


@query(PATHS + "SELECT label, sim_label, dist, CAST(hops AS INT) AS hops FROM distances WHERE hops <= 2")
def q_relevant_set_hops(spark, sf):
    o = w.ontology()
    return build_label_index(spark, o, o.labels, 2, "hops").withColumn("dist", F.round("dist", 6))


@query(PATHS + "SELECT label, sim_label, dist FROM distances WHERE dist <= 1")
def q_distances_distributed(spark, sf):
    """Bounded relaxation for ontologies beyond the driver."""
    return distances_df(w.ontology().to_df(spark), 1.0).withColumn("dist", F.round("dist", 6))


@query(BRAND_PATHS + ", top AS (SELECT max(dist) AS most FROM distances) SELECT label, sim_label, round(dist / most, 6) AS dist, CAST(hops AS INT) AS hops FROM distances, top")
def q_distance_normalized(spark, sf):
    """Distances over the largest finite one, between the brands and types of ``part``."""
    o = brand_ontology(spark, sf, normalize="max")
    return build_label_index(spark, o, o.labels, 100.0).withColumn("dist", F.round("dist", 6))


@query("SELECT 'part:' || p_partkey AS node_id, p_type AS label FROM part WHERE p_type IN ('ECONOMY', 'PROMO', 'STANDARD')")
def q_candidates_part(spark, sf):
    return candidates(scope(spark, sf), w.KEYS["part_nb"], "p")


@query(f"SELECT node_id AS n_p, 'v:name:' || p_name AS n_n, 'v:brand:' || p_brand AS n_b, p_name AS v_n, p_brand AS v_b, round(d / 3, 6) AS cost FROM ({PART}) p")
def q_match_part(spark, sf):
    return find_matches(scope(spark, sf), w.KEYS["part_nb"]).withColumn("cost", F.round("cost", 6))


@query(f"SELECT round(d / 3, 6) AS cost, count(*) AS n FROM ({PART}) p GROUP BY 1")
def q_match_cost_part(spark, sf):
    return find_matches(scope(spark, sf), w.KEYS["part_nb"]).groupBy(F.round("cost", 6).alias("cost")).agg(F.count("*").alias("n"))


@query(f"SELECT node_id AS n_p, round(d / 3, 6) AS cost FROM ({PART}) p WHERE d / 3 <= 0.05")
def q_theta_filter(spark, sf):
    return find_matches(scope(spark, sf, theta=0.05), w.KEYS["part_nb"]).select("n_p", F.round("cost", 6).alias("cost"))


@query(f"SELECT node_id AS n_c, CASE c_mktsegment WHEN 'FURNITURE' THEN 0.1 ELSE 0 END::DOUBLE AS cost FROM ({CUSTOMER}) c")
def q_match_cost_recursive_customer(spark, sf):
    sc = scope(spark, sf)
    found = find_matches(sc, w.KEYS["customer_mb"], {"market": best_costs(sc, [w.KEYS["market"]])})
    return found.select("n_c", F.round("cost", 6).alias("cost"))


@query(f"SELECT 'ord:' || o_orderkey AS node_id, CASE c.c_mktsegment WHEN 'FURNITURE' THEN 0.0225 ELSE 0 END::DOUBLE AS cost FROM orders JOIN ({CUSTOMER_ALL}) c ON c.node_id = 'cust:' || o_custkey")
def q_match_cost_recursive_order(spark, sf):
    """Costs through two levels of variable nodes."""
    return recursive_costs(scope(spark, sf), w.keys("market", "customer_mb", "order_cmp"))["order"].withColumn("cost", F.round("cost", 6))


@query(f"SELECT 'part:' || p_partkey AS center, count(*) AS n_edges FROM part WHERE p_type IN ('ECONOMY', 'PROMO', 'STANDARD') GROUP BY 1".replace("count(*)", "2 * count(*)"))
def q_match_subgraph(spark, sf):
    k = w.KEYS["part_nb"]
    return match_subgraph(find_matches(scope(spark, sf), k), k).groupBy("center").agg(F.count("*").alias("n_edges"))


# --- exact matching and competitors ---------------------------------------------------------------
@query(f"SELECT p.node_id AS a, q.node_id AS b FROM ({PART}) p JOIN ({PART}) q ON p.p_name = q.p_name AND p.p_brand = q.p_brand AND p.node_id < q.node_id")
def q_pairwise_part(spark, sf):
    """All agreeing pairs, as the pairwise competitor lists them."""
    k = w.KEYS["part_nb"]
    return bisimilar_pairs(signatures(find_matches(scope(spark, sf), k), k), k)


@query(windowed("SELECT 'part:' || p_partkey AS node_id, p_name, p_brand FROM part WHERE p_type = 'ECONOMY'", "p_name, p_brand"))
def q_strict_part(spark, sf):
    return baselines.strict(scope(spark, sf), w.keys("part_nb")).parts["part"]


@query(windowed(PART, "p_name, p_brand"))
def q_pairwise_matcher_part(spark, sf):
    """The pairwise matcher's classes: the same as the exact matcher's."""
    return baselines.pairwise(scope(spark, sf), w.keys("part_nb")).parts["part"]


@query(reach(TWO_KEYS))
def q_part_two_keys_closure(spark, sf):
    return exact.match_entities(scope(spark, sf), w.keys("part_nb", "part_ns")).parts["part"]


REGISTRY["q_part_two_keys_closure"] = (REGISTRY["q_part_two_keys_closure"][0], f"SELECT * FROM ({reach(TWO_KEYS + ' EXCEPT SELECT node_id, node_id FROM (' + PART + ') p')})")


@query(f"SELECT * FROM ({reach(TWO_KEYS + ' EXCEPT SELECT node_id, node_id FROM (' + PART + ') p')})")
def q_naive_chase(spark, sf):
    """The same classes by the plain chase that enforces every key in every round."""
    return chase(scope(spark, sf), w.keys("part_nb", "part_ns"), incremental=False).parts["part"]


@query(f"SELECT * FROM ({reach(TWO_KEYS + ' EXCEPT SELECT node_id, node_id FROM (' + PART + ') p')})")
def q_components_distributed(spark, sf):
    """The same closure by star contraction in Spark."""
    sc = scope(spark, sf)
    edges = None
    for name in ("part_nb", "part_ns"):
        k = w.KEYS[name]
        one = star_edges(signatures(find_matches(sc, k), k), k)
        edges = one if edges is None else edges.unionByName(one)
    return close(edges, mode="spark")


@query(MARKET)
def q_market(spark, sf):
    return classes_of(scope(spark, sf), "market")


@query(windowed(CUSTOMER, "nation, bucket"))
def q_customer_chain(spark, sf):
    return exact.match_entities(scope(spark, sf), w.keys("market", "customer_mb")).parts["customer"]


@query(windowed(ORDER, "customer, month, priority"))
def q_order_chain(spark, sf):
    return exact.match_entities(scope(spark, sf), w.keys("market", "customer_mb", "order_cmp")).parts["order"]


@query(windowed(LINE, "ord, part"))
def q_line_chain(spark, sf):
    return exact.match_entities(scope(spark, sf), w.keys("market", "customer_mb", "order_cmp", "part_nb", "line_op")).parts["line"]


SUPPLIER_EDGES = f"SELECT DISTINCT node_id AS a, min(node_id) OVER (PARTITION BY nation, q, part) AS b FROM ({SUPPLIER_MATCH}) s"


@query(f"SELECT * FROM ({reach(f'SELECT a, b FROM ({SUPPLIER_EDGES}) e WHERE a <> b')})")
def q_supplier_multi_match(spark, sf):
    """Centres with many matches, matched after pruning by blocks of child classes."""
    return exact.match_entities(scope(spark, sf), w.keys("market", "part_nb", "supplier_mp")).parts["supplier"]


@query()
def q_scc_part_supplier(spark, sf):
    """Keys that need each other, to a common fixpoint; tested against union-find."""
    return exact.match_entities(scope(spark, sf), w.keys("market", "part_sup", "supplier_mp")).long()


EVENT = "SELECT 'ev:' || event_id AS node_id, user_id, props FROM events WHERE event_type IN ('click', 'view')"


@query(windowed(EVENT, "user_id, props"))
def q_event_keys(spark, sf):
    return classes_of(scope(spark, sf), "event_up")


DOCUMENT = "SELECT 'doc:' || doc_id AS node_id, * FROM documents WHERE lang IN ('en', 'fr', 'de', 'es')"


@query(windowed(DOCUMENT, "text"))
def q_document_copies(spark, sf):
    return classes_of(scope(spark, sf), "doc_text")


@query(windowed(f"SELECT d.* FROM ({DOCUMENT}) d JOIN labels l USING (doc_id) WHERE l.quality = 1", "text"))
def q_document_quality_literal(spark, sf):
    k = w.quality_key()
    sigs = signatures(find_matches(scope(spark, sf), k), k)
    return close(star_edges(sigs, k))


@query(windowed(DOCUMENT, "lower(substr(text, 1, 60)), source"))
def q_document_prefix(spark, sf):
    return classes_of(scope(spark, sf), "doc_srcprefix")


# --- phases ---------------------------------------------------------------------------------------
@query(f"""WITH ok AS (SELECT l_suppkey, l_partkey, {LINE_ID} AS id FROM lineitem JOIN ({PART_ALL}) p ON p.node_id = 'part:' || l_partkey
JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey WHERE l_quantity = 50)
SELECT 's' AS u, count(DISTINCT l_suppkey) AS n FROM ok UNION ALL SELECT 'l', count(DISTINCT id) FROM ok UNION ALL SELECT 'p', count(DISTINCT l_partkey) FROM ok
UNION ALL SELECT 'm', count(DISTINCT n_nationkey) FROM nation JOIN supplier ON s_nationkey = n_nationkey""")
def q_partial_validation(spark, sf):
    """Sizes of the match sets that trees leave for every node of the supplier key."""
    sets = exact.partial_validate(scope(spark, sf), w.KEYS["supplier_mp"])
    out = None
    for u, frame in sorted(sets.items()):
        one = frame.agg(F.count("*").alias("n")).select(F.lit(u).alias("u"), "n")
        out = one if out is None else out.unionByName(one)
    return out


CHAIN = ("market", "customer_mb", "order_cmp", "part_nb", "line_op")


@query("""WITH o AS (SELECT DISTINCT l_orderkey FROM lineitem), c AS (SELECT DISTINCT c_custkey, c_nationkey FROM o JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey WHERE c_mktsegment IN ('HOUSEHOLD', 'FURNITURE'))
SELECT 'order_cmp' AS key_id, count(*) AS n FROM o UNION ALL SELECT 'part_nb', count(DISTINCT l_partkey) FROM lineitem JOIN part ON p_partkey = l_partkey WHERE p_type IN ('ECONOMY', 'PROMO', 'STANDARD')
UNION ALL SELECT 'customer_mb', count(*) FROM c UNION ALL SELECT 'market', count(DISTINCT c_nationkey) FROM c""")
def q_top_down_sets(spark, sf):
    """Centres that the top-down phase leaves to every key below the line items' key."""
    keys = w.keys(*CHAIN)
    left = exact.top_down(scope(spark, sf), keys, build_dependency(keys), {"line"})
    return _together(f.agg(F.count("*").alias("n")).select(F.lit(name).alias("key_id"), "n") for name, f in left.items() if f is not None)


@query(windowed(LINE, "ord, part"))
def q_line_target(spark, sf):
    """The line items' classes alone, after the top-down phase: the same as without it."""
    return exact.match_entities(scope(spark, sf), w.keys(*CHAIN), targets={"line"}).parts["line"]


@query("SELECT * FROM (VALUES ('supplier_mp', 'm,s', false), ('supplier_mp', 'l,p,s', false), ('customer_mb', 'b,c', true), ('customer_mb', 'c,m', false), ('part_nb', 'b,n,p', true)) t(key_id, nodes, is_constant)")
def q_tree_cover(spark, sf):
    rows = [(k, ",".join(sorted(t.nodes)), t.is_constant) for k in ("supplier_mp", "customer_mb", "part_nb") for t in decompose(w.KEYS[k])[0]]
    return spark.createDataFrame(rows, "key_id string, nodes string, is_constant boolean")


@query(f"SELECT DISTINCT c.node_id, c.eid FROM orders JOIN ({CUSTOMER_ALL}) c ON c.node_id = 'cust:' || o_custkey")
def q_local_view(spark, sf):
    """Classes of customers that orders refer to."""
    sc, k = scope(spark, sf), w.KEYS["order_cmp"]
    keys = w.keys("market", "customer_mb", "order_cmp")
    eg = exact.match_entities(sc, w.keys("market", "customer_mb"))
    return exact.local_view(k, "c", find_matches(sc, k, recursive_costs(sc, KeySet(keys.keys[:2]))), eg)


@query(f"SELECT node_id AS center FROM (SELECT node_id, count(*) OVER (PARTITION BY nation) AS n FROM ({CUSTOMER}) c) WHERE n > 1")
def q_blocks(spark, sf):
    """Customers that share their nation's class with another one: what the variable tree leaves."""
    sc = scope(spark, sf)
    return exact.blocks(sc, w.KEYS["customer_mb"], exact.match_entities(sc, w.keys("market")))


@query(f"SELECT node_id AS center FROM (SELECT node_id, count(*) OVER (PARTITION BY bucket) AS n FROM ({CUSTOMER}) c) WHERE n > 1")
def q_prune_unique(spark, sf):
    """Customers whose constant tree agrees with another one's."""
    return exact.prune_unique(scope(spark, sf), w.KEYS["customer_mb"])


@query(f"SELECT count(*) AS candidates, count(*) FILTER (n > 1) AS left_over FROM (SELECT count(*) OVER (PARTITION BY bucket) AS n FROM ({CUSTOMER}) c)")
def q_early_stop_counts(spark, sf):
    """Centres before and after pruning."""
    sc, k = scope(spark, sf), w.KEYS["customer_mb"]
    n = candidates(sc, k, "c").agg(F.count("*").alias("candidates"))
    return n.join(exact.prune_unique(sc, k).agg(F.count("*").alias("left_over")))


@query(f"SELECT 'part' AS entity, eid, list_sort(list(node_id)) AS members FROM ({windowed(PART, 'p_name, p_brand')}) GROUP BY eid".replace("list_sort(list(node_id))", "array_to_string(list_sort(list(node_id)), ',')"))
def q_entity_hyperedges(spark, sf):
    eg = EntityGraph({"part": classes_of(scope(spark, sf), "part_nb")})
    return eg.hyperedges().withColumn("members", F.array_join("members", ","))


@query(f"SELECT DISTINCT 'line' AS src, coalesce(c.eid, 'part:' || l_partkey) AS dst, 'supp:' || l_suppkey AS rel FROM lineitem LEFT JOIN ({windowed(PART, 'p_name, p_brand')}) c ON c.node_id = 'part:' || l_partkey")
def q_quotient_edges(spark, sf):
    """Which suppliers sell which part entity: edges of lines with both ends replaced by entities."""
    sc = scope(spark, sf)
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").select(F.lit("line").alias("src"), F.concat(F.lit("part:"), F.col("l_partkey").cast("string")).alias("dst"), F.concat(F.lit("supp:"), F.col("l_suppkey").cast("string")).alias("rel"))
    return quotient_edges(lines, classes_of(sc, "part_nb"))


@query(f"SELECT 'part_nb' AS key_id, min(node_id) AS v, max(node_id) AS v2, count(*) AS n_eids FROM ({PART}) p GROUP BY p_name, p_brand HAVING count(*) > 1")
def q_validate_violations(spark, sf):
    """Violations when every part is its own entity."""
    return validate(scope(spark, sf), w.keys("part_nb"))


@query("SELECT 'x' AS key_id, 'x' AS v, 'x' AS v2, CAST(0 AS BIGINT) AS n_eids WHERE false")
def q_validate_result(spark, sf):
    """The exact matcher's result violates nothing."""
    sc = scope(spark, sf)
    return validate(sc, w.keys("part_nb", "part_ns"), exact.match_entities(sc, w.keys("part_nb", "part_ns")).parts)


@query(f"SELECT 'part_nb' AS key_id, (SELECT count(*) FROM ({PART}) p) AS n, CAST(0 AS INT) AS rank")
def q_leaf_candidates(spark, sf):
    dag = build_dependency(w.keys("part_nb"))
    return candidates(scope(spark, sf), w.KEYS["part_nb"], "p").agg(F.count("*").alias("n")).select(F.lit("part_nb").alias("key_id"), "n", F.lit(dag.rank["part_nb"]).alias("rank"))


CENTERS = {
    "part": "part WHERE p_type IN ('ECONOMY', 'PROMO', 'STANDARD')", "nation": "nation", "customer": "customer WHERE c_mktsegment IN ('HOUSEHOLD', 'FURNITURE')", "orders": "orders",
    "lineitem": "lineitem", "supplier": "supplier", "events": "events WHERE event_type IN ('click', 'view')", "documents": "documents WHERE lang IN ('en', 'fr', 'de', 'es')",
}


@query("SELECT key_id, rank, n FROM (VALUES ('line_op', 0, 'lineitem'), ('supplier_mp', 0, 'supplier'), ('event_up', 0, 'events'), ('doc_text', 0, 'documents'), ('doc_srcprefix', 0, 'documents'), ('order_cmp', 1, 'orders'), ('part_nb', 1, 'part'), ('part_ns', 1, 'part'), ('customer_mb', 2, 'customer'), ('market', 3, 'nation')) t(key_id, rank, source) JOIN ("
       + " UNION ALL ".join(f"SELECT '{t}' AS source, count(*) AS n FROM {rows}" for t, rows in CENTERS.items()) + ") c USING (source)")
def q_dependency_ranks(spark, sf):
    """Ranks of ten keys, with the centres that each has in the tables."""
    sc, ks = scope(spark, sf), w.keys(*w.KS10)
    counts = _together(candidates(sc, k, k.center.id).agg(F.count("*").alias("n")).select(F.lit(k.key_id).alias("key_id"), "n") for k in ks)
    return build_dependency(ks).to_df(spark).select("key_id", "rank").join(counts, "key_id")


# --- reasoning ------------------------------------------------------------------------------------
ATTRIBUTES = (("name", "p_name"), ("brand", "p_brand"), ("size", "p_size"))
PART_KEYS = PATHS + ", keys AS (" + " UNION ALL ".join(
    f"SELECT DISTINCT p_type AS label, {m} AS mask, p_type || '_{m}' AS key_id FROM part WHERE p_type IS NOT NULL AND {' AND '.join(f'{c} IS NOT NULL' for c in cols)} GROUP BY p_type, {', '.join(cols)} HAVING count(*) > 1"
    for m in range(1, 8) for cols in [[c for i, (_, c) in enumerate(ATTRIBUTES) if m >> i & 1]]
) + """), near AS (SELECT label, sim_label FROM distances WHERE dist <= 0.3 UNION SELECT label, label FROM keys),
pairs AS (SELECT a.key_id AS small, b.key_id AS large, bit_count(a.mask) AS bits, a.mask & b.mask = a.mask AND NOT EXISTS (
SELECT 1 FROM near n WHERE n.label = b.label AND NOT EXISTS (SELECT 1 FROM near m WHERE m.label = a.label AND m.sim_label = n.sim_label)) AS embedded FROM keys a JOIN keys b ON a.key_id <> b.key_id)
"""


def part_keys(spark: SparkSession, sf: str) -> KeySet:
    """Keys over ``part`` that merge something: for every type the sets of attributes on which two of its parts agree."""
    columns = [c for _, c in ATTRIBUTES]
    parts = spark.read.parquet(f"{sf}/part.parquet").dropna(subset=["p_type"]).groupBy("p_type", *columns).agg(F.count("*").alias("n"))
    masks = [F.struct(F.lit(m).alias("mask"), *[F.when(F.lit(bool(m >> i & 1)), F.col(c)).alias(c) for i, c in enumerate(columns)]) for m in range(1, 8)]
    whole = reduce(lambda a, b: a & b, [((F.col("x.mask").bitwiseAND(1 << i)) == 0) | F.col(f"x.{c}").isNotNull() for i, c in enumerate(columns)])
    seen = parts.select("p_type", "n", F.explode(F.array(*masks)).alias("x")).where(whole).groupBy("p_type", "x").agg(F.sum("n").alias("n")).where("n > 1")
    rows = sorted((r["p_type"], r["mask"]) for r in seen.select("p_type", "x.mask").distinct().collect())

    def text(label: str, mask: int) -> str:
        used = [a for i, (a, _) in enumerate(ATTRIBUTES) if mask >> i & 1]
        return f"{label}_{mask}: *p:{label}(part); " + "; ".join(f"!{a}:{a}" for a in used) + "; " + "; ".join(f"p -has_{a}-> {a}" for a in used)

    return KeySet(tuple(parse_key(text(*r)) for r in rows))


@query(PART_KEYS + "SELECT small, large, embedded FROM pairs")
def q_embedding(spark, sf):
    """Which keys of ``part`` are embedded in which: fewer attributes, and a type whose relevant set holds the other's."""
    ks, o = part_keys(spark, sf), w.ontology()
    return spark.createDataFrame([(x.key_id, y.key_id, reason.is_embedded(x, y, o)) for x in ks for y in ks if x is not y], "small string, large string, embedded boolean")


@query(PART_KEYS + "SELECT k.key_id, min_by(p.small, lpad(CAST(p.bits AS VARCHAR), 2, '0') || p.small) AS by_key FROM keys k LEFT JOIN pairs p ON p.large = k.key_id AND p.embedded GROUP BY k.key_id")
def q_implication(spark, sf):
    """For every key of ``part`` the smallest other one that implies it."""
    ks, o = part_keys(spark, sf), w.ontology()
    rows = [(k.key_id, x.key_id if (x := reason.implies(ks, k, o)) else None) for k in ks]
    return spark.createDataFrame(rows, "key_id string, by_key string")


@query(PART_KEYS + "SELECT key_id FROM keys WHERE key_id NOT IN (SELECT large FROM pairs WHERE embedded)")
def q_minimal_cover(spark, sf):
    """Of the keys of ``part`` those that follow from no other."""
    cover = reason.minimal_cover(part_keys(spark, sf), w.ontology())
    return spark.createDataFrame([(k.key_id,) for k in cover], "key_id string")


@query("""SELECT c_nationkey AS nation, c_mktsegment AS segment, term, CASE kind WHEN 'n' THEN CAST(c_nationkey AS VARCHAR) ELSE c_mktsegment END AS const, n
FROM (SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer WHERE c_nationkey IS NOT NULL AND c_mktsegment IS NOT NULL GROUP BY ALL) g,
(VALUES ('c.nation', 'n'), ('m.key', 'n'), ('s.nation', 'n'), ('c.segment', 's'), ('o.segment', 's')) t(term, kind)""")
def q_closure(spark, sf):
    """Constants that follow through equalities of attributes from each nation and segment that customers have."""

    def follow(nation: str, segment: str) -> dict[str, str]:
        given = [Literal.constant("c", "nation", nation), Literal.constant("c", "segment", segment)]
        equal = [Literal.variable("c", "nation", "m", "key"), Literal.variable("m", "key", "s", "nation"), Literal.variable("c", "segment", "o", "segment")]
        return {f"{n}.{a}": v for (n, a), v in LiteralClosure([*given, *equal]).constants().items()}

    held = spark.read.parquet(f"{sf}/customer.parquet").dropna(subset=["c_nationkey", "c_mktsegment"]).groupBy(F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("n"))
    constants = F.udf(follow, "map<string,string>")(F.col("nation").cast("string"), "segment")
    return held.select("nation", "segment", "n", F.explode(constants).alias("term", "const")).select("nation", "segment", "term", "const", "n")


@query("SELECT 'part_nb' AS key_id, CAST(1 AS BIGINT) AS matches UNION ALL SELECT 'market', CAST(1 AS BIGINT)")
def q_witness(spark, sf):
    """Every key of a satisfiable set has a match in the witness graph."""
    from semkeys.sources.graph import PropertyGraph

    ks = w.keys("part_nb", "market")
    g = PropertyGraph.from_frames(*reason.witness_graph(spark, ks))
    sc = Scope(g, w.ontology())
    out = None
    for k in ks:
        one = find_matches(sc, k).agg(F.count("*").alias("matches")).select(F.lit(k.key_id).alias("key_id"), "matches")
        out = one if out is None else out.unionByName(one)
    return out


# --- budgets --------------------------------------------------------------------------------------
STEPS = f"""SELECT greatest(d / 3, first_value(d / 3) OVER o) AS cost, row_number() OVER o AS r FROM ({PART}) p
WINDOW o AS (PARTITION BY p_name, p_brand ORDER BY d, node_id)"""
PART_SIZE = "(SELECT count(*) + count(DISTINCT p_name) + count(DISTINCT p_brand) FROM part)"


@query(f"SELECT count(*) AS steps, round(sum(cost), 6) AS step_cost, {PART_SIZE} AS nodes, round(count(*) * sum(cost) / {PART_SIZE}, 6) AS cost FROM ({STEPS}) s WHERE r > 1")
def q_chase_cost(spark, sf):
    sc, k = scope(spark, sf), w.KEYS["part_nb"]
    n = budget.graph_size(sc, w.keys("part_nb"))
    s = chase_sequence(sc, k, find_matches(sc, k)).agg(F.count("*").alias("steps"), F.sum("cost").alias("c"))
    return s.select("steps", F.round("c", 6).alias("step_cost"), F.lit(n).cast("long").alias("nodes"), F.round(F.col("steps") * F.col("c") / n, 6).alias("cost"))


@query(f"SELECT round((SELECT count(*) FROM ({PART}) p) * 0.1 / {PART_SIZE}, 6) AS paper, round((SELECT count(*) FROM ({PART}) p) * (SELECT count(*) FROM ({PART}) p) * 0.1 / {PART_SIZE}, 4) AS safe")
def q_cost_upper_bound(spark, sf):
    """Estimates of a key's cost before it is enforced, as printed and as a real bound."""
    sc, k = scope(spark, sf), w.KEYS["part_nb"]
    n, m = budget.graph_size(sc, w.keys("part_nb")), find_matches(sc, k)
    top = upper_bound(sc, k, m)
    c = m.agg(F.count_distinct("n_p").alias("c"))
    return c.select(F.round(F.col("c") * top / n, 6).alias("paper"), F.round(F.col("c") * F.col("c") * top / n, 4).alias("safe"))


@query("""WITH c AS (SELECT p_brand, count(*) AS n FROM part WHERE p_brand IS NOT NULL GROUP BY p_brand), o AS (SELECT *, row_number() OVER (ORDER BY n, p_brand) AS r FROM c WHERE n < (SELECT avg(n) FROM c))
SELECT CAST((a.r + 1) // 2 AS INT) AS win, a.p_brand AS picked, CAST(b.n AS DOUBLE) AS next_low FROM o a LEFT JOIN o b ON b.r = (a.r + 1) // 2 * 2 + 1""")
def q_beam_choice(spark, sf):
    """Windows of a beam of two over the brands' numbers of parts, below their mean."""
    sizes = spark.read.parquet(f"{sf}/part.parquet").where("p_brand is not null").groupBy("p_brand").agg(F.count("*").alias("n"))
    costs, rows, low, win = {(r["p_brand"],): float(r["n"]) for r in sizes.collect()}, [], 0.0, 0
    high = sum(costs.values()) / max(len(costs), 1)
    while low is not None:
        picked, low = budget.select_beam(costs, low, high, 2)
        win += 1
        rows += [(win, c[0], low) for c in picked]
        costs = {c: n for c, n in costs.items() if c not in picked}
    return spark.createDataFrame(rows, "win int, picked string, next_low double")


@query(windowed(PART, "p_name, p_brand"))
def q_budget_unbounded(spark, sf):
    """With an infinite budget and unit costs the search is the exact matcher."""
    return budget.match_within(scope(spark, sf), w.keys("part_nb"), float("inf"), 2, unit_cost=True).entities.parts["part"]


@query("SELECT CAST(0 AS BIGINT) AS merges, CAST(0 AS DOUBLE) AS cost")
def q_budget_zero(spark, sf):
    """A budget below the only key's cost enforces nothing."""
    r = budget.match_within(scope(spark, sf), w.keys("part_nb"), 0.0, 2)
    return spark.createDataFrame([(r.merges, r.cost)], "merges long, cost double")


@query()
def q_budget_result(spark, sf):
    """The best chase of a recursive set within a budget, by all three budgeted matchers."""
    sc, ks = scope(spark, sf), w.keys("market", "customer_mb", "part_nb")
    nodes = budget.graph_size(sc, ks)
    rows = [(n, "+".join("+".join(c) for c in r.applied), r.merges, float(round(r.cost, 6)), r.expansions) for n, r in (("two-phase", budget.match_within(sc, ks, 5.0, n_nodes=nodes)), ("pairwise", baselines.budget_pairwise(sc, ks, 5.0, n_nodes=nodes)), ("strict", baselines.budget_strict(sc, ks, 5.0)))]
    return spark.createDataFrame(rows, "method string, applied string, merges long, cost double, expansions int")


@query(f"SELECT count(*) - count(DISTINCT eid) AS merges FROM ({reach(TWO_KEYS + ' EXCEPT SELECT node_id, node_id FROM (' + PART + ') p')})")
def q_budget_overlap(spark, sf):
    """Merges of two keys that agree on some pairs: each merge counts once, whichever key makes it."""
    r = budget.match_within(scope(spark, sf), w.keys("part_nb", "part_ns"), float("inf"))
    return spark.createDataFrame([(r.merges,)], "merges long")


# --- measures, mining, injection ------------------------------------------------------------------
@query("""WITH t AS (SELECT count(*) AS n FROM documents GROUP BY text), f AS (SELECT lower(substr(text, 1, 60)) AS k, source, count(*) AS n FROM documents GROUP BY 1, 2),
b AS (SELECT count(*) AS n FROM documents GROUP BY text, lower(substr(text, 1, 60)), source),
s AS (SELECT (SELECT sum(n * (n - 1) // 2) FROM b) AS common, (SELECT sum(n * (n - 1) // 2) FROM f) AS found, (SELECT sum(n * (n - 1) // 2) FROM t) AS truth)
SELECT CAST(common AS BIGINT) AS common, CAST(found AS BIGINT) AS found, CAST(truth AS BIGINT) AS truth, round(common / found, 6) AS precision, round(common / truth, 6) AS recall FROM s""")
def q_pair_metrics(spark, sf):
    """Prefix-and-source classes of documents against exact copies, from class sizes."""
    sc = scope(spark, sf)
    return metrics.partition_metrics(classes_of(sc, "doc_srcprefix"), classes_of(sc, "doc_text")).withColumn("precision", F.round("precision", 6)).withColumn("recall", F.round("recall", 6))


INJECT = """SELECT p_partkey AS a, p_partkey + 1000000000 AS b, (p_partkey * 2654435761) % 1000 % 2 = 0 AS is_match FROM part WHERE (p_partkey * 2654435761) % 100 < 5"""


@query(INJECT)
def q_inject(spark, sf):
    """Examples of the duplicate injector for part."""
    return learning.inject_duplicates(spark.read.parquet(f"{sf}/part.parquet"), "part", w.ontology())[1]


@query("""SELECT p_partkey + 1000000000 AS p_partkey, CASE WHEN (p_partkey * 2654435761) % 1000 % 2 = 0 OR (p_partkey * 2654435761) % 4099 % 2 = 0 THEN p_name ELSE 'x' || p_name END AS p_name,
CAST(CASE WHEN (p_partkey * 2654435761) % 1000 % 2 = 0 AND (p_partkey * 2654435761) % 10007 % 100 < 50 THEN p_size + 1 ELSE p_size END AS INT) AS p_size
FROM part WHERE (p_partkey * 2654435761) % 100 < 5""")
def q_inject_rows(spark, sf):
    """The injected rows of part, without their relabelled types."""
    return learning.inject_duplicates(spark.read.parquet(f"{sf}/part.parquet"), "part", w.ontology())[0].select("p_partkey", "p_name", "p_size")


FALSE_MATCH = f"""WITH ex AS ({INJECT}), n AS (SELECT count(*) FILTER (is_match) AS pos, count(*) FILTER (NOT is_match) AS neg, count(*) FILTER (NOT is_match AND (a * 2654435761) % 4099 % 2 = 0) AS fp FROM ex)
SELECT pos, neg, fp, coalesce(CAST(fp AS DOUBLE) / nullif(neg, 0), 0) AS fpr FROM n"""


def copies(percent: int = 5) -> str:
    """The injected parts, given ``distances``: a, is_match, la and lb (labels of original and copy), strange, name and brand."""
    return f"""reach AS (SELECT label, list_sort(list(sim_label)) AS l FROM distances WHERE hops <= 3 GROUP BY label), ring AS (SELECT label, list_sort(list(sim_label)) AS l FROM distances WHERE hops BETWEEN 2 AND 3 GROUP BY label),
hashed AS (SELECT *, p_partkey * 2654435761 AS h, (p_partkey * 2654435761) % 1000 % 2 = 0 AS is_match, (p_partkey * 2654435761) % 1000 % 2 <> 0 AND (p_partkey * 2654435761) % 4099 % 2 = 0 AS strange FROM part WHERE (p_partkey * 2654435761) % 100 < {percent}),
copies AS (SELECT p_partkey AS a, is_match, strange, p_type AS la, CASE WHEN is_match THEN r.l[h % 7919 % len(r.l) + 1] WHEN strange THEN f.l[h % 7919 % len(f.l) + 1] ELSE p_type END AS lb,
CASE WHEN is_match OR strange THEN p_name ELSE 'x' || p_name END AS name, CASE WHEN is_match OR strange THEN p_brand ELSE 'x' || p_brand END AS brand FROM hashed JOIN reach r ON r.label = p_type JOIN ring f ON f.label = p_type)"""


@query(FALSE_MATCH)
def q_fpr(spark, sf):
    """False-positive rate of part_nb on injected examples at three hops: false copies of another type come through."""
    parts, ex = _injected(spark, sf, ("part_nb",), {"part": "part"})
    return metrics.pair_metrics(ex, parts["part"]).select("pos", "neg", F.coalesce("fp", F.lit(0)).cast("long").alias("fp"), F.coalesce("fpr", F.lit(0.0)).alias("fpr"))


def _injected(spark, sf, names, tables=None, alpha=3, theta=1.0, run=exact.match_entities):
    base = scope(spark, sf, alpha=alpha, alpha_unit="hops", theta=theta)
    o = w.ontology(normalize="max")
    graph, ex = learning.injected_graph(spark, base.graph, o, tables)
    return run(base.with_(graph=graph, ontology=o), w.keys(*names)).parts, ex


@query()
def q_type_report(spark, sf):
    """Precision, recall and F1 per entity type on injected duplicates (W12)."""
    parts, ex = _injected(spark, sf, ("market", "part_nb", "part_ns", "customer_mb", "order_cmp"))
    return metrics.type_report(ex.where("entity <> 'supplier'"), {k: v for k, v in parts.items() if k in ("part", "customer", "order")})


@query("""SELECT 'part' AS kind, count(*) AS entities, CAST(3 * count(*) AS BIGINT) AS triples, count(DISTINCT p_type) AS labels FROM part
UNION ALL SELECT 'order', count(*), 3 * count(*), 1 FROM orders UNION ALL SELECT 'line', count(*), 3 * count(*), 1 FROM lineitem UNION ALL SELECT 'nation', count(*), count(*), 1 FROM nation""")
def q_profile(spark, sf):
    g = from_tables(spark, sf)
    return metrics.profile(replace(g, views={k: g.views[k] for k in ("part", "order", "line", "nation")}))


@query(f"""WITH ex AS ({INJECT}), f AS (SELECT is_match, unnest(['has_name', 'has_brand', 'has_size']) AS rel,
unnest([is_match, is_match, NOT (is_match AND (a * 2654435761) % 10007 % 100 < 50)]) AS same FROM ex)
SELECT rel, count(*) FILTER (same AND is_match) AS true_pairs, count(*) FILTER (same) AS all_pairs FROM f GROUP BY rel""")
def q_mined_key_support(spark, sf):
    """How many example pairs agree on each relation: what support and confidence come from."""
    g = from_tables(spark, sf)
    graph, ex = learning.injected_graph(spark, g, w.ontology(), {"part": "part"}, far=False)
    facts = learning.agreement_facts(graph.views["part"], ex)
    every = F.array(*[F.lit(r) for r in ("has_name", "has_brand", "has_size")])
    seen = facts.select("is_match", F.explode(every).alias("rel"), "agreed")
    same = F.array_contains("agreed", F.col("rel"))
    return seen.groupBy("rel").agg(F.sum((same & F.col("is_match")).cast("long")).alias("true_pairs"), F.sum(same.cast("long")).alias("all_pairs"))


@query("SELECT 'mined_part_has_name' AS key_id, CAST(1 AS DOUBLE) AS support, CAST(1 AS DOUBLE) AS confidence UNION ALL SELECT 'mined_part_has_brand', 1, 1")
def q_mined_keys(spark, sf):
    """Level-wise mining on injected pairs: the constants that no true copy changed (W13)."""
    sc = scope(spark, sf)
    graph, ex = learning.injected_graph(spark, sc.graph, w.ontology(), {"part": "part"}, far=False)
    found = learning.mine_keys(sc.with_(graph=graph), "part", "ECONOMY", "part", ex)
    return spark.createDataFrame([(k.key_id, float(s), float(c)) for k, s, c in found], "key_id string, support double, confidence double")


@query(f"""WITH RECURSIVE e AS ({BRAND_EDGES}),
below(x, top) AS (SELECT dst, dst FROM e WHERE kind = 'hyponym' UNION SELECT e.src, b.top FROM below b JOIN e ON e.dst = b.x AND e.kind = 'hyponym')
SELECT top AS entity, x AS label FROM below UNION SELECT b.top, e.dst FROM below b JOIN e ON e.src = b.top AND e.kind <> 'hyponym' UNION SELECT b.top, e.src FROM below b JOIN e ON e.dst = b.top AND e.kind <> 'hyponym'""")
def q_mining_labels(spark, sf):
    """Types of ``part`` that brands are kinds of, with the brands that may stand for them."""
    rows = [(top, label) for top, labels in learning.mining_labels(brand_ontology(spark, sf)).items() for label in labels]
    return spark.createDataFrame(rows, "entity string, label string")


@query("""WITH g AS (SELECT p_size, p_name, p_brand, count(*) AS n FROM part GROUP BY ALL), s AS (SELECT p_size, sum(n) AS r, max(n) AS m FROM g GROUP BY p_size)
SELECT CAST(p_size AS VARCHAR) AS size, true AS is_key FROM s WHERE m = 1 AND r >= 0.02 * (SELECT count(*) FROM part)""")
def q_conditional_keys(spark, sf):
    """Sizes within which name and brand identify a part, of at least 2 % of rows."""
    rows = spark.read.parquet(f"{sf}/part.parquet")
    found = baselines.mine_conditional_keys(rows, ["p_name", "p_brand", "p_size"], 0.02, 3)
    return spark.createDataFrame([(c[1], True) for c, k in found if c and c[0] == "p_size" and set(k) == {"p_name", "p_brand"}], "size string, is_key boolean")


@query("""WITH a AS (SELECT * FROM part WHERE p_partkey % 2 = 0), b AS (SELECT * FROM part WHERE p_partkey % 2 = 1)
SELECT CAST(a.p_partkey AS VARCHAR) AS a, CAST(b.p_partkey AS VARCHAR) AS b FROM a JOIN b USING (p_type, p_name, p_brand, p_size)""")
def q_link_by_keys(spark, sf):
    """Linking two halves of part on an unconditional key, types equal."""
    rows = spark.read.parquet(f"{sf}/part.parquet").withColumn("id", F.col("p_partkey").cast("string"))
    return baselines.link_by_keys(rows.where("p_partkey % 2 = 0"), rows.where("p_partkey % 2 = 1"), [(None, ("p_name", "p_brand", "p_size"))], "id", "p_type")


RANK_EDGES = "SELECT 'supp:' || s_suppkey AS src, 'nat:' || s_nationkey AS dst FROM supplier UNION ALL SELECT 'nat:' || n_nationkey, 'reg:' || n_regionkey FROM nation UNION ALL SELECT 'reg:' || n_regionkey, 'nat:' || n_nationkey FROM nation"


def _rank_round(k: int) -> str:
    return f"""r{k} AS (SELECT coalesce(f.id, s.id) AS id, 0.85 * coalesce(f.v, 0) + 0.15 * coalesce(s.v, 0) AS v FROM
(SELECT l.dst AS id, sum(r.v / l.n) AS v FROM l JOIN r{k - 1} r ON r.id = l.src GROUP BY l.dst) f FULL JOIN s ON s.id = f.id)"""


@query(f"WITH e AS ({RANK_EDGES}), l AS (SELECT src, dst, count(*) OVER (PARTITION BY src) AS n FROM e), s AS (SELECT 'supp:' || s_suppkey AS id, CAST(1 AS DOUBLE) / (SELECT count(*) FROM supplier) AS v FROM supplier), r0 AS (SELECT id, v FROM s), " + ", ".join(_rank_round(k) for k in (1, 2, 3)) + " SELECT id AS node_id, round(v, 9) AS rank FROM r3")
def q_personalized_pagerank(spark, sf):
    """Three rounds from all suppliers through nations and regions."""
    s = spark.read.parquet(f"{sf}/supplier.parquet")
    n = spark.read.parquet(f"{sf}/nation.parquet")
    name = lambda p, c: F.concat(F.lit(p), F.col(c).cast("string"))
    edges = s.select(name("supp:", "s_suppkey").alias("src"), name("nat:", "s_nationkey").alias("dst")).unionByName(n.select(name("nat:", "n_nationkey").alias("src"), name("reg:", "n_regionkey").alias("dst"))).unionByName(n.select(name("reg:", "n_regionkey").alias("src"), name("nat:", "n_nationkey").alias("dst")))
    return baselines.personalized_pagerank(edges, s.select(name("supp:", "s_suppkey").alias("node_id")), rounds=3).withColumn("rank", F.round("rank", 9))


@query()
def q_propagation_aligner(spark, sf):
    """Injected copies of customers that the aligner finds from seed nations, accepted at 0.85."""
    base = from_tables(spark, sf)
    graph, _ = learning.injected_graph(spark, base, w.ontology(), {"customer": "customer"})
    edges = replace(graph, views={k: graph.views[k] for k in ("customer", "nation")}).all_edges().where("rel <> 'has_bucket'")
    seeds = edges.where("rel = 'in_region'").select(F.col("src").alias("a"), F.col("src").alias("b"))
    return baselines.align(edges, seeds, replace(graph, views={"customer": graph.views["customer"]}).nodes())


# --- other tables ---------------------------------------------------------------------------------
SIGNS = "array_to_string(list_transform(embedding[1:8], lambda x: CASE WHEN x < 0 THEN '-' ELSE '+' END), '')"


@query(windowed(f"SELECT 'vec:' || vec_id AS node_id, label, {SIGNS} AS signs FROM embeddings", "label, signs"))
def q_vector_sign_keys(spark, sf):
    return classes_of(scope(spark, sf), "vec_sig")


@query("SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")
def q_page_links(spark, sf):
    return spark.read.parquet(f"{sf}/pages.parquet").select("page_id", F.explode(values.extract_links(F.col("html"))).alias("href"))


@query("SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def q_page_hosts(spark, sf):
    return spark.read.parquet(f"{sf}/pages.parquet").groupBy(values.host_of(F.col("url")).alias("host")).agg(F.count("*").alias("n"))


@query("SELECT role, next_role, count(*) AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next_role FROM conversations) WHERE next_role IS NOT NULL GROUP BY ALL")
def q_conversation_roles(spark, sf):
    t = spark.read.parquet(f"{sf}/conversations.parquet")
    nxt = t.select("role", F.lead("role").over(Window.partitionBy("conv_id").orderBy("turn")).alias("next_role"))
    return nxt.where("next_role is not null").groupBy("role", "next_role").agg(F.count("*").alias("n"))


# --- time -----------------------------------------------------------------------------------------
@query("""SELECT l.l_orderkey, l.l_linenumber, l.l_partkey, l.l_suppkey, o.o_orderdate AS last_order
FROM (SELECT lineitem.*, o_custkey AS cust FROM lineitem JOIN orders ON o_orderkey = l_orderkey) l ASOF LEFT JOIN orders o ON o.o_custkey = l.cust AND l.l_shipdate >= o.o_orderdate""")
def q_asof_order_ship(spark, sf):
    """The customer's last order date at or before each ship date."""
    o = spark.read.parquet(f"{sf}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderdate")
    li = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    left = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("o_custkey", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    right = o.select("o_custkey", "o_orderdate", F.col("o_orderdate").alias("last_order"))
    return relational.asof_join(left, right, ["o_custkey"], "l_shipdate", "o_orderdate", ["last_order"]).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "last_order")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
def q_interval_events(spark, sf):
    """Pairs of one user's events at most an hour apart."""
    e = spark.read.parquet(f"{sf}/events.parquet")
    a = e.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"))
    b = e.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    return relational.interval_join(a, b, ["user_id"], "ta", "tb", 3600).where("a < b").select("a", "b")


@query("""SELECT user_id, CAST(max(session) AS BIGINT) AS sessions FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM (
SELECT user_id, ts, event_id, CASE WHEN lag(ts) OVER w IS NULL OR epoch_us(ts) - epoch_us(lag(ts) OVER w) > 21600000000 THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))) GROUP BY user_id""")
def q_session_events(spark, sf):
    e = spark.read.parquet(f"{sf}/events.parquet").select("user_id", "ts", "event_id")
    return relational.sessions(e, ["user_id"], "ts", 21600).groupBy("user_id").agg(F.max("session").cast("long").alias("sessions"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def q_tumbling_classes(spark, sf):
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("SELECT strftime(d, '%Y-%m-%d') AS day, count(*) AS n FROM (SELECT date_trunc('day', ts) - to_days(k) AS d FROM events, range(2) r(k)) GROUP BY 1".replace("to_days(k)", "to_days(CAST(k AS INT))"))
def q_sliding_classes(spark, sf):
    """Two-day windows that start every day."""
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n")


# --- relational surface ---------------------------------------------------------------------------
@query("SELECT p_type, p_brand, CAST(grouping(p_type) * 2 + grouping(p_brand) AS BIGINT) AS grouping, count(*) AS n FROM part GROUP BY CUBE (p_type, p_brand)")
def q_cube_classes(spark, sf):
    return relational.cube_stats(spark.read.parquet(f"{sf}/part.parquet"), ["p_type", "p_brand"], F.count("*").alias("n"))


@query("SELECT coalesce(n_regionkey, -1) AS n_regionkey, coalesce(c_nationkey, -1) AS c_nationkey, CAST(grouping(n_regionkey) * 2 + grouping(c_nationkey) AS BIGINT) AS grouping, count(*) AS n FROM customer JOIN nation ON n_nationkey = c_nationkey GROUP BY ROLLUP (n_regionkey, c_nationkey)")
def q_rollup_market(spark, sf):
    c, n = spark.read.parquet(f"{sf}/customer.parquet"), spark.read.parquet(f"{sf}/nation.parquet")
    return relational.rollup_stats(c.join(n, c.c_nationkey == n.n_nationkey), ["n_regionkey", "c_nationkey"], F.count("*").alias("n")).fillna(-1)


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def q_grouping_sets(spark, sf):
    o = spark.read.parquet(f"{sf}/orders.parquet")
    return o.groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query(f"SELECT eid, count(*) AS n FROM ({windowed(PART, 'p_name, p_brand')}) GROUP BY eid ORDER BY n DESC, eid LIMIT 10")
def q_topk_classes(spark, sf):
    """The ten largest classes."""
    sizes = classes_of(scope(spark, sf), "part_nb").groupBy("eid").agg(F.count("*").alias("n"))
    return relational.top_k(sizes, 10, F.desc("n"), "eid")


@query("""SELECT 'both' AS part, count(*) AS n FROM (SELECT p_name FROM part WHERE p_type = 'ECONOMY' INTERSECT SELECT p_name FROM part WHERE p_type = 'LARGE')
UNION ALL SELECT 'either', count(*) FROM (SELECT p_name FROM part WHERE p_type = 'ECONOMY' UNION SELECT p_name FROM part WHERE p_type = 'LARGE')
UNION ALL SELECT 'rest', count(*) FROM (SELECT p_brand FROM part WHERE p_type = 'ECONOMY' EXCEPT ALL SELECT p_brand FROM part WHERE p_type = 'LARGE')""")
def q_setops_matchsets(spark, sf):
    p = spark.read.parquet(f"{sf}/part.parquet")
    a, b = p.where("p_type = 'ECONOMY'"), p.where("p_type = 'LARGE'")
    named = {"both": a.select("p_name").intersect(b.select("p_name")), "either": a.select("p_name").union(b.select("p_name")).distinct(), "rest": a.select("p_brand").exceptAll(b.select("p_brand"))}
    out = None
    for k, d in named.items():
        one = d.agg(F.count("*").alias("n")).select(F.lit(k).alias("part"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT c_custkey, EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AS has_order FROM customer")
def q_semi_anti(spark, sf):
    c = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey")
    o = spark.read.parquet(f"{sf}/orders.parquet").select(F.col("o_custkey").alias("c_custkey"))
    return relational.semi(c, o, "c_custkey").withColumn("has_order", F.lit(True)).unionByName(relational.anti(c, o, "c_custkey").withColumn("has_order", F.lit(False)))


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey < b.n_regionkey")
def q_theta_join(spark, sf):
    n = spark.read.parquet(f"{sf}/nation.parquet")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return relational.theta_join(a, b, F.col("ra") < F.col("rb")).select("a", "b")


@query("SELECT o_orderkey, rank() OVER w AS rk, CAST(ntile(4) OVER w AS INT) AS quarter, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)".replace("rank() OVER w", "CAST(rank() OVER w AS INT)"))
def q_window_frames(spark, sf):
    by = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    running = F.sum("o_totalprice").over(by.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return spark.read.parquet(f"{sf}/orders.parquet").select("o_orderkey", F.rank().over(by).alias("rk"), F.ntile(4).over(by).alias("quarter"), F.round(running, 2).alias("running"))


@query("SELECT p_partkey, trim(regexp_replace(lower(p_name || '#' || p_brand), '[^a-z0-9]+', ' ', 'g')) AS norm, levenshtein(p_name, p_brand) AS lev, substr(p_brand, 1, 5) AS head, length(p_name) AS n FROM part".replace("levenshtein(p_name, p_brand)", "CAST(levenshtein(p_name, p_brand) AS INT)").replace("length(p_name)", "CAST(length(p_name) AS INT)"))
def q_string_fns(spark, sf):
    p = spark.read.parquet(f"{sf}/part.parquet")
    return p.select("p_partkey", values.normalize_value(F.concat_ws("#", "p_name", "p_brand")).alias("norm"), F.levenshtein("p_name", "p_brand").alias("lev"), F.substring("p_brand", 1, 5).alias("head"), F.length("p_name").alias("n"))


@query("SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS month, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS days, CAST(month(o_orderdate) AS INT) AS m FROM orders")
def q_date_fns(spark, sf):
    o = spark.read.parquet(f"{sf}/orders.parquet")
    return o.select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("month"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.month("o_orderdate").alias("m"))


@query("""WITH v AS (SELECT vec_id, embedding AS e FROM embeddings), z AS (SELECT embedding AS q FROM embeddings WHERE vec_id = 0)
SELECT vec_id, round(list_dot_product(CAST(e AS DOUBLE[]), CAST(q AS DOUBLE[])) / (sqrt(list_dot_product(CAST(e AS DOUBLE[]), CAST(e AS DOUBLE[]))) * sqrt(list_dot_product(CAST(q AS DOUBLE[]), CAST(q AS DOUBLE[])))), 6) AS cosine, len(list_filter(e, lambda x: x > 0)) AS positive FROM v, z""".replace("len(list_filter(e, lambda x: x > 0))", "CAST(len(list_filter(e, lambda x: x > 0)) AS INT)"))
def q_map_array_fns(spark, sf):
    """Array functions: cosine to one vector, counts of positive components."""
    e = spark.read.parquet(f"{sf}/embeddings.parquet")
    first = F.broadcast(e.where("vec_id = 0").select(F.col("embedding").alias("q")).limit(1))
    return e.join(first).select("vec_id", F.round(values.cosine(F.col("embedding"), F.col("q")), 6).alias("cosine"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
def q_json_keys(spark, sf):
    return spark.read.parquet(f"{sf}/events.parquet").select("event_id", values.json_attr(F.col("props"), "k").cast("int").alias("k"))


@query(PATHS + "SELECT label, sim_label, dist FROM distances WHERE label <> sim_label")
def q_udf(spark, sf):
    """The Arrow UDF for label distances."""
    o = w.ontology()
    pairs = spark.createDataFrame([(a, b) for a in o.labels for b in o.labels if a != b], "label string, sim_label string")
    return pairs.withColumn("dist", F.round(udfs.label_distance_udf(o)("label", "sim_label"), 6)).where("dist is not null")


@query(f"SELECT count(DISTINCT eid) AS n_classes FROM ({windowed(PART, 'p_name, p_brand')})")
def q_udaf(spark, sf):
    """Classes counted by the grouped-aggregate UDF."""
    c = classes_of(scope(spark, sf), "part_nb")
    return c.groupBy(F.lit(1).alias("g")).agg(udfs.n_classes_udaf()("node_id", "eid").alias("n_classes")).select("n_classes")


@query(PATHS + ", asked(l) AS (VALUES ('ECONOMY'), ('click')) SELECT l, sim_label, dist FROM asked JOIN distances ON label = l WHERE dist <= 0.3")
def q_udtf(spark, sf):
    """Relevant sets by the table function, joined laterally."""
    udfs.register(spark, w.ontology())
    return spark.sql("SELECT l, r.sim_label, round(r.dist, 6) AS dist FROM VALUES ('ECONOMY'), ('click') AS t(l), LATERAL relevant_set(l, 0.3D) r")


@query(f"SELECT min(node_id) AS eid, count(*) AS n FROM ({PART}) p GROUP BY p_name, p_brand HAVING count(*) > 1")
def q_sql_surface(spark, sf):
    """A key compiled to SQL over the registered views."""
    engine = Engine.over(spark, sf)
    small = replace(engine.scope.graph, views={"part": engine.scope.graph.views["part"]})
    engine = Engine(spark, engine.scope.with_(graph=small))
    engine.register_views(w.keys("part_nb"))
    return spark.sql(key_to_sql(w.KEYS["part_nb"]))


@query("SELECT 'part:' || p_partkey AS src, 'v:brand:' || p_brand AS dst, 'has_brand' AS rel FROM part")
def q_edges(spark, sf):
    """Value edges of the mapping."""
    g = from_tables(spark, sf)
    return replace(g, views={"part": g.views["part"]}).all_edges().where("rel = 'has_brand'")


@query("""SELECT node_id, min(depth) AS depth FROM (SELECT 'nat:0' AS node_id, 0 AS depth UNION ALL SELECT 'v:region:' || n_regionkey, 1 FROM nation WHERE n_nationkey = 0
UNION ALL SELECT 'nat:' || n_nationkey, 2 FROM nation WHERE n_regionkey = (SELECT n_regionkey FROM nation WHERE n_nationkey = 0)) GROUP BY node_id""")
def q_neighborhood(spark, sf):
    g = from_tables(spark, sf)
    one = replace(g, views={"nation": g.views["nation"]})
    return one.neighborhood(spark.createDataFrame([("nat:0",)], "node_id string"), 2)


# --- streaming ------------------------------------------------------------------------------------
@query(windowed(EVENT, "user_id, props").replace("SELECT node_id, eid FROM", "SELECT count(*) AS rows_in_classes FROM"))
def q_stream_incremental(spark, sf):
    """Events as a stream into stored classes: the same as the batch key."""
    from semkeys.sources.graph import NodeView, PropertyGraph

    base, eg, k = from_tables(spark, sf).views["event"], EntityGraph(), w.KEYS["event_up"]

    def of(batch: DataFrame) -> Scope:
        v = NodeView(base.kind, batch, base.node_id, base.label, base.value, base.outs, base.attrs, {}, base.labels)
        return Scope(PropertyGraph({"event": v}, None, frozenset(("user", "props"))), w.ontology())

    run = stream.read_events(spark, sf).writeStream.foreachBatch(stream.merge_batch(of, [k], eg)).option("checkpointLocation", new_path(spark, "stream-state")).trigger(availableNow=True).start()
    run.awaitTermination()
    return eg.parts["event"].agg(F.count("*").alias("rows_in_classes"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def q_stream_windows(spark, sf):
    """Tumbling windows of the event stream in complete mode."""
    counts = stream.windowed_counts(stream.with_watermark(stream.read_events(spark, sf), "2 days"), "1 day")
    flat = counts.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")
    return stream.run_to_memory(flat, "stream_windows", "complete")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.props = b.props AND a.event_id <> b.event_id AND epoch_us(b.ts) - epoch_us(a.ts) BETWEEN 0 AND 86400000000")
def q_stream_interval_pairs(spark, sf):
    """Stream-stream join of events of one user and equal props within a day."""
    return stream.run_to_memory(stream.interval_pairs(stream.read_events(spark, sf), 86400, "60 days"), "stream_pairs")


@query(f"SELECT CAST(user_id AS VARCHAR) || '|' || props AS sig, node_id AS center FROM ({EVENT}) e")
def q_stream_stateful(spark, sf):
    """Leaf keys with state per signature; every event keeps its signature."""
    e = stream.read_events(spark, sf).where("event_type in ('click', 'view')")
    signed = e.select(F.concat(F.lit("ev:"), F.col("event_id").cast("string")).alias("center"), F.concat_ws("|", F.col("user_id").cast("string"), "props").alias("sig"))
    return stream.incremental_match(signed).select("sig", "center")


# --- experiment workloads -------------------------------------------------------------------------
@query(f"""WITH li AS (SELECT {LINE_ID} AS node_id, o.eid AS o, p.eid AS p, 'supp:' || l_suppkey AS s, (SELECT 1) AS one, l_partkey, l_orderkey FROM lineitem JOIN ({ORDER_ALL}) o ON o.node_id = 'ord:' || l_orderkey LEFT JOIN ({PART_ALL}) p ON p.node_id = 'part:' || l_partkey)
SELECT 1 AS variables, sum(n) AS nodes FROM (SELECT count(*) AS n FROM li GROUP BY o) WHERE n > 1
UNION ALL SELECT 2, sum(n) FROM (SELECT count(*) AS n FROM li WHERE p IS NOT NULL GROUP BY o, p) WHERE n > 1""".replace("sum(n) AS nodes", "CAST(sum(n) AS BIGINT) AS nodes").replace("SELECT 2, sum(n)", "SELECT 2, CAST(sum(n) AS BIGINT)"))
def w3_variable_nodes(spark, sf):
    """Nodes in classes by number of variable nodes (W3)."""
    sc, rows = scope(spark, sf), None
    for n, extra in ((1, ()), (2, ("part_nb",))):
        eg = exact.match_entities(sc, w.keys("market", "customer_mb", "order_cmp", *extra, f"line_v{n}"))
        one = eg.parts["line"].agg(F.count("*").alias("nodes")).select(F.lit(n).alias("variables"), "nodes")
        rows = one if rows is None else rows.unionByName(one)
    return rows


GRID = [(a, t) for a in (1, 2, 3, 4, 5) for t in (0.1, 0.2, 0.3, 0.4, 0.5)]


@query(PATHS + f", near AS (SELECT sim_label, dist / (SELECT max(dist) FROM distances) AS d, hops FROM distances WHERE label = 'ECONOMY'), grid(alpha, theta) AS (VALUES {', '.join(f'({a}, {t})' for a, t in GRID)}), m AS (SELECT alpha, theta, p_name, p_brand, count(*) AS n FROM grid JOIN near ON hops <= alpha AND d / 3 <= theta JOIN part ON p_type = sim_label GROUP BY ALL) SELECT CAST(g.alpha AS INT) AS alpha, CAST(g.theta AS DOUBLE) AS theta, CAST(coalesce(sum(n) FILTER (n > 1), 0) AS BIGINT) AS nodes FROM grid g LEFT JOIN m USING (alpha, theta) GROUP BY ALL")
def w4_alpha_theta(spark, sf):
    """Nodes in classes of part_nb over a grid of the two bounds (W4): never fewer as they grow.

    One match at the widest bounds serves the whole grid: a match belongs to all bounds that its centre's hops and its cost keep.
    """
    o, k = w.ontology(normalize="max"), w.KEYS["part_nb"]
    sc = scope(spark, sf).with_(ontology=o, alpha=max(a for a, _ in GRID), alpha_unit="hops", theta=max(t for _, t in GRID))
    found, labels = find_matches(sc, k), candidates(sc, k, "p").withColumnRenamed("node_id", "n_p")
    hops = F.coalesce(*[F.when(F.col("label").isin(sorted(o.relevant("ECONOMY", a, "hops"))), F.lit(a)) for a in sorted({a for a, _ in GRID})])
    inside = [(F.col("hops") <= a) & (F.col("cost") <= t + 1e-9) for a, t in GRID]
    sizes = found.join(labels, "n_p").withColumn("hops", hops).groupBy("v_n", "v_b").agg(*[F.count(F.when(c, 1)).alias(f"c{i}") for i, c in enumerate(inside)])
    sums = sizes.agg(*[F.coalesce(F.sum(F.when(F.col(f"c{i}") > 1, F.col(f"c{i}"))), F.lit(0)).alias(f"c{i}") for i in range(len(GRID))])
    rows = F.array(*[F.struct(F.lit(a).alias("alpha"), F.lit(t).alias("theta"), F.col(f"c{i}").alias("nodes")) for i, (a, t) in enumerate(GRID)])
    return sums.select(F.explode(rows).alias("r")).select("r.*")


@query(f"SELECT 1 AS depth, count(*) AS nodes FROM ({windowed(CUSTOMER, 'nation, bucket')}) UNION ALL SELECT 2, count(*) FROM ({windowed(ORDER, 'customer, month, priority')}) UNION ALL SELECT 3, count(*) FROM ({windowed(LINE, 'ord, part')})")
def w5_recursion_depth(spark, sf):
    """Nodes in the root's classes by depth of recursion (W5): one chain, as the classes of its upper keys are those of the shorter chains."""
    eg = exact.match_entities(scope(spark, sf), w.keys("market", "customer_mb", "order_cmp", "part_nb", "line_op"))
    return _together(eg.parts[root].agg(F.count("*").alias("nodes")).select(F.lit(d).alias("depth"), "nodes") for d, root in enumerate(("customer", "order", "line"), 1))


@query("SELECT * FROM (VALUES (10, 3), (50, 6), (100, 6), (150, 6), (200, 6), (250, 6)) t(keys, cover)")
def w6_key_family(spark, sf):
    """Size of the minimal cover of growing key families (W6, W15)."""
    o = w.ontology()
    return spark.createDataFrame([(n, len(reason.minimal_cover(w.key_family(n), o))) for n in (10, 50, 100, 150, 200, 250)], "keys int, cover int")


@query()
def w8_budgets(spark, sf):
    """Merges and cost by budget (W8); both grow with it."""
    sc, ks = scope(spark, sf), w.keys("market", "part_nb", "customer_mb")
    rows = [(b, r.merges, float(r.cost)) for b in (0.0, 0.5, 5.0, 50.0, 500.0) for r in [budget.match_within(sc, ks, b)]]
    return spark.createDataFrame(rows, "budget double, merges long, cost double")


@query()
def w9_beams(spark, sf):
    """Merges by beam width (W9), and the strict competitor's, which does not depend on it."""
    sc, ks = scope(spark, sf), w.keys("market", "part_nb", "customer_mb")
    rows = [(b, budget.match_within(sc, ks, 5.0, b).merges, baselines.budget_strict(sc, ks, 5.0, b).merges) for b in (1, 2, 4)]
    return spark.createDataFrame(rows, "beam int, merges long, strict_merges long")


BOUNDS = ((1, 0.4), (1, 0.7), (2, 0.7), (2, 1.0), (3, 0.7), (3, 1.0))


@query(PATHS + ", " + copies() + f""", top AS (SELECT max(dist) AS most FROM distances), grid(alpha, theta) AS (VALUES {', '.join(f'({a}, {t})' for a, t in BOUNDS)}),
near AS (SELECT 'two-phase' AS method, alpha, theta, sim_label AS x FROM grid JOIN distances ON label = 'ECONOMY' AND hops <= alpha AND dist / (SELECT most FROM top) / 3 <= theta UNION ALL SELECT 'strict', alpha, theta, 'ECONOMY' FROM grid),
judged AS (SELECT m.method, g.alpha, g.theta, is_match, (is_match OR strange) AND EXISTS (SELECT 1 FROM near n WHERE n.method = m.method AND n.alpha = g.alpha AND n.theta = g.theta AND n.x = la) AND EXISTS (SELECT 1 FROM near n WHERE n.method = m.method AND n.alpha = g.alpha AND n.theta = g.theta AND n.x = lb) AS same FROM copies, grid g, (VALUES ('two-phase'), ('strict')) m(method)),
s AS (SELECT method, alpha, theta, count(*) FILTER (same AND is_match) AS tp, count(*) FILTER (same AND NOT is_match) AS fp, count(*) FILTER (is_match) AS pos, count(*) FILTER (NOT is_match) AS neg FROM judged GROUP BY ALL)
SELECT method, CAST(alpha AS INT) AS alpha, CAST(theta AS DOUBLE) AS theta, tp, fp, round(tp / nullif(tp + fp, 0), 6) AS precision, round(tp / nullif(pos, 0), 6) AS recall, round(2 * tp / nullif(tp + fp + pos, 0), 6) AS f1, round(fp / nullif(neg, 0), 6) AS fpr FROM s""")
def w10_accuracy(spark, sf):
    """Precision, recall, F1 and false-positive rate over (alpha, theta) on injected duplicates (W10), by method: recall and
    the rate of false positives grow with the bounds, precision falls."""
    def rows(method: str, found: list) -> list[DataFrame]:
        measured = [(a, t, metrics.pair_metrics(ex, parts["part"])) for a, t, (parts, ex) in found]
        f1 = F.try_divide(2 * F.col("tp"), F.col("tp") + F.col("fp") + F.col("pos"))
        return [m.select(F.lit(method).alias("method"), F.lit(a).alias("alpha"), F.lit(t).alias("theta"), "tp", "fp", *[F.round(c, 6).alias(n) for n, c in (("precision", F.col("precision")), ("recall", F.col("recall")), ("f1", f1), ("fpr", F.col("fpr")))]) for a, t, m in measured]

    strict = _injected(spark, sf, ("part_nb",), {"part": "part"}, run=baselines.strict)  # does not depend on the bounds
    return _together([*rows("two-phase", [(a, t, _injected(spark, sf, ("part_nb",), {"part": "part"}, a, t)) for a, t in BOUNDS]), *rows("strict", [(a, t, strict) for a, t in BOUNDS])])


@query(f"SELECT 'two-phase' AS method, count(DISTINCT eid) AS classes FROM ({windowed(PART, 'p_name, p_brand')}) UNION ALL SELECT 'pairwise', count(DISTINCT eid) FROM ({windowed(PART, 'p_name, p_brand')}) UNION ALL SELECT 'strict', count(DISTINCT eid) FROM ({windowed(PART + chr(32) + 'AND p_type = ' + chr(39) + 'ECONOMY' + chr(39), 'p_name, p_brand')})")
def w1_methods(spark, sf):
    """Classes by method (W1): relaxed methods agree, the strict one finds fewer."""
    sc, ks, out = scope(spark, sf), w.keys("part_nb"), None
    for name, run in (("two-phase", exact.match_entities), ("pairwise", baselines.pairwise), ("strict", baselines.strict)):
        one = run(sc, ks).parts["part"].agg(F.count_distinct("eid").alias("classes")).select(F.lit(name).alias("method"), "classes")
        out = one if out is None else out.unionByName(one)
    return out


@query(windowed(PART, "p_name, p_brand"))
def q_backtrack_part(spark, sf):
    """Pairs verified by backtracking inside blocks (grouped map): the same classes."""
    return close(backtrack.verify_blocks(scope(spark, sf), w.KEYS["part_nb"]))


@query(windowed("SELECT 'ev:' || event_id AS node_id, user_id, props FROM events WHERE event_type = 'click'", "user_id, props"))
def q_type_equality_event(spark, sf):
    """The two-phase matcher with relevant sets switched off."""
    return exact.match_entities(scope(spark, sf, alpha=0.0), w.keys("event_up")).parts["event"]


@query()
def q_tune_scope(spark, sf):
    """Bounds ranked by F1 on duplicates with equal labels."""
    base = scope(spark, sf)
    graph, ex = learning.injected_graph(spark, base.graph, w.ontology(), {"part": "part"}, alpha=0)
    ex = ex.cache()

    def judge(sc: Scope, keys: KeySet) -> float:
        return metrics.pair_metrics(ex, exact.match_entities(sc.with_(graph=graph), keys).parts["part"]).first().f1 or 0.0

    found = learning.tune_scope(base, w.keys("part_nb"), judge, alphas=(0.0, 0.3), thetas=(0.05, 1.0))
    return spark.createDataFrame([(float(a), float(t), float(f)) for a, t, f in found], "alpha double, theta double, f1 double")


def _enlarged(n: int) -> str:
    return f"g{n} AS (SELECT p_type AS label, p_name AS name, p_brand AS brand FROM part UNION ALL SELECT lb, name, brand FROM (WITH " + copies(n) + " SELECT * FROM copies))"


@query(PATHS + ", " + ", ".join(map(_enlarged, (0, 20, 100))) + " " + " UNION ALL ".join(f"SELECT CAST({n} AS INT) AS percent, (SELECT count(*) FROM g{n}) AS parts, (SELECT CAST(coalesce(sum(n), 0) AS BIGINT) FROM (SELECT count(*) AS n FROM g{n} WHERE label IN ('ECONOMY', 'PROMO', 'STANDARD') GROUP BY name, brand HAVING count(*) > 1)) AS nodes" for n in (0, 20, 100)))
def w7_graph_sizes(spark, sf):
    """Parts, and nodes in the matcher's classes, in graphs enlarged by the injector (W7); the bench times it."""
    base, o = scope(spark, sf), w.ontology()

    def one(n: int) -> DataFrame:
        graph = learning.injected_graph(spark, base.graph, o, {"part": "part"}, percent=n)[0]
        found = exact.match_entities(base.with_(graph=graph), w.keys("part_nb")).parts["part"].agg(F.count("*").alias("nodes"))
        return graph.views["part"].rows.agg(F.count("*").alias("parts")).join(found).select(F.lit(n).alias("percent"), "parts", "nodes")

    return _together(map(one, (0, 20, 100)))


@query()
def w11_accuracy_budget(spark, sf):
    """Recall and F1 of the budgeted matchers by budget on injected duplicates (W11)."""
    base = scope(spark, sf, alpha=2, alpha_unit="hops", theta=0.8)
    o = w.ontology(normalize="max")
    graph, ex = learning.injected_graph(spark, base.graph, o, {"part": "part"})
    sc, ks, out = base.with_(graph=graph, ontology=o), w.keys("part_nb", "part_ns"), None
    for b in (0.0, 10.0, 1000.0):
        for name, run in (("budget", budget.match_within), ("budget-strict", baselines.budget_strict)):
            part = run(sc, ks, b).entities.parts.get("part")
            if part is None:
                part = spark.createDataFrame([], "node_id string, eid string")
            one = metrics.pair_metrics(ex, part).select(F.lit(b).alias("budget"), F.lit(name).alias("method"), "tp", "fp", "recall", "f1")
            out = one if out is None else out.unionByName(one)
    return out


@query()
def w1_ks10(spark, sf):
    """All ten keys at once: classes and nodes by entity (W1, W2)."""
    eg = exact.match_entities(scope(spark, sf), w.keys(*w.KS10))
    return eg.long().groupBy("entity").agg(F.count_distinct("eid").alias("classes"), F.count("*").alias("nodes"))


@query()
def w2_default(spark, sf):
    """All ten keys at the default bounds (two hops, 0.5) over the tables with injected duplicates (W2)."""
    base, o = scope(spark, sf, alpha=2, alpha_unit="hops", theta=0.5), w.ontology(normalize="max")
    graph, _ = learning.injected_graph(spark, base.graph, o)
    eg = exact.match_entities(base.with_(graph=graph, ontology=o), w.keys(*w.KS10))
    return eg.long().groupBy("entity").agg(F.count_distinct("eid").alias("classes"), F.count("*").alias("nodes"))


@query()
def w3_more_variables(spark, sf):
    """Nodes in classes of lines with three and four variable nodes (W3)."""
    sc, rows = scope(spark, sf), None
    for n in (3, 4):
        eg = exact.match_entities(sc, w.keys("market", "customer_mb", "order_cmp", "part_nb", "supplier_mb", f"line_v{n}"))
        one = eg.parts["line"].agg(F.count("*").alias("nodes")).select(F.lit(n).alias("variables"), "nodes")
        rows = one if rows is None else rows.unionByName(one)
    return rows


# per entity: table, key column, label, attributes of the linker, relation along which the aligner starts
TYPES = {
    "part": ("part", "p_type", ("p_name", "p_brand", "p_size"), "has_brand"),
    "customer": ("customer", "c_mktsegment", ("c_nationkey", "c_acctbal"), "in_nation"),
    "supplier": ("supplier", None, ("s_nationkey", "s_acctbal"), "in_nation"),
    "order": ("orders", None, ("o_custkey", "o_orderpriority", "o_totalprice"), "placed_by"),
    "event": ("events", "event_type", ("user_id", "props", "value"), "has_user"),
    "document": ("documents", "lang", ("source", "n_chars", "text"), "has_source"),
}


def _typed_graph(spark, sf):
    base, o = scope(spark, sf, alpha=2, alpha_unit="hops", theta=0.8), w.ontology(normalize="max")
    graph, ex = learning.injected_graph(spark, base.graph, o, {kind: t[0] for kind, t in TYPES.items()})
    return base.with_(graph=graph, ontology=o), ex


@query()
def w12_types(spark, sf):
    """Precision, recall and F1 per entity type of the two-phase and the strict matcher on injected duplicates (W12)."""
    sc, ex = _typed_graph(spark, sf)
    ks = w.keys("market", "part_nb", "part_ns", "customer_mb", "supplier_mb", "order_cmp", "event_up", "doc_text")
    typed = KeySet(tuple(k for k in ks if k.entity != "document"))  # no document has the very type of its key
    found = {"two-phase": exact.match_entities(sc, ks).parts, "strict": baselines.strict(sc, typed).parts}
    return _together(metrics.pair_metrics(ex, _together(p for kind, p in parts.items() if kind in TYPES), "entity").select(F.lit(name).alias("method"), "*") for name, parts in found.items())


@query()
def w12_linker(spark, sf):
    """The same measures for the conditional-key linker: keys mined over the originals, copies linked to them."""
    sc, ex = _typed_graph(spark, sf)

    def links(kind: str) -> DataFrame:
        view, (_, label, attrs, _) = sc.graph.views[kind], TYPES[kind]
        rows = view.rows.select(view.node_id().alias("id"), (F.col(label) if label else F.lit(kind)).alias("label"), *attrs)
        copies = ex.where(F.col("entity") == kind).select(F.col("b").alias("id"))
        originals = rows.join(copies, "id", "left_anti")
        return baselines.link_by_keys(originals, rows.join(copies, "id", "left_semi"), baselines.mine_conditional_keys(originals, list(attrs), 0.02, 2), "id", "label")

    return metrics.pair_list_metrics(ex, _together(map(links, TYPES)), "entity")


@query()
def w12_aligner(spark, sf):
    """The same measures for the propagation aligner, seeded with the shared neighbours of one relation."""
    sc, ex = _typed_graph(spark, sf)

    def pairs(kind: str) -> DataFrame:
        one, rel = replace(sc.graph, views={kind: sc.graph.views[kind]}, edges=None), TYPES[kind][3]
        edges = one.all_edges().where(F.col("rel") == rel)
        seeds = edges.select(F.col("dst").alias("a"), F.col("dst").alias("b")).distinct()
        return baselines.align(edges, seeds, one.nodes(), rounds=1).select("a", "b")

    return metrics.pair_list_metrics(ex, _together(map(pairs, TYPES)), "entity")


@query("SELECT 10 AS keys, 3 AS cover, count(*) AS nodes, CAST(0 AS BIGINT) AS moved FROM part WHERE p_type IN ('ECONOMY', 'PROMO', 'STANDARD')")
def w15_cover_first(spark, sf):
    """A key family and its minimal cover give the same classes (W15): nodes in classes, and nodes placed otherwise."""
    sc, family = scope(spark, sf), w.key_family(10)
    cover = reason.minimal_cover(family, w.ontology())
    a, b = (exact.match_entities(sc, ks).parts["part"] for ks in (family, cover))
    both = a.join(b.withColumnRenamed("eid", "other"), "node_id", "full")
    moved = F.coalesce(F.col("eid") != F.col("other"), F.lit(True)).cast("long")
    return both.agg(F.count("*").alias("nodes"), F.coalesce(F.sum(moved), F.lit(0)).alias("moved")).select(F.lit(len(family)).alias("keys"), F.lit(len(cover)).alias("cover"), "nodes", "moved")


def queries() -> dict[str, Query]:
    return {name: f for name, (f, _) in REGISTRY.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in REGISTRY.items() if sql}

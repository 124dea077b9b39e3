"""Making keys and ground truth: duplicate injection, key mining, splits, parameter tuning."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.operators.match import Scope
from semkeys.plans.keys import KeySet, SemanticKey, parse_key
from semkeys.plans.ontology import Ontology
from semkeys.sources.graph import NodeView, PropertyGraph

MULTIPLIER = 2654435761  # fixed value: Knuth's multiplicative hash, the same in every engine
OFFSET = 1_000_000_000


def arithmetic_hash(key: Column, modulus: int, seed: int = 0) -> Column:
    return ((key + seed) * F.lit(MULTIPLIER)) % modulus


#: per table: key column, label column (None: one label), columns that Γ+ may change, columns that Γ- changes
SHAPES = {
    "part": ("p_partkey", "p_type", ("p_size",), ("p_name", "p_brand")),
    "customer": ("c_custkey", "c_mktsegment", (), ("c_acctbal",)),
    "supplier": ("s_suppkey", None, (), ("s_acctbal",)),
    "orders": ("o_orderkey", None, ("o_totalprice",), ("o_orderpriority",)),
    "events": ("event_id", "event_type", ("value",), ("props",)),
    "documents": ("doc_id", None, ("n_chars",), ("text",)),
}


def inject_duplicates(df: DataFrame, table: str, ontology: Ontology, percent: int = 5, alpha: int = 3, literal_percent: int = 50, seed: int = 0, far: bool = True) -> tuple[DataFrame, DataFrame]:
    """Copies of hash-chosen rows, and examples ``a, b, is_match`` (keys of original and copy).

    Half of the copies are true: their label moves within the relevant set (``alpha`` hops) and
    ``literal_percent`` of them change a column that no key of the row relies on alone. The other half are
    false: a column of every key changes, or (``far``, for half of them where the row has a label) all columns stay
    and the label goes to one two or three hops away, so that only a wide ontological bound takes it for the original. All choices are arithmetic hashes of the key, so reruns and
    other engines agree. Copies keep their foreign keys, so the neighbourhood of a seed is shared.
    """
    key, label, loose, tight = SHAPES[table]
    chosen = df.where(arithmetic_hash(F.col(key), 100, seed) < percent).withColumn("is_match", arithmetic_hash(F.col(key), 1000, seed) % 2 == 0)
    out = chosen.withColumn("a", F.col(key)).withColumn(key, F.col(key) + OFFSET)
    change = arithmetic_hash(F.col("a"), 10_007, seed) % 100 < literal_percent
    if label:
        near = F.create_map(*[x for n in ontology.labels for x in (F.lit(n), F.array(*[F.lit(y) for y in sorted(ontology.relevant(n, alpha, "hops"))]))])
        reach = F.try_element_at(near, F.col(label))
        moved = F.element_at(reach, (arithmetic_hash(F.col("a"), 7919, seed) % F.size(reach) + 1).cast("int"))
        ring = F.create_map(*[x for n in ontology.labels for x in (F.lit(n), F.array(*[F.lit(y) for y in sorted(ontology.relevant(n, 3, "hops").keys() - ontology.relevant(n, 1, "hops").keys())]).cast("array<string>"))])
        distant = F.try_element_at(ring, F.col(label))
        strange = ~F.col("is_match") & (arithmetic_hash(F.col("a"), 4099, seed) % 2 == 0) & (F.size(distant) > 0) if far else F.lit(False)
        away = F.try_element_at(distant, (arithmetic_hash(F.col("a"), 7919, seed) % F.greatest(F.size(distant), F.lit(1)) + 1).cast("int"))
        out = out.withColumn("_strange", F.coalesce(strange, F.lit(False)))
        out = out.withColumn(label, F.when(F.col("is_match") & reach.isNotNull(), moved).when(F.col("_strange"), away).otherwise(F.col(label)))
    else:
        out = out.withColumn("_strange", F.lit(False))
    kinds = dict(df.dtypes)
    for c in loose:
        new = F.concat(F.lit("x"), F.col(c)) if kinds[c] == "string" else F.col(c) + 1
        out = out.withColumn(c, F.when(F.col("is_match") & change, new).otherwise(F.col(c)).cast(kinds[c]))
    for c in tight:
        new = F.concat(F.lit("x"), F.col(c)) if kinds[c] == "string" else F.col(c) + 100_000
        out = out.withColumn(c, F.when(~F.col("is_match") & ~F.col("_strange"), new).otherwise(F.col(c)).cast(kinds[c]))
    return out.select(*df.columns), out.select("a", F.col(key).alias("b"), "is_match")


def injected_graph(spark: SparkSession, graph: PropertyGraph, ontology: Ontology, tables: dict[str, str] | None = None, **how) -> tuple[PropertyGraph, DataFrame]:
    """The graph with duplicates in part, customer, supplier and orders, and examples ``entity, a, b, is_match`` by node id."""
    tables = tables or {"part": "part", "customer": "customer", "supplier": "supplier", "order": "orders"}
    views, examples = dict(graph.views), None
    for kind, table in tables.items():
        v = graph.views[kind]
        copies, pairs = inject_duplicates(v.rows, table, ontology, **how)
        views[kind] = NodeView(v.kind, v.rows.unionByName(copies), v.node_id, v.label, v.value, v.outs, v.attrs, v.lookups, v.labels, v.trusted)
        key = SHAPES[table][0]
        name = lambda c, v=v, key=key: v.node_id()
        a = pairs.withColumn(key, F.col("a")).select(F.lit(kind).alias("entity"), name("a").alias("na"), "b", "is_match")
        one = a.withColumn(key, F.col("b")).select("entity", F.col("na").alias("a"), name("b").alias("b"), "is_match")
        examples = one if examples is None else examples.unionByName(one)
    return PropertyGraph(views, graph.edges, graph.value_kinds), examples


def split_examples(examples: DataFrame, seed: int = 0, shares: tuple[int, int] = (40, 10)) -> DataFrame:
    """Each example's part by hash: train, validation or test (40 / 10 / 50)."""
    h = F.pmod(F.xxhash64("a", "b", F.lit(seed)), F.lit(100))
    return examples.withColumn("part", F.when(h < shares[0], "train").when(h < sum(shares), "validation").otherwise("test"))


def hybrid_ontology(first: Ontology, second: Ontology, pairs: DataFrame) -> Ontology:
    """Both ontologies and is-a links between the labels of true pairs (``label_a, label_b``): of as many pairs as there are, each pair of labels once."""
    links = [tuple(r) for r in pairs.select("label_a", "label_b").where("label_a <> label_b").distinct().orderBy("label_a", "label_b").collect()]
    return Ontology(tuple(dict.fromkeys([*first.edges, *second.edges, *((a, b, "hyponym") for a, b in links)])), first.weights, first.normalize)


def mining_labels(ontology: Ontology) -> dict[str, list[str]]:
    """Which labels a miner puts at centres, and which at their other nodes.

    Hyponym edges choose entity types: the labels that others are kinds of, with the kinds below them.
    Equivalence and descriptive edges choose what stands for a label inside a pattern.
    """
    tops = sorted({b for _, b, k in ontology.edges if k == "hyponym"})
    return {t: sorted({x for x in ontology.labels if ontology.is_below(x, t)} | {y for a, b, k in ontology.edges if k != "hyponym" for x, y in ((a, b), (b, a)) if x == t}) for t in tops}


def agreement_facts(view: NodeView, examples: DataFrame) -> DataFrame:
    """Per example the relations whose values agree: a, b, is_match, agreed (array)."""
    facts = view.rows.select(view.node_id().alias("node_id"), F.array(*[F.when(o.target().isNotNull(), F.struct(F.lit(o.rel).alias("rel"), o.target().alias("to"))) for o in view.outs]).alias("facts"))
    a = facts.select(F.col("node_id").alias("a"), F.col("facts").alias("fa"))
    b = facts.select(F.col("node_id").alias("b"), F.col("facts").alias("fb"))
    both = examples.join(a, "a").join(b, "b")
    agreed = F.transform(F.filter(F.array_intersect("fa", "fb"), lambda x: x.isNotNull()), lambda x: x["rel"])
    return both.select("a", "b", "is_match", agreed.alias("agreed"))


def pattern_counts(facts: DataFrame, patterns: list[tuple[str, ...]]) -> list[tuple[int, int]]:
    """For each pattern the true and all example pairs that agree on it, in one aggregation."""
    cols = []
    for i, p in enumerate(patterns):
        have = F.size(F.array_intersect("agreed", F.array(*map(F.lit, p)))) == len(p)
        cols += [F.sum((have & F.col("is_match")).cast("long")).alias(f"t{i}"), F.sum(have.cast("long")).alias(f"n{i}")]
    r = facts.agg(*cols).first()
    return [(r[f"t{i}"] or 0, r[f"n{i}"] or 0) for i in range(len(patterns))]


def mine_keys(sc: Scope, kind: str, label: str, entity: str, examples: DataFrame, support: float = 0.8, confidence: float = 0.9, max_edges: int = 3) -> list[tuple[SemanticKey, float, float]]:
    """Level-wise: relation sets on which enough true pairs agree, and of whose agreeing pairs enough are true.

    Support only falls as patterns grow, so a level extends the supported patterns of the one before.
    Of the confident ones the smallest are kept (larger ones follow from them). Nodes of an entity with keys
    of its own become variable by :meth:`KeySet.resolve`. Returns keys with support and confidence.
    """
    view = sc.graph.views[kind]
    facts = agreement_facts(view, examples).cache()
    true_pairs = max(1, facts.where("is_match").count())
    rels = [o.rel for o in view.outs]
    level, found = [(r,) for r in rels], []
    for size in range(1, max_edges + 1):
        if not level:
            break
        alive = []
        for p, (t, n) in zip(level, pattern_counts(facts, level), strict=True):
            if t / true_pairs < support:
                continue
            alive.append(p)
            if n and t / n >= confidence and not any(set(q) <= set(p) for q, _, _ in found):
                found.append((p, t / true_pairs, t / n))
        level = [c for c in combinations(rels, size + 1) if all(tuple(s) in alive for s in combinations(c, size))]
    facts.unpersist()
    keys = []
    for p, s, c in found:
        outs = [view.out(r) for r in p]
        parts = [f"{'!' if o.value else '?'}x{i}:{o.kind}{'' if o.value else '(' + o.kind + ')'}" for i, o in enumerate(outs)]
        text = f"mined_{entity}_{'_'.join(p)}: *c:{label}({entity}); " + "; ".join(parts) + "; " + "; ".join(f"c -{o.rel}-> x{i}" for i, o in enumerate(outs))
        keys.append((parse_key(text), s, c))
    return keys


def tune_scope(sc: Scope, keys: KeySet, judge, alphas=(0.1, 0.3, 0.6), thetas=(0.05, 0.1, 0.5, 1.0)) -> list[tuple[float, float, float]]:
    """Scores of a grid of bounds by ``judge(scope, keys)``, best first; the judge may use copies with equal labels as truth."""
    return sorted(((a, t, judge(sc.with_(alpha=a, theta=t), keys)) for a in alphas for t in thetas), key=lambda r: (-r[2], r[0], r[1]))

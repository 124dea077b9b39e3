"""Competing matchers: pairwise, strict, their budgeted forms, conditional keys, propagation."""

from __future__ import annotations

import time
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from semkeys.operators.budget import BudgetReport, BudgetSearch, match_within
from semkeys.operators.chase import merge
from semkeys.operators.entities import EntityGraph, changed, close
from semkeys.operators.match import Scope, bisimilar_pairs, find_matches, recursive_costs, signature_columns, signatures, star_edges
from semkeys.plans.depgraph import build_dependency
from semkeys.plans.keys import KeySet, SemanticKey
from semkeys.plans.ontology import Ontology
from semkeys.plans.scratch import cut


@dataclass
class PairStats:
    """``compared``: pairs of centres that agreement is decided for; ``joined``: rows that the join on signatures makes for it."""

    compared: int = 0
    joined: int = 0
    agreed: int = 0


def pairwise(sc: Scope, keys: KeySet, stats: PairStats | None = None, guard: int | None = None) -> EntityGraph:
    """Bottom-up matching that lists every pair of agreeing matches; no pruning and no blocks.

    A ``guard``, none by default, refuses keys with more pairs of centres than it.
    """
    dag = build_dependency(keys)
    costs = recursive_costs(sc, keys) if any(k.variables for k in keys) else {}
    eg = EntityGraph()
    for component in dag.bottom_up():
        while True:
            moved = 0
            for name in component:
                k = keys[name]
                edges = pair_edges(sc, k, eg, costs, stats, guard=guard)
                before = eg.parts.get(k.entity)
                after = merge(before, edges)
                moved += changed(after, before)
                eg.parts[k.entity] = after
            if not moved or not dag.is_recursive(component):
                break
    return eg


def pair_edges(sc: Scope, key: SemanticKey, eg: EntityGraph, costs=None, stats: PairStats | None = None, prune: bool = False, guard: int | None = None) -> DataFrame:
    """All agreeing pairs of centres of one key, counted; checked against the guard first if there is one."""
    sigs = cut(signatures(find_matches(sc, key, costs), key, eg.parts), "pairs")
    centers = sigs.select("center").distinct().count()
    if guard is not None and centers * (centers - 1) // 2 > guard:
        raise ValueError(f"{key.key_id}: {centers} centres make more pairs than {guard}")
    pairs = cut(bisimilar_pairs(sigs, key), "pairs")
    if isinstance(stats, PairStats):
        stats.compared += centers * (centers - 1) // 2
        stats.joined += int(sigs.groupBy(*signature_columns(key)).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(F.col("n") * F.col("n")), F.lit(0))).first()[0])
        stats.agreed += pairs.count()
    return pairs


def class_edges(sc: Scope, key: SemanticKey, eg: EntityGraph, costs=None, stats: PairStats | None = None, prune: bool = False) -> DataFrame:
    """The pairs of ``pair_edges`` as membership: every agreeing centre and the least one of its signature. Centres of one signature
    are not expanded into all pairs; no link between centres is lost, so the closed classes are the same. No pruning, as there."""
    return star_edges(signatures(find_matches(sc, key, costs), key, eg.parts), key)


def strict_scope(sc: Scope) -> Scope:
    return sc.with_(ontology=Ontology.empty(), alpha=0.0, theta=1.0)


def strict(sc: Scope, keys: KeySet, stats: PairStats | None = None) -> EntityGraph:
    """Types must be equal, literals are dropped, and merged nodes are one node for every entity."""
    plain = KeySet(tuple(k.as_plain_key() for k in keys))
    own = strict_scope(sc)
    eg = pairwise(own, plain, stats)
    edges = None
    for part in eg.parts.values():
        one = part.where("node_id <> eid").select(F.col("node_id").alias("a"), F.col("eid").alias("b"))
        edges = one if edges is None else edges.unionByName(one)
    whole = close(edges) if edges is not None else None
    return EntityGraph({e: p.select("node_id").join(whole, "node_id") for e, p in eg.parts.items()}) if whole is not None else eg


def budget_pairwise(sc: Scope, keys: KeySet, budget: float, beam: int = 2, **how) -> BudgetReport:
    """The budget search with agreeing pairs, as membership of classes and without pruning, as its synthesis."""
    return match_within(sc, keys, budget, beam, expand_with=class_edges, as_stars=True, **how)


def budget_strict(sc: Scope, keys: KeySet, budget: float, beam: int = 2, **how) -> BudgetReport:
    """Greedy layers of the strict matcher until the budget is spent; the beam has no effect."""
    plain = KeySet(tuple(k.as_plain_key() for k in keys))
    search = BudgetSearch(strict_scope(sc), plain, budget, 1, expand_with=class_edges, as_stars=True, **how)
    began, done, order = time.time(), frozenset(), ()
    for c in search.dag.bottom_up():
        if c in search.open(done) and search.expand(done, c).cost <= budget + 1e-12:
            done, order = done | {c}, (*order, c)
    state = search.memo[done]
    return BudgetReport(order, state.cost, state.merges, time.time() - began, search.expansions, state.entities, False, len(search.memo))


def mine_conditional_keys(df: DataFrame, attrs: list[str], support: float = 0.02, max_len: int = 3) -> list[tuple[tuple[str, str] | None, tuple[str, ...]]]:
    """Minimal attribute sets that are unique among the rows where one attribute has one value.

    Breadth-first over condition and key size; a level is one aggregation per attribute set. A condition
    must hold for ``support`` of the rows, so an attribute has ``1 / support`` conditions at most; supersets of found
    keys under it are skipped.
    """
    rows = df.count()
    found: list[tuple[tuple[str, str] | None, tuple[str, ...]]] = []
    for size in range(1, max_len + 1):
        for key in combinations(attrs, size):
            for cond in [None, *(a for a in attrs if a not in key)] if size < max_len else [None]:
                group = df.groupBy(*([cond] if cond else []), *key).agg(F.count("*").alias("n"))
                per = group.groupBy(*([cond] if cond else [])).agg(F.sum("n").alias("rows"), F.max("n").alias("most")).where((F.col("rows") >= support * rows) & (F.col("most") == 1))
                for r in per.orderBy(*([cond] if cond else ["rows"])).collect():
                    at = (cond, str(r[cond])) if cond else None
                    if not any(c in (None, at) and set(k) <= set(key) for c, k in found):
                        found.append((at, key))
    return found


def link_by_keys(left: DataFrame, right: DataFrame, keys: list, id_col: str, label: str) -> DataFrame:
    """Pairs of rows of two sources that agree on the label and on a mined key: a, b.

    Conditions over one attribute with one key are one join: both rows then hold the same listed value.
    """
    values: dict[tuple, list[str]] = {}
    for cond, key in keys:
        values.setdefault((cond[0] if cond else None, tuple(key)), []).extend([cond[1]] if cond else [])
    out = None
    for (attr, key), listed in values.items():
        holds = F.lit(True) if attr is None else F.col(attr).cast("string").isin(listed)
        cols = list(dict.fromkeys([label, *([attr] if attr else []), *key]))
        side = lambda df, name, holds=holds, cols=cols: df.where(holds).select(F.col(id_col).alias(name), *cols)
        one = side(left, "a").join(side(right, "b"), cols).select("a", "b")
        out = one if out is None else out.unionByName(one)
    return out.where("a <> b").distinct() if out is not None else left.sparkSession.createDataFrame([], "a string, b string")


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "rel").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.concat(F.lit("~"), "rel").alias("rel"))).distinct()


def pair_graph(edges: DataFrame, seeds: DataFrame) -> DataFrame:
    """Edges between pair nodes: from a pair (a, b) to the pairs that the same relation leads to.

    Only pairs next to a seed are made, but of those all: the square of a node's neighbours.
    """
    both = _both_ways(edges)
    a = both.select(F.col("src").alias("a"), F.col("dst").alias("a2"), "rel")
    b = both.select(F.col("src").alias("b"), F.col("dst").alias("b2"), "rel")
    return seeds.select("a", "b").join(a, "a").join(b, ["b", "rel"]).where("a2 <= b2").select(F.concat_ws("~", "a", "b").alias("src"), F.concat_ws("~", "a2", "b2").alias("dst"), "a2", "b2").distinct()


def pair_counts(near: DataFrame, seeds: DataFrame) -> DataFrame:
    """Outgoing edges of every seed in the pair graph, counted without making its pairs: src, out.

    ``near`` has ``src, dst, rel`` in both directions. Neighbours of a node with the same set of relations are one group; pairs of groups that share a
    relation are counted, by a formula where both nodes of the seed are one, else by a running count.
    """
    near = cut(near.groupBy("src", "dst").agg(F.array_sort(F.collect_set("rel")).alias("rels")), "near")
    sizes = near.groupBy("src", "rels").agg(F.count("*").alias("n"))
    side = lambda df, s: df.select(F.col("src").alias(s), *[F.col(c).alias(f"{c}_{s}") for c in df.columns if c != "src"])
    shared, key = F.arrays_overlap("rels_a", "rels_b"), F.concat_ws("~", "a", "b").alias("src")
    pair = seeds.select("a", "b").distinct()
    ways = pair.join(side(sizes, "a"), "a").join(side(sizes, "b"), "b").where(shared)
    one = ways.where("a = b").select(key, F.expr("CASE WHEN rels_a = rels_b THEN n_a * (n_a + 1) ELSE n_a * n_b END").alias("twice"))
    other = ways.where("a <> b").select("a", "b", "rels_a", "rels_b")
    first = other.join(side(near, "a"), ["a", "rels_a"]).select("a", "b", "rels_a", "rels_b", F.col("dst_a").alias("x"), F.lit(0).alias("second"))
    second = other.join(side(near, "b"), ["b", "rels_b"]).select("a", "b", "rels_a", "rels_b", F.col("dst_b").alias("x"), F.lit(1).alias("second"))
    before = F.sum(1 - F.col("second")).over(Window.partitionBy("a", "b", "rels_a", "rels_b").orderBy("x", "second").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    run = first.unionByName(second).withColumn("before", before).where("second = 1").select(key, (2 * F.col("before")).alias("twice"))
    return one.unionByName(run).groupBy("src").agg((F.sum("twice") / 2).alias("out")).where("out > 0")


def personalized_pagerank(edges: DataFrame, seeds: DataFrame, damping: float = 0.85, rounds: int = 10, eps: float | None = None, out: DataFrame | None = None) -> DataFrame:
    """Rank of every node of ``src, dst`` with restarts at ``node_id`` seeds: node_id, rank.

    A node without outgoing edges passes nothing on. Every round is a join and a sum; its result is a
    written table. ``out`` gives the outgoing edges of nodes (src, out) where ``edges`` are a part of them.
    """
    out = out if out is not None else edges.groupBy("src").agg(F.count("*").alias("out"))
    links = cut(edges.join(out, "src").select("src", "dst", "out"), "links")
    total = seeds.count()
    restart = cut(seeds.select("node_id", F.lit(1.0 / max(total, 1)).alias("r")), "restart")
    rank = restart.select("node_id", F.col("r").alias("rank"))
    for _ in range(rounds):
        flow = links.join(rank, links.src == rank.node_id).groupBy(F.col("dst").alias("node_id")).agg(F.sum(F.col("rank") / F.col("out")).alias("in"))
        new = cut(flow.join(restart, "node_id", "full").select("node_id", (damping * F.coalesce("in", F.lit(0.0)) + (1 - damping) * F.coalesce("r", F.lit(0.0))).alias("rank")), "rank")
        if eps is not None and new.join(rank.withColumnRenamed("rank", "was"), "node_id", "left").agg(F.max(F.abs(F.col("rank") - F.coalesce("was", F.lit(0.0))))).first()[0] < eps:
            return new
        rank = new
    return rank


def align(edges: DataFrame, seeds: DataFrame, values: DataFrame, similarity: float = 0.85, rounds: int = 5, damping: float = 0.85) -> DataFrame:
    """Propagation aligner: pairs reached from seeds, ranked, blended with equality of values, mutual best kept.

    ``values`` has ``node_id, label, val``. Returns a, b, score. Only seeds pass rank on, so ranks of all
    pairs follow from those of seeds. A pair of unequal values scores one half at most: for ``similarity``
    above that it is neither accepted nor ahead of an accepted one, and only pairs of one label and value
    are made, by a join on both. Other pairs count through ``pair_counts`` and, for the greatest rank of a
    label, as groups of nodes with the same label and neighbours.
    """
    if similarity <= 0.5:
        raise ValueError("pairs of unequal values could be accepted")
    pair = lambda a, b: F.concat_ws("~", a, b)
    start = cut(seeds.select("a", "b").distinct(), "seeds")
    ends = start.select(F.col("a").alias("src")).unionByName(start.select(F.col("b").alias("src"))).distinct()
    near = cut(_both_ways(edges).join(ends, "src", "left_semi"), "near")
    out = cut(pair_counts(near, start), "out")
    side = lambda s, df=near: df.select(F.col("src").alias(s), F.col("dst").alias(f"{s}2"), "rel", *[F.col(c).alias(f"{c}_{s}") for c in df.columns if c not in ("src", "dst", "rel")])
    again = start.select(F.col("a").alias("a2"), F.col("b").alias("b2"))
    inner = start.join(side("a"), "a").join(again, "a2").join(side("b"), ["b", "rel", "b2"]).where("a2 <= b2").select(pair("a", "b").alias("src"), pair("a2", "b2").alias("dst")).distinct()
    nodes = start.select(pair("a", "b").alias("node_id"))
    ranks = personalized_pagerank(inner, nodes, damping, rounds - 1, out=out)
    share = cut(ranks.join(out, F.col("node_id") == F.col("src")).select("src", (damping * F.col("rank") / F.col("out")).alias("flow")), "flow")
    restart = nodes.select("node_id", F.lit((1 - damping) / max(nodes.count(), 1)).alias("r"))

    def ranked(reached: DataFrame, *keys: str) -> DataFrame:
        """Last round over ``src, a2, b2``: rank of every pair."""
        flow = reached.join(share, "src").groupBy("a2", "b2", *keys).agg(F.sum("flow").alias("in"))
        return flow.join(restart, pair("a2", "b2") == F.col("node_id"), "left").select("a2", "b2", *keys, (F.col("in") + F.coalesce("r", F.lit(0.0))).alias("rank"))

    valued = cut(near.join(values.select(F.col("node_id").alias("dst"), "label", "val"), "dst").where("label is not null"), "valued")
    left, right = side("a", valued).withColumnRenamed("label_a", "label").withColumnRenamed("val_a", "val"), side("b", valued).withColumnRenamed("label_b", "label").withColumnRenamed("val_b", "val")
    same = start.join(left, "a").join(right, ["b", "rel", "label", "val"]).where("a2 < b2").select(pair("a", "b").alias("src"), "a2", "b2", "label").distinct()
    known = ranked(same, "label")
    restarts = start.select(F.col("a").alias("dst")).unionByName(start.select(F.col("b").alias("dst"))).distinct().withColumn("own", F.col("dst"))  # a seed's rank is its own
    alike = valued.groupBy("dst", "label").agg(F.array_sort(F.collect_set(F.struct("src", "rel"))).alias("by")).join(restarts, "dst", "left")
    groups = cut(alike.groupBy("label", "by", "own").agg(F.min("dst").alias("low"), F.max("dst").alias("high")), "alike")
    member = groups.select("label", "low", "high", F.explode("by").alias("e")).select(F.col("e.src").alias("src"), F.col("low").alias("dst"), F.col("e.rel").alias("rel"), "label", "high")
    first = side("a", member).withColumnRenamed("label_a", "label").drop("high_a")
    second = side("b", member).withColumnRenamed("label_b", "label")
    most = start.join(first, "a").join(second, ["b", "rel", "label"]).where("a2 < high_b").select(pair("a", "b").alias("src"), "a2", "b2", "label").distinct()
    top = ranked(most, "label").groupBy("label").agg(F.max("rank").alias("top"))
    scored = known.join(top, "label").select(F.col("a2").alias("a"), F.col("b2").alias("b"), (0.5 * F.col("rank") / F.col("top") + 0.5).alias("score"))
    best = lambda s: F.row_number().over(Window.partitionBy(s).orderBy(F.desc("score"), "a", "b"))
    return scored.withColumn("ra", best("a")).withColumn("rb", best("b")).where((F.col("ra") == 1) & (F.col("rb") == 1) & (F.col("score") >= similarity)).select("a", "b", "score")

"""The two-phase matcher: top-down validation by trees, then synthesis from the leaves of the dependency graph.

Every key is matched once. Its signatures are written with the costs of its centres, which the keys above it read; a key
alone over its entity whose centres have one match each gives classes without a closure.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semkeys.operators.chase import merge
from semkeys.operators.entities import EntityGraph, changed, stars
from semkeys.operators.match import Scope, agreeing, best_costs, find_matches, is_functional, recursive_costs, signature_columns, signatures, star_edges, subkey
from semkeys.plans.depgraph import DependencyDag, build_dependency
from semkeys.plans.keys import KeySet, SemanticKey
from semkeys.plans.scratch import cut
from semkeys.plans.trees import decompose


@dataclass
class MatchStats:
    """What the phases saved: centres before and after pruning, per key."""

    rows: list[dict] = field(default_factory=list)


def partial_validate(sc: Scope, key: SemanticKey, only: dict[str, DataFrame] | None = None) -> dict[str, DataFrame]:
    """Match sets per pattern node: nodes that some match of every tree holding them uses, intersected over trees.

    A superset of the nodes of full matches, as trees are matched without injectivity or costs. ``only`` gives the
    nodes that pattern nodes may take.
    """
    trees, _ = decompose(key)
    loose = sc.with_(theta=float("inf"))
    sets: dict[str, DataFrame] = {}
    for t in trees:
        small = subkey(key, t)
        found = cut(find_matches(loose, small, injective=False, only={n: f for n, f in (only or {}).items() if n in t.nodes}), "tree")
        for n in t.nodes:
            one = found.select(F.col(f"n_{n}").alias("node_id")).distinct()
            sets[n] = one if n not in sets else sets[n].join(one, "node_id", "left_semi")
    return sets


def _sharing(sigs: DataFrame, key: SemanticKey) -> DataFrame:
    """Centres that share a signature with another centre."""
    cols = signature_columns(key)
    if not cols:
        return sigs.select("center").distinct()
    return sigs.join(agreeing(sigs, key).select(*cols), cols, "left_semi").select("center").distinct()


def prune_unique(sc: Scope, key: SemanticKey) -> DataFrame | None:
    """Centres whose values in all constant trees agree with some other centre's; others can never merge.

    None where the pattern has no constant tree.
    """
    left = None
    loose = sc.with_(theta=float("inf"))
    for t in decompose(key)[0]:
        if t.is_constant and len(t.nodes) > 1:
            small = subkey(key, t)
            one = _sharing(signatures(find_matches(loose, small, injective=False), small), small)
            left = one if left is None else left.join(one, "center", "left_semi")
    return left


def local_view(key: SemanticKey, u: str, matches: DataFrame, eg: EntityGraph) -> DataFrame:
    """The classes of variable node ``u``'s entity, cut down to nodes that matches use: node_id, eid."""
    used = matches.select(F.col(f"n_{u}").alias("node_id")).distinct()
    return eg.eids(key.node(u).entity, used)


def blocks(sc: Scope, key: SemanticKey, eg: EntityGraph, centers: DataFrame | None = None) -> DataFrame:
    """Per variable tree the centres that share their child classes with another centre, intersected: center.

    A superset of all centres that the key can merge; where it is empty the key has nothing to do.
    """
    left = centers
    loose = sc.with_(theta=float("inf"))
    for t in decompose(key)[0]:
        if t.is_constant:
            continue
        small = subkey(key, t)
        only = {key.center.id: left.select(F.col("center").alias("node_id"))} if left is not None else None
        one = cut(_sharing(signatures(find_matches(loose, small, injective=False, only=only), small, eg.parts), small), "block")
        left = one if left is None else left.join(one, "center", "left_semi")
    return left


def top_down(sc: Scope, keys: KeySet, dag: DependencyDag, targets: set[str]) -> dict[str, DataFrame | None]:
    """First phase: per key the centres that can matter to the ``targets``, ranks ascending; None stands for all.

    A key over a target keeps all its centres. Its trees are matched, and each variable node's refined match set goes
    to the keys of that node's entity, where the sets of several parents are united and then refined further. A key that
    no target needs gets an empty set. Keys of a component that need each other keep all centres.
    """
    wanted: dict[str, DataFrame | None] = {}
    for component in sorted(dag.components, key=lambda c: (dag.rank[c[0]], c)):
        for name in component:
            key = keys[name]
            if key.entity in targets or dag.is_recursive(component):
                wanted[name] = None
            elif name not in wanted:
                wanted[name] = sc.graph.nodes().select("node_id").limit(0)
            start = wanted[name]
            if not key.variables:
                continue
            sets = partial_validate(sc, key, None if start is None else {key.center.id: start})
            for n in key.variables:
                found = cut(sets[n.id], "wanted")
                for child in keys.of(n.entity):
                    if child.key_id in component:
                        continue
                    known = wanted.get(child.key_id, found)
                    wanted[child.key_id] = found if child.key_id not in wanted else None if known is None else cut(known.unionByName(found).distinct(), "wanted")
    return wanted


def synthesize(sc: Scope, key: SemanticKey, eg: EntityGraph, costs: dict[str, DataFrame] | None = None, stats: MatchStats | None = None, prune: bool = True) -> DataFrame | None:
    """Equalities ``a, b`` that the key adds to the classes of ``eg``; None if it stops early.

    A pattern whose edges are columns of rows is matched in one pass and needs no pruning. Otherwise
    constant trees and blocks of child classes first leave only centres that can merge, and full
    matches are enumerated for these alone.
    """
    only = None
    if prune and not is_functional(sc, key):
        left = prune_unique(sc, key)
        left = cut(left, "unique") if left is not None else None
        if key.variables:
            left = blocks(sc, key, eg, left)
        if left is not None:
            left = cut(left, "blocked")
            n = left.count()
            if stats is not None:
                stats.rows.append({"key_id": key.key_id, "centers": n})
            if n < 2:
                return None
            only = {key.center.id: left.select(F.col("center").alias("node_id"))}
    return star_edges(signatures(find_matches(sc, key, costs, only=only), key, eg.parts), key)


def match_entities(sc: Scope, keys: KeySet, dag: DependencyDag | None = None, stats: MatchStats | None = None, costs: dict[str, DataFrame] | None = None, parallel: bool = True, prune: bool = True, targets: set[str] | None = None) -> EntityGraph:
    """The fixpoint of a key set by ranks, leaves of the dependency graph first.

    Keys of one rank do not need each other and run as concurrent jobs. A strongly connected component
    is repeated until no class moves; only keys over entities that moved run again. With ``targets``, entities whose
    classes are wanted, the top-down phase first leaves each other key the centres that the targets can
    use, and the run ends when the targets' keys are valid; only their classes come back.
    """
    dag = dag or build_dependency(keys)
    wanted = top_down(sc, keys, dag, targets) if targets else dict.fromkeys((k.key_id for k in keys), None)
    once = costs is None and not any(dag.is_recursive(c) for c in dag.components) and targets is None
    if costs is None:
        costs = {} if once or not any(k.variables for k in keys) else recursive_costs(sc, keys)
    above = {n.entity for k in keys for n in k.variables}
    eg = EntityGraph()

    def run(name: str) -> tuple[DataFrame | None, DataFrame | None, bool]:
        """Equalities of a key, costs of its centres where keys above need them, and whether the equalities are closed."""
        key = keys[name]
        if wanted[name] is not None:
            only = {key.center.id: wanted[name]}
            return star_edges(signatures(find_matches(sc, key, costs, only=only), key, eg.parts), key), None, False
        if not is_functional(sc, key):
            own = best_costs(sc, [key], costs) if once and key.entity in above else None
            return synthesize(sc, key, eg, costs, stats, prune), own, False
        sigs = cut(signatures(find_matches(sc, key, costs), key, eg.parts, whole=True), "signatures")
        own = sigs.select(F.col("center").alias("node_id"), "cost") if key.entity in above else None
        return star_edges(sigs.dropna(subset=signature_columns(key)), key), own, len(keys.of(key.entity)) == 1

    for rank in sorted({dag.rank[c[0]] for c in dag.components}, reverse=True):
        level = [c for c in dag.bottom_up() if dag.rank[c[0]] == rank]
        plain = [c[0] for c in level if not dag.is_recursive(c)]
        if parallel and len(plain) > 1:
            with ThreadPoolExecutor(min(4, len(plain))) as pool:
                found = dict(zip(plain, pool.map(run, plain), strict=True))
        else:
            found = {name: run(name) for name in plain}
        for e in dict.fromkeys(keys[name].entity for name in plain):
            own = [found[name] for name in plain if keys[name].entity == e]
            edges = [x[0] for x in own if x[0] is not None]
            if len(own) == 1 and own[0][2]:
                eg.parts[e] = stars(edges[0])
            elif edges:
                eg.parts[e] = merge(eg.parts.get(e), reduce(DataFrame.unionByName, edges))
            known = [x[1] for x in own if x[1] is not None]
            if once and known:
                known += [costs[e]] if e in costs else []
                costs[e] = known[0] if len(known) == 1 else cut(reduce(DataFrame.unionByName, known).groupBy("node_id").agg(F.min("cost").alias("cost")), "costs")
        for c in level:
            if dag.is_recursive(c):
                synthesize_scc(sc, keys, c, eg, costs, stats)
            for name in c:
                dag.state[name].valid = True
        if targets and all(dag.state[k.key_id].valid for k in keys if k.entity in targets):
            break
    return eg if targets is None else EntityGraph({e: p for e, p in eg.parts.items() if e in targets}, eg.log)


def synthesize_scc(sc: Scope, keys: KeySet, component: tuple[str, ...], eg: EntityGraph, costs: dict[str, DataFrame] | None = None, stats: MatchStats | None = None, max_rounds: int = 200) -> int:
    """Repeat the keys of a strongly connected component until no class moves; returns the rounds.

    Matches are found once, since merging never changes them.
    """
    found = {name: cut(find_matches(sc, keys[name], costs), "scc") for name in component}
    todo = set(component)
    for round_no in range(1, max_rounds + 1):
        moved = set()
        for name in component:
            if name not in todo:
                continue
            todo.discard(name)
            k = keys[name]
            before = eg.parts.get(k.entity)
            after = merge(before, star_edges(signatures(found[name], k, eg.parts), k))
            if changed(after, before):
                eg.parts[k.entity] = after
                moved.add(k.entity)
        todo |= {x for x in component if any(n.entity in moved for n in keys[x].variables)}
        if not moved or not todo:
            return round_no
    raise RuntimeError("the component did not settle")

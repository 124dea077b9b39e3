"""The chase: enforcing keys until nothing changes, in any order."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semkeys.operators.entities import EntityGraph, changed, close
from semkeys.operators.match import Scope, find_matches, recursive_costs, signature_columns, signatures, star_edges
from semkeys.plans.keys import KeySet, SemanticKey
from semkeys.plans.scratch import cut


def key_matches(sc: Scope, keys: KeySet, costs: dict[str, DataFrame] | None = None) -> dict[str, DataFrame]:
    """The matches of every key; they depend on the scope only, so a chase computes them once."""
    if costs is None and any(k.variables for k in keys):
        costs = recursive_costs(sc, keys)
    return {k.key_id: cut(find_matches(sc, k, costs), "matches") for k in keys}


def merge(part: DataFrame | None, edges: DataFrame) -> DataFrame:
    """A partition closed under further equalities of nodes."""
    old = part.where("node_id <> eid").select(F.col("node_id").alias("a"), F.col("eid").alias("b")) if part is not None else None
    return close(edges if old is None else old.unionByName(edges))


def chase_step(eg: EntityGraph, key: SemanticKey, matches: DataFrame) -> tuple[EntityGraph, int]:
    """Enforce one key once: centres whose matches agree become one entity. Returns how many eids moved."""
    edges = star_edges(signatures(matches, key, eg.parts), key)
    before = eg.parts.get(key.entity)
    after = merge(before, edges)
    moved = changed(after, before)
    return EntityGraph(eg.parts | {key.entity: after} if moved else eg.parts, eg.log), moved


def chase(sc: Scope, keys: KeySet, order: Iterable[str] | None = None, incremental: bool = True, trace: bool = False, max_rounds: int = 200, matches: dict[str, DataFrame] | None = None) -> EntityGraph:
    """The unique fixpoint of a key set. ``incremental`` enforces a key again only after the classes of an
    entity of its variable nodes moved; otherwise every round enforces all keys.
    """
    matches = matches or key_matches(sc, keys)
    names = list(order or [k.key_id for k in keys])
    eg, todo = EntityGraph(), set(names)
    for round_no in range(max_rounds):
        moved_entities = set()
        for name in names:
            if incremental and name not in todo:
                continue
            todo.discard(name)
            eg, moved = chase_step(eg, keys[name], matches[name])
            if trace:
                eg.log.append({"round": round_no, "key_id": name, "moved": moved})
            if moved:
                moved_entities.add(keys[name].entity)
                todo |= {k.key_id for k in keys if any(n.entity == keys[name].entity for n in k.variables)}
        if not moved_entities:
            return eg
    raise RuntimeError("the chase did not settle")


def chase_sequence(sc: Scope, key: SemanticKey, matches: DataFrame, eg: EntityGraph | None = None, pair_cost: str = "max") -> DataFrame:
    """The canonical steps of one key: key_id, v, v2, cost. In each class the cheapest node (then the least
    id) stands for it, and every other node is one step whose cost is that of its dearer match
    (``max``), of both (``sum``), or of the joining node (``member``)."""
    sigs = signatures(matches, key, eg.parts if eg else None)
    part = close(star_edges(sigs, key))
    best = sigs.groupBy(F.col("center").alias("node_id")).agg(F.min("cost").alias("cost"))
    costed = part.join(best, "node_id")
    first = costed.groupBy("eid").agg(F.min(F.struct("cost", "node_id")).alias("first"))
    steps = costed.join(first, "eid").where(F.col("node_id") != F.col("first.node_id"))
    cost = {"max": F.greatest("cost", "first.cost"), "sum": F.col("cost") + F.col("first.cost"), "member": F.col("cost")}[pair_cost]
    return steps.select(F.lit(key.key_id).alias("key_id"), F.col("first.node_id").alias("v"), F.col("node_id").alias("v2"), cost.alias("cost"))


def marginal_steps(before: DataFrame | None, after: DataFrame, costs: DataFrame, pair_cost: str = "max") -> DataFrame:
    """The canonical steps from one partition of an entity to a coarser one: v, v2, moved, cost.

    In each new class the old class with the cheapest node (``costs``: node_id, cost; then the least id) stays, and every other old
    class is one step that moves the identifiers of all its nodes. Steps that earlier keys took are not counted again.
    """
    was = before.select("node_id", F.col("eid").alias("was")) if before is not None else after.select("node_id", F.col("node_id").alias("was"))
    rows = after.join(was, "node_id", "left").withColumn("was", F.coalesce("was", "node_id")).join(costs, "node_id", "left")
    best = F.min(F.when(F.col("cost").isNotNull(), F.struct("cost", "node_id")))
    old = rows.groupBy("eid", "was").agg(F.count("*").alias("moved"), best.alias("best"))
    old = old.withColumn("best", F.coalesce("best", F.struct(F.lit(float("inf")).alias("cost"), F.col("was").alias("node_id"))))
    first = old.groupBy("eid").agg(F.min("best").alias("first"), F.count("*").alias("k")).where("k > 1")
    steps = old.join(first, "eid").where(F.col("best.node_id") != F.col("first.node_id"))
    own, stays = F.when(F.col("best.cost") < float("inf"), F.col("best.cost")).otherwise(F.lit(0.0)), F.col("first.cost")
    cost = {"max": F.greatest(own, stays), "sum": own + stays, "member": own}[pair_cost]
    return steps.select(F.col("first.node_id").alias("v"), F.col("best.node_id").alias("v2"), "moved", cost.alias("cost"))


def validate(sc: Scope, keys: KeySet, eids: dict[str, DataFrame] | None = None) -> DataFrame:
    """Violations: agreeing matches whose centres are different entities under ``eids`` (default: all are).

    One row per key and signature class: key_id, v and v2 (least and greatest centre), n_eids.
    """
    out = None
    for k in keys:
        sigs = signatures(find_matches(sc, k), k, eids)
        known = (eids or {}).get(k.entity)
        if known is not None:
            sigs = sigs.join(known.select(F.col("node_id").alias("center"), "eid"), "center", "left").withColumn("eid", F.coalesce("eid", "center"))
        else:
            sigs = sigs.withColumn("eid", F.col("center"))
        one = sigs.groupBy(*signature_columns(k)).agg(F.count_distinct("eid").alias("n_eids"), F.min("center").alias("v"), F.max("center").alias("v2")).where("n_eids > 1").select(F.lit(k.key_id).alias("key_id"), "v", "v2", "n_eids")
        out = one if out is None else out.unionByName(one)
    return out

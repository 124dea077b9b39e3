"""One object for users: tables, scope, keys, SQL views and the matchers by name."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from semkeys import workloads
from semkeys.functions import udfs
from semkeys.operators import baselines, budget, exact
from semkeys.operators.chase import chase
from semkeys.operators.entities import EntityGraph
from semkeys.operators.match import Scope, find_matches, signature_columns, signatures
from semkeys.plans.keys import CENTER, CONSTANT, KeySet, SemanticKey
from semkeys.plans.ontology import build_label_index
from semkeys.sources.graph import from_tables

MODES = ("exact", "chase", "pairwise", "strict", "budget", "budget-pairwise", "budget-strict")


@dataclass
class Engine:
    spark: SparkSession
    scope: Scope

    @classmethod
    def over(cls, spark: SparkSession, sf_dir: str, **scope) -> Engine:
        return cls(spark, Scope(from_tables(spark, sf_dir), workloads.ontology(), **scope))

    def match(self, keys: KeySet, mode: str = "exact", **how) -> EntityGraph:
        """Entities of ``keys`` by one of ``MODES``."""
        keys = keys.resolve()
        if not keys.is_well_defined():
            raise ValueError(f"no key for {sorted(keys.missing_entities())}")
        plain = {"exact": exact.match_entities, "chase": chase, "pairwise": baselines.pairwise, "strict": baselines.strict}
        bounded = {"budget": budget.match_within, "budget-pairwise": baselines.budget_pairwise, "budget-strict": baselines.budget_strict}
        if mode in plain:
            return plain[mode](self.scope, keys, **how)
        return bounded[mode](self.scope, keys, **how).entities

    def classes(self, key: SemanticKey) -> DataFrame:
        """A leaf key's classes by grouping alone: eid, n."""
        from semkeys.operators.match import agreeing

        return agreeing(signatures(find_matches(self.scope, key), key), key).select("low", "n")

    def register_views(self, keys: KeySet, entities: EntityGraph | None = None) -> None:
        """Temporary views nodes, edges, ontology_index, entities, and the SQL functions."""
        self.scope.graph.nodes().createOrReplaceTempView("nodes")
        self.scope.graph.all_edges().createOrReplaceTempView("edges")
        labels = {n.label for k in keys for n in k.nodes}
        build_label_index(self.spark, self.scope.ontology, labels, self.scope.alpha, self.scope.alpha_unit).createOrReplaceTempView("ontology_index")
        if entities is not None and entities.parts:
            entities.long().createOrReplaceTempView("entities")
        udfs.register(self.spark, self.scope.ontology)

    def collect_small(self, df: DataFrame, limit: int = 10_000) -> list:
        rows = df.limit(limit + 1).collect()
        if len(rows) > limit:
            raise ValueError(f"more than {limit} rows")
        return rows


def key_to_sql(key: SemanticKey) -> str:
    """The classes of a leaf key as SQL over the views nodes, edges and ontology_index."""
    c = key.center.id
    froms = [f"nodes {n.id}" for n in key.nodes if n.role == CENTER]
    seen, todo = {c}, list(key.edges)
    while todo:
        e = next(e for e in todo if e.src in seen or e.dst in seen)
        todo.remove(e)
        on = f" AND e_{e.src}_{e.dst}.rel = '{e.rel}'" if e.rel else ""
        new = e.dst if e.src in seen else e.src
        known, end, other = (e.src, "src", "dst") if e.src in seen else (e.dst, "dst", "src")
        froms.append(f"JOIN edges e_{e.src}_{e.dst} ON e_{e.src}_{e.dst}.{end} = {known}.node_id{on}")
        if new not in seen and key.node(new).role != CONSTANT:
            froms.append(f"JOIN nodes {new} ON {new}.node_id = e_{e.src}_{e.dst}.{other}")
        elif new not in seen:
            froms.append(f"CROSS JOIN LATERAL (SELECT e_{e.src}_{e.dst}.{other} AS node_id) {new}")
        seen.add(new)
    sig = ", ".join(f"{n.id}.node_id" for n in key.nodes if n.role != CENTER)
    return f"SELECT min({c}.node_id) AS eid, count(DISTINCT {c}.node_id) AS n FROM {' '.join(froms)} JOIN ontology_index i ON i.label = '{key.center.label}' AND i.sim_label = {c}.label GROUP BY {sig} HAVING count(DISTINCT {c}.node_id) > 1"


def signature_names(key: SemanticKey) -> list[str]:
    return signature_columns(key)

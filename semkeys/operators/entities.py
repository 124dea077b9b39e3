"""Entity partitions, their closure, and the graphs they induce."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semkeys.operators.components import components
from semkeys.plans.keys import KeySet
from semkeys.plans.scratch import cut
from semkeys.sources.graph import PropertyGraph

DRIVER_EDGES = 200_000


def union_find(pairs: list[tuple[str, str]]) -> dict[str, str]:
    """Least member of the class of every id in ``pairs``."""
    parent: dict[str, str] = {}

    def find(x: str) -> str:
        parent.setdefault(x, x)
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return {x: find(x) for x in list(parent)}


def close(edges: DataFrame, mode: str = "auto", limit: int = DRIVER_EDGES) -> DataFrame:
    """Classes of the equivalence that ``a, b`` edges span: node_id, eid (least id), classes of two or more only.

    The edges are written once. ``auto`` closes at most ``limit`` of them at the driver and contracts stars in Spark
    beyond; the classes are the same.
    """
    spark = edges.sparkSession
    if mode != "spark":
        edges = cut(edges.select("a", "b"), "edges")
        if mode == "driver" or edges.count() <= limit:
            few = edges.toArrow()
            rows = sorted(union_find(list(zip(few["a"].to_pylist(), few["b"].to_pylist(), strict=True))).items())
            import pyarrow as pa

            table = pa.table({"node_id": pa.array([r[0] for r in rows], pa.string()), "eid": pa.array([r[1] for r in rows], pa.string())})
            return spark.createDataFrame(table)
    return freeze(components(edges.select("a", "b")).select(F.col("id").alias("node_id"), F.col("root").alias("eid")))


@dataclass
class EntityGraph:
    """Per entity the classes of two or more nodes: node_id, eid. Any other node is its own entity."""

    parts: dict[str, DataFrame] = field(default_factory=dict)
    log: list[dict] = field(default_factory=list)

    @classmethod
    def initial(cls, keys: KeySet) -> EntityGraph:
        """Every node its own entity."""
        return cls()

    def long(self) -> DataFrame | None:
        out = None
        for entity, part in self.parts.items():
            one = part.select(F.lit(entity).alias("entity"), "node_id", "eid")
            out = one if out is None else out.unionByName(one)
        return out

    def of_node(self) -> DataFrame:
        """All eids of a node by entity, as a map."""
        return self.long().groupBy("node_id").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("entity", "eid")))).alias("eids"))

    def eids(self, entity: str, nodes: DataFrame) -> DataFrame:
        """``node_id, eid`` for all of ``nodes``: rule one of the chase gives a single node its own eid."""
        if entity not in self.parts:
            return nodes.select("node_id", F.col("node_id").alias("eid"))
        return nodes.select("node_id").join(self.parts[entity], "node_id", "left").select("node_id", F.coalesce("eid", "node_id").alias("eid"))

    def hyperedges(self) -> DataFrame:
        """``entity, eid, members``: the classes as sorted arrays."""
        return self.long().groupBy("entity", "eid").agg(F.sort_array(F.collect_set("node_id")).alias("members"))

    def base_graph(self, graph: PropertyGraph, entity: str) -> DataFrame:
        """The nodes with the eid of one entity; nothing is merged."""
        return graph.nodes().join(self.parts[entity], "node_id", "left")


def quotient_edges(edges: DataFrame, classes: DataFrame) -> DataFrame:
    """Edges between entities: both ends replaced by their eid, repeats dropped. Merged nodes gain each other's edges."""
    src = classes.select(F.col("node_id").alias("src"), F.col("eid").alias("s"))
    dst = classes.select(F.col("node_id").alias("dst"), F.col("eid").alias("d"))
    moved = edges.join(src, "src", "left").join(dst, "dst", "left")
    return moved.select(F.coalesce("s", "src").alias("src"), F.coalesce("d", "dst").alias("dst"), "rel").distinct()


def stars(edges: DataFrame) -> DataFrame:
    """Classes of edges that are closed already: every ``a`` once, hanging on the least node of its class."""
    edges = cut(edges, "stars")
    return edges.select(F.col("a").alias("node_id"), F.col("b").alias("eid")).unionByName(edges.select(F.col("b").alias("node_id"), F.col("b").alias("eid")).distinct())


def changed(part: DataFrame | None, before: DataFrame | None) -> int:
    """Rows whose eid differs from an earlier partition."""
    if part is None:
        return 0
    if before is None:
        return part.count()
    return part.join(before.withColumnRenamed("eid", "was"), "node_id", "left").where("was is null or was <> eid").count()


def members(rows: list[tuple[str, str]]) -> list[list[str]]:
    """Classes of ``(node_id, eid)`` rows as sorted lists; for tests and reports of bounded size."""
    out = defaultdict(list)
    for n, e in rows:
        out[e].append(n)
    return sorted(sorted(v) for v in out.values())


def freeze(part: DataFrame) -> DataFrame:
    return cut(part, "entities")

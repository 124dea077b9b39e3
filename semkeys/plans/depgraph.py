"""Which key needs which: dependency graph, strongly connected components, ranks."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from semkeys.plans.keys import KeySet


@dataclass
class KeyState:
    """Progress of a key: all-constant, validated, and its cost estimate."""

    is_constant: bool
    valid: bool = False
    estimate: float | None = None


@dataclass
class DependencyDag:
    """Edges lead from a key to the keys of its variable nodes' entities; components are collapsed."""

    keys: KeySet
    edges: dict[str, set[str]]
    components: list[tuple[str, ...]] = field(default_factory=list)
    rank: dict[str, int] = field(default_factory=dict)
    state: dict[str, KeyState] = field(default_factory=dict)

    def component_of(self, key_id: str) -> tuple[str, ...]:
        return next(c for c in self.components if key_id in c)

    def children(self, component: tuple[str, ...]) -> list[tuple[str, ...]]:
        return [c for c in self.components if c != component and any(x in self.edges[k] for k in component for x in c)]

    @property
    def roots(self) -> list[tuple[str, ...]]:
        wanted = {c for p in self.components for c in self.children(p)}
        return [c for c in self.components if c not in wanted]

    @property
    def leaves(self) -> list[tuple[str, ...]]:
        return [c for c in self.components if not self.children(c)]

    @property
    def depth(self) -> int:
        return max(self.rank.values(), default=0)

    def is_recursive(self, component: tuple[str, ...]) -> bool:
        return len(component) > 1 or component[0] in self.edges[component[0]]

    def bottom_up(self) -> list[tuple[str, ...]]:
        """Components so that children come first: ranks descending, then by name."""
        return sorted(self.components, key=lambda c: (-self.rank[c[0]], c))

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(k, self.rank[k], "+".join(self.component_of(k)), sorted(self.edges[k]), self.state[k].is_constant) for k in sorted(self.edges)]
        return spark.createDataFrame(rows, "key_id string, rank int, component string, needs array<string>, is_constant boolean")


def build_dependency(keys: KeySet) -> DependencyDag:
    """Ranks are longest paths from a root over the collapsed graph."""
    edges = {k.key_id: {c.key_id for n in k.variables for c in keys.of(n.entity)} for k in keys}
    index: dict[str, int] = {}
    low: dict[str, int] = {}
    stack: list[str] = []
    found: list[tuple[str, ...]] = []

    def visit(v: str) -> None:
        index[v] = low[v] = len(index)
        stack.append(v)
        for w in sorted(edges[v]):
            if w not in index:
                visit(w)
                low[v] = min(low[v], low[w])
            elif w in stack:
                low[v] = min(low[v], index[w])
        if low[v] == index[v]:
            at = stack.index(v)
            found.append(tuple(sorted(stack[at:])))
            del stack[at:]

    for v in sorted(edges):
        if v not in index:
            visit(v)
    dag = DependencyDag(keys, edges, found)
    for c in reversed(found):  # parents before children
        above = [dag.rank[p[0]] for p in found if p != c and c in dag.children(p)]
        dag.rank |= dict.fromkeys(c, max(above, default=-1) + 1)
    dag.state = {k.key_id: KeyState(not k.variables) for k in keys}
    return dag

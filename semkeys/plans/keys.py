"""Semantic keys: small patterns round a centre, with literals, and sets of them."""

from __future__ import annotations

import json
import re
from collections.abc import Iterable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

CENTER, CONSTANT, VARIABLE = "center", "constant", "variable"


@dataclass(frozen=True)
class PatternNode:
    """A node of a pattern; ``entity`` names the entity type of the centre and of variable nodes."""

    id: str
    label: str
    role: str = CONSTANT
    entity: str | None = None


@dataclass(frozen=True)
class PatternEdge:
    src: str
    dst: str
    rel: str | None = None


@dataclass(frozen=True, order=True)
class Literal:
    """``node.attr = const`` or ``node.attr = other_node.other_attr``."""

    node: str
    attr: str
    const: str | None = None
    other_node: str | None = None
    other_attr: str | None = None

    @classmethod
    def constant(cls, node: str, attr: str, value) -> Literal:
        return cls(node, attr, const=str(value))

    @classmethod
    def variable(cls, node: str, attr: str, other_node: str, other_attr: str) -> Literal:
        return cls(node, attr, None, other_node, other_attr)

    @property
    def nodes(self) -> set[str]:
        return {self.node} | ({self.other_node} if self.other_node else set())


class LiteralClosure:
    """All equalities that follow from a set of literals: union-find over ``(node, attr)`` terms."""

    def __init__(self, literals: Iterable[Literal]):
        self.parent: dict[tuple[str, str], tuple[str, str]] = {}
        self.values: dict[tuple[str, str], set[str]] = {}
        for x in literals:
            a = self.find((x.node, x.attr))
            if x.other_node is None:
                self.values.setdefault(a, set()).add(x.const)
            else:
                b = self.find((x.other_node, x.other_attr))
                if a != b:
                    self.parent[max(a, b)] = min(a, b)
                    self.values.setdefault(min(a, b), set()).update(self.values.pop(max(a, b), ()))

    def find(self, term: tuple[str, str]) -> tuple[str, str]:
        self.parent.setdefault(term, term)
        while self.parent[term] != term:
            term = self.parent[term]
        return term

    @property
    def consistent(self) -> bool:
        return all(len(v) < 2 for v in self.values.values())

    def implies(self, x: Literal) -> bool:
        if not self.consistent:
            return True
        a = self.find((x.node, x.attr))
        if x.other_node is None:
            return self.values.get(a) == {x.const}
        b = self.find((x.other_node, x.other_attr))
        return a == b or (bool(self.values.get(a)) and self.values.get(a) == self.values.get(b))

    def constants(self) -> dict[tuple[str, str], str]:
        """Every term that must have one value, derived ones included."""
        return {t: next(iter(v)) for t in list(self.parent) if (v := self.values.get(self.find(t)))}


@dataclass(frozen=True)
class SemanticKey:
    """A pattern (connected, one centre) with literals, identifying the entity of its centre."""

    key_id: str
    nodes: tuple[PatternNode, ...]
    edges: tuple[PatternEdge, ...]
    literals: tuple[Literal, ...] = ()

    def __post_init__(self):
        if sum(n.role == CENTER for n in self.nodes) != 1:
            raise ValueError(f"{self.key_id}: a pattern has one centre")
        ids = {n.id for n in self.nodes}
        if len(ids) < len(self.nodes) or any({e.src, e.dst} - ids for e in self.edges) or any(x.nodes - ids for x in self.literals):
            raise ValueError(f"{self.key_id}: unknown or repeated node")
        if set(self.depths()) != ids:
            raise ValueError(f"{self.key_id}: the pattern is not connected")

    @property
    def center(self) -> PatternNode:
        return next(n for n in self.nodes if n.role == CENTER)

    @property
    def entity(self) -> str:
        return self.center.entity or self.center.label

    def node(self, id: str) -> PatternNode:
        return next(n for n in self.nodes if n.id == id)

    @property
    def variables(self) -> list[PatternNode]:
        return [n for n in self.nodes if n.role == VARIABLE]

    @property
    def constants(self) -> list[PatternNode]:
        return [n for n in self.nodes if n.role == CONSTANT]

    def depths(self) -> dict[str, int]:
        """Undirected distance of every node from the centre."""
        out, ring = {self.center.id: 0}, [self.center.id]
        while ring:
            step = [b for a in ring for e in self.edges for b in ({e.src, e.dst} - {a} if a in (e.src, e.dst) else ()) if b not in out]
            out |= {b: out[ring[0]] + 1 for b in step}
            ring = list(dict.fromkeys(step))
        return out

    def is_satisfiable(self) -> bool:
        return LiteralClosure(self.literals).consistent

    def is_nontrivial(self) -> bool:
        """Satisfiable, and more than its centre."""
        return self.is_satisfiable() and len(self.nodes) > 1

    def as_plain_key(self) -> SemanticKey:
        """Types must be equal and literals are dropped: what the strict matcher enforces."""
        return replace(self, literals=())

    def as_dependency(self) -> dict:
        """The key as a rule over two copies of its pattern: premises and the equality of centres."""
        a, b = ([f"{n.id}{s}" for n in self.nodes] for s in ("'", '"'))
        same = [f"{x}.{'val' if n.role == CONSTANT else 'eid'} = {y}.{'val' if n.role == CONSTANT else 'eid'}" for n, x, y in zip(self.nodes, a, b, strict=True) if n.role != CENTER]
        return {"nodes": a + b, "premise": same, "conclusion": f"{self.center.id}'.eid = {self.center.id}\".eid"}

    def to_json(self) -> str:
        return json.dumps({"key_id": self.key_id, "nodes": [vars(n) for n in self.nodes], "edges": [vars(e) for e in self.edges], "literals": [vars(x) for x in self.literals]})

    @classmethod
    def from_json(cls, text: str) -> SemanticKey:
        d = json.loads(text)
        return cls(d["key_id"], tuple(PatternNode(**n) for n in d["nodes"]), tuple(PatternEdge(**e) for e in d["edges"]), tuple(Literal(**x) for x in d["literals"]))


_NODE = re.compile(r"([?!*])?(\w+):([^\s=()]+)(?:\((\w+)\))?$")


def parse_key(text: str) -> SemanticKey:
    """``key part_nb: *p:ECONOMY(part); !n:name; p -has_name-> n; where p.size = 3``.

    Nodes are marked ``*`` centre, ``!`` constant, ``?`` variable; edges ``a -rel-> b`` (or ``a -> b``).
    """
    head, _, rest = text.strip().partition(":")
    nodes, edges, literals = [], [], []
    for part in filter(None, (p.strip() for p in rest.split(";"))):
        if part.startswith("where "):
            for said in part[6:].split(" and "):
                a, b = (x.strip() for x in said.split("=", 1))
                node, attr = a.split(".", 1)
                other = re.fullmatch(r"(\w+)\.(\w+)", b)
                literals.append(Literal.variable(node, attr, *other.groups()) if other and not b[0].isdigit() else Literal.constant(node, attr, b.strip("'\"")))
        elif "->" in part:
            a, b = part.rsplit("->", 1)
            src, _, rel = a.strip().partition(" ")
            edges.append(PatternEdge(src.rstrip("-"), b.strip(), rel.strip().strip("-") or None))
        else:
            mark, id, label, entity = _NODE.match(part).groups()
            nodes.append(PatternNode(id, label, {"*": CENTER, "?": VARIABLE}.get(mark, CONSTANT), entity))
    return SemanticKey(head.removeprefix("key").strip(), tuple(nodes), tuple(edges), tuple(literals))


@dataclass(frozen=True)
class KeySet:
    keys: tuple[SemanticKey, ...]

    def __iter__(self):
        return iter(self.keys)

    def __len__(self):
        return len(self.keys)

    def __getitem__(self, key_id: str) -> SemanticKey:
        return next(k for k in self.keys if k.key_id == key_id)

    @property
    def entities(self) -> list[str]:
        return list(dict.fromkeys(k.entity for k in self.keys))

    def of(self, entity: str) -> list[SemanticKey]:
        return [k for k in self.keys if k.entity == entity]

    def missing_entities(self) -> set[str]:
        """Entities of variable nodes that no key identifies; the set is well-defined if there are none."""
        return {n.entity for k in self.keys for n in k.variables} - set(self.entities)

    def is_well_defined(self) -> bool:
        return not self.missing_entities()

    def resolve(self) -> KeySet:
        """Roles by the whole set: a node whose entity has a key is variable, one whose entity has none constant."""
        known = set(self.entities)
        role = lambda n: n if n.role == CENTER or not n.entity else replace(n, role=VARIABLE if n.entity in known else CONSTANT)
        return KeySet(tuple(replace(k, nodes=tuple(map(role, k.nodes))) for k in self.keys))

    def to_df(self, spark: SparkSession) -> DataFrame:
        node = "array<struct<id:string,label:string,role:string,entity:string>>"
        edge = "array<struct<src:string,dst:string,rel:string>>"
        literal = "array<struct<node:string,attr:string,const:string,other_node:string,other_attr:string>>"
        rows = [(k.key_id, k.entity, [tuple(vars(n).values()) for n in k.nodes], [tuple(vars(e).values()) for e in k.edges], [tuple(vars(x).values()) for x in k.literals]) for k in self.keys]
        return spark.createDataFrame(rows, f"key_id string, entity string, nodes {node}, edges {edge}, literals {literal}")

    @classmethod
    def from_df(cls, df: DataFrame) -> KeySet:
        """All keys of a table; a key set lives at the driver."""
        rows = df.select("key_id", "nodes", "edges", "literals").orderBy("key_id").collect()
        return cls(tuple(SemanticKey(r.key_id, tuple(PatternNode(*n) for n in r.nodes), tuple(PatternEdge(*e) for e in r.edges), tuple(Literal(*x) for x in r.literals)) for r in rows))

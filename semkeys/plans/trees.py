"""Tree keys: a pattern cut into trees that share its centre."""

from __future__ import annotations

from dataclasses import dataclass

from semkeys.plans.keys import CONSTANT, VARIABLE, Literal, PatternEdge, SemanticKey


@dataclass(frozen=True)
class TreeKey:
    """A tree of a key's pattern with the literals whose nodes it holds."""

    key_id: str
    nodes: tuple[str, ...]
    edges: tuple[PatternEdge, ...]
    literals: tuple[Literal, ...]
    is_constant: bool


def _paths(key: SemanticKey) -> dict[str, list[PatternEdge]]:
    """A shortest path of edges from the centre to every node; constants are reached first."""
    out, ring = {key.center.id: []}, [key.center.id]
    while ring:
        near = []
        for a in ring:
            steps = [(e, e.dst if e.src == a else e.src) for e in key.edges if a in (e.src, e.dst)]
            for e, b in sorted(steps, key=lambda s: (key.node(s[1]).role != CONSTANT, s[1])):
                if b not in out:
                    out[b] = [*out[a], e]
                    near.append(b)
        ring = near
    return out


def decompose(key: SemanticKey) -> tuple[list[TreeKey], list[PatternEdge | Literal]]:
    """Trees that cover all edges and literals, and what only a full match can check.

    The breadth-first tree is cut at the centre: branches of constants only form one tree, every branch
    with a variable node another. An edge outside the tree gives a tree of its own: the path to one end
    and the edge. A literal over several trees gets the union of its nodes' paths.
    """
    paths = _paths(key)
    used = {e for p in paths.values() for e in p}
    branch: dict[str, list[PatternEdge]] = {}
    for path in paths.values():
        for e in path:
            top = next(b for b in paths if paths[b] == path[:1])
            if e not in branch.setdefault(top, []):
                branch[top].append(e)
    mixed, plain = [], []
    for edges in branch.values():
        ends = {x for e in edges for x in (e.src, e.dst)}
        (mixed if any(key.node(x).role == VARIABLE for x in ends) else plain).append(edges)
    groups = [*([[e for edges in plain for e in edges]] if plain else []), *mixed]
    residual: list[PatternEdge | Literal] = []
    for e in key.edges:
        if e in used:
            continue
        for a, b in ((e.src, e.dst), (e.dst, e.src)):
            on_path = {key.center.id, *(x for p in paths[a] for x in (p.src, p.dst))}
            if b not in on_path:
                groups.append([*paths[a], e])
                break
        else:
            residual.append(e)
    for x in key.literals:
        if not any(x.nodes <= {key.center.id, *(n for e in g for n in (e.src, e.dst))} for g in groups) and x.nodes != {key.center.id}:
            groups.append(list(dict.fromkeys(e for n in sorted(x.nodes) for e in paths[n])))
    trees = []
    for g in groups:
        nodes = tuple(dict.fromkeys([key.center.id, *(n for e in g for n in (e.src, e.dst))]))
        trees.append(TreeKey(key.key_id, nodes, tuple(g), tuple(x for x in key.literals if x.nodes <= set(nodes)), not any(key.node(n).role == VARIABLE for n in nodes)))
    return trees, residual

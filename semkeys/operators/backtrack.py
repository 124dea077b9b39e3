"""Pair verification by backtracking: the reference for one pair, and its grouped-map form inside blocks."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semkeys.operators.match import Scope, find_matches, signature_columns, signatures
from semkeys.plans.keys import CENTER, CONSTANT, SemanticKey


def verify_pair(nodes: dict[str, tuple[str, str]], edges: set[tuple[str, str, str]], key: SemanticKey, sc: Scope, v: str, w: str, same: Callable[[str, str, str], bool]) -> bool:
    """Whether two nodes have agreeing matches of ``key``.

    ``nodes`` maps ids to (label, value) and ``same(entity, a, b)`` tells entity equality. Both matches grow
    together, nearest pattern nodes first; a pair of nodes is tried only if labels fit, edges to earlier
    nodes exist on both sides, and values or entities agree.
    """
    depth = key.depths()
    order = sorted(key.nodes, key=lambda n: (depth[n.id], n.role != CONSTANT, n.id))

    def fits(n, a: dict[str, str], x: str) -> bool:
        label = nodes[x][0]
        if label not in sc.near(n.label) or x in a.values():
            return False
        trial = a | {n.id: x}
        return all((trial[e.src], trial[e.dst], e.rel) in edges for e in key.edges if n.id in (e.src, e.dst) and e.src in trial and e.dst in trial)

    def grow(k: int, a: dict[str, str], b: dict[str, str]) -> bool:
        if k == len(order):
            return True
        n = order[k]
        for x in [v] if n.role == CENTER else nodes:
            if not fits(n, a, x):
                continue
            for y in [w] if n.role == CENTER else nodes:
                agree = n.role == CENTER or (nodes[x][1] is not None and nodes[x][1] == nodes[y][1] if n.role == CONSTANT else same(n.entity, x, y))
                if agree and fits(n, b, y) and grow(k + 1, a | {n.id: x}, b | {n.id: y}):
                    return True
        return False

    return grow(0, {}, {})


def verify_blocks(sc: Scope, key: SemanticKey, eids: dict[str, DataFrame] | None = None, block_rows: int = 100_000) -> DataFrame:
    """``a, b``: star edges of agreeing centres, found block by block in Python.

    A block is the first column that matches must agree on; inside it the others are compared one by one,
    giving up a branch at the first difference. Blocks beyond ``block_rows`` are refused rather than
    gathered in one task; the grouping of :func:`semkeys.operators.match.star_edges` has no such bound.
    """
    cols = signature_columns(key)
    sigs = signatures(find_matches(sc, key), key, eids).select("center", *cols)
    largest = sigs.groupBy(cols[0]).count().agg(F.max("count")).first()[0] or 0
    if largest > block_rows:
        raise ValueError(f"{key.key_id}: a block of {largest} rows; use star_edges")

    def run(block: pd.DataFrame) -> pd.DataFrame:
        out: list[tuple[str, str]] = []

        def split(rows: list[tuple], k: int) -> None:
            if len(rows) < 2:
                return
            if k == len(cols):
                low = min(r[0] for r in rows)
                out.extend((r[0], low) for r in rows if r[0] != low)
                return
            parts: dict = {}
            for r in rows:
                parts.setdefault(r[1 + k], []).append(r)
            for p in parts.values():
                split(p, k + 1)

        split(list(block[["center", *cols]].itertuples(index=False, name=None)), 1)
        return pd.DataFrame(out, columns=["a", "b"])

    return sigs.groupBy(cols[0]).applyInPandas(run, "a string, b string").distinct()

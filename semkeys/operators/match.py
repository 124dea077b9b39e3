"""Ontological matching of patterns, matching costs, and classes of agreeing matches."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from operator import add

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semkeys.plans.keys import CENTER, CONSTANT, VARIABLE, KeySet, PatternEdge, SemanticKey
from semkeys.plans.ontology import Ontology, distance_column
from semkeys.plans.trees import TreeKey
from semkeys.sources.graph import NodeView, PropertyGraph


@dataclass(frozen=True)
class Scope:
    """Where keys hold: graph, ontology, and the parameters of matching.

    ``edge_labels``: ``equal`` (an edge of the pattern with a relation needs it) or ``ignore``.
    ``require_match``: a node that no key of an entity matches has no eid of it, so it cannot fill a
    variable node; with False it counts as an entity of its own, at the cost of its label's distance.
    """

    graph: PropertyGraph
    ontology: Ontology
    theta: float = 1.0
    alpha: float = 0.3
    alpha_unit: str = "weight"
    beta: float = 0.9
    edge_labels: str = "equal"
    require_match: bool = True

    def near(self, label: str) -> dict[str, float]:
        return self.ontology.relevant(label, self.alpha, self.alpha_unit)

    def with_(self, **changes) -> Scope:
        return replace(self, **changes)


def subkey(key: SemanticKey, tree: TreeKey) -> SemanticKey:
    """A tree of a key as a key of its own."""
    return SemanticKey(key.key_id, tuple(n for n in key.nodes if n.id in tree.nodes), tree.edges, tree.literals)


def _attribute(view: NodeView, rows: DataFrame, attr: str) -> tuple[DataFrame, Column]:
    if attr in view.lookups:
        frame, column = view.lookups[attr]
        name = f"_look_{attr}"
        return rows.join(frame.select(F.col("node_id").alias("_id"), F.col(column).alias(name)), "_id", "left"), F.col(name)
    return rows, view.attrs[attr]() if attr in view.attrs else F.lit(None)


def _rows_of(sc: Scope, key: SemanticKey, u: str, only: DataFrame | None = None) -> tuple[DataFrame, dict]:
    """Candidates of pattern node ``u`` with what the pattern needs of their rows.

    Columns: n_u, l_u, v_u, a_u_<attr> for literals, o_u_<i> and w_u_<i> for each pattern edge i from u
    that is a column of the row. The second result says which edges those are, and their kind.
    """
    node, near = key.node(u), sc.near(key.node(u).label)
    attrs = sorted({x.attr for x in key.literals if x.node == u} | {x.other_attr for x in key.literals if x.other_node == u})
    outgoing = [(i, e) for i, e in enumerate(key.edges) if e.src == u]
    frames, kinds = None, {}
    for view in sc.graph.views.values():
        if not view.may_hold(near):
            continue
        carried = {i: [o for o in view.outs if (e.rel is None or sc.edge_labels == "ignore" or o.rel == e.rel)] for i, e in outgoing}
        if sc.graph.edges is None and any(not c for c in carried.values()):
            continue
        rows = view.rows.withColumn("_id", view.node_id()) if any(a in view.lookups for a in attrs) else view.rows
        got = []
        for a in attrs:
            rows, column = _attribute(view, rows, a)
            got.append(column.alias(f"a_{u}_{a}"))
        label = view.label_column()
        outs = []
        for i, _ in outgoing:
            if len(carried[i]) == 1:
                o = carried[i][0]
                kinds[i] = o
                outs += [o.target().alias(f"o_{u}_{i}"), (o.value() if o.value else F.lit(None).cast("string")).alias(f"w_{u}_{i}")]
        if not isinstance(view.label, str):
            rows = rows.where(label.isin(sorted(near)))
        one = rows.select(view.node_id().alias(f"n_{u}"), label.alias(f"l_{u}"), view.value().cast("string").alias(f"v_{u}"), *got, *outs)
        frames = one if frames is None else frames.unionByName(one, allowMissingColumns=True)
    if frames is None:
        raise ValueError(f"{key.key_id}: no view holds {node.label}")
    for x in key.literals:
        if x.node == u and x.other_node is None:
            c = F.col(f"a_{u}_{x.attr}")
            frames = frames.where(c.cast("double") == float(x.const) if _is_number(x.const) else c.cast("string") == x.const)
        elif x.nodes == {u}:
            frames = frames.where(F.col(f"a_{u}_{x.attr}").cast("string") == F.col(f"a_{u}_{x.other_attr}").cast("string"))
    if only is not None:
        frames = frames.join(only.select(F.col("node_id").alias(f"n_{u}")), f"n_{u}", "left_semi")
    return frames, kinds


def _is_number(text: str) -> bool:
    try:
        float(text)
    except ValueError:
        return False
    return True


def candidates(sc: Scope, key: SemanticKey, u: str) -> DataFrame:
    """Nodes whose label is close enough to that of pattern node ``u``: node_id, label."""
    rows, _ = _rows_of(sc, replace(key, edges=key.edges, literals=tuple(x for x in key.literals if x.nodes == {u})), u)
    return rows.select(F.col(f"n_{u}").alias("node_id"), F.col(f"l_{u}").alias("label"))


def is_functional(sc: Scope, key: SemanticKey) -> bool:
    """Whether every centre has one match at most: all edges lead away from the centre as columns of rows."""
    if sc.graph.edges is not None:
        return False
    depth = key.depths()
    return all(depth[e.dst] == depth[e.src] + 1 for e in key.edges) and len(key.edges) == len(key.nodes) - 1


def find_matches(sc: Scope, key: SemanticKey, costs: dict[str, DataFrame] | None = None, injective: bool = True, only: dict[str, DataFrame] | None = None, order: list[str] | None = None) -> DataFrame:
    """All matches of ``key`` within the cost bound: ``n_<u>`` per pattern node, ``v_<u>`` per constant, cost.

    ``costs`` has per entity ``node_id, cost`` of its nodes (recursive costs of variable nodes; a node
    without one costs its label's distance). ``only`` restricts pattern nodes to given ``node_id``s.
    Edges that are columns of a bound row cost no join; others are equi-joins. Terms of the cost are
    never negative, so partial sums are filtered after every join.
    """
    only, costs, size = only or {}, costs or {}, len(key.nodes)
    depth = key.depths()
    start = key.center.id
    frame, kinds = _rows_of(sc, key, start, only.get(start))
    bound, left = [start], list(range(len(key.edges)))
    own = dict(kinds)

    def term(u: str) -> Column:
        near = sc.near(key.node(u).label)
        d = distance_column(F.col(f"l_{u}"), near)
        return F.coalesce(F.col(f"k_{u}"), d) if key.node(u).role == VARIABLE and key.node(u).entity in costs else d

    def check(df: DataFrame, u: str) -> DataFrame:
        if key.node(u).role == VARIABLE and key.node(u).entity in costs:
            df = df.join(costs[key.node(u).entity].select(F.col("node_id").alias(f"n_{u}"), F.col("cost").alias(f"k_{u}")), f"n_{u}", "inner" if sc.require_match else "left")
        if injective:
            for w in bound:
                if w != u and set(sc.near(key.node(w).label)) & set(sc.near(key.node(u).label)):
                    df = df.where(F.col(f"n_{w}") != F.col(f"n_{u}"))
        for x in key.literals:
            if x.other_node and u in x.nodes and x.nodes <= {*bound, u} and len(x.nodes) == 2:
                df = df.where(F.col(f"a_{x.node}_{x.attr}").cast("string") == F.col(f"a_{x.other_node}_{x.other_attr}").cast("string"))
        if sc.theta < float("inf"):
            so_far = reduce(add, [F.lit(sc.beta ** depth[w]) * term(w) for w in dict.fromkeys([*bound, u])])
            df = df.where(so_far / size <= sc.theta + 1e-9)
        return df

    frame = check(frame, start)
    while left:
        ready = [i for i in left if key.edges[i].src in bound or key.edges[i].dst in bound]
        inside = [i for i in ready if key.edges[i].src in bound and key.edges[i].dst in bound]
        if inside:
            i = inside[0]
            e = key.edges[i]
            frame = frame.where(F.col(f"o_{e.src}_{i}") == F.col(f"n_{e.dst}")) if i in own else frame.join(_external(sc, e, f"n_{e.src}", f"n_{e.dst}"), [f"n_{e.src}", f"n_{e.dst}"], "left_semi")
            left.remove(i)
            continue
        i = min(ready, key=lambda i: (not (key.edges[i].src in bound and i in own), i))
        e = key.edges[i]
        forward = e.src in bound
        u = e.dst if forward else e.src
        node, near = key.node(u), sc.near(key.node(u).label)
        if forward and i in own:
            o = own[i]
            view = sc.graph.views.get(o.kind)
            frame = frame.where(F.col(f"o_{e.src}_{i}").isNotNull())
            more = any(x.src == u for x in key.edges) or any(u in x.nodes for x in key.literals) or u in only
            if o.value is not None and not more and (view is None or o.kind in sc.graph.value_kinds):
                frame = frame.withColumns({f"n_{u}": F.col(f"o_{e.src}_{i}"), f"l_{u}": F.lit(o.kind), f"v_{u}": F.col(f"w_{e.src}_{i}")})
                if o.kind not in near:
                    frame = frame.where(F.lit(False))
            elif view is not None and isinstance(view.label, str) and view.trusted and node.role == VARIABLE and not more:
                frame = frame.withColumns({f"n_{u}": F.col(f"o_{e.src}_{i}"), f"l_{u}": F.lit(view.label), f"v_{u}": F.lit(None).cast("string")})
                if view.label not in near:
                    frame = frame.where(F.lit(False))
            else:
                rows, more_kinds = _rows_of(sc, key, u, only.get(u))
                frame = frame.join(rows, F.col(f"o_{e.src}_{i}") == F.col(f"n_{u}"))
                own |= more_kinds
        else:
            rows, more_kinds = _rows_of(sc, key, u, only.get(u))
            if not forward and i in more_kinds:
                frame = frame.join(rows, F.col(f"o_{u}_{i}") == F.col(f"n_{e.dst}"))
            else:
                frame = frame.join(_external(sc, e, f"n_{e.src}", f"n_{e.dst}"), f"n_{e.src}" if forward else f"n_{e.dst}").join(rows, f"n_{u}")
            own |= more_kinds
        left.remove(i)
        frame = check(frame, u)
        bound.append(u)
    total = reduce(add, [F.lit(sc.beta ** depth[n.id]) * term(n.id) for n in key.nodes]) / size
    kept = [F.col(f"n_{n.id}") for n in key.nodes] + [F.col(f"v_{n.id}") for n in key.nodes if n.role == CONSTANT]
    return frame.select(*kept, total.alias("cost"))


def _external(sc: Scope, e: PatternEdge, src: str, dst: str) -> DataFrame:
    edges = sc.graph.edges
    if e.rel is not None and sc.edge_labels == "equal":
        edges = edges.where(F.col("rel") == e.rel)
    return edges.select(F.col("src").alias(src), F.col("dst").alias(dst)).distinct()


def match_subgraph(matches: DataFrame, key: SemanticKey) -> DataFrame:
    """The edges of every match: center, src, dst, rel."""
    edges = F.array(*[F.struct(F.col(f"n_{e.src}").alias("src"), F.col(f"n_{e.dst}").alias("dst"), F.lit(e.rel).alias("rel")) for e in key.edges])
    return matches.select(F.col(f"n_{key.center.id}").alias("center"), F.explode(edges).alias("e")).select("center", "e.*")


def signature_columns(key: SemanticKey) -> list[str]:
    return [f"{'v' if n.role == CONSTANT else 'e'}_{n.id}" for n in key.nodes if n.role != CENTER]


def signatures(matches: DataFrame, key: SemanticKey, eids: dict[str, DataFrame] | None = None, whole: bool = False) -> DataFrame:
    """Per match what must agree: ``center``, values of constants, eids of variables, cost.

    Matches with a null value agree with nothing and are dropped, unless the ``whole`` list is asked for. ``eids`` holds
    per entity ``node_id, eid`` of nodes in classes of two or more; any other node is its own entity.
    """
    out = matches
    for n in key.variables:
        known = (eids or {}).get(n.entity)
        if known is None:
            out = out.withColumn(f"e_{n.id}", F.col(f"n_{n.id}"))
        else:
            out = out.join(known.select(F.col("node_id").alias(f"n_{n.id}"), F.col("eid").alias(f"_e_{n.id}")), f"n_{n.id}", "left").withColumn(f"e_{n.id}", F.coalesce(f"_e_{n.id}", f"n_{n.id}"))
    sig = signature_columns(key)
    out = out.select(F.col(f"n_{key.center.id}").alias("center"), *sig, "cost")
    return out if whole else out.dropna(subset=sig)


def agreeing(sigs: DataFrame, key: SemanticKey) -> DataFrame:
    """Signatures of at least two centres with their least centre: sig columns, low, n. Aggregated before the shuffle."""
    return sigs.groupBy(*signature_columns(key)).agg(F.min("center").alias("low"), F.max("center").alias("high"), F.count("*").alias("n")).where("low < high")


def star_edges(sigs: DataFrame, key: SemanticKey) -> DataFrame:
    """``a, b``: every centre of a class of agreeing matches and the least one; no pairs."""
    low = agreeing(sigs, key).select(*signature_columns(key), "low")
    return sigs.select("center", *signature_columns(key)).join(low, signature_columns(key)).where("center <> low").select(F.col("center").alias("a"), F.col("low").alias("b")).distinct()


def bisimilar_pairs(sigs: DataFrame, key: SemanticKey) -> DataFrame:
    """All pairs of centres with agreeing matches (a < b): for competitors and counting only."""
    cols = signature_columns(key)
    p, q = sigs.select(F.col("center").alias("a"), *cols), sigs.select(F.col("center").alias("b"), *cols)
    return p.join(q, cols).where("a < b").select("a", "b").distinct()


def same_value(a: Column, b: Column) -> Column:
    return a == b


def same_entity(eid_a: Column, a: Column, eid_b: Column, b: Column) -> Column:
    """Whether two nodes are one entity, given their possibly missing eids."""
    return F.coalesce(eid_a, a) == F.coalesce(eid_b, b)


def best_costs(sc: Scope, keys: list[SemanticKey], costs: dict[str, DataFrame] | None = None) -> DataFrame:
    """Least matching cost of every centre over the keys of one entity: node_id, cost."""
    out = None
    for k in keys:
        one = find_matches(sc, k, costs).select(F.col(f"n_{k.center.id}").alias("node_id"), "cost")
        out = one if out is None else out.unionByName(one)
    if len(keys) == 1 and is_functional(sc, keys[0]):
        return out  # one match a centre: nothing to aggregate
    return out.groupBy("node_id").agg(F.min("cost").alias("cost"))


def recursive_costs(sc: Scope, keys: KeySet, max_rounds: int = 20, eps: float = 1e-9) -> dict[str, DataFrame]:
    """Cost tables per entity, children first; entities that need each other are iterated until no cost moves."""
    from semkeys.plans.depgraph import build_dependency
    from semkeys.plans.scratch import cut

    dag, out = build_dependency(keys), {}
    for component in dag.bottom_up():
        entities = list(dict.fromkeys(keys[k].entity for k in component))
        if not dag.is_recursive(component):
            out[entities[0]] = best_costs(sc, keys.of(entities[0]), out)
            continue
        before = None
        for _ in range(max_rounds):
            new = {e: cut(best_costs(sc, keys.of(e), out), "costs") for e in entities}
            mark = [new[e].agg(F.count("*"), F.round(F.sum("cost"), 6)).first() for e in entities]
            out |= new
            if mark == before:
                break
            before = mark
        else:
            raise RuntimeError(f"costs of {'+'.join(entities)} did not settle in {max_rounds} rounds")
    return out


def upper_bound(sc: Scope, key: SemanticKey, matches: DataFrame, costs: dict[str, DataFrame] | None = None) -> float:
    """A bound of the cost of every match: the mean over pattern nodes of the greatest relative cost of a node.

    For a variable node that is the greatest recursive cost (``costs``) of a node that the matches use, or its label's distance where
    it may go without one; for others the greatest distance that the relevant set allows.
    """
    depth, costs, total = key.depths(), costs or {}, 0.0
    for n in key.nodes:
        top = max(sc.near(n.label).values())
        if n.role == VARIABLE and n.entity in costs:
            used = matches.select(F.col(f"n_{n.id}").alias("node_id")).distinct().join(costs[n.entity], "node_id")
            most = used.agg(F.max("cost")).first()[0] or 0.0
            top = most if sc.require_match else max(most, top)
        total += sc.beta ** depth[n.id] * top
    return total / len(key.nodes)

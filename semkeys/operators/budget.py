"""Anytime matching under a cost budget: beam search over the ranks of the dependency graph."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semkeys.operators.chase import marginal_steps, merge
from semkeys.operators.entities import EntityGraph, stars
from semkeys.operators.exact import synthesize, synthesize_scc
from semkeys.operators.match import Scope, best_costs, find_matches, is_functional, recursive_costs, upper_bound
from semkeys.plans.depgraph import DependencyDag, build_dependency
from semkeys.plans.keys import KeySet, SemanticKey

Component = tuple[str, ...]


def graph_size(sc: Scope, keys: KeySet) -> int:
    """Nodes of the kinds that the keys touch, value nodes included: the size that costs are shares of."""
    kinds, values = set(), {}
    for k in keys:
        for n in k.nodes:
            for v in sc.graph.views.values():
                if v.may_hold(sc.near(n.label)):
                    kinds.add(v.kind)
        for e in k.edges:
            for v in sc.graph.views.values():
                o = v.out(e.rel) if e.rel else None
                if o is not None and o.value is not None and v.kind in kinds:
                    values[o.kind, v.kind] = v.rows.select(o.target().alias("id"))
    total = sum(sc.graph.views[k].rows.count() for k in kinds)
    by_kind: dict[str, DataFrame] = {}
    for (kind, _), frame in values.items():
        by_kind[kind] = frame if kind not in by_kind else by_kind[kind].unionByName(frame)
    return total + sum(f.where("id is not null").distinct().count() for f in by_kind.values())


def sequence_cost(moved: int, step_cost: float, n_nodes: int) -> float:
    """Share of nodes whose identifiers moved, times the sum of all steps' costs: of a whole sequence, not of its parts."""
    return moved / n_nodes * step_cost


def estimate(sc: Scope, key: SemanticKey, n_nodes: int, matches: DataFrame | None = None, how: str = "paper", costs: dict[str, DataFrame] | None = None) -> float:
    """Matches of the centre over all nodes, times the greatest cost a match can have (``paper``); ``safe``
    multiplies by the centre's matches once more and so bounds the cost of any sequence from above."""
    found = matches if matches is not None else find_matches(sc, key, costs)
    centers = found.select(f"n_{key.center.id}").distinct().count()
    u = centers / n_nodes * upper_bound(sc, key, found, costs)
    return u * centers if how == "safe" else u


def select_beam(open_costs: dict[Component, float], low: float, high: float, beam: int) -> tuple[list[Component], float | None]:
    """The ``beam`` cheapest candidates in [low, high) (ties by name), and where the next window starts."""
    inside = sorted((c, k) for k, c in open_costs.items() if low <= c < high)
    picked = [k for _, k in inside[:beam]]
    rest = inside[beam:]
    return picked, rest[0][0] if rest else None


@dataclass
class Window:
    """An entry of the cost-window stack: a layer (components applied so far) and the range of costs that it may still open."""

    layer: int
    low: float
    high: float


@dataclass
class State:
    """What a prefix of components reaches: partitions, identifiers moved, sum of step costs, merges, cost of the sequence."""

    entities: EntityGraph
    moved: int = 0
    step_cost: float = 0.0
    merges: int = 0
    cost: float = 0.0


@dataclass
class BudgetReport:
    """A chase found by the search: applied components in order, cost, coverage and when. ``truncated``: the search ended at its bound
    of expansions or its deadline, so there may be better ones. ``held`` is the greatest number of prefixes in memory."""

    applied: tuple[Component, ...]
    cost: float
    merges: int
    seconds: float
    expansions: int
    entities: EntityGraph
    truncated: bool = False
    held: int = 0


@dataclass
class BudgetSearch:
    """State of the search. Reached states are kept by the set of applied components, since the partition that a set reaches does not
    depend on the order; the costs of a sequence are those of its own steps.

    The stack has a window of costs for every open layer. A layer opens its ``beam`` cheapest candidates inside the window, whose
    next lower end is then the cost of the first one left out; its upper end is what is left of the budget, and for the
    objective ``min_cost`` also what is left below the best complete chase so far.
    """

    sc: Scope
    keys: KeySet
    budget: float
    beam: int = 2
    dag: DependencyDag | None = None
    n_nodes: int | None = None
    unit_cost: bool = False
    pair_cost: str = "max"
    estimate_how: str = "paper"
    objective: str = "max_coverage_then_cost"
    deadline: float | None = None
    max_expansions: int | None = None
    prune: bool = True
    expand_with: Callable | None = None
    as_stars: bool = False  # whether ``expand_with`` hangs every centre of a signature on the least one
    costs: dict | None = None
    memo: dict[frozenset, State] = field(default_factory=dict)
    estimates: dict[Component, float] = field(default_factory=dict)
    stack: list[Window] = field(default_factory=list)
    trace: list[tuple[int, float, float, tuple[Component, ...]]] = field(default_factory=list)
    expansions: int = 0

    def __post_init__(self):
        self.dag = self.dag or build_dependency(self.keys)
        self.n_nodes = self.n_nodes or graph_size(self.sc, self.keys)
        if self.costs is None:
            self.costs = recursive_costs(self.sc, self.keys) if any(k.variables for k in self.keys) else {}
        self.memo[frozenset()] = State(EntityGraph())
        self.began = time.time()

    def cost_of(self, component: Component) -> float:
        """Estimate of a component: the sum over its keys."""
        if component not in self.estimates:
            total = 0.0
            for name in component:
                k = self.keys[name]
                state = self.dag.state[name]
                if state.estimate is None:
                    state.estimate = estimate(self.sc, k, self.n_nodes, find_matches(self.sc, k, self.costs), self.estimate_how, self.costs)
                total += state.estimate
            self.estimates[component] = total
        return self.estimates[component]

    def expand(self, prefix: frozenset, component: Component) -> State:
        """Enforce a component on top of a prefix. Only steps beyond the prefix's partition count."""
        after = prefix | {component}
        if after not in self.memo:
            self.expansions += 1
            state = self.memo[prefix]
            eg, new = state.entities, EntityGraph(dict(state.entities.parts))
            if self.dag.is_recursive(component):
                synthesize_scc(self.sc, self.keys, component, new, self.costs)
            else:
                k = self.keys[component[0]]
                edges = (self.expand_with or synthesize)(self.sc, k, eg, self.costs, None, self.prune)
                closed = k.entity not in eg.parts and (self.as_stars or not self.expand_with) and is_functional(self.sc, k)
                if edges is not None:
                    new.parts[k.entity] = stars(edges) if closed else merge(eg.parts.get(k.entity), edges)
            moved, steps, price = state.moved, 0, state.step_cost
            for entity in dict.fromkeys(self.keys[name].entity for name in component):
                if entity not in new.parts:
                    continue
                own = best_costs(self.sc, [self.keys[name] for name in component if self.keys[name].entity == entity], self.costs)
                found = marginal_steps(eg.parts.get(entity), new.parts[entity], own, self.pair_cost)
                r = found.agg(F.count("*").alias("n"), F.coalesce(F.sum("moved"), F.lit(0)).alias("moved"), F.coalesce(F.sum("cost"), F.lit(0.0)).alias("c")).first()
                steps, moved, price = steps + r["n"], moved + int(r["moved"]), price + r["c"]
            merges = state.merges + steps
            self.memo[after] = State(new, moved, price, merges, float(merges) if self.unit_cost else sequence_cost(moved, price, self.n_nodes))
        return self.memo[after]

    def open(self, prefix: frozenset) -> list[Component]:
        """Components not yet applied whose children all are."""
        return [c for c in self.dag.components if c not in prefix and all(d in prefix for d in self.dag.children(c))]

    def better(self, a: BudgetReport, b: BudgetReport | None) -> bool:
        if b is None:
            return True
        if self.objective == "min_cost":
            return (a.cost, -a.merges) < (b.cost, -b.merges)
        return (-a.merges, a.cost) < (-b.merges, b.cost)

    def over(self) -> bool:
        return (self.max_expansions is not None and self.expansions >= self.max_expansions) or (self.deadline is not None and time.time() - self.began > self.deadline)

    def ceiling(self, prefix: frozenset, best: BudgetReport | None) -> float:
        """Upper end of the window of the next layer."""
        most = self.budget if best is None or self.objective != "min_cost" else min(self.budget, best.cost)
        return most - self.memo[prefix].cost

    def run(self) -> Iterator[BudgetReport]:
        """Ever better chases within the budget. A node of the search is a prefix; each window of a layer
        opens the ``beam`` cheapest candidates together, and exhausted windows backtrack to the next."""
        best: BudgetReport | None = None
        seen: set[frozenset] = set()

        def explore(prefix: frozenset, order: tuple[Component, ...]) -> Iterator[BudgetReport]:
            nonlocal best
            if prefix in seen:
                return
            seen.add(prefix)
            ready = {c: self.cost_of(c) for c in self.open(prefix)}
            window = Window(len(prefix), 0.0, self.ceiling(prefix, best))
            self.stack.append(window)
            extended = False
            while ready and not self.over():
                window.high = min(window.high, self.ceiling(prefix, best))
                if self.estimate_how == "paper":  # not a bound: candidates beyond the window may still fit
                    picked, low = select_beam(ready, window.low, float("inf"), self.beam)
                else:
                    picked, low = select_beam(ready, window.low, window.high + 1e-12, self.beam)
                if not picked:
                    break
                self.trace.append((window.layer, window.low, window.high, tuple(picked)))
                for c in picked:
                    ready.pop(c)
                now, said = prefix, order
                for c in picked:
                    if self.expand(now, c).cost <= self.budget + 1e-12:
                        now, said = now | {c}, (*said, c)
                    if self.over():
                        break
                if now != prefix:
                    extended = True
                    yield from explore(now, said)
                if low is None:
                    break
                window.low = low
            self.stack.pop()
            if not extended and (order or not self.dag.components or self.objective != "min_cost"):
                state = self.memo[prefix]
                found = BudgetReport(order, state.cost, state.merges, time.time() - self.began, self.expansions, state.entities, self.over(), len(self.memo))
                if self.better(found, best):
                    best = found
                    yield found

        yield from explore(frozenset(), ())


def match_within(sc: Scope, keys: KeySet, budget: float, beam: int = 2, **how) -> BudgetReport:
    """The best chase that the search finds."""
    last = None
    for last in BudgetSearch(sc, keys, budget, beam, **how).run():
        pass
    return last


def best_chase_bruteforce(search: BudgetSearch) -> BudgetReport:
    """The best chase over all downward-closed sets of components; for tiny key sets."""
    best, all_components = None, search.dag.bottom_up()
    for n in range(len(all_components) + 1):
        for chosen in combinations(all_components, n):
            done: frozenset = frozenset()
            for c in chosen:
                if c not in search.open(done):
                    break
                search.expand(done, c)
                done |= {c}
            else:
                state = search.memo[done]
                report = BudgetReport(chosen, state.cost, state.merges, 0.0, search.expansions, state.entities)
                if state.cost <= search.budget + 1e-12 and search.better(report, best):
                    best = report
    return best

"""Matching, costs, chase and the matchers: worked examples, random graphs against plain Python, measured fixtures."""

import itertools
import random
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from semkeys import workloads as w
from semkeys.operators import baselines, budget, exact, learning, metrics
from semkeys.operators.backtrack import verify_pair
from semkeys.operators.chase import chase, chase_sequence, validate
from semkeys.operators.entities import EntityGraph, close, members, quotient_edges, union_find
from semkeys.operators.match import Scope, agreeing, bisimilar_pairs, find_matches, recursive_costs, signatures, star_edges, upper_bound
from semkeys.plans.keys import KeySet, parse_key
from semkeys.plans.ontology import Ontology
from semkeys.plans.reason import witness_graph
from semkeys.sources.graph import PropertyGraph, from_tables

SF2 = "/root/testdata/sf0.01"
MUSIC = Ontology.from_rows([("album", "OST", "hyponym"), ("film", "OST", "descriptive"), ("band", "artist", "hyponym"), ("hit", "song", "equivalence")])
ALBUM = parse_key("album: *a:OST(album); !n:name; !y:year; !r:artist; a -named-> n; a -in-> y; a -by-> r")
SONG = parse_key("song: *s:song(song); !n:name; ?a:OST(album); s -named-> n; s -on-> a")


def music(spark, film=False):
    second = "film" if film else "album"
    nodes = [("s1", "song", "x"), ("s2", "hit", "x"), ("s3", "song", "x"), ("sn", "name", "Days"), ("sn2", "name", "Days"), ("a1", "OST", "o"), ("a2", second, "o"), ("a3", "OST", "o"), ("an", "name", "End"), ("an2", "name", "End"), ("an3", "name", "Other"), ("y", "year", "1999"), ("r1", "artist", "B"), ("r2", "band", "B")]
    edges = [("s1", "sn", "named"), ("s2", "sn2", "named"), ("s3", "sn", "named"), ("s1", "a1", "on"), ("s2", "a2", "on"), ("s3", "a3", "on"), ("a1", "an", "named"), ("a2", "an2", "named"), ("a3", "an3", "named"), ("a1", "y", "in"), ("a2", "y", "in"), ("a3", "y", "in"), ("a1", "r1", "by"), ("a2", "r2", "by"), ("a3", "r1", "by"), ("s1", "co", "company"), ("s2", "pr", "producer")]
    nodes += [("co", "company", "c"), ("pr", "producer", "p")]
    return PropertyGraph.from_frames(spark.createDataFrame([(*n, {}) for n in nodes], "node_id string, label string, val string, attrs map<string,string>"), spark.createDataFrame(edges, "src string, dst string, rel string"))


def classes(part):
    return members([(r.node_id, r.eid) for r in part.collect()])


def test_costs_of_the_worked_example(spark):
    sc = Scope(music(spark), MUSIC)
    found = {r.n_a: r.cost for r in find_matches(sc, ALBUM).collect()}
    assert found["a1"] == 0 and found["a2"] == pytest.approx((0.3 + 0 + 0 + 0.9 * 0.3) / 4)
    songs = {r.n_s: r.cost for r in find_matches(sc, SONG, recursive_costs(sc, KeySet((ALBUM, SONG)))).collect()}
    assert songs["s2"] == pytest.approx((0.1 + 0 + 0.9 * 0.1425) / 3) and songs["s1"] == 0
    tight = sc.with_(theta=0.1)
    assert {r.n_a for r in find_matches(tight, ALBUM).collect()} == {"a1", "a3"}


def test_albums_first_songs_second(spark):
    sc, ks = Scope(music(spark), MUSIC), KeySet((SONG, ALBUM))
    eg = chase(sc, ks, trace=True)
    assert classes(eg.parts["album"]) == [["a1", "a2"]] and classes(eg.parts["song"]) == [["s1", "s2"]]
    both = exact.match_entities(sc, ks)
    assert classes(both.parts["song"]) == [["s1", "s2"]] and validate(sc, ks, both.parts).count() == 0
    merged = quotient_edges(sc.graph.all_edges(), both.parts["song"])
    assert {r.rel for r in merged.where("src = 's1'").collect()} >= {"company", "producer"}
    strict = baselines.strict(sc, ks)
    assert "song" not in strict.parts or strict.parts["song"].count() == 0


def test_a_film_does_not_match(spark):
    sc = Scope(music(spark, film=True), MUSIC)
    eg = exact.match_entities(sc, KeySet((SONG, ALBUM)))
    assert all(p.count() == 0 for p in eg.parts.values())


def test_one_node_in_two_entities(spark):
    nodes = [(f"v{i}", "person", "d", {}) for i in (4, 5, 6)] + [("n", "name", "D", {}), ("x", "genre", "g", {}), ("y", "book", "b", {})]
    edges = [(f"v{i}", "n", "named") for i in (4, 5, 6)] + [("v4", "x", "sings"), ("v5", "x", "sings"), ("v5", "y", "wrote"), ("v6", "y", "wrote")]
    g = PropertyGraph.from_frames(spark.createDataFrame(nodes, "node_id string, label string, val string, attrs map<string,string>"), spark.createDataFrame(edges, "src string, dst string, rel string"))
    ks = KeySet((parse_key("artist: *p:person(artist); !n:name; !g:genre; p -named-> n; p -sings-> g"), parse_key("writer: *p:person(writer); !n:name; !b:book; p -named-> n; p -wrote-> b")))
    eg = exact.match_entities(Scope(g, Ontology.empty()), ks)
    assert classes(eg.parts["artist"]) == [["v4", "v5"]] and classes(eg.parts["writer"]) == [["v5", "v6"]]
    assert {r.node_id: set(r.eids) for r in eg.of_node().collect()}["v5"] == {"artist", "writer"}


def test_values_that_are_null_agree_with_nothing(spark):
    nodes = [("a", "t", "1", {}), ("b", "t", "2", {}), ("x", "u", None, {}), ("y", "u", None, {})]
    g = PropertyGraph.from_frames(spark.createDataFrame(nodes, "node_id string, label string, val string, attrs map<string,string>"), spark.createDataFrame([("a", "x", "r"), ("b", "y", "r")], "src string, dst string, rel string"))
    k = parse_key("k: *c:t(t); !v:u; c -r-> v")
    assert agreeing(signatures(find_matches(Scope(g, Ontology.empty()), k), k), k).count() == 0


# --- random graphs ---------------------------------------------------------------------------------
ONTO = Ontology.from_rows([("a", "a2", "equivalence"), ("b", "b2", "hyponym")])
RANDOM_KEYS = (
    "k1: *x:a(A); !v:val; ?y:b(B); x -p-> v; x -q-> y",
    "k2: *x:b(B); !v:val; x -p-> v",
    "k3: *x:b(B); ?y:a(A); !v:val; y -q-> x; x -r-> v",
)


def random_graph(rng, n=14):
    nodes = [(f"n{i}", rng.choice(["a", "a2", "b", "b2"]), str(i)) for i in range(n)] + [(f"v{i}", "val", str(i % 2)) for i in range(4)]
    edges = set()
    for i in range(n):
        edges.add((f"n{i}", f"v{rng.randrange(4)}", "p"))
        edges.add((f"n{i}", f"v{rng.randrange(4)}", "r"))
        for _ in range(2):
            edges.add((f"n{i}", f"n{rng.randrange(n)}", "q"))
    return nodes, sorted(edges)


def plain_matches(nodes, edges, key, sc):
    label, held = {n: lab for n, lab, _ in nodes}, set(edges)
    pools = [[n for n in label if label[n] in sc.near(u.label)] for u in key.nodes]
    for pick in itertools.product(*pools):
        f = dict(zip([u.id for u in key.nodes], pick, strict=True))
        if len(set(pick)) == len(pick) and all((f[e.src], f[e.dst], e.rel) in held for e in key.edges):
            yield f


def plain_chase(nodes, edges, keys, sc):
    value = {n: v for n, _, v in nodes}
    found = {k.key_id: list(plain_matches(nodes, edges, k, sc)) for k in keys}
    alive = True
    while alive:  # a variable node needs a match of its own entity
        have = {e: {f[k.center.id] for k in keys.of(e) for f in found[k.key_id]} for e in keys.entities}
        kept = {k.key_id: [f for f in found[k.key_id] if all(f[n.id] in have[n.entity] for n in k.variables)] for k in keys}
        alive, found = any(len(kept[k]) != len(found[k]) for k in found), kept
    eid = {e: {} for e in keys.entities}
    while True:
        new = {}
        for e in keys.entities:
            pairs = []
            for k in keys.of(e):
                groups = defaultdict(list)
                for f in found[k.key_id]:
                    sig = tuple(value[f[n.id]] if n.role == "constant" else eid[n.entity].get(f[n.id], f[n.id]) for n in k.nodes if n.role != "center")
                    groups[sig].append(f[k.center.id])
                pairs += [(g[0], x) for g in groups.values() for x in g if x != g[0]]
            new[e] = union_find(pairs)
        if new == eid:
            return {e: members(list(v.items())) for e, v in eid.items()}
        eid = new


@pytest.mark.parametrize("seed", range(3))
def test_all_matchers_agree_with_plain_python(spark, seed):
    rng = random.Random(seed)
    nodes, edges = random_graph(rng)
    g = PropertyGraph.from_frames(spark.createDataFrame([(*n, {}) for n in nodes], "node_id string, label string, val string, attrs map<string,string>"), spark.createDataFrame(edges, "src string, dst string, rel string"))
    ks = KeySet(tuple(map(parse_key, RANDOM_KEYS[: 2 + seed % 2])))
    sc = Scope(g, ONTO, theta=float("inf"))
    for k in ks:
        plain = sorted(tuple(f[n.id] for n in k.nodes) for f in plain_matches(nodes, edges, k, sc))
        assert sorted(tuple(r[f"n_{n.id}"] for n in k.nodes) for r in find_matches(sc, k).collect()) == plain
    want = plain_chase(nodes, edges, ks, sc)
    if seed == 1:  # the leaf key, pair by pair
        table, k = {n: (lab, val) for n, lab, val in nodes}, ks["k2"]
        pairs = {(a, b) for c in want["B"] for a, b in itertools.combinations(c, 2)}
        inner = [n for n, lab, _ in nodes if lab in sc.near("b")]
        found = {(a, b) for a, b in itertools.combinations(sorted(inner), 2) if verify_pair(table, set(edges), k, sc, a, b, lambda *_: False)}
        assert found == pairs
    same = lambda eg: {e: classes(eg.parts[e]) if e in eg.parts else [] for e in ks.entities} == want
    assert same(exact.match_entities(sc, ks)) and same(exact.match_entities(sc, ks, prune=False)) and same(chase(sc, ks, order=[k.key_id for k in reversed(ks.keys)])) and same(baselines.pairwise(sc, ks))


def test_blocks_hold_every_pair_that_merges(spark):
    sc = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology())
    eg = exact.match_entities(sc, w.keys("market", "part_nb"))
    k = w.KEYS["supplier_mp"]
    kept = {r.center for r in exact.blocks(sc, k, eg).collect()}
    merged = {x for r in bisimilar_pairs(signatures(find_matches(sc, k), k, eg.parts), k).collect() for x in (r.a, r.b)}
    assert merged <= kept


def test_witness_satisfies_its_keys(spark):
    ks = w.keys("market", "customer_mb", "part_nb")
    g = PropertyGraph.from_frames(*witness_graph(spark, ks))
    sc = Scope(g, w.ontology())
    assert all(find_matches(sc, k).count() >= 1 for k in ks) and validate(sc, ks, exact.match_entities(sc, ks).parts).count() == 0


# --- measured fixtures -----------------------------------------------------------------------------
@pytest.mark.parametrize(("names", "want"), [
    (("part_nb", "part_ns"), {"part": (200, 593, 10)}),
    (("market", "customer_mb", "order_cmp", "part_nb", "line_op"), {"market": (5, 25, 5), "customer": (162, 385, 5), "order": (155, 312, 3), "part": (209, 465, 4), "line": (18, 36, 2)}),
    (("market", "part_nb", "supplier_mp"), {"supplier": (14, 67, 19)}),
    (("market", "part_sup", "supplier_mp"), {"supplier": (17, 55, 10), "part": (41, 94, 4)}),
])
def test_classes_on_the_tables(spark, names, want):
    eg = exact.match_entities(Scope(from_tables(spark, SF2), w.ontology()), w.keys(*names))
    for entity, (n, nodes, largest) in want.items():
        got = classes(eg.parts[entity])
        assert (len(got), sum(map(len, got)), max(map(len, got))) == (n, nodes, largest)


def test_bounds_only_add_merges(spark):
    base, k, last = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology(normalize="max"), alpha_unit="hops"), w.KEYS["part_nb"], {}
    for alpha in (0, 1, 2, 3):
        for theta in (0.01, 0.1, 1.0):
            sc = base.with_(alpha=alpha, theta=theta)
            now = {tuple(sorted((r.a, r.b))) for r in star_edges(signatures(find_matches(sc, k), k), k).collect()}
            nodes = {x for p in now for x in p}
            for (a, t), before in last.items():
                if a <= alpha and t <= theta:
                    assert before <= nodes
            last[alpha, theta] = nodes


# --- closure, budget, measures ----------------------------------------------------------------------
def test_closure_modes_agree(spark):
    rng = random.Random(1)
    pairs = [(f"n{rng.randrange(300)}", f"n{rng.randrange(300)}") for _ in range(200)] + [(f"c{i}", f"c{i + 1}") for i in range(60)] + [("hub", f"h{i}") for i in range(200)] + [("z", "z"), ("z", None)]
    e = spark.createDataFrame(pairs, "a string, b string")
    by = {m: classes(close(e.where("b is not null and a <> b"), m)) for m in ("driver", "spark")}
    assert by["driver"] == by["spark"] == members(list(union_find([p for p in pairs if p[1] and p[0] != p[1]]).items()))
    assert close(e.limit(0), "spark").count() == 0 and close(e.limit(0)).count() == 0


def test_budget_search(spark):
    sc, ks = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology()), w.keys("market", "customer_mb", "part_nb")
    full = budget.BudgetSearch(sc, ks, float("inf"), beam=3, unit_cost=True)
    best = list(full.run())[-1]
    plain = exact.match_entities(sc, ks)
    assert {e: classes(p) for e, p in best.entities.parts.items() if p.count()} == {e: classes(p) for e, p in plain.parts.items() if p.count()}
    small = budget.BudgetSearch(sc, ks, best.cost / 2, beam=3, unit_cost=True, costs=full.costs)
    runs = list(small.run())
    assert all(r.cost <= best.cost / 2 for r in runs) and [r.merges for r in runs] == sorted(r.merges for r in runs)
    assert runs[-1].merges == budget.best_chase_bruteforce(small).merges
    k, n = w.KEYS["part_nb"], budget.graph_size(sc, ks)
    steps = chase_sequence(sc, k, find_matches(sc, k)).collect()
    assert budget.estimate(sc, k, n, how="safe") >= budget.sequence_cost(len(steps), sum(r.cost for r in steps), n)
    a, b = (baselines.budget_strict(sc, ks, 5.0, beam) for beam in (1, 4))
    assert (a.merges, a.cost, a.applied) == (b.merges, b.cost, b.applied)


def test_budget_counts_a_merge_once(spark):
    sc, ks = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology()), w.keys("part_nb", "part_ns")
    part = exact.match_entities(sc, ks).parts["part"].collect()
    merges = len(part) - len({r.eid for r in part})
    search = budget.BudgetSearch(sc, ks, float("inf"))
    a, b = (("part_nb",), ("part_ns",))
    ab, ba = search.expand(search.expand(frozenset(), a) and frozenset([a]), b), None
    search.memo.pop(frozenset([a, b]))
    ba = search.expand(search.expand(frozenset(), b) and frozenset([b]), a)
    assert ab.merges == ba.merges == merges
    one = search.memo[frozenset([a])]
    assert one.cost == pytest.approx(budget.sequence_cost(one.moved, one.step_cost, search.n_nodes))
    assert ab.cost == pytest.approx(budget.sequence_cost(ab.moved, ab.step_cost, search.n_nodes)) and ab.cost >= one.cost


def test_budget_windows(spark):
    """The stack's windows: what a beam leaves out is where the next one starts, and a complete chase lowers the upper end."""
    sc, ks = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology()), w.keys("part_nb", "part_ns", "event_up")
    search = budget.BudgetSearch(sc, ks, 1e9, beam=1, estimate_how="safe", objective="min_cost")
    found = list(search.run())
    assert [r.cost for r in found] == sorted((r.cost for r in found), reverse=True) and not found[-1].truncated
    top = [t for t in search.trace if t[0] == 0]
    assert [t[1] for t in top] == sorted(t[1] for t in top) and top[0][2] == 1e9
    assert all(later[2] <= found[0].cost + 1e-9 for later in top[1:]) and not search.stack
    cut = budget.BudgetSearch(sc, ks, 1e9, beam=1, max_expansions=1)
    assert list(cut.run())[-1].truncated and cut.expansions == 1


def test_upper_bound_of_recursive_costs(spark):
    sc, ks = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology()), w.keys("market", "customer_mb", "order_cmp", "part_nb", "line_op")
    costs = recursive_costs(sc, ks)
    for k in ks:
        found = find_matches(sc, k, costs)
        most = found.agg(F.max("cost")).first()[0]
        assert most is None or upper_bound(sc, k, found, costs) >= most - 1e-9


def test_targets(spark):
    sc, ks = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology()), w.keys("market", "part_nb", "supplier_mp", "customer_mb")
    whole, own = exact.match_entities(sc, ks), exact.match_entities(sc, ks, targets={"supplier"})
    assert set(own.parts) == {"supplier"} and classes(own.parts["supplier"]) == classes(whole.parts["supplier"])


def test_pair_guard_and_pagerank(spark):
    sc = Scope(from_tables(spark, "/root/testdata/sf0.001"), w.ontology())
    with pytest.raises(ValueError):
        baselines.pairwise(sc, w.keys("part_nb"), guard=10)
    stats = baselines.PairStats()
    baselines.pairwise(sc, w.keys("part_nb"), stats)
    assert stats.compared == 5151
    e = spark.createDataFrame([("a", "b"), ("b", "a"), ("c", "a")], "src string, dst string")
    rank = {r.node_id: r["rank"] for r in baselines.personalized_pagerank(e, spark.createDataFrame([("a",)], "node_id string"), rounds=60).collect()}
    assert rank["a"] == pytest.approx(0.15 / (1 - 0.85**2), abs=1e-3) and rank["b"] == pytest.approx(0.85 * rank["a"], abs=1e-3)


def _align_brute(edges, seeds, values, similarity, rounds):
    near = {(s, d, r) for s, d, r in edges} | {(d, s, "~" + r) for s, d, r in edges}
    graph = {(s, (x, y)) for s in seeds for a, x, r in near if a == s[0] for b, y, q in near if b == s[1] and r == q and x <= y}
    out = {s: sum(1 for t, _ in graph if t == s) for s in seeds}
    restart = dict.fromkeys(seeds, 1 / len(seeds))
    rank = dict(restart)
    for _ in range(rounds):
        new = {s: 0.15 * v for s, v in restart.items()}
        for s, d in graph:
            new[d] = new.get(d, 0) + 0.85 * rank.get(s, 0) / out[s]
        rank = new
    pairs = {d for _, d in graph if d[0] < d[1] and all(x in values for x in d) and values[d[0]][0] == values[d[1]][0]}
    top = {}
    for d in pairs:
        top[values[d[0]][0]] = max(top.get(values[d[0]][0], 0), rank[d])
    score = {d: 0.5 * rank[d] / top[values[d[0]][0]] + 0.5 * (values[d[0]][1] == values[d[1]][1]) for d in pairs if None not in (values[d[0]][1], values[d[1]][1])}
    best = lambda k, x: min((-round(v, 9), d) for d, v in score.items() if d[k] == x)[1]
    return {(d, round(v, 6)) for d, v in score.items() if v >= similarity and best(0, d[0]) == d and best(1, d[1]) == d}


def test_aligner_is_whole(spark):
    def run(edges, seeds, values, rounds):
        e, s = spark.createDataFrame(edges, "src string, dst string, rel string"), spark.createDataFrame(seeds, "a string, b string")
        v = spark.createDataFrame([(k, *lv) for k, lv in values.items()], "node_id string, label string, val string")
        return {((r.a, r.b), round(r.score, 6)) for r in baselines.align(e, s, v, 0.7, rounds=rounds).collect()}

    rng = random.Random(4)
    edges = sorted({(f"x{rng.randrange(14)}", f"h{rng.randrange(4)}", rng.choice("pq")) for _ in range(30)} | {("h0", "h1", "p"), ("h1", "h2", "p")})
    seeds = [("h0", "h0"), ("h1", "h1"), ("h0", "h1"), ("h2", "h2")]
    values = {f"x{i}": (rng.choice("LM"), rng.choice(["u", "v", "w", None])) for i in range(14)}
    want = _align_brute(edges, seeds, values, 0.7, 3)
    assert want and run(edges, seeds, values, 3) == want
    hub = [(f"y{i:04d}", "h", "p") for i in range(4000)]
    got = run(hub, [("h", "h")], {s: ("L", f"v{i % 3999}") for i, (s, _, _) in enumerate(hub)}, 1)
    assert got == {(("y0000", "y3999"), 1.0)}


def test_pairwise_takes_more_than_ten_thousand_centres(spark):
    sc = Scope(from_tables(spark, "/root/testdata/sf0.1"), w.ontology())
    stats = baselines.PairStats()
    pairs = baselines.pair_edges(sc, w.KEYS["event_up"], EntityGraph(), stats=stats)
    assert stats.compared > 50_000_000 and stats.agreed == pairs.count() <= stats.joined


def test_injection_mining_and_measures(spark):
    sc = Scope(from_tables(spark, SF2), w.ontology(normalize="max"), alpha=3, alpha_unit="hops")
    g, ex = learning.injected_graph(spark, sc.graph, sc.ontology, {"part": "part", "customer": "customer"}, far=False)
    ex = ex.cache()
    eg = exact.match_entities(sc.with_(graph=g), w.keys("market", "part_nb", "customer_mb"))
    m = metrics.pair_metrics(ex.where("entity = 'part'"), eg.parts["part"]).first()
    assert m.pos == 60 and m.neg == 40 and m.fp == 0 and m.recall == 1.0
    s = baselines.strict(sc.with_(graph=g), w.keys("part_nb")).parts["part"]
    assert metrics.pair_metrics(ex.where("entity = 'part'"), s).first().recall < m.recall
    keys = learning.mine_keys(sc.with_(graph=g), "part", "ECONOMY", "part", ex.where("entity = 'part'"))
    assert {tuple(e.rel for e in k.edges) for k, _, _ in keys} == {("has_name",), ("has_brand",)}
    parts = {r["part"]: r["count"] for r in learning.split_examples(ex).groupBy("part").count().collect()}
    assert set(parts) == {"train", "validation", "test"}
    report = {r.entity: r for r in metrics.type_report(ex, {"part": eg.parts["part"], "customer": eg.parts["customer"]}).collect()}
    assert report["customer"].fpr == 0 and report["part"].precision == 1
    g, ex = learning.injected_graph(spark, sc.graph, sc.ontology, {"part": "part"})  # some false copies differ by their type only
    wide, narrow = (metrics.pair_metrics(ex, exact.match_entities(sc.with_(graph=g, alpha=a), w.keys("part_nb")).parts["part"]).first() for a in (3, 1))
    assert wide.fp > narrow.fp and wide.fpr > narrow.fpr and wide.recall > narrow.recall and wide.precision < 1


def test_entity_graph_views(spark):
    part = spark.createDataFrame([("a", "a"), ("b", "a")], "node_id string, eid string")
    eg = EntityGraph({"t": part})
    assert eg.hyperedges().first().members == ["a", "b"]
    assert {(r.node_id, r.eid) for r in eg.eids("t", spark.createDataFrame([("b",), ("c",)], "node_id string")).collect()} == {("b", "a"), ("c", "c")}
    truth = spark.createDataFrame([("a", "a"), ("b", "a"), ("c", "a")], "node_id string, eid string")
    m = metrics.partition_metrics(part, truth).first()
    assert (m.common, m.found, m.truth) == (1, 1, 3)
    assert part.agg(F.count("*")).first()[0] == 2


def test_linker_joins_conditions_together_and_lists_are_measured(spark):
    rows = spark.createDataFrame([("a1", "t", "x", 1), ("a2", "t", "x", 2), ("a3", "t", "y", 1), ("a4", "u", None, 1)], "id string, t string, c string, k int")
    other = spark.createDataFrame([("b1", "t", "x", 1), ("b2", "t", "y", 1), ("b3", "t", "z", 1), ("b4", "u", None, 1), ("b5", "u", "x", 1)], "id string, t string, c string, k int")
    links = baselines.link_by_keys(rows, other, [(("c", "x"), ("k",)), (("c", "y"), ("k",))], "id", "t")
    assert sorted(map(tuple, links.collect())) == [("a1", "b1"), ("a3", "b2")]
    ex = spark.createDataFrame([("e", "b1", "a1", True), ("e", "a2", "b5", True), ("f", "a3", "b2", False)], "entity string, a string, b string, is_match boolean")
    got = {r.entity: r for r in metrics.pair_list_metrics(ex, links, "entity").collect()}
    assert (got["e"].tp, got["e"].recall, got["f"].fp, got["f"].fpr) == (1, 0.5, 1, 1.0)

"""Ontologies, keys, dependency order, trees and reasoning on worked examples."""

import math
from dataclasses import replace

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from semkeys import workloads as w
from semkeys.operators.budget import select_beam
from semkeys.plans import reason
from semkeys.plans.depgraph import build_dependency
from semkeys.plans.keys import KeySet, Literal, LiteralClosure, PatternEdge, PatternNode, SemanticKey, parse_key
from semkeys.plans.ontology import Ontology
from semkeys.plans.trees import decompose

MUSIC = Ontology.from_rows([("album", "OST", "hyponym"), ("film", "OST", "descriptive"), ("band", "artist", "hyponym"), ("hit", "song", "equivalence")])


def test_distances_and_relevant_sets():
    assert MUSIC.distance("album", "OST") == pytest.approx(0.3) and MUSIC.distance("film", "OST") == pytest.approx(0.6)
    assert MUSIC.distance("film", "album") == pytest.approx(0.9) and MUSIC.hops("film", "album") == 2
    assert set(MUSIC.relevant("OST", 0.3)) == {"OST", "album"} and set(MUSIC.relevant("OST", 1, "hops")) == {"OST", "album", "film"}
    assert MUSIC.distance("nowhere", "nowhere") == 0 and MUSIC.distance("nowhere", "album") == math.inf
    top = Ontology(MUSIC.edges, normalize="max")
    assert top.distance("film", "album") == pytest.approx(1.0) and Ontology(MUSIC.edges, normalize="hops").distance("film", "album") == pytest.approx(0.45)
    assert Ontology.empty().relevant("x", 5) == {"x": 0.0} and MUSIC.is_below("album", "OST") and not MUSIC.is_below("OST", "album")
    assert Ontology.from_json(MUSIC.to_json()).edges == MUSIC.edges


@given(st.lists(st.tuples(st.sampled_from("abcdef"), st.sampled_from("abcdef"), st.sampled_from(["equivalence", "hyponym", "descriptive"])), max_size=10))
@settings(max_examples=60, deadline=None)
def test_distance_is_a_metric(edges):
    o = Ontology.from_rows(edges)
    for a in "abcdef":
        assert o.distance(a, a) == 0
        for b in "abcdef":
            assert o.distance(a, b) == pytest.approx(o.distance(b, a)) or o.distance(a, b) == math.inf
            for c in "abcdef":
                assert o.distance(a, c) <= o.distance(a, b) + o.distance(b, c) + 1e-9


def test_key_texts_and_json_round_trip(spark):
    for k in w.KEYS.values():
        assert SemanticKey.from_json(k.to_json()) == k
    ks = w.keys(*w.KS10)
    assert sorted(KeySet.from_df(ks.to_df(spark)).keys, key=lambda k: k.key_id) == sorted(ks.keys, key=lambda k: k.key_id)
    with pytest.raises(ValueError):
        SemanticKey("x", (PatternNode("a", "t", "center"), PatternNode("b", "t")), ())
    with pytest.raises(ValueError):
        SemanticKey("x", (PatternNode("a", "t"),), ())


def test_constant_becomes_variable_when_its_key_joins():
    album = parse_key("album: *a:album(album); !r:artist(artist); a -by-> r")
    artist = parse_key("artist: *r:artist(artist); !n:name; r -named-> n")
    assert KeySet((album,)).resolve()["album"].node("r").role == "constant"
    both = KeySet((album, artist)).resolve()
    assert both["album"].node("r").role == "variable" and both.is_well_defined()
    assert KeySet((both["album"],)).missing_entities() == {"artist"}


def test_literal_closure():
    c = LiteralClosure([Literal.constant("a", "x", 1), Literal.variable("a", "x", "b", "y"), Literal.variable("b", "y", "c", "z")])
    assert c.consistent and c.constants()["c", "z"] == "1" and c.implies(Literal.variable("a", "x", "c", "z")) and not c.implies(Literal.constant("a", "w", 1))
    clash = [Literal.constant("a", "x", 1), Literal.variable("a", "x", "b", "y"), Literal.constant("b", "y", 2)]
    assert not LiteralClosure(clash).consistent
    k = parse_key("k: *a:t(t); !b:u; a -> b")
    assert k.is_nontrivial() and not replace(k, literals=tuple(clash)).is_satisfiable()


def test_dependency_ranks_and_components():
    dag = build_dependency(w.keys(*w.KS10))
    assert dag.rank == {"line_op": 0, "supplier_mp": 0, "event_up": 0, "doc_text": 0, "doc_srcprefix": 0, "order_cmp": 1, "part_nb": 1, "part_ns": 1, "customer_mb": 2, "market": 3}
    assert {c[0] for c in dag.roots} == {"line_op", "supplier_mp", "event_up", "doc_text", "doc_srcprefix"} and dag.depth == 3
    assert {c[0] for c in dag.leaves} == {"market", "part_nb", "part_ns", "event_up", "doc_text", "doc_srcprefix"}
    loop = build_dependency(w.keys("market", "part_sup", "supplier_mp"))
    assert ("part_sup", "supplier_mp") in loop.components and loop.is_recursive(("part_sup", "supplier_mp")) and loop.rank["market"] == 1


@pytest.mark.parametrize("name", sorted(w.KEYS))
def test_trees_cover_pattern_and_literals(name):
    k = w.KEYS[name]
    trees, rest = decompose(k)
    assert {e for t in trees for e in t.edges} | {e for e in rest if isinstance(e, PatternEdge)} == set(k.edges)
    assert {x for t in trees for x in t.literals} == set(k.literals)
    for t in trees:
        assert k.center.id in t.nodes and len(t.edges) == len(t.nodes) - 1
        assert t.is_constant == all(k.node(n).role != "variable" for n in t.nodes)


def test_cycle_gives_a_tree_of_its_own():
    k = parse_key("song: *s:song(song); ?a:album(album); !b:band; !g:genre; s -on-> a; a -by-> b; s -by-> b; s -is-> g")
    trees, rest = decompose(k)
    assert not rest and sum(t.is_constant for t in trees) == 1 and {e for t in trees for e in t.edges} == set(k.edges)


def test_embedding_implication_and_cover():
    general = parse_key("g: *w:writer(writer); !n:name; ?k:work(work); w -named-> n; w -wrote-> k")
    special = parse_key("s: *w:writer(writer); !n:name; ?k:work(work); !p:place; w -named-> n; w -wrote-> k; w -born-> p; where k.kind = poem")
    o = Ontology.from_rows([("poem", "work", "hyponym")])
    assert reason.is_embedded(general, special, o) and not reason.is_embedded(special, general, o)
    assert reason.implies(KeySet((general, special)), special, o) is general
    assert list(reason.minimal_cover(KeySet((special, general)), o)) == [general] and reason.covers(KeySet((general,)), KeySet((special,)), o)
    assert not reason.is_embedded(general, special, o, literals="equal")
    narrower = parse_key("n: *w:poem(writer); !n:name; w -named-> n")
    wider = parse_key("w: *w:work(writer); !n:name; w -named-> n")
    chain = Ontology.from_rows([("poem", "work", "hyponym"), ("ode", "work", "hyponym")])
    assert reason.is_embedded(wider, narrower, chain) and not reason.is_embedded(narrower, wider, chain)


def test_minimal_cover_leaves_no_key_removable():
    cover, o = reason.minimal_cover(w.key_family(60), w.ontology()), w.ontology()
    assert reason.covers(cover, w.key_family(60), o)
    for k in cover:
        assert reason.implies(KeySet(tuple(x for x in cover if x is not k)), k, o) is None


def test_beam_windows():
    costs = {("a",): 3.0, ("b",): 4.0, ("c",): 5.0}
    assert select_beam(costs, 0.0, 9.0, 2) == ([("a",), ("b",)], 5.0)
    assert select_beam(costs, 5.0, 7.0, 2) == ([("c",)], None)
    assert select_beam({("b",): 1.0, ("a",): 1.0, ("c",): 1.0}, 0.0, 9.0, 2)[0] == [("a",), ("b",)]

"""Keys and ontology over the given tables, and the experiment workloads."""

from __future__ import annotations

from dataclasses import replace

from semkeys.plans.keys import KeySet, Literal, SemanticKey, parse_key
from semkeys.plans.ontology import Ontology

# fixed values: the ontology of the fixtures
EDGES = (
    ("PROMO", "ECONOMY", "equivalence"), ("ECONOMY", "STANDARD", "hyponym"), ("SMALL", "MEDIUM", "hyponym"), ("LARGE", "MEDIUM", "hyponym"), ("STANDARD", "MEDIUM", "descriptive"),
    ("FURNITURE", "HOUSEHOLD", "hyponym"), ("BUILDING", "FURNITURE", "descriptive"), ("AUTOMOBILE", "MACHINERY", "hyponym"), ("MACHINERY", "BUILDING", "descriptive"),
    ("view", "click", "equivalence"), ("purchase", "click", "descriptive"), ("signup", "view", "descriptive"),
    ("doc_en", "doc", "hyponym"), ("doc_fr", "doc", "hyponym"), ("doc_de", "doc", "hyponym"), ("doc_es", "doc", "hyponym"),
    ("assistant", "agent", "hyponym"), ("system", "agent", "hyponym"), ("user", "agent", "descriptive"),
)

KEY_TEXT = """
part_nb: *p:ECONOMY(part); !n:name; !b:brand; p -has_name-> n; p -has_brand-> b
part_ns: *p:ECONOMY(part); !n:name; !s:size; p -has_name-> n; p -has_size-> s
market: *m:nation(market); !r:region; m -in_region-> r
customer_mb: *c:HOUSEHOLD(customer); ?m:nation(market); !b:bucket; c -in_nation-> m; c -has_bucket-> b
order_cmp: *o:order(order); ?c:HOUSEHOLD(customer); !m:month; !p:priority; o -placed_by-> c; o -has_month-> m; o -has_priority-> p
line_op: *l:line(line); ?o:order(order); ?p:ECONOMY(part); l -of_order-> o; l -of_part-> p
supplier_mp: *s:supplier(supplier); ?m:nation(market); !l:line; ?p:ECONOMY(part); s -in_nation-> m; l -of_supplier-> s; l -of_part-> p; where l.quantity = 50
supplier_mb: *s:supplier(supplier); ?m:nation(market); !b:bucket; s -in_nation-> m; s -has_bucket-> b
part_sup: *p:ECONOMY(part); !n:name; !l:line; ?s:supplier(supplier); p -has_name-> n; l -of_part-> p; l -of_supplier-> s; where l.quantity = 50
event_up: *e:click(event); !u:user; !p:props; e -has_user-> u; e -has_props-> p
doc_text: *d:doc(document); !t:text; d -has_text-> t
doc_srcprefix: *d:doc(document); !p:prefix; !s:source; d -has_prefix-> p; d -has_source-> s
vec_sig: *v:vector(vector); !l:label; !g:signs; v -has_label-> l; v -has_signs-> g
line_v1: *l:line(line); ?o:order(order); l -of_order-> o
line_v2: *l:line(line); ?o:order(order); ?p:ECONOMY(part); l -of_order-> o; l -of_part-> p
line_v3: *l:line(line); ?o:order(order); ?p:ECONOMY(part); ?s:supplier(supplier); l -of_order-> o; l -of_part-> p; l -of_supplier-> s
line_v4: *l:line(line); ?o:order(order); ?p:ECONOMY(part); ?s:supplier(supplier); ?m:nation(market); l -of_order-> o; l -of_part-> p; l -of_supplier-> s; s -in_nation-> m
"""

KEYS = {k.key_id: k for k in map(parse_key, filter(str.strip, KEY_TEXT.splitlines()))}
KS10 = ("part_nb", "part_ns", "market", "customer_mb", "order_cmp", "line_op", "supplier_mp", "event_up", "doc_text", "doc_srcprefix")


def ontology(**how) -> Ontology:
    return Ontology(EDGES, **how)


def keys(*names: str) -> KeySet:
    return KeySet(tuple(KEYS[n] for n in names))


def quality_key(value: int = 1) -> SemanticKey:
    """Equal texts among documents of one quality."""
    return replace(KEYS["doc_text"], key_id="doc_text_q", literals=(Literal.constant("d", "quality", value),))


def key_family(n: int) -> KeySet:
    """``n`` keys over part: every subset of name, brand and size for every label, then repeats with size literals."""
    base, out = (("name", "has_name"), ("brand", "has_brand"), ("size", "has_size")), []
    labels = ("ECONOMY", "PROMO", "STANDARD", "SMALL", "MEDIUM", "LARGE")
    k = 0
    while len(out) < n:
        for label in labels:
            for mask in range(1, 8):
                if len(out) == n:
                    break
                used = [b for i, b in enumerate(base) if mask >> i & 1]
                text = f"fam{len(out)}: *p:{label}(part); " + "; ".join(f"!{a}:{a}" for a, _ in used) + "; " + "; ".join(f"p -{r}-> {a}" for a, r in used)
                out.append(parse_key(text + (f"; where p.size = {k}" if k else "")))
        k += 1
    return KeySet(tuple(out))

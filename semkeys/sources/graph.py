"""Property graphs as lazy views over tables.

A node view is a table with one row per node; edges that are columns of that row (foreign keys, values)
are followed without a join. Graphs that come as node and edge frames use the same interface with one
view and an external edge frame.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Out:
    """An edge that is a column of its source's row: target kind, its id, and for values label and value."""

    rel: str
    kind: str
    target: Callable[[], Column]
    value: Callable[[], Column] | None = None


@dataclass
class NodeView:
    """Nodes of one kind: ``rows`` is the table, the callables give columns over it."""

    kind: str
    rows: DataFrame
    node_id: Callable[[], Column]
    label: str | Callable[[], Column]
    value: Callable[[], Column]
    outs: tuple[Out, ...] = ()
    attrs: dict[str, Callable[[], Column]] = field(default_factory=dict)
    lookups: dict[str, tuple[DataFrame, str]] = field(default_factory=dict)  # attr: (frame with node_id, column)
    labels: frozenset[str] | None = None
    trusted: bool = True  # every id that an edge names exists here

    def label_column(self) -> Column:
        return F.lit(self.label) if isinstance(self.label, str) else self.label()

    def may_hold(self, wanted) -> bool:
        if isinstance(self.label, str):
            return self.label in wanted
        return self.labels is None or bool(self.labels & set(wanted))

    def out(self, rel: str) -> Out | None:
        return next((o for o in self.outs if o.rel == rel), None)


@dataclass
class PropertyGraph:
    """Node views by kind, and optionally edges ``src, dst, rel`` that no row carries."""

    views: dict[str, NodeView]
    edges: DataFrame | None = None
    value_kinds: frozenset[str] = frozenset()

    @classmethod
    def from_frames(cls, nodes: DataFrame, edges: DataFrame) -> PropertyGraph:
        """From ``node_id, label, val[, attrs map]`` and ``src, dst, rel``."""
        has = "attrs" in nodes.columns
        view = NodeView("node", nodes, lambda: F.col("node_id"), lambda: F.col("label"), lambda: F.col("val"), attrs=_MapAttrs() if has else {})
        return cls({"node": view}, edges)

    def nodes(self) -> DataFrame:
        """All nodes but values: node_id, label, val."""
        out = None
        for v in self.views.values():
            one = v.rows.select(v.node_id().alias("node_id"), v.label_column().alias("label"), v.value().cast("string").alias("val"))
            out = one if out is None else out.unionByName(one)
        return out

    def all_edges(self) -> DataFrame:
        """All edges, value edges included: src, dst, rel."""
        out = self.edges.select("src", "dst", "rel") if self.edges is not None else None
        for v in self.views.values():
            if not v.outs:
                continue
            pairs = F.array(*[F.struct(o.target().alias("dst"), F.lit(o.rel).alias("rel")) for o in v.outs])
            one = v.rows.select(v.node_id().alias("src"), F.explode(pairs).alias("e")).select("src", "e.dst", "e.rel").where("dst is not null")
            out = one if out is None else out.unionByName(one)
        return out

    def neighborhood(self, ids: DataFrame, d: int) -> DataFrame:
        """Nodes within ``d`` undirected steps of ``node_id``s: node_id, depth."""
        e = self.all_edges()
        both = e.select(F.col("src").alias("node_id"), F.col("dst").alias("to")).unionByName(e.select(F.col("dst").alias("node_id"), F.col("src").alias("to")))
        seen = ids.select("node_id", F.lit(0).alias("depth")).distinct()
        for step in range(1, d + 1):
            near = seen.where(F.col("depth") == step - 1).join(both, "node_id").select(F.col("to").alias("node_id"), F.lit(step).alias("depth"))
            seen = seen.unionByName(near).groupBy("node_id").agg(F.min("depth").alias("depth"))
        return seen


class _MapAttrs(dict):
    """Attributes of a map column, by any name."""

    def __contains__(self, name) -> bool:
        return True

    def __getitem__(self, name):
        return lambda: F.col("attrs")[name]


def _value(rel: str, kind: str, column: str | Column) -> Out:
    own = column if isinstance(column, str) else None
    get = (lambda: F.col(own)) if own else (lambda: column)
    return Out(rel, kind, lambda: F.concat(F.lit(f"v:{kind}:"), get().cast("string")), lambda: get().cast("string"))


def _link(rel: str, kind: str, prefix: str, column: str) -> Out:
    return Out(rel, kind, lambda: F.concat(F.lit(prefix), F.col(column).cast("string")))


def _named(prefix: str, column: str) -> Callable[[], Column]:
    return lambda: F.concat(F.lit(prefix), F.col(column).cast("string"))


def _bucket(column: str) -> Column:
    return F.floor(F.col(column) / 100).cast("long")


def line_id() -> Column:
    """A name for a line item that other engines can compute too: 128 bits of its rounded columns."""
    cents = [F.round(F.col(c) * 100).cast("long").cast("string") for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax")]
    keys = [F.col(c).cast("string") for c in ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")]
    return F.concat(F.lit("line:"), F.md5(F.concat_ws("|", *keys, *cents, "l_returnflag", "l_linestatus", F.date_format("l_shipdate", "yyyyMMdd"))))


SIGNS = 8


def from_tables(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """The mapping of the given tables to a graph; only tables that a plan uses are read."""

    def t(name: str) -> DataFrame:
        return spark.read.parquet(f"{sf_dir}/{name}.parquet")

    month = F.date_format(F.trunc(F.col("o_orderdate").cast("date"), "month"), "yyyy-MM")
    signs = F.array_join(F.transform(F.slice("embedding", 1, SIGNS), lambda x: F.when(x < 0, "-").otherwise("+")), "")
    labels = t("labels").select(F.concat(F.lit("doc:"), F.col("doc_id").cast("string")).alias("node_id"), "quality", "toxic")
    views = [
        NodeView("part", t("part"), _named("part:", "p_partkey"), lambda: F.col("p_type"), lambda: F.col("p_name"), (_value("has_name", "name", "p_name"), _value("has_brand", "brand", "p_brand"), _value("has_size", "size", "p_size")), {"size": lambda: F.col("p_size"), "brand": lambda: F.col("p_brand")}, labels=frozenset(("PROMO", "ECONOMY", "STANDARD", "SMALL", "MEDIUM", "LARGE"))),
        NodeView("customer", t("customer"), _named("cust:", "c_custkey"), lambda: F.col("c_mktsegment"), lambda: F.col("c_name"), (_link("in_nation", "nation", "nat:", "c_nationkey"), _value("has_bucket", "bucket", _bucket("c_acctbal"))), {"acctbal": lambda: F.col("c_acctbal")}, labels=frozenset(("FURNITURE", "HOUSEHOLD", "BUILDING", "AUTOMOBILE", "MACHINERY"))),
        NodeView("supplier", t("supplier"), _named("supp:", "s_suppkey"), "supplier", lambda: F.col("s_name"), (_link("in_nation", "nation", "nat:", "s_nationkey"), _value("has_bucket", "bucket", _bucket("s_acctbal"))), {"acctbal": lambda: F.col("s_acctbal")}),
        NodeView("nation", t("nation"), _named("nat:", "n_nationkey"), "nation", lambda: F.col("n_name"), (_value("in_region", "region", "n_regionkey"),)),
        NodeView("order", t("orders"), _named("ord:", "o_orderkey"), "order", lambda: F.col("o_orderkey").cast("string"), (_link("placed_by", "customer", "cust:", "o_custkey"), _value("has_month", "month", month), _value("has_priority", "priority", "o_orderpriority")), {"status": lambda: F.col("o_orderstatus")}),
        NodeView("line", t("lineitem"), line_id, "line", lambda: F.col("l_quantity"), (_link("of_order", "order", "ord:", "l_orderkey"), _link("of_part", "part", "part:", "l_partkey"), _link("of_supplier", "supplier", "supp:", "l_suppkey")), {"quantity": lambda: F.col("l_quantity"), "returnflag": lambda: F.col("l_returnflag")}),
        NodeView("event", t("events"), _named("ev:", "event_id"), lambda: F.col("event_type"), lambda: F.col("event_id").cast("string"), (_value("has_user", "user", "user_id"), _value("has_props", "props", "props")), {"ts": lambda: F.col("ts"), "value": lambda: F.col("value")}, labels=frozenset(("view", "click", "purchase", "signup", "error"))),
        NodeView("document", t("documents"), _named("doc:", "doc_id"), lambda: F.concat(F.lit("doc_"), F.col("lang")), lambda: F.col("doc_id").cast("string"), (_value("has_text", "text", F.sha2(F.col("text").cast("binary"), 256)), _value("has_prefix", "prefix", F.lower(F.substring("text", 1, 60))), _value("has_source", "source", "source")), {}, {"quality": (labels, "quality"), "toxic": (labels, "toxic")}, labels=frozenset(("doc_en", "doc_fr", "doc_de", "doc_es"))),
        NodeView("page", t("pages"), _named("page:", "page_id"), "page", lambda: F.col("url"), (_value("has_host", "host", F.regexp_extract("url", "://([^/?#]*)", 1)),)),
        NodeView("turn", t("conversations"), lambda: F.concat_ws(":", F.lit("turn"), "conv_id", "turn"), lambda: F.col("role"), lambda: F.col("turn").cast("string"), (_value("has_text", "text", F.sha2(F.col("text").cast("binary"), 256)),), labels=frozenset(("user", "assistant", "system"))),
        NodeView("vector", t("embeddings"), _named("vec:", "vec_id"), "vector", lambda: F.col("vec_id").cast("string"), (_value("has_label", "label", "label"), _value("has_signs", "signs", signs))),
        NodeView("passage", t("benchmark"), _named("bench:", "item_id"), "passage", lambda: F.col("item_id").cast("string"), (_value("has_prefix", "prefix", F.lower(F.substring("text", 1, 60))),)),
    ]
    values = frozenset(o.kind for v in views for o in v.outs if o.value is not None)
    return PropertyGraph({v.kind: v for v in views}, None, values)

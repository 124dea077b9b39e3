"""Concept labels, their three kinds of relation, and distances between them."""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.plans.scratch import cut

KINDS = ("equivalence", "hyponym", "descriptive")
WEIGHTS = (0.1, 0.3, 0.6)  # fixed values: default weight of each kind
INF = float("inf")


@dataclass
class Ontology:
    """A small graph of labels, held by the driver; used undirected for distances.

    ``normalize``: ``none`` (plain sums of weights), ``max`` (divided by the largest finite distance) or
    ``hops`` (divided by the number of edges of the shortest path). Labels that no edge names are at
    distance 0 from themselves and unreachable from all others.
    """

    edges: tuple[tuple[str, str, str], ...] = ()
    weights: tuple[float, float, float] = WEIGHTS
    normalize: str = "none"
    _near: dict[str, dict[str, tuple[float, int]]] = field(default_factory=dict, repr=False, compare=False)

    @classmethod
    def empty(cls) -> Ontology:
        return cls()

    @classmethod
    def from_rows(cls, rows: Iterable[tuple[str, str, str]], **how) -> Ontology:
        return cls(tuple(tuple(r) for r in rows), **how)

    @classmethod
    def from_df(cls, df: DataFrame, limit: int = 100_000, **how) -> Ontology:
        """From ``src, dst, kind``; an ontology beyond ``limit`` edges needs :func:`distances_df`."""
        rows = df.select("src", "dst", "kind").limit(limit + 1).collect()
        if len(rows) > limit:
            raise ValueError(f"more than {limit} ontology edges; use distances_df")
        return cls.from_rows(rows, **how)

    @classmethod
    def from_json(cls, text: str) -> Ontology:
        spec = json.loads(text)
        return cls.from_rows(spec["edges"], **{k: tuple(v) if k == "weights" else v for k, v in spec.items() if k != "edges"})

    def to_json(self) -> str:
        return json.dumps({"edges": self.edges, "weights": self.weights, "normalize": self.normalize})

    def weight(self, kind: str) -> float:
        return self.weights[KINDS.index(kind)]

    @property
    def labels(self) -> list[str]:
        return sorted({e for a, b, _ in self.edges for e in (a, b)})

    def adjacency(self) -> dict[str, list[tuple[str, float]]]:
        out: dict[str, list[tuple[str, float]]] = {}
        for a, b, kind in self.edges:
            out.setdefault(a, []).append((b, self.weight(kind)))
            out.setdefault(b, []).append((a, self.weight(kind)))
        return out

    def _from(self, label: str) -> dict[str, tuple[float, int]]:
        """Least weight to every label, and the least number of edges to it."""
        if label not in self._near:
            around, best, heap = self.adjacency(), {}, [(0.0, label)]
            while heap:
                d, at = heapq.heappop(heap)
                if at in best:
                    continue
                best[at] = d
                for to, w in around.get(at, ()):
                    if to not in best:
                        heapq.heappush(heap, (d + w, to))
            steps, ring = {label: 0}, [label]
            while ring:
                ring = [t for t in dict.fromkeys(to for a in ring for to, _ in around.get(a, ())) if t not in steps and not steps.update({t: steps[ring[0]] + 1})]
            self._near[label] = {t: (d, steps[t]) for t, d in best.items()}
        return self._near[label]

    def hops(self, a: str, b: str) -> float:
        return self._from(a).get(b, (INF, INF))[1]

    def raw_distance(self, a: str, b: str) -> float:
        return self._from(a).get(b, (INF, INF))[0]

    def distance(self, a: str, b: str) -> float:
        d = self.raw_distance(a, b)
        if d in (0.0, INF) or self.normalize == "none":
            return d
        if self.normalize == "hops":
            return d / self.hops(a, b)
        return d / max(x for label in self.labels for x, _ in self._from(label).values())

    def relevant(self, label: str, alpha: float, unit: str = "weight") -> dict[str, float]:
        """Labels within ``alpha`` (a weight or a number of hops) and their distance; the label itself always."""
        near = {t: v for t, v in self._from(label).items() if v[unit == "hops"] <= alpha + 1e-12}
        return {t: self.distance(label, t) for t in sorted(near)} | {label: 0.0}

    def is_below(self, label: str, ancestor: str) -> bool:
        """Whether hyponym edges lead from ``label`` up to ``ancestor``."""
        seen, ring = {label}, [label]
        while ring:
            ring = [b for a, b, k in self.edges if k == "hyponym" and a in ring and b not in seen and not seen.add(b)]
        return ancestor in seen

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(a, b, k, self.weight(k)) for a, b, k in self.edges], "src string, dst string, kind string, weight double")


def build_label_index(spark: SparkSession, ontology: Ontology, labels: Iterable[str], alpha: float, unit: str = "weight") -> DataFrame:
    """Relevant sets of ``labels`` as ``label, sim_label, dist, hops``: bounded by the labels of the keys."""
    rows = [(a, b, float(d), int(ontology.hops(a, b))) for a in sorted(set(labels)) for b, d in sorted(ontology.relevant(a, alpha, unit).items())]
    return spark.createDataFrame(rows, "label string, sim_label string, dist double, hops int")


def label_matches(column: Column, ontology: Ontology, label: str, alpha: float, unit: str = "weight") -> Column:
    return column.isin(sorted(ontology.relevant(label, alpha, unit)))


def distance_column(column: Column, near: dict[str, float]) -> Column:
    """Distance of a label column within a relevant set, as nested conditions; null outside it."""
    out = F.lit(None).cast("double")
    for label, d in sorted(near.items()):
        out = F.when(column == label, F.lit(float(d))).otherwise(out)
    return out


def distances_df(edges: DataFrame, max_dist: float, max_rounds: int = 64) -> DataFrame:
    """Weighted distances up to ``max_dist`` of an ontology too large for the driver: ``label, sim_label, dist``.

    Bounded relaxation over ``src, dst, weight``: each round joins the paths that got shorter with the
    edges and keeps minima; it ends when no path changes.
    """
    both = edges.select("src", "dst", "weight").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))
    best = cut(both.select(F.col("src").alias("label")).distinct().select("label", F.col("label").alias("sim_label"), F.lit(0.0).alias("dist")), "distances")
    fresh = best
    for _ in range(max_rounds):
        longer = fresh.join(both, fresh.sim_label == both.src).select("label", F.col("dst").alias("sim_label"), (F.col("dist") + F.col("weight")).alias("dist")).where(F.col("dist") <= max_dist + 1e-12)
        least = longer.groupBy("label", "sim_label").agg(F.min("dist").alias("new"))
        fresh = cut(least.join(best, ["label", "sim_label"], "left").where("dist is null or new < dist - 1e-12").select("label", "sim_label", F.col("new").alias("dist")), "distances-fresh")
        if fresh.isEmpty():
            break
        best = cut(best.unionByName(fresh).groupBy("label", "sim_label").agg(F.min("dist").alias("dist")), "distances")
    return best

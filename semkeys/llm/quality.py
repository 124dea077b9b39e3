"""Document quality by regularised quadratic discriminant analysis.

Each text becomes a short vector of transformed statistics. Per class, mean and covariance come from
sums over all training rows (added up on the executors), the covariance is shrunk towards the pooled
one and towards a multiple of the identity, and its Cholesky factor is kept: a score is the sigmoid of
the difference of two Mahalanobis log-densities plus the log of the classes' shares. How strongly to shrink
is chosen by cross-validation (``FOLDS`` parts by hash, least log loss over ``GRID``) inside the training rows.

The fit uses ``LABELLED`` labelled documents at most, chosen by hash; every document is scored.

Nulls and ties: a null text counts as empty, and an empty text has a score like any other. Repeated
``doc_id``s are scored row by row; a document with several labels counts once for each. With no rows
of some class the score is the share of class 1 (0.5 if there are no labels at all).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.llm.files import keep_rows, small_batches
from semkeys.plans.scratch import cut

FEATURES = ("bytes", "words", "word_length", "upper", "digits", "blanks", "lines", "stops", "symbols", "other", "variety", "new_lines", "longest", "repeats")
STOPS = b".,;:!?"
LABELLED = 50_000
FOLDS = 5
GRID = tuple((pooled, identity) for pooled in (0.0, 0.1, 0.3) for identity in (0.005, 0.02, 0.08))
Moments = dict[int, tuple[float, np.ndarray, np.ndarray]]


def _kinds() -> np.ndarray:
    """Byte value to one of: 0 lower-case or other, 1 upper-case, 2 digit, 3 blank, 4 line end, 5 stop, 6 symbol, 7 not ASCII."""
    kind = np.zeros(256, np.intp)
    kind[33:127] = 6
    kind[97:123], kind[65:91], kind[48:58] = 0, 1, 2
    kind[[9, 11, 12, 13, 32]], kind[10] = 3, 4
    kind[list(STOPS)] = 5
    kind[list(b"'-\"()")] = 0
    kind[128:] = 7
    return kind


_KINDS = np.eye(8)[_kinds()]
# fixed values: shares of ordinary prose by kind, and the bytes and words of it that every text is mixed with, so that
# a short text does not look odd by chance
PROSE = np.array([0.76, 0.025, 0.003, 0.16, 0.005, 0.027, 0.001, 0.019])
PRIOR_BYTES, PRIOR_WORDS = 60, 10


def features(texts: list[bytes]) -> np.ndarray:
    """Transformed statistics of whole texts, one row each."""
    out = np.zeros((len(texts), len(FEATURES)))
    for i, t in enumerate(texts):
        n = len(t)
        share = (np.bincount(np.frombuffer(t, np.uint8), minlength=256) @ _KINDS + PRIOR_BYTES * PROSE) / (n + PRIOR_BYTES)
        words, lines = t.split(), t.split(b"\n")
        w = len(words) + PRIOR_WORDS
        twice = sum(map(eq, words, words[1:]))
        out[i] = (
            np.log1p(n), np.log1p(len(words)), np.log1p((n + PRIOR_BYTES) / w), np.log(share[1] + 1e-2), np.log(share[2] + 1e-2), np.log(share[3] + 1e-2), np.log(share[4] + 1e-2), np.log(share[5] + 1e-2),
            np.log(share[6] + 1e-3), np.log(share[7] + 1e-2), np.log1p(len(set(words)) + PRIOR_WORDS) / np.log1p(w), (len(set(lines)) + 3) / (len(lines) + 3), np.log1p(max(map(len, words), default=0)), np.log((twice + 1) / (len(words) + 60) + 1e-2),
        )
    return out


@dataclass
class Quadratic:
    """Means, inverse Cholesky factors and log-determinants of two classes, with their log shares."""

    means: np.ndarray
    inverse: np.ndarray
    constant: np.ndarray
    share: float

    def scores(self, x: np.ndarray) -> np.ndarray:
        if not len(self.means):
            return np.full(len(x), self.share)
        d = [self.constant[k] - 0.5 * (((x - self.means[k]) @ self.inverse[k].T) ** 2).sum(1) for k in (0, 1)]
        return 1.0 / (1.0 + np.exp(np.clip(d[0] - d[1], -500, 500)))


def train(moments: Moments, pooled: float = 0.1, identity: float = 0.02) -> Quadratic:
    """From per class (rows, sum of x, sum of x x') to the scoring form."""
    total = sum(m[0] for m in moments.values())
    share = moments[1][0] / total if total and 1 in moments else 0.0 if total else 0.5
    if len(moments) < 2:
        return Quadratic(np.zeros((0, 0)), np.zeros(0), np.zeros(0), share)
    means = np.array([moments[k][1] / moments[k][0] for k in (0, 1)])
    own = [moments[k][2] / moments[k][0] - np.outer(means[k], means[k]) for k in (0, 1)]
    both = sum(own[k] * moments[k][0] for k in (0, 1)) / total
    p, inverse, constant = len(means[0]), [], []
    for k in (0, 1):
        cov = (1 - pooled) * own[k] + pooled * both
        cov = (1 - identity) * cov + identity * max(np.trace(cov) / p, 1e-6) * np.eye(p)
        factor = np.linalg.cholesky(cov)
        inverse.append(np.linalg.inv(factor))
        constant.append(np.log(moments[k][0] / total) - np.log(np.diag(factor)).sum())
    return Quadratic(means, np.array(inverse), np.array(constant), share)


def _texts(column: pa.Array) -> list[bytes]:
    return [t or b"" for t in column.cast(pa.binary()).to_pylist()]


def extract(docs: DataFrame) -> DataFrame:
    """``doc_id`` and the feature vector ``x`` of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i in range(0, whole.num_rows, 1000):
                batch = whole.slice(i, 1000)
                x = features(_texts(batch.column(1)))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(x), pa.list_(pa.float64()))], names=["doc_id", "x"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, x array<double>")


def held_out(doc_id: F.Column) -> F.Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def training_labels(labels: DataFrame, label: str = "quality", most: int = LABELLED) -> DataFrame:
    """``doc_id, y`` of about ``most`` labels by hash, none of them held out."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).where(F.col("y").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    h, every = F.pmod(F.xxhash64("doc_id", F.lit("fit")), F.lit(1_000_000_007)), 1_000_000_007
    share = min(1.0, 2 * most / max(1, known.count()))
    return known.withColumn("h", h).where(F.col("h") <= int(share * every)).orderBy("h", "y").limit(most).select("doc_id", "y")


def _moments(rows: list, folds: set[int]) -> Moments:
    """Per class (rows, sum of x, sum of x x') over the given folds."""
    out: Moments = {}
    for k in sorted({r["y"] for r in rows if r["fold"] in folds}):
        s = sum(np.array(r["s"]) for r in rows if r["y"] == k and r["fold"] in folds)
        p = len(FEATURES)
        out[k] = (s[0], s[1 : p + 1], s[p + 1 :].reshape(p, p))
    return out


def fit(extracted: DataFrame, labels: DataFrame, label: str = "quality") -> Quadratic:
    """Fit on the vectors of ``doc_id, x`` whose document has a label and is not held out."""
    return fit_known(extracted, cut(training_labels(labels, label), "quality-labels"))


def fit_known(extracted: DataFrame, known: DataFrame) -> Quadratic:
    """Fit on the vectors of ``doc_id, x`` whose document is in ``known`` (``doc_id, y``, of bounded size)."""
    fold = F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(FOLDS)).cast("int").alias("fold")
    rows = cut(extracted.join(F.broadcast(known), "doc_id").select("x", "y", fold), "quality-fit")

    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        for batch in batches:
            if batch.num_rows:
                yield np.array(batch.column(0).to_pylist(), float).reshape(batch.num_rows, -1), batch.column(1).to_numpy(), batch.column(2).to_numpy()

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[tuple[int, int], np.ndarray] = {}
        for x, y, f in parts(batches):
            for at in set(zip(f.tolist(), y.tolist(), strict=True)):
                own = x[(f == at[0]) & (y == at[1])]
                sums[at] = sums.get(at, 0) + np.concatenate([[len(own)], own.sum(0), (own.T @ own).ravel()])
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in sums], pa.int32()), pa.array([k[1] for k in sums], pa.int32()), pa.array(list(sums.values()), pa.list_(pa.float64()))], names=["fold", "y", "s"])

    each = rows.mapInArrow(add, "fold int, y int, s array<double>").select("fold", "y", F.posexplode("s").alias("k", "v"))
    found = each.groupBy("fold", "y", "k").agg(F.sum("v").alias("v")).groupBy("fold", "y").agg(F.sort_array(F.collect_list(F.struct("k", "v"))).alias("s"))
    sums = [{"fold": r["fold"], "y": r["y"], "s": [v["v"] for v in r["s"]]} for r in found.orderBy("fold", "y").collect()]
    every = set(range(FOLDS))
    tried = [[train(_moments(sums, every - {f}), *shrink) for f in range(FOLDS)] for shrink in GRID]

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        loss = np.zeros(len(GRID))
        for x, y, f in parts(batches):
            for g, models in enumerate(tried):
                for k in set(f.tolist()):
                    p = np.clip(models[k].scores(x[f == k]), 1e-6, 1 - 1e-6)
                    loss[g] -= np.log(np.where(y[f == k] == 1, p, 1 - p)).sum()
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(GRID)), pa.int32()), pa.array(loss)], names=["g", "loss"])

    best = rows.mapInArrow(judge, "g int, loss double").groupBy("g").agg(F.round(F.sum("loss"), 6).alias("loss")).orderBy("loss", "g").first()
    return train(_moments(sums, every), *GRID[best["g"] if best else 0])


def score_extracted(extracted: DataFrame, model: Quadratic) -> DataFrame:
    """doc_id, held_out, score, predicted per vector."""
    shared = extracted.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(x: pd.Series) -> pd.Series:
        return pd.Series(shared.value.scores(np.array(x.tolist(), float).reshape(len(x), -1)))

    scored = extracted.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), score("x").alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def keep_good(docs: DataFrame, labels: DataFrame, at_least: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that score ``at_least``, in the same columns; texts are not shuffled, and features are made of the
    labelled sample and then once of every row."""
    known = cut(training_labels(labels), "quality-labels")
    ids = F.broadcast(known.select("doc_id").distinct())
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(ids, "doc_id", "left_semi")
    model = fit_known(extract(some), known)
    return keep_rows(docs, lambda texts: (model.scores(features([(t or "").encode() for t in texts])) >= at_least).tolist())


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of all ``documents`` from the labels outside the held-out third."""
    with small_batches(spark):
        vectors = cut(extract(spark.read.parquet(f"{sf_dir}/documents.parquet")), "quality")
    return score_extracted(vectors, fit(vectors, spark.read.parquet(f"{sf_dir}/labels.parquet")))

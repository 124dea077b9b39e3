"""URL filter by the ratio of two character language models, with host rules before it.

Accepted and rejected URLs each get a smoothed variable-order Markov model over a fixed alphabet of
``SYMBOLS`` characters: Witten-Bell interpolation from order 3 down to uniform. A URL's score is the
difference of the two log-likelihoods divided by its length, and the threshold is set on a held-out
fifth of the labelled URLs. Counts are taken over all labelled URLs and summed before the shuffle;
what reaches the driver is bounded by the alphabet (``SYMBOLS ** 4`` counts a class), not by the data.

Nulls and ties: a null URL, or one without ``://``, has an empty host and path, meets no rule and is
scored as the text it is (null: empty, score 0). If either class has no URL, every threshold is
undefined and the model allows. Ties of the threshold go to the one nearest 0.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# fixed values: the alphabet; digits count as one symbol, all other bytes as the last two
LETTERS = "abcdefghijklmnopqrstuvwxyz"
MARKS = "./-_?=&%#:"
SYMBOLS = 1 + len(LETTERS) + 1 + len(MARKS) + 2
ORDER = 3
FOLDS = 5
CLIP, BINS = 8.0, 4000


def _table() -> np.ndarray:
    table = np.full(256, SYMBOLS - 1, np.int64)
    table[:128] = SYMBOLS - 2
    for i, c in enumerate(LETTERS):
        table[ord(c)] = table[ord(c.upper())] = 1 + i
    table[48:58] = 1 + len(LETTERS)
    for i, c in enumerate(MARKS):
        table[ord(c)] = 2 + len(LETTERS) + i
    return table


def grams(urls: pa.Array, table: np.ndarray = _table()) -> tuple[np.ndarray, np.ndarray]:
    """Codes of all (context, character) windows of a column of URLs, and how many each URL has."""
    texts = [(u or "").encode() for u in urls.to_pylist()]
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    pad = b"\0" * ORDER
    flat = np.frombuffer(b"".join(pad + t for t in texts), np.uint8)
    codes = table[flat]
    starts = np.cumsum(sizes + ORDER) - sizes - ORDER
    inside = np.ones(len(flat), bool)
    for k in range(ORDER):
        codes[starts + k] = 0
        inside[starts + k] = False
    window = np.zeros(max(0, len(codes) - ORDER), np.int64)
    for k in range(ORDER + 1):
        window = window * SYMBOLS + codes[k : len(codes) - ORDER + k]
    return window[inside[ORDER:]], sizes


def log_probabilities(counts: np.ndarray) -> np.ndarray:
    """Smoothed log P(character | 3 characters before) from counts of all windows, as one flat table."""
    below = np.full(SYMBOLS, 1.0 / SYMBOLS)
    for order in range(ORDER + 1):
        n = counts.reshape(-1, SYMBOLS ** (order + 1)).sum(0).reshape(-1, SYMBOLS).astype(float)
        total, kinds = n.sum(1, keepdims=True), (n > 0).sum(1, keepdims=True)
        shorter = np.tile(below.reshape(-1, SYMBOLS), (SYMBOLS if order else 1, 1)) if order else below.reshape(1, -1)
        below = np.where(total > 0, (n + kinds * shorter) / np.maximum(total + kinds, 1), shorter)
    return np.log(below).ravel()


@dataclass
class UrlModel:
    """Log-ratio of every window, and the threshold; ``threshold`` is None where a class was empty."""

    ratio: np.ndarray
    threshold: float | None

    def scores(self, urls: pa.Array) -> np.ndarray:
        windows, sizes = grams(urls)
        ends = np.cumsum(np.concatenate([[0.0], self.ratio[windows]]))
        at = np.cumsum(sizes)
        return (ends[at] - ends[at - sizes]) / np.maximum(sizes, 1)


def fit(labelled: DataFrame) -> UrlModel:
    """Fit on all rows of ``url, accepted``; rows with a null label are left out."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i in range(0, whole.num_rows, 20_000):
                batch = whole.slice(i, 20_000)
                windows, sizes = grams(batch.column(0))
                group = np.asarray(batch.column(1).to_pylist(), np.int64) * 2 + np.asarray(batch.column(2).to_pylist(), np.int64)
                code, n = np.unique(np.repeat(group, sizes) * SYMBOLS ** (ORDER + 1) + windows, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(n.astype(np.int64))], names=["code", "n"])

    rows = labelled.where(F.col("accepted").isNotNull()).select(F.coalesce("url", F.lit("")).alias("url"), F.col("accepted").cast("int").alias("accepted"), (F.pmod(F.xxhash64("url"), F.lit(FOLDS)) == 0).cast("int").alias("held"))
    sums = rows.mapInArrow(count, "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros((2, 2, SYMBOLS ** (ORDER + 1)), np.int64)
    counts.reshape(-1)[sums["code"].to_numpy()] = sums["n"].to_numpy()
    if not counts.sum((1, 2)).all():
        return UrlModel(np.zeros(SYMBOLS ** (ORDER + 1)), None)
    part = counts[:, 0] if counts[:, 0].sum(1).all() else counts.sum(1)
    tuned = UrlModel(log_probabilities(part[1]) - log_probabilities(part[0]), 0.0)
    final = UrlModel(log_probabilities(counts[1].sum(0)) - log_probabilities(counts[0].sum(0)), 0.0)
    shared = labelled.sparkSession.sparkContext.broadcast(tuned)

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bins = np.clip((shared.value.scores(batch.column(0)) + CLIP) / (2 * CLIP) * BINS, 0, BINS - 1).astype(np.int64)
            code, n = np.unique(np.asarray(batch.column(1).to_pylist(), np.int64) * BINS + bins, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(n.astype(np.int64))], names=["code", "n"])

    held = rows.where("held = 1").mapInArrow(spread, "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).collect()
    seen = np.zeros(2 * BINS)
    for code, n in held:
        seen[code] = n
    bad, good = seen[:BINS], seen[BINS:]
    if bad.sum() and good.sum():
        edges = np.arange(BINS + 1) / BINS * 2 * CLIP - CLIP
        kept = np.concatenate([[0], np.cumsum(bad)]) / bad.sum() - np.concatenate([[0], np.cumsum(good)]) / good.sum()
        best = np.flatnonzero(kept >= kept.max() - 1e-12)
        final.threshold = float(edges[best[np.argmin(np.abs(edges[best]))]])
    return final


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) after the first ``://`` and the path after it; empty where there is none."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), r"^[^?#]*", 0)
    lower = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", LETTERS)
    return F.coalesce(lower, F.lit("")), F.coalesce(path, F.lit(""))


def best_rule(host: Column, path: Column, rules: Sequence[tuple[str, str]]) -> Column:
    """The longest rule that fits, or null; a rule is ``(host/path, verdict)``."""
    found = F.lit(None).cast("string")
    for rule in sorted((r for r, _ in rules), key=len):
        domain, _, under = rule.partition("/")
        fits = ((host == domain) | host.endswith(f".{domain}")) & path.startswith(f"/{under}")
        found = F.when(fits, F.lit(rule)).otherwise(found)
    return found


def judge_urls(pages: DataFrame, rules: Sequence[tuple[str, str]], model: UrlModel | None = None) -> DataFrame:
    """Per row of ``page_id, url``: page_id, host, path, rule, verdict, score.

    Without a model, one is fitted on the URLs that the rules themselves accept or reject.
    """
    from pyspark.sql.functions import pandas_udf

    host, path = host_and_path(F.col("url"))
    split = pages.select("page_id", "url", host.alias("host"), path.alias("path"))
    ruled = split.withColumn("rule", best_rule(F.col("host"), F.col("path"), rules))
    accepting = [r for r, v in rules if v == "allow"]
    ruled = ruled.withColumn("accepted", F.when(F.col("rule").isNotNull(), F.col("rule").isin(accepting)))
    if model is None:
        model = fit(ruled.select("url", "accepted"))
    shared = pages.sparkSession.sparkContext.broadcast(model)

    @pandas_udf("double")
    def score(urls):
        import pandas as pd

        return pd.Series(shared.value.scores(pa.Array.from_pandas(urls, type=pa.string())))

    scored = ruled.withColumn("score", score(F.coalesce("url", F.lit(""))))
    liked = F.lit(True) if model.threshold is None else F.col("score") >= model.threshold
    return scored.select("page_id", "host", "path", "rule", F.when(F.coalesce("accepted", liked), "allow").otherwise("block").alias("verdict"), "score")


RULES = (("com/", "allow"), ("example.com/en/", "block"), ("www.example.com/en/", "allow"), ("net/es/", "block"), ("net/fr/", "block"))


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every URL of ``pages`` under five rules, the rest by the model that the ruled URLs teach."""
    return judge_urls(spark.read.parquet(f"{sf_dir}/pages.parquet"), RULES)

"""Benchmark decontamination by BM25 with block-max skipping.

The items of the benchmark form an inverted index: per term the items that have it, with their BM25
impacts, in blocks that know their greatest impact. Impacts are divided by the item's own full score,
so one threshold is a share of what the item itself would score. Every document is cut into
overlapping passages long enough to hold any item, each passage is a query, and *all* items above the
threshold are retrieved: items that no sum of block maxima can lift over it are skipped unscored. A
candidate is confirmed on the words themselves: the passage must hold most words of the item's question
(all but its last sentence) and of its answer (the last sentence; of a single sentence the last third),
and most of the item's word n-grams.

The index is written in blocks of about ``INDEX_WORDS`` words of items to the shared folder. The documents are
read once; a worker holds one block at a time and takes every batch of documents through all of them, so
the index never outgrows an executor. Document frequencies are those of the whole benchmark.

Nulls and ties: null or wordless texts and items match nothing; a null id is carried as it is; of equal
passages the first is reported; repeated items are indexed once and each give their row. Other columns
are ignored.
"""

from __future__ import annotations

import pickle
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.llm.files import keep_rows, open_fs
from semkeys.plans.scratch import cut, new_path

INDEX_WORDS = 200_000
TABLE_CELLS = 16_000_000
K1, B = 1.2, 0.75
BLOCK = 4
SHINGLE = 5
_WORD = re.compile(r"\w+")


def words_of(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


@dataclass
class Item:
    item_id: int | None
    words: list[str]
    question: frozenset
    answer: frozenset
    grams: frozenset
    times: int = 1


def make_item(item_id: int | None, text: str | None, times: int = 1) -> Item:
    """Words of an item, with its question and answer parts."""
    words = words_of(text)
    sentences = [s for s in map(words_of, re.split(r"(?<=[.!?])\s+|\n", text or "")) if s]
    cut = len(words) - len(sentences[-1]) if len(sentences) > 1 else len(words) - max(1, len(words) // 3)
    question, answer = (words[:cut] or words), words[cut:]
    n = min(SHINGLE, len(words))
    return Item(item_id, words, frozenset(question), frozenset(answer), frozenset(tuple(words[i : i + n]) for i in range(len(words) - n + 1)), times)


@dataclass
class BlockMaxIndex:
    """Postings of a block of items: per term item numbers, impacts, and the greatest impact of each run of ``BLOCK``."""

    items: list[Item]
    postings: dict[str, tuple[np.ndarray, np.ndarray, np.ndarray]]
    number: dict[str, int]
    table: np.ndarray  # by term and group of neighbouring items: the greatest impact; a row of zeros ends it
    length: int

    @classmethod
    def build(cls, items: list[Item], frequency: dict[str, int], total: int, mean: float, length: int) -> BlockMaxIndex:
        found: dict[str, list[tuple[int, float]]] = {}
        for n, item in enumerate(items):
            tf, size = Counter(item.words), len(item.words)
            impact = {t: np.log(1 + (total - frequency[t] + 0.5) / (frequency[t] + 0.5)) * c * (K1 + 1) / (c + K1 * (1 - B + B * size / mean)) for t, c in tf.items()}
            full = sum(impact.values())
            for t, v in impact.items():
                found.setdefault(t, []).append((n, v / full))
        postings = {}
        for t, rows in found.items():
            ids, impacts = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
            postings[t] = ids, impacts, np.maximum.reduceat(impacts, np.arange(0, len(ids), BLOCK))
        width = max(BLOCK, -(-len(items) * (len(postings) + 1) // TABLE_CELLS))
        table = np.zeros((len(postings) + 1, -(-len(items) // width)), np.float32)
        number = {t: k for k, t in enumerate(postings)}
        for t, (ids, impacts, _) in postings.items():
            np.maximum.at(table[number[t]], ids // width, np.nextafter(impacts.astype(np.float32), np.float32(np.inf)))
        return cls(items, postings, number, table, length)

    def retrieve(self, terms: list[str], threshold: float) -> list[tuple[int, float]]:
        """All items whose share of BM25 over the distinct ``terms`` reaches ``threshold``, by document-at-a-time block-max WAND."""
        lists = [self.postings[t] for t in terms]
        at = [0] * len(lists)
        live = sorted(range(len(lists)), key=lambda k: int(lists[k][0][0]))
        out, slack = [], threshold - 1e-12
        tops = [float(p[2].max()) for p in lists]
        while live:
            upper, pivot = 0.0, -1
            for p, k in enumerate(live):
                upper += tops[k]
                if upper >= slack:
                    pivot = p
                    break
            if pivot < 0:
                break
            item = int(lists[live[pivot]][0][at[live[pivot]]])
            while pivot + 1 < len(live) and int(lists[live[pivot + 1]][0][at[live[pivot + 1]]]) == item:
                pivot += 1
            head = live[: pivot + 1]
            best, until = 0.0, None
            for k in head:  # the blocks that would hold the pivot
                ids, _, maxima = lists[k]
                b = max(at[k], int(np.searchsorted(ids, item))) // BLOCK
                if b < len(maxima):
                    best += float(maxima[b])
                    last = int(ids[min(len(ids), (b + 1) * BLOCK) - 1])
                    until = last if until is None else min(until, last)
            if best >= slack:
                goal = item
                score = 0.0
                for k in head:
                    ids, impacts, _ = lists[k]
                    at[k] = int(np.searchsorted(ids, item))
                    if at[k] < len(ids) and int(ids[at[k]]) == item:
                        score += float(impacts[at[k]])
                        at[k] += 1
                if score >= slack:
                    out.append((item, score))
            else:  # nothing up to the end of the nearest block, or before the next list, can reach it
                goal = (until if until is not None else item) + 1
                if pivot + 1 < len(live):
                    k = live[pivot + 1]
                    goal = min(goal, int(lists[k][0][at[k]]))
                goal = max(goal, item + 1)
            for k in head:
                if best < slack:
                    at[k] = max(at[k], int(np.searchsorted(lists[k][0], goal)))
            live = sorted((k for k in live if at[k] < len(lists[k][0])), key=lambda k: int(lists[k][0][at[k]]))
        return out

    def search(self, text: str | None, threshold: float, overlap: float, grams: float) -> list[tuple[int, float, int, int, float, float, float]]:
        """Confirmed items of a text: item number, score, first word and end of the passage, overlaps with question, answer and n-grams."""
        words = words_of(text)
        if not words or not self.items:
            return []
        n = len(words)
        ids = np.fromiter(map(self.number.get, words, repeat(len(self.postings))), np.int64, n)
        order = np.argsort(ids, kind="stable")
        before, same = np.full(n, -1), ids[order][1:] == ids[order][:-1]
        before[order[1:][same]] = order[:-1][same]
        step = self.length
        found: dict[int, tuple] = {}
        for a in range(0, max(1, n - step), step):
            b = min(a + 2 * step, n)
            # distinct terms of the passage; no item of a group can score more than the group's sum
            if self.table[ids[a:b][before[a:b] < a]].sum(0).max() < threshold - 1e-5:
                continue
            passage = words[a:b]
            terms = sorted(set(passage).intersection(self.postings))
            for at, score in self.retrieve(terms, threshold):
                item, have = self.items[at], set(passage)
                asked, answered = len(item.question & have) / len(item.question), len(item.answer & have) / len(item.answer)
                if asked < overlap or answered < overlap:
                    continue
                size = min(SHINGLE, len(item.words))
                own = {tuple(passage[i : i + size]) for i in range(len(passage) - size + 1)}
                share = len(item.grams & own) / len(item.grams)
                if share >= grams and (at not in found or share > found[at][6]):
                    found[at] = (at, score, a, b, asked, answered, share)
        return [found[at] for at in sorted(found)]


def build_indexes(benchmark: DataFrame, limit: int = INDEX_WORDS) -> Iterator[BlockMaxIndex]:
    """The index of ``item_id, text`` in blocks of about ``limit`` words of different items each."""
    texts = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))

    def stats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            df, n, size, longest = Counter(), 0, 0, 0
            for t, times in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if words := words_of(t):
                    df.update(dict.fromkeys(words, times))
                    n, size, longest = n + times, size + times * len(words), max(longest, len(words))
            terms = list(df)
            yield pa.RecordBatch.from_arrays([pa.array([*terms, None], pa.string()), pa.array([*(df[t] for t in terms), n], pa.int64()), pa.array([0] * len(terms) + [size], pa.int64()), pa.array([0] * len(terms) + [longest], pa.int64())], names=["term", "n", "size", "longest"])

    items = cut(texts.groupBy("item_id", "text").agg(F.count("*").alias("times")), "items")
    counts = items.select("text", "times").mapInArrow(stats, "term string, n long, size long, longest long").groupBy("term").agg(F.sum("n").alias("n"), F.sum("size").alias("size"), F.max("longest").alias("longest"))
    counts = cut(counts, "terms")
    whole = counts.where("term is null").first()
    if whole is None or not whole["n"]:
        return
    total, mean, longest = int(whole["n"]), whole["size"] / whole["n"], int(whole["longest"])
    chars = int(items.agg(F.coalesce(F.sum(F.length("text")), F.lit(0))).first()[0])
    blocks = max(1, -(-chars // (4 * limit)))
    for k in range(blocks):
        part = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        held = [i for i in (make_item(r["item_id"], r["text"], r["times"]) for r in part.orderBy("item_id", "text").collect()) if i.words]
        own = benchmark.sparkSession.createDataFrame([(w,) for w in sorted({w for i in held for w in i.words})] or [("",)], "term string")
        frequency = {r["term"]: r["n"] for r in counts.join(F.broadcast(own), "term").collect()}
        if held:
            yield BlockMaxIndex.build(held, frequency, total, mean, max(32, longest))


def write_indexes(benchmark: DataFrame, limit: int = INDEX_WORDS) -> list[str]:
    """The blocks of the index as files of the shared folder."""
    out, paths = new_path(benchmark.sparkSession, "bm25"), []
    for index in build_indexes(benchmark, limit):
        paths.append(f"{out}/block-{len(paths):06d}")
        fs, path = open_fs(paths[-1])
        with fs.open_output_stream(path) as sink:
            sink.write(pickle.dumps(index, pickle.HIGHEST_PROTOCOL))
    return paths


@lru_cache(maxsize=1)
def read_index(uri: str) -> BlockMaxIndex:
    """The one block that a worker holds."""
    read_index.cache_clear()  # the last block goes before the next one comes
    fs, path = open_fs(uri)
    with fs.open_input_stream(path) as source:
        return pickle.loads(source.read())


def find_leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.6, overlap: float = 0.8, grams: float = 0.5, limit: int = INDEX_WORDS) -> DataFrame:
    """Per document of ``doc_id, text`` and item it contains: doc_id, item_id, score, start, end, question, answer, ngrams."""
    schema = "doc_id long, item_id long, score double, start int, end int, question double, answer double, ngrams double"
    kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.float64())
    paths = write_indexes(benchmark, limit)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path in paths:
                own = read_index(path)
                for i in range(0, batch.num_rows, 256):
                    part = batch.slice(i, 256)
                    rows = [(d, own.items[n].item_id, *rest) for d, t in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True) for n, *rest in own.search(t, threshold, overlap, grams) for _ in range(own.items[n].times)]
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], names=["doc_id", "item_id", "score", "start", "end", "question", "answer", "ngrams"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def remove_leaked(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.6, overlap: float = 0.8, grams: float = 0.5, limit: int = INDEX_WORDS) -> DataFrame:
    """``docs`` without the rows that hold an item, in the same columns; texts are not shuffled."""
    paths = write_indexes(benchmark, limit)

    def clean(texts: list[str | None]) -> list[bool]:
        good = [True] * len(texts)
        for path in paths:
            own = read_index(path)
            good = [g and not own.search(t, threshold, overlap, grams) for g, t in zip(good, texts, strict=True)]
        return good

    return keep_rows(docs, clean, at_once=256 if len(paths) == 1 else 10_000)  # a block is read once per call


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` against all items of ``benchmark``."""
    return find_leaks(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))

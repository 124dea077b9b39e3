"""Approximate nearest neighbours by an inverted multi-index.

The two halves of every vector are quantised separately, so ``k`` centroids a half give ``k * k`` cells.
A query walks the centroid pairs in the order of their summed similarity, taken from a heap that knows
only the frontier, until the cells behind it hold the wanted share of all rows; entries of those cells
are reranked by the exact inner product in double precision. The share is not fixed: it is the one that
``recall`` of the true neighbours of a bounded set of trial queries need, found by brute force.

Centroids come from a bounded sample (``SAMPLE`` rows by hash); every row is indexed. Cells of one first
centroid are scanned together, dealt into chunks of about ``CHUNK`` rows whatever their ids and values. Every row
is sent once, to its chunk; a query is sent to each chunk that it visits. A task reads chunk after chunk as a
sorted stream, rows before queries, so it holds one chunk and ``QUERIES`` queries at a time.

Nulls and ties: vectors that are null, empty, zero, of another length than most, or hold null or
non-finite components take no part; neither does a null id. Ties go to the smaller id. Rows that share
an id are candidates one by one; a query never finds its own id. No usable vector, no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from semkeys.plans.scratch import cut

SAMPLE = 20_000
TRIALS = 256
CHUNK = 8192
QUERIES = 256


def usable(rows: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """``id, v``: rows whose vector can take part, as array<double>."""
    v = F.col("v")
    known = rows.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("v")).where("id is not null and v is not null")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    good = known.where(finite & F.exists(v, lambda x: x != 0))
    widths = good.groupBy(F.size("v").alias("w")).count().orderBy(F.desc("count"), "w").limit(1).collect()
    return good.where(F.size("v") == (widths[0]["w"] if widths else 0))


def _stack(column: pa.Array) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), float).reshape(len(column), -1)


def exact_scores(q: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Inner products of paired rows, added in the order of the components."""
    total = np.zeros(len(q))
    for d in range(q.shape[1]):
        total += q[:, d] * v[:, d]
    return total


def best_of_block(q_ids: np.ndarray, q: np.ndarray, v_ids: np.ndarray, v: np.ndarray, allowed: np.ndarray | None, top: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each query its best ``top`` rows of a block (more where rounding leaves it open): positions and scores."""
    s = q @ v.T
    s[q_ids[:, None] == v_ids[None, :]] = -np.inf
    if allowed is not None:
        s[~allowed] = -np.inf
    if s.shape[1] > top:
        floor = np.partition(s, s.shape[1] - top, axis=1)[:, s.shape[1] - top]
        near = s >= (floor - 1e-9 * (1 + np.abs(np.where(np.isfinite(floor), floor, 0))))[:, None]
    else:
        near = np.ones(s.shape, bool)
    a, b = np.nonzero(near & np.isfinite(s))
    score = exact_scores(q[a], v[b])
    order = np.lexsort((v_ids[b], -score, a))
    a, b, score = a[order], b[order], score[order]
    first = np.searchsorted(a, np.arange(len(q)))
    keep = np.arange(len(a)) - first[a] < top
    return a[keep], b[keep], score[keep]


@dataclass
class MultiIndex:
    """Centroids of both halves, rows per cell, and how many rows a query has to pass."""

    first: np.ndarray
    second: np.ndarray
    counts: np.ndarray
    wanted: float = 0.0

    @property
    def half(self) -> int:
        return self.first.shape[1]

    @staticmethod
    def nearest(x: np.ndarray, centroids: np.ndarray) -> np.ndarray:
        return np.argmin((centroids**2).sum(1)[None] - 2 * x @ centroids.T, 1)

    def cells(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.nearest(x[:, : self.half], self.first), self.nearest(x[:, self.half :], self.second)

    def walk(self, q: np.ndarray):
        """Cells (i, j) in descending order of summed similarity; each pair enters the heap once, after its neighbours."""
        a, b = self.first @ q[: self.half], self.second @ q[self.half :]
        ia, ib = np.argsort(-a, kind="stable").tolist(), np.argsort(-b, kind="stable").tolist()
        sa, sb = (-np.sort(-a)).tolist(), (-np.sort(-b)).tolist()
        heap, reached = [(-(sa[0] + sb[0]), 0, 0)], [0] * len(ia)  # reached[x]: columns of row x that were given out
        while heap:
            _, x, y = heapq.heappop(heap)
            yield ia[x], ib[y]
            reached[x] = y + 1
            if y + 1 < len(ib) and (x == 0 or reached[x - 1] > y + 1):
                heapq.heappush(heap, (-(sa[x] + sb[y + 1]), x, y + 1))
            if x + 1 < len(ia) and reached[x + 1] == y:
                heapq.heappush(heap, (-(sa[x + 1] + sb[y]), x + 1, y))

    def visited(self, q: np.ndarray) -> np.ndarray:
        """Which cells hold the candidates of ``q``."""
        seen, passed = np.zeros(self.counts.shape, bool), 0
        for i, j in self.walk(q):
            seen[i, j] = True
            passed += int(self.counts[i, j])
            if passed >= self.wanted:
                break
        return seen

    def passed_at(self, q: np.ndarray, cells: list[tuple[int, int]]) -> list[int]:
        """Rows passed when the walk has reached each of ``cells``."""
        left, passed, at = set(cells), 0, {}
        for cell in self.walk(q):
            passed += int(self.counts[cell])
            if cell in left:
                at[cell] = passed
                left.discard(cell)
                if not left:
                    break
        return [at[c] for c in cells]


def _k_means(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    centroids = np.unique(x, axis=0)
    centroids = centroids[np.random.default_rng(7).permutation(len(centroids))[:k]].copy()
    for _ in range(rounds):
        near = MultiIndex.nearest(x, centroids)
        sums = np.zeros_like(centroids)
        np.add.at(sums, near, x)
        n = np.bincount(near, minlength=len(centroids))
        centroids[n > 0] = sums[n > 0] / n[n > 0, None]
    return centroids


def _by_hash(rows: DataFrame, n: int, total: int, seed: int) -> DataFrame:
    """About ``n`` rows by a hash of row: thinned first, so that what tasks send does not grow with their number."""
    h = F.pmod(F.xxhash64("id", "v", F.lit(seed)), F.lit(1_000_000_007))
    share = min(1.0, (2 * n + 100) / max(1, total))
    return rows.withColumn("h", h).where(F.col("h") < int(share * 1_000_000_007) + 1).orderBy("h", "id").limit(n)


def build_index(rows: DataFrame, top: int = 20, recall: float = 0.95, cells_per_half: int | None = None) -> tuple[MultiIndex, DataFrame]:
    """The index of ``id, v`` and the rows with their cell: id, v, i, j."""
    spark = rows.sparkSession
    total = rows.count()
    sample = _stack(_by_hash(rows, SAMPLE, total, 0).select("v").toArrow()["v"])
    k = cells_per_half or int(np.clip(2 ** round(np.log2(max(total, 2)) / 2 - 3), 4, 256))
    half = max(1, sample.shape[1] // 2)
    index = MultiIndex(_k_means(sample[:, :half], k), _k_means(sample[:, half:], k), np.zeros((0, 0), np.int64))
    shared = spark.sparkContext.broadcast(index)

    def place(batches):
        for batch in batches:
            i, j = shared.value.cells(_stack(batch.column(1)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(i.astype(np.int32)), pa.array(j.astype(np.int32))], names=["id", "v", "i", "j"])

    placed = cut(rows.mapInArrow(place, "id long, v array<double>, i int, j int"), "ann")
    index.counts = np.zeros((len(index.first), len(index.second)), np.int64)
    for r in placed.groupBy("i", "j").count().collect():
        index.counts[r["i"], r["j"]] = r["count"]

    trial = _by_hash(placed, TRIALS, total, 3).select("id", "v").toArrow()
    t_ids, t_v = trial["id"].to_numpy(), _stack(trial["v"])
    asked = spark.sparkContext.broadcast((t_ids, t_v))

    def compare(batches):
        ids, q = asked.value
        for whole in batches:
            for at in range(0, whole.num_rows, CHUNK):
                batch = whole.slice(at, CHUNK)
                cells = np.stack([batch.column(2).to_numpy(), batch.column(3).to_numpy()])
                v_ids = batch.column(0).to_numpy()
                a, b, score = best_of_block(ids, q, v_ids, _stack(batch.column(1)), None, top)
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(score), pa.array(v_ids[b]), pa.array(cells[0][b]), pa.array(cells[1][b])], names=["t", "score", "id", "i", "j"])

    order = Window.partitionBy("t").orderBy(F.desc("score"), "id")
    true = placed.mapInArrow(compare, "t long, score double, id long, i int, j int").withColumn("r", F.row_number().over(order)).where(F.col("r") <= top)
    need: dict[int, list[tuple[int, int]]] = {}
    for r in true.select("t", "i", "j").collect():
        need.setdefault(r["t"], []).append((r["i"], r["j"]))
    passed = sorted(p for t, cells in need.items() for p in index.passed_at(t_v[t], cells))
    index.wanted = max(passed[min(len(passed) - 1, int(np.ceil(recall * len(passed))))] if passed else 0, 4 * top)
    return index, placed


FOUND = "query_id long, vec_id long, score double"


def nearest(queries: DataFrame, rows: DataFrame, index: MultiIndex, top: int = 20) -> DataFrame:
    """Per query of ``id, v`` its ``top`` nearest of ``rows`` (``id, v, i, j``): query_id, rank, vec_id, score."""
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast(index)
    chunks = np.maximum(1, -(-index.counts.sum(1) // CHUNK))

    def plan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, QUERIES):
                batch = whole.slice(at, QUERIES)
                seen = [shared.value.visited(q) for q in _stack(batch.column(1))]
                where = [(k, int(i)) for k, s in enumerate(seen) for i in np.flatnonzero(s.any(1))]
                js = pa.array([np.packbits(seen[k][i]).tobytes() for k, i in where], pa.binary())
                own = batch.take(pa.array([k for k, _ in where], pa.int64()))
                yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), pa.array([i for _, i in where], pa.int32()), js], names=["id", "v", "i", "js"])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, block = None, [], None
        for batch in batches:
            place = np.stack([batch.column(k).to_numpy() for k in (0, 1, 2)])  # i, salt, 0 for a row and 1 for a query
            edges = [0, *(np.flatnonzero((place[:, 1:] != place[:, :-1]).any(0)) + 1).tolist(), batch.num_rows]
            for start, end in zip(edges[:-1], edges[1:], strict=True):
                key, part = tuple(place[:2, start]), batch.slice(start, end - start)
                if key != at:
                    at, held, block = key, [], None
                if place[2, start] == 0:
                    held.append((part.column(3).to_numpy(), _stack(part.column(4)), part.column(5).to_numpy()))
                    continue
                if not held:
                    continue
                if block is None:
                    block = [np.concatenate(x) for x in zip(*held, strict=True)]
                v_ids, v, j = block
                for k in range(0, part.num_rows, QUERIES):
                    asked = part.slice(k, QUERIES)
                    q_ids = asked.column(3).to_numpy()
                    bits = np.unpackbits(np.frombuffer(b"".join(asked.column(6).to_pylist()), np.uint8).reshape(len(q_ids), -1), axis=1).astype(bool)
                    a, b, score = best_of_block(q_ids, _stack(asked.column(4)), v_ids, v, bits[:, j], top)
                    yield pa.RecordBatch.from_arrays([pa.array(q_ids[a]), pa.array(v_ids[b]), pa.array(score)], names=["query_id", "vec_id", "score"])

    per_row = F.element_at(F.array(*[F.lit(int(c)) for c in chunks]), F.col("i") + 1)
    asked = queries.select("id", "v").mapInArrow(plan, "id long, v array<double>, i int, js binary")
    asked = asked.select("i", F.explode(F.sequence(F.lit(0), per_row - 1)).alias("salt"), F.lit(1).alias("asks"), "id", "v", F.lit(0).alias("j"), "js")
    held = rows.select("i", F.pmod(F.monotonically_increasing_id(), per_row).cast("int").alias("salt"), F.lit(0).alias("asks"), "id", "v", "j", F.lit(None).cast("binary").alias("js"))
    met = held.unionByName(asked).repartition("i", "salt").sortWithinPartitions("i", "salt", "asks")
    found = met.mapInArrow(scan, FOUND)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")


def op10_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest of every twentieth vector among all ``embeddings`` by inner product. Vectors that are null, zero, hold null or
    non-finite components, or have another length than most (no inner product with those is defined) take no part."""
    rows = usable(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), "vec_id", "embedding")
    if rows.isEmpty():
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    index, placed = build_index(rows)
    return nearest(placed.where(F.col("id") % 20 == 0), placed, index)

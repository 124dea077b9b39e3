"""Exact Jaccard self-join of documents on word n-grams, with skipping by set relations.

Every document is the set of its distinct k-word shingles. Relations between sets save work and lose
nothing:

* *Equal sets* (copies) are one set: documents are grouped by a 128-bit fingerprint first.
* *Leading blocks.* All shingles follow one global order, rarest first: a shingle's rank is bounded by the
  count of its rarest word and by its own count, over two fixed-size tables of counts of the whole
  corpus. Two sets can only link if they share a shingle in the leading block of each, so only leading
  blocks enter the inverted lists. A passage that many documents share ranks last and enters few.
* *Answers of a similar set.* In each list every set is first compared with the list's first and last
  member. A set that links takes over that member's component, and pairs inside one component need no
  comparison: a group of n near copies costs about n comparisons a list, not n squared. The set also hangs
  on such a *leader* with its exact distance to it.
* *Blocks by position.* Lists that still hold several components are joined block by block: the entries of one
  band of sizes are a block for positions in the short leading block of their sets and another for those behind
  it, and an entry visits only blocks whose sizes and positions (what follows must still suffice) leave room for a link. A 512-bit parity sketch, whose distance bounds the
  difference from below, then drops most pairs. Long lists are cut into cells of ``CELL`` by ``CELL``
  entries, each its own task's work.
* *Derived answers.* What is left is first decided between leaders: two sets differ by the distance of
  their leaders, give or take their own two distances. Pairs that this links or rules out are never compared.

Links are verified on whole sets. Results are exact: pairs of different components are decided by a bound
that cannot err or by their sets.

Nulls and ties: a null or empty text, or one without words, has an empty set and links with nothing; a
text of fewer words than k is one shingle of all its words. A null ``doc_id`` is returned with a null
component and links with nothing. Rows that share a ``doc_id`` count as one document, which links by any
of its texts. Extra columns of the input are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass
from functools import cached_property
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.llm.files import lean, small_batches
from semkeys.operators.components import components
from semkeys.plans.scratch import cut, free_shuffles, new_path, release, released, save
from semkeys.plans.skew import spread_join

WORD_BITS, SHINGLE_BITS = 17, 25
SKETCH_BITS = 512
CHUNK_BYTES = 1 << 18
RUN = 1 << 14
CELL = 1000
FEW_EDGES = 200_000
FEW_IDS = 200_000


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class WordHasher:
    """64-bit hashes of the words of many texts at once; A-Z count as a-z, words end at ASCII blanks."""

    def __init__(self):
        values = _mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
        values[65:91] = values[97:123]
        self.blank = np.zeros(256, bool)
        self.blank[[9, 10, 11, 12, 13, 32]] = True
        values[self.blank] = 0
        self.values, self.base = values, 0x9E3779B97F4A7C15 | 1
        self.back = pow(self.base, -1, 1 << 64)
        self.up, self.down = self._powers(self.base, CHUNK_BYTES * 2), self._powers(self.back, CHUNK_BYTES * 2)

    @staticmethod
    def _powers(base: int, n: int) -> np.ndarray:
        out = np.ones(n, np.uint64)
        size = 1
        while size < n:
            step = np.uint64(pow(base, size, 1 << 64))
            out[size : 2 * size] = out[: min(size, n - size)] * step
            size *= 2
        return out

    def _run(self, flat: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Hashes and starts of the words of bytes that begin and end with a blank."""
        up, down = self.up, self.down
        if len(flat) > len(up):  # one very long word
            up, down = self._powers(self.base, len(flat)), self._powers(self.back, len(flat))
        gap = self.blank[flat]
        edge = np.flatnonzero(gap[1:] != gap[:-1]) + 1
        start, end = edge[::2], edge[1::2]
        sums = np.cumsum(self.values[flat] * up[: len(flat)])
        return _mix((sums[end - 1] - sums[start - 1]) * down[start] + (end - start).astype(np.uint64)), start

    def _pieces(self, text: bytes) -> Iterator[bytes]:
        """A long text in pieces of about a chunk that end at blanks."""
        at = 0
        while at < len(text):
            size = CHUNK_BYTES
            while True:
                piece = text[at : at + size]
                if at + size >= len(text):
                    break
                last = np.flatnonzero(self.blank[np.frombuffer(piece, np.uint8)])
                if len(last):
                    piece = piece[: int(last[-1]) + 1]
                    break
                size *= 2
            yield piece
            at += len(piece)

    def words(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of all words in order, and for each text where its words begin (one more at the end)."""
        if len(texts) == 1 and len(texts[0]) > CHUNK_BYTES:
            found = [self._run(np.frombuffer(b"\n" + p + b"\n", np.uint8))[0] for p in self._pieces(texts[0])]
            h = np.concatenate(found)
            return h, np.array([0, len(h)])
        h, start = self._run(np.frombuffer(b"\n".join([b"", *texts, b""]), np.uint8))
        sizes = np.fromiter(map(len, texts), np.int64, len(texts))
        first = 1 + np.cumsum(sizes + 1) - sizes - 1
        return h, np.append(np.searchsorted(start, first), len(start))


def _chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, list[bytes]]]:
    """Runs of a string column of about ``limit`` bytes (a longer text alone): where each starts, and its texts."""
    at, held, part = 0, 0, []
    texts = (t for k in range(0, len(column), 64) for t in column.slice(k, 64).cast(pa.binary()).to_pylist())
    for i, t in enumerate(texts):
        t = t or b""
        if part and held + len(t) > limit:
            yield at, part
            at, held, part = i, 0, []
        part.append(t)
        held += len(t)
    if part:
        yield at, part


def shingle_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of every run of ``k`` words, across the ends of texts too."""
    whole = np.zeros(max(0, len(h) - k + 1), np.uint64)
    for i in range(k):
        whole += h[i : i + len(whole)] * np.uint64(pow(0xD6E8FEB86659FD93, i + 1, 1 << 64))
    return _mix(whole)


def _levels(counts: np.ndarray) -> np.ndarray:
    """Ranks of counts, four to a doubling, in seven bits."""
    return np.minimum(127, np.floor(4 * np.log2(np.maximum(counts, 1)))).astype(np.uint8)


def count_ranks(texts: DataFrame, k: int) -> dict[int, bytes]:
    """Ranks by occurrences of all words and of all shingles of all texts: compressed runs, by place, of tables of fixed size.

    A task adds up its own tables and sends them in compressed runs; runs of one place are summed as a
    stream, so memory does not depend on the number of tasks. The driver only passes the runs on.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, words, shingles = WordHasher(), np.zeros(1 << WORD_BITS, np.int32), np.zeros(1 << SHINGLE_BITS, np.uint16)
        waiting: list[np.ndarray] = []
        any_text = False

        def settle() -> None:
            if waiting:
                at, n = np.unique(np.concatenate(waiting), return_counts=True)
                shingles[at] = np.minimum(shingles[at] + n, 65535)  # of a task; ranks need no more
                waiting.clear()

        for batch in batches:
            for _, part in _chunks(batch.column(0)):
                h, at = hasher.words(part)
                any_text = any_text or len(h) > 0
                words += np.bincount((h >> np.uint64(64 - WORD_BITS)).astype(np.int64), minlength=len(words)).astype(np.int32)
                inside = np.ones(max(0, len(h) - k + 1), bool)
                for end in at[1:-1]:
                    inside[max(0, end - k + 1) : end] = False
                waiting.append((shingle_hashes(h, k)[inside] >> np.uint64(64 - SHINGLE_BITS)).astype(np.int32))
                if sum(map(len, waiting)) > 1 << 20:
                    settle()
        settle()
        if any_text:
            for place, run in enumerate(chain(words.reshape(-1, RUN), shingles.reshape(-1, RUN))):
                if run.any():
                    yield pa.RecordBatch.from_arrays([pa.array([place], pa.int32()), pa.array([zlib.compress(run.astype(np.int32).tobytes(), 1)], pa.binary())], names=["place", "run"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, total = None, None
        ready = lambda: pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([zlib.compress(_levels(total).tobytes())], pa.binary())], names=["place", "ranks"])
        for batch in batches:
            for place, run in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if place != now:
                    if now is not None:
                        yield ready()
                    now, total = place, np.zeros(RUN, np.int64)
                total += np.frombuffer(zlib.decompress(run.as_py()), np.int32)
        if now is not None:
            yield ready()

    runs = texts.mapInArrow(lean(count), "place int, run binary").repartition("place").sortWithinPartitions("place")
    return {r["place"]: bytes(r["ranks"]) for r in runs.mapInArrow(lean(add), "place int, ranks binary").collect()}


@dataclass
class Shingler:
    """Sorted shingle keys of texts: seven leading bits grow with the lesser of the counts of the shingle and of its rarest word."""

    k: int
    runs: dict[int, bytes]  # of count_ranks

    @cached_property
    def ranks(self) -> np.ndarray:
        """Rank of each bucket of words, then of shingles; made where it is used, once a task."""
        table = np.zeros((1 << WORD_BITS) + (1 << SHINGLE_BITS), np.uint8)
        for place, run in self.runs.items():
            table[place * RUN : (place + 1) * RUN] = np.frombuffer(zlib.decompress(run), np.uint8)
        return table

    def rest(self) -> None:
        """Drop the table until it is used again: a waiting worker keeps the compressed runs only."""
        self.__dict__.pop("ranks", None)

    @property
    def words(self) -> np.ndarray:
        return self.ranks[: 1 << WORD_BITS]

    @property
    def shingles(self) -> np.ndarray:
        return self.ranks[1 << WORD_BITS :]

    def keys(self, mixed: np.ndarray, word_rank: np.ndarray) -> np.ndarray:
        rank = np.minimum(word_rank, self.shingles[(mixed >> np.uint64(64 - SHINGLE_BITS)).astype(np.int64)])
        return (rank.astype(np.uint64) << np.uint64(56)) | (mixed >> np.uint64(8))

    def sets(self, hasher: WordHasher, texts: list[bytes]) -> Iterator[np.ndarray]:
        h, at = hasher.words(texts)
        rank = self.words[(h >> np.uint64(64 - WORD_BITS)).astype(np.int64)]
        mixed = shingle_hashes(h, self.k)
        least = np.full(len(mixed), 127, np.uint8)
        for i in range(self.k):
            np.minimum(least, rank[i : i + len(mixed)], out=least)
        keys = self.keys(mixed, least)
        for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
            if b - a >= self.k:
                part = np.sort(keys[a : b - self.k + 1])
                yield part[np.concatenate([[True], part[1:] != part[:-1]])]
            elif b > a:
                short = sum((h[a + i : a + i + 1] * np.uint64(pow(0xD6E8FEB86659FD93, i + 1, 1 << 64)) for i in range(b - a)), np.full(1, b - a, np.uint64))
                yield (np.uint64(rank[a:b].min()) << np.uint64(56)) | (_mix(short) >> np.uint64(8))
            else:
                yield np.zeros(0, np.uint64)


def _leading(n: int, per_100: int) -> int:
    """Size of the leading block of a set of ``n``."""
    return n - -(-n * per_100 // 100) + 1


_WEIGHTS = (_mix(np.arange(1, 3, dtype=np.uint64)) | np.uint64(1)).tolist()


def _fingerprint(s: np.ndarray) -> list[int]:
    return [int((_mix(s * np.uint64(w))).sum(dtype=np.uint64)) - (1 << 63) for w in _WEIGHTS]


@contextmanager
def _sent(spark: SparkSession, shingler: Shingler) -> Iterator[Broadcast]:
    """One broadcast for all steps of a join, gone at its end."""
    shared = spark.sparkContext.broadcast(shingler)
    try:
        yield shared
    finally:
        shared.destroy()


def _summaries(docs: DataFrame, shared: Broadcast, per_100: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, own = WordHasher(), shared.value
        for batch in batches:
            for at, texts in _chunks(batch.column(1)):
                size, fp, block, sketch = [], [], [], []
                for s in own.sets(hasher, texts):
                    n = len(s)
                    size.append(n)
                    fp.append(_fingerprint(s))
                    block.append(s[: _leading(n, per_100)].view(np.int64) if n else s.view(np.int64))
                    bits = np.bincount((s & np.uint64(SKETCH_BITS - 1)).astype(np.int64), minlength=SKETCH_BITS) & 1
                    sketch.append(np.packbits(bits.astype(bool)).view(np.int64))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(at, len(texts)), pa.array(size, pa.int64()), pa.array([f[0] for f in fp], pa.int64()), pa.array([f[1] for f in fp], pa.int64()), pa.array(block, pa.list_(pa.int64())), pa.array(sketch, pa.list_(pa.int64()))],
                    names=["doc_id", "n", "f1", "f2", "block", "sketch"],
                )
        own.rest()

    return docs.mapInArrow(lean(run), "doc_id long, n long, f1 long, f2 long, block array<long>, sketch array<long>")


def _whole_sets(docs: DataFrame, shared: Broadcast) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, own = WordHasher(), shared.value
        for batch in batches:
            for _, texts in _chunks(batch.column(0)):
                sets = list(own.sets(hasher, texts))
                fp = [_fingerprint(s) for s in sets]
                yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in fp], pa.int64()), pa.array([f[1] for f in fp], pa.int64()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], names=["f1", "f2", "set"])
        own.rest()

    return docs.mapInArrow(lean(run), "f1 long, f2 long, set array<long>")


def _need(n: Column, m: Column, per_100: int) -> Column:
    """The least number of shingles that two linked sets of these sizes share."""
    return F.ceil((n + m) * per_100 / F.lit(100.0 + per_100) - 1e-9)


def _apart(x: str, y: str) -> Column:
    """What two sketches say that their sets differ in at least."""
    return sum((F.bit_count(F.col(x)[i].bitwiseXOR(F.col(y)[i])) for i in range(SKETCH_BITS // 64)), F.lit(0))


def _sketches_allow(per_100: int, x: str, y: str, n: str, m: str) -> Column:
    both = F.col(n) + F.col(m)
    return _apart(x, y) <= both - 2 * _need(F.col(n), F.col(m), per_100)


def _block_pairs(entries: DataFrame, total: int, per_100: int) -> DataFrame:
    """Pairs p, q of ``key, sid, n, pos, part, sketch`` rows of one key and different parts that can link; p is the smaller set.

    Only the short leading block of the smaller set counts. A band of sizes is as wide as a link allows, so q lies in the band
    of p or the next, and behind its own short block only if it is enough larger than p.
    """
    t, step = per_100 / 100, float(np.log(100 / per_100) * 1.0001)
    band = lambda n: F.floor(F.log(n.cast("double")) / step).cast("int")
    floor = max(CELL, total // CELL)
    long = F.broadcast(entries.groupBy("key").agg(F.count("*").alias("k")).where(F.col("k") >= floor).select("key", F.ceil(F.col("k") / CELL).cast("int").alias("ways")))
    dealt = entries.join(long, "key", "left").withColumn("ways", F.coalesce("ways", F.lit(1))).withColumn("own", F.pmod(F.xxhash64("sid"), F.col("ways")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("ways") - 1))
    n, pos = F.col("n"), F.col("pos")
    short = n - F.ceil(n * (2 * t / (1 + t)) - 1e-9) + 1
    reach = F.least(n / t, (n - pos) * ((1 + t) / t) - n) + 1e-6  # sizes that q can have
    p = dealt.where(pos < short).withColumn("reach", reach).where(F.col("reach") >= n)
    p = p.withColumn("band", F.explode(F.sequence(band(n), F.least(band(n) + 1, band(F.col("reach"))))))
    largest = F.least(F.col("reach"), F.exp((F.col("band") + 1) * step) + 1e-6)
    behind = (largest - n) * (t / (1 + t)) >= 1 - 1e-6  # room for a position behind the short block of the largest q
    p = p.withColumn("behind", F.explode(F.when(behind, F.array(F.lit(False), F.lit(True))).otherwise(F.array(F.lit(False)))))
    p = p.withColumn("j", other).select("key", "band", "behind", F.col("own").alias("i"), "j", "sid", "n", "pos", "part", "sketch").alias("p")
    q = dealt.withColumn("band", band(n)).withColumn("behind", pos >= short).withColumn("i", other)
    q = q.select("key", "band", "behind", "i", F.col("own").alias("j"), "sid", "n", "pos", "part", "sketch").alias("q")
    same = [F.col(f"p.{c}") == F.col(f"q.{c}") for c in ("key", "band", "behind", "i", "j")]
    smaller = F.struct("p.n", "p.sid") < F.struct("q.n", "q.sid")
    sizes = F.col("p.n") * 100 >= F.col("q.n") * per_100
    follows = F.least(F.col("p.n") - F.col("p.pos"), F.col("q.n") - F.col("q.pos")) >= _need(F.col("p.n"), F.col("q.n"), per_100)
    fits = smaller & sizes & follows & (F.col("p.part") != F.col("q.part")) & _sketches_allow(per_100, "p.sketch", "q.sketch", "p.n", "q.n")
    for condition in same:
        fits = condition & fits
    return p.join(q, fits)


class _Sets:
    """Whole sets of the documents that pairs ask for; the overlaps of pairs are computed from them."""

    def __init__(self, texts: DataFrame, groups: DataFrame, shared: Broadcast, total: int):
        self.spark, self.texts, self.groups, self.shared, self.total = texts.sparkSession, texts, groups, shared, total
        self.held: DataFrame | None = None

    def compare(self, pairs: DataFrame) -> DataFrame:
        """``a, b, n, m, common`` of every pair, from their whole sets; a table."""
        pairs = cut(pairs, "join-pairs")
        asked = pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct()
        owners = cut(self.groups.join(asked, "sid", "left_semi").select("doc_id", "f1", "f2", "sid"), "join-owners")
        new = owners if self.held is None else owners.join(self.held.select("sid"), "sid", "left_anti")
        ids = cut(new.select("doc_id").distinct(), "join-ids")  # a table, so that its size is known: few ids are sent to the texts
        some = self.texts.join(ids, "doc_id", "left_semi").select("text")
        with small_batches(self.spark):
            made = cut(_whole_sets(some, self.shared).dropDuplicates(["f1", "f2"]).join(new, ["f1", "f2"]).select("sid", "set"), "join-sets")
        free_shuffles(self.spark)
        used = made if self.held is None else made.unionByName(self.held.join(owners.select("sid"), "sid", "left_semi"))
        self.held = made if self.held is None else self.held.unionByName(made)
        left = used.select(F.col("sid").alias("a"), F.col("set").alias("x"))
        right = used.select(F.col("sid").alias("b"), F.col("set").alias("y"))
        both = spread_join(spread_join(pairs, left, "a", "b", self.total), right, "b", "a", self.total)
        common = both.select("a", "b", F.size("x").cast("long").alias("n"), F.size("y").cast("long").alias("m"), F.size(F.array_intersect("x", "y")).cast("long").alias("common"))
        return cut(common, "join-common")


def similar_groups(docs: DataFrame, k: int = 5, per_100: int = 80) -> DataFrame:
    """Per row of ``doc_id, text``: doc_id, n_shingles, component_id (least id reachable by links).

    Two documents link when 100 * |A & B| >= ``per_100`` * |A | B| for their sets of k-word shingles.
    """
    spark = docs.sparkSession
    path = new_path(spark, "join-groups")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    with released(spark):
        with small_batches(spark):
            shingler = Shingler(k, count_ranks(texts.select("text"), k))
        free_shuffles(spark)
        with _sent(spark, shingler) as shared:
            return save(_grouped(texts, shared, per_100), path)


def _grouped(texts: DataFrame, shared: Broadcast, per_100: int) -> DataFrame:
    spark = texts.sparkSession
    path = {name: new_path(spark, f"join-{name}") for name in ("rows", "groups", "lists", "sketches")}
    with released(spark):
        with small_batches(spark):
            whole = new_path(spark, "join-all")
            every = save(_summaries(texts, shared, per_100).withColumn("row", F.monotonically_increasing_id()), whole)
        rows = save(every.select("doc_id", "n", "f1", "f2", "row", F.size("block").alias("leading")), path["rows"])
        named = rows.where("n > 0 and doc_id is not null")
        groups = save(named.groupBy("f1", "f2").agg(F.min("doc_id").alias("doc_id"), F.min("row").alias("sid"), F.count("*").alias("held")), path["groups"])
        total = int(named.agg(F.coalesce(F.sum("leading"), F.lit(0))).first()[0])
        single = cut(every.select("row", "n", "block", "sketch").join(groups.select(F.col("sid").alias("row")), "row", "left_semi").withColumnRenamed("row", "sid"), "join-single")
        release(spark, whole)
        free_shuffles(spark)
        entries = single.select("sid", "n", F.posexplode("block").alias("pos", "key"))
        common = cut(entries.groupBy("key").agg(F.min("sid").alias("low"), F.max("sid").alias("high"), F.count("*").alias("held")).where("low < high"), "join-shared")
        free_shuffles(spark)
        lists = save(spread_join(entries, common.drop("held"), "key", "sid", total, counted=common), path["lists"])
        sketches = save(single.select("sid", "n", "sketch").join(lists.select("sid").distinct(), "sid", "left_semi"), path["sketches"])
    free_shuffles(spark)

    def sketched(pairs: DataFrame) -> DataFrame:
        """Pairs ``a, b`` whose sizes and sketches allow a link."""
        left = sketches.select(F.col("sid").alias("a"), "n", F.col("sketch").alias("x"))
        right = sketches.select(F.col("sid").alias("b"), F.col("n").alias("m"), F.col("sketch").alias("y"))
        both = spread_join(spread_join(pairs, left, "a", "b", total), right, "b", "a", total)
        sizes = F.least("n", "m") * 100 >= F.greatest("n", "m") * per_100
        return both.where(sizes & _sketches_allow(per_100, "x", "y", "n", "m")).select("a", "b")

    linked = F.col("common") * 100 >= (F.col("n") + F.col("m") - F.col("common")) * per_100
    sets = _Sets(texts, groups, shared, total)
    ends = lists.select("sid", F.explode(F.array("low", "high")).alias("end")).where("sid <> end")
    known = sets.compare(sketched(ends.select(F.least("sid", "end").alias("a"), F.greatest("sid", "end").alias("b")).distinct()))
    links = known.where(linked).select("a", "b")
    owner = groups.select("sid", "doc_id")

    def parts_of(links: DataFrame) -> DataFrame:
        """``doc_id, root``: components over the first documents of sets, and over sets of one document."""
        a, b = owner.select(F.col("sid").alias("a"), F.col("doc_id").alias("x")), owner.select(F.col("sid").alias("b"), F.col("doc_id").alias("y"))
        edges = spread_join(spread_join(links, a, "a", "b", total), b, "b", "a", total).select(F.col("x").alias("a"), F.col("y").alias("b"))
        return _components(edges.unionByName(_several(named, groups))).withColumnsRenamed({"id": "doc_id"})

    parts = parts_of(links)
    more = _derived(lists, sketches, owner.join(parts, "doc_id", "left").select("sid", F.coalesce("root", "doc_id").alias("part")), known, sets, linked, per_100, total)
    if not more.isEmpty():
        parts = parts_of(links.unionByName(more))
    roots = groups.join(parts, "doc_id", "left").select("f1", "f2", F.coalesce("root", "doc_id").alias("component"))
    found = spread_join(rows.drop("leading"), roots, ["f1", "f2"], "row", rows.count(), "left", counted=groups)
    own = F.when(F.col("n") > 0, F.when(F.col("doc_id").isNotNull(), F.col("component"))).otherwise(F.col("doc_id"))
    return found.select("doc_id", F.col("n").alias("n_shingles"), own.alias("component_id"))


def least_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids that edges between different ones name, and the least id that each reaches."""
    ids, at = np.unique(np.concatenate([a, b])[np.tile(a != b, 2)], return_inverse=True)
    root, (a, b) = np.arange(len(ids)), at.reshape(2, -1)
    while len(a):
        low = np.minimum(root[a], root[b])
        np.minimum.at(root, root[a], low)
        np.minimum.at(root, root[b], low)
        while (root[root] != root).any():
            root = root[root]
        apart = root[a] != root[b]
        a, b = a[apart], b[apart]
    return ids, ids[root]


def _components(edges: DataFrame) -> DataFrame:
    """``id, root`` of edges: at most ``FEW_EDGES`` at the driver (16 bytes each), which saves it the tasks of many small jobs; more in Spark."""
    edges = cut(edges.where("a is not null and b is not null"), "join-edges")
    if edges.count() > FEW_EDGES:
        return components(edges)
    few = edges.select("a", "b").toArrow()
    ids, roots = least_reachable(few["a"].to_numpy(), few["b"].to_numpy())
    return cut(edges.sparkSession.createDataFrame(pa.table({"id": pa.array(ids, pa.int64()), "root": pa.array(roots, pa.int64())})), "join-parts")


def _several(named: DataFrame, groups: DataFrame) -> DataFrame:
    """Edges between the first documents of sets that one ``doc_id`` has."""
    twice = named.groupBy("doc_id").agg(F.min(F.struct("f1", "f2")).alias("u"), F.max(F.struct("f1", "f2")).alias("v")).where("u <> v").select("doc_id")
    sets = named.join(twice, "doc_id", "left_semi").select(F.col("doc_id").alias("own"), "f1", "f2").distinct()
    return sets.join(groups, ["f1", "f2"]).select(F.col("own").alias("a"), F.col("doc_id").alias("b")).distinct()


def _derived(lists: DataFrame, sketches: DataFrame, part: DataFrame, known: DataFrame, sets: _Sets, linked: Column, per_100: int, total: int) -> DataFrame:
    """Links ``a, b`` between sets of different parts: derived from their leaders' overlaps, or compared where that leaves it open."""
    distance = F.col("n") + F.col("m") - 2 * F.col("common")
    leaders = known.where(linked).groupBy(F.col("b").alias("sid")).agg(F.min(F.struct("a", distance.alias("d"))).alias("to"))
    place = sketches.join(part, "sid").join(leaders, "sid", "left").select("sid", "part", "sketch", F.coalesce("to.a", "sid").alias("leader"), F.coalesce("to.d", F.lit(0)).alias("d"))
    place = cut(place, "join-place")
    placed = lists.select("key", "sid", "n", "pos").join(place.select("sid", "part"), "sid")
    mixed = placed.groupBy("key").agg(F.min("part").alias("l"), F.max("part").alias("h")).where("l < h").select("key")
    entries = placed.join(mixed, "key", "left_semi").join(place.select("sid", "sketch"), "sid")
    close = _block_pairs(cut(entries, "join-open"), total, per_100)
    pairs = close.select(F.least("p.sid", "q.sid").alias("a"), F.greatest("p.sid", "q.sid").alias("b")).distinct()
    pairs = cut(pairs.join(known, ["a", "b"], "left_anti"), "join-close")
    free_shuffles(pairs.sparkSession)
    own = lambda s, l, d: place.select(F.col("sid").alias(s), F.col("leader").alias(l), F.col("d").alias(d))
    led = spread_join(spread_join(pairs, own("a", "u", "du"), "a", "b", total), own("b", "v", "dv"), "b", "a", total)
    led = cut(led.select("a", "b", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), (F.col("du") + F.col("dv")).alias("d")), "join-led")
    asked = led.select(F.col("u").alias("a"), F.col("v").alias("b")).distinct().join(known, ["a", "b"], "left_anti")
    told = known.unionByName(sets.compare(asked))
    between = told.select(F.col("a").alias("u"), F.col("b").alias("v"), distance.alias("apart"))
    sizes = lambda s, n: sketches.select(F.col("sid").alias(s), F.col("n").alias(n))
    sized = spread_join(spread_join(led, sizes("a", "n"), "a", "b", total), sizes("b", "m"), "b", "a", total)
    judged = spread_join(sized, between, ["u", "v"], "a", total).withColumn("most", F.col("n") + F.col("m") - 2 * _need(F.col("n"), F.col("m"), per_100))
    judged = cut(judged.select("a", "b", "d", "apart", "most"), "join-judged")
    sure = judged.where("apart + d <= most").select("a", "b")
    unsure = judged.where("apart + d > most and apart - d <= most").select("a", "b")
    found = sure if unsure.isEmpty() else sure.unionByName(sets.compare(unsure).where(linked).select("a", "b"))
    return cut(found, "join-derived")


def keep_first(docs: DataFrame, k: int = 5, per_100: int = 80) -> DataFrame:
    """``docs`` with one document of each group (the least ``doc_id``); rows without an id stay.

    At most ``FEW_IDS`` ids to drop are sent to the texts; with more of them, the texts are shuffled.
    """
    groups = similar_groups(docs, k, per_100)
    later = cut(groups.where("component_id < doc_id").select("doc_id").distinct(), "join-later")
    later = F.broadcast(later) if later.count() <= FEW_IDS else later
    return docs.join(later, "doc_id", "left_anti").select(docs.columns)


def op9_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents``, 3-word shingles, links at 90 of 100."""
    return similar_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"), k=3, per_100=90)

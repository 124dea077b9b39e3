"""Mixing sources to target weights by systematic sampling.

A source's documents are put in a row by size and id; each is expected ``target / source size`` times.
One random offset per source is added to the running sum of expected copies, and a document is taken
once for every integer boundary its stretch crosses. The offset is drawn as a phase within ``OFFSETS``
equal steps, and of these steps the one whose words come nearest to the target is taken: whole documents
then miss the target by a fraction of the source's longest document.

The row order is global, yet no source is ever one task: rows are dealt by range, each range counts
its documents by source, and ranks are local ranks plus the counts of the ranges before; they are joined by
range and source, so a source of any size is as many keys as it has ranges. Only tables with one row per
source (targets, offsets) are handled by a single task.

Nulls and ties: null text or no words is size 0 (never over its bound of 2 times 0 words); a null
source is a source of its own, after all others; repeated rows are drawn one by one, and since equal
rows are interchangeable, reruns give the same rows; texts may be of any length. An empty table gives none.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from semkeys.plans.scratch import cut

WORD = r"[^\x20\x09-\x0D]+"
OFFSETS = 32


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def phase_of(source: Column, seed: int) -> Column:
    """A number in [0, 1) from the source's name and the seed; of 12 bits, so that sums with ranks stay exact."""
    named = F.concat(F.lit(f"{seed}:"), F.coalesce(F.concat(F.lit("s"), source), F.lit("null")))
    return F.conv(F.substring(F.md5(named), 1, 3), 16, 10).cast("double") / F.lit(4096.0)


def crossed(offset: Column) -> Column:
    """Integer boundaries that the stretch of a document at ``rank`` crosses, with ``rate`` expected copies a document."""
    return (F.floor(offset + (F.col("rank") + 1) * F.col("rate")) - F.floor(offset + F.col("rank") * F.col("rate"))).cast("long")


def source_targets(sized: DataFrame, weights: Sequence[int] = (5, 2, 1), share: tuple[int, int] = (3, 2), cap: int = 2) -> DataFrame:
    """Per source of ``source, size``: source_size, n_docs, target.

    ``share`` is the mix's size as a fraction of all sizes, ``cap`` the most times a source may be used.
    Filling by weight with caps has one solution: order sources by size over weight; those before some
    point stop at their cap and the rest share what is left by weight. Sums are exact integers.
    """
    by = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_docs"))
    ranked = by.withColumn("k", F.row_number().over(Window.orderBy(F.col("source").isNull(), "source")) - 1)
    weight = F.element_at(F.array(*[F.lit(w).cast("long") for w in weights]), (F.col("k") % len(weights) + 1).cast("int"))
    weighed = ranked.withColumn("weight", weight)
    up, every = share
    order = Window.orderBy((F.col("source_size") / F.col("weight")), "k")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    total = Window.partitionBy()
    filled = weighed.select(
        "*",
        F.sum("source_size").over(total).alias("all_size"),
        (F.sum("weight").over(total) - F.coalesce(F.sum("weight").over(before), F.lit(0))).alias("weight_left"),
        F.coalesce(F.sum("source_size").over(before), F.lit(0)).alias("size_before"),
    )
    # words times `every` that are left for this source and those after it, were all before it at their cap
    left = up * F.col("all_size") - every * cap * F.col("size_before")
    filled = filled.withColumn("left", left).withColumn("free", left * F.col("weight") <= every * cap * F.col("source_size") * F.col("weight_left"))
    first = F.min(F.when(F.col("free"), F.struct((F.col("source_size") / F.col("weight")).alias("r"), "k", "left", "weight_left"))).over(total)
    level = F.col("weight") * first["left"] / (F.lit(float(every)) * first["weight_left"])
    capped = first["left"].isNull() | (F.struct((F.col("source_size") / F.col("weight")).alias("r"), "k") < F.struct(first["r"].alias("r"), first["k"].alias("k")))
    return filled.select("source", "source_size", "n_docs", F.when(capped, (F.col("source_size") * cap).cast("double")).otherwise(level).alias("target"))


def mix(docs: DataFrame, weights: Sequence[int] = (5, 2, 1), share: tuple[int, int] = (3, 2), cap: int = 2, seed: int = 17) -> DataFrame:
    """Per row of ``doc_id, text, source``: doc_id, source, size, source_size, target, copies."""
    sized = cut(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")), "mix-sizes")
    dealt = cut(sized.repartitionByRange("source", "size", "doc_id").withColumn("part", F.spark_partition_id()), "mix-rows")
    counts = cut(dealt.groupBy("part", "source").agg(F.count("*").alias("n"), F.sum("size").alias("size")), "mix-counts")
    before = Window.partitionBy("source").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("part", "source", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    targets = source_targets(counts.groupBy("source").agg(F.sum("size").alias("size")), weights, share, cap).drop("n_docs")
    starts = starts.join(targets, starts.source.eqNullSafe(targets.source)).drop(targets.source)
    starts = starts.withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
    known = starts.withColumnsRenamed({"source": "s", "part": "p"})
    local = Window.partitionBy("part", "source").orderBy("size", "doc_id")
    here = dealt.withColumn("here", F.row_number().over(local) - 1).join(known, (F.col("part") == F.col("p")) & F.col("source").eqNullSafe(F.col("s")))
    placed = cut(here.select("doc_id", "source", "size", "source_size", "target", "rate", (F.col("start") + F.col("here")).alias("rank")), "mix-placed")
    at = lambda j: (F.lit(float(j)) + phase_of(F.col("source"), seed)) / F.lit(float(OFFSETS))
    tried = placed.groupBy("source", "target").agg(*[F.sum(crossed(at(j)) * F.col("size")).alias(f"w{j}") for j in range(OFFSETS)])
    misses = F.array(*[F.struct(F.abs(F.col(f"w{j}") - F.col("target")).alias("miss"), F.lit(j).alias("j")) for j in range(OFFSETS)])
    chosen = tried.select(F.col("source").alias("s"), F.array_min(misses)["j"].alias("j"))
    offset = (F.col("j") + phase_of(F.col("source"), seed)) / F.lit(float(OFFSETS))
    return placed.join(chosen, F.col("source").eqNullSafe(F.col("s"))).select("doc_id", "source", "size", "source_size", "target", crossed(offset).alias("copies"))


def repeat_documents(docs: DataFrame, **how) -> DataFrame:
    """``docs`` with every document as many times as the mix takes it, in the same columns.

    Rows of one ``doc_id`` and source share the copies drawn for them, dealt out over the rows in turn.
    """
    drawn = mix(docs, **how).groupBy("doc_id", "source").agg(F.sum("copies").alias("mix_copies"), F.count("*").alias("mix_rows"))
    d = docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id").alias("mix_doc"), F.col("source").alias("mix_source"))
    drawn = drawn.withColumnRenamed("doc_id", "to_doc").withColumnRenamed("source", "to_source")
    both = d.join(drawn, F.col("mix_doc").eqNullSafe(F.col("to_doc")) & F.col("mix_source").eqNullSafe(F.col("to_source")))
    single = both.where("mix_rows = 1").select("row", F.col("mix_copies").alias("take"))
    turn = Window.partitionBy("mix_doc", "mix_source").orderBy(F.xxhash64("row"))
    several = both.where("mix_rows > 1").withColumn("turn", F.row_number().over(turn) - 1)
    several = several.select("row", F.floor((F.col("turn") + 1) * F.col("mix_copies") / F.col("mix_rows")).alias("upto"), F.floor(F.col("turn") * F.col("mix_copies") / F.col("mix_rows")).alias("done"))
    several = several.select("row", (F.col("upto") - F.col("done")).alias("take"))
    taken = single.unionByName(several).where("take > 0")
    return taken.select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("take"))).alias("copy")).select("row.*")


def op6_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents``, weights 5, 2, 1 over the sources, 150 % of all words, twice a source at most."""
    mixed = mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


ORACLE_SQL = r"""
WITH sized AS (
  SELECT doc_id, source,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents
), by_source AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source
), ranked AS (
  SELECT *, row_number() OVER (ORDER BY source IS NULL, source) - 1 AS k FROM by_source
), weighed AS (
  SELECT *, CASE k % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM ranked
), filled AS (
  SELECT *, sum(source_size) OVER () AS all_size,
         sum(weight) OVER () - coalesce(sum(weight) OVER before, 0) AS weight_left,
         coalesce(sum(source_size) OVER before, 0) AS size_before
  FROM weighed
  WINDOW before AS (ORDER BY source_size / weight, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), marked AS (
  SELECT *, 3 * all_size - 4 * size_before AS remaining FROM filled
), level AS (
  SELECT remaining AS r0, weight_left AS w0, source_size / weight AS q0, k AS k0 FROM marked
  WHERE remaining * weight <= 4 * source_size * weight_left ORDER BY source_size / weight, k LIMIT 1
), targets AS (
  SELECT m.source, m.source_size,
         CASE WHEN r0 IS NULL OR (source_size / weight, k) < (q0, k0) THEN CAST(2 * source_size AS DOUBLE)
              ELSE CAST(weight * r0 AS DOUBLE) / (CAST(2.0 AS DOUBLE) * CAST(w0 AS DOUBLE)) END AS target
  FROM marked m LEFT JOIN level ON true
), placed AS (
  SELECT s.doc_id, s.source, s.size, t.source_size, t.target,
         row_number() OVER (PARTITION BY s.source ORDER BY s.size, s.doc_id) - 1 AS rank,
         CASE WHEN t.source_size > 0 THEN t.target / CAST(t.source_size AS DOUBLE) ELSE CAST(0 AS DOUBLE) END AS rate,
         CAST(CAST('0x' || substr(md5('17:' || coalesce('s' || s.source, 'null')), 1, 3) AS BIGINT) AS DOUBLE) / CAST(4096.0 AS DOUBLE) AS phase
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source
), tried AS (
  SELECT source, target, j, sum((floor((j + phase) / CAST(32.0 AS DOUBLE) + CAST(rank + 1 AS DOUBLE) * rate) - floor((j + phase) / CAST(32.0 AS DOUBLE) + CAST(rank AS DOUBLE) * rate)) * size) AS words
  FROM placed, (SELECT CAST(unnest(range(32)) AS DOUBLE) AS j) GROUP BY source, target, j
), chosen AS (
  SELECT source, j FROM (SELECT source, j, row_number() OVER (PARTITION BY source ORDER BY abs(words - target), j) AS r FROM tried) WHERE r = 1
)
SELECT doc_id, size, source_size, target,
       CAST(floor((j + phase) / CAST(32.0 AS DOUBLE) + CAST(rank + 1 AS DOUBLE) * rate) - floor((j + phase) / CAST(32.0 AS DOUBLE) + CAST(rank AS DOUBLE) * rate) AS BIGINT) * size AS taken
FROM placed p JOIN chosen c ON p.source IS NOT DISTINCT FROM c.source
"""

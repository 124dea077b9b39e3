"""Removal of repeated runs of lines by overlapping three-line windows.

Every three consecutive lines are hashed; a window seen more than once keeps its first place (least
``doc_id``, then position), and the lines that its later places cover are removed, overlapping places
merged. Windows of blank lines only do not count. All steps are DataFrame functions: occurrences are
counted with map-side sums, so a passage in a third of all documents is one row per task, and the join
back has one row per hash on one side, which Spark can split where a hash is hot.

Nulls and ties: a null text stays null with no lines; texts of fewer than three lines keep all; null
ids come first; rows equal in id and text count as one document and come out alike. Other columns are
ignored. A document whose lines all go has an empty text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.plans.scratch import cut


def windows(docs: DataFrame, size: int = 3) -> DataFrame:
    """One row per window of ``doc_id, text``: doc_id, t (hash of the text), pos, h1, h2."""
    split = docs.select("doc_id", F.xxhash64("text").alias("t"), F.split("text", "\n").alias("lines")).where(F.size("lines") >= size)

    def at(i, k):
        return F.element_at(F.col("lines"), i + (k + 1))

    def window(i):
        own = [at(i, k) for k in range(size)]
        filled = F.greatest(*[F.length(F.trim(x)) for x in own]) > 0
        return F.when(filled, F.struct(i.alias("pos"), F.xxhash64(*own).alias("h1"), F.xxhash64(F.lit(1), *own[1:], own[0]).alias("h2")))

    made = F.transform(F.sequence(F.lit(0), F.size("lines") - size), window)
    return split.select("doc_id", "t", F.explode(F.filter(made, lambda w: w.isNotNull())).alias("w")).select("doc_id", "t", "w.*")


def dedup_lines(docs: DataFrame, size: int = 3) -> DataFrame:
    """Per row of ``doc_id, text``: doc_id, n_lines, n_removed, text without later places of repeated windows."""
    texts = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    found = cut(windows(texts, size), "windows")
    place = F.struct("doc_id", "t", "pos")
    first = found.groupBy("h1", "h2").agg(F.min(place).alias("first"), F.max(place).alias("last")).where("first < last").select("h1", "h2", "first")
    later = found.join(first, ["h1", "h2"]).where(place > F.col("first"))
    covered = later.groupBy("doc_id", "t").agg(F.collect_set("pos").alias("starts")).withColumnsRenamed({"doc_id": "of_doc", "t": "of_text"})
    keyed = texts.withColumn("t", F.xxhash64("text")).join(covered, F.col("doc_id").eqNullSafe(F.col("of_doc")) & (F.col("t") == F.col("of_text")), "left")
    lines = F.split("text", "\n")
    gone = F.flatten(F.transform("starts", lambda s: F.sequence(s, s + (size - 1))))
    kept = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("gone"))
    placed = keyed.select("doc_id", "text", F.when(F.col("starts").isNotNull(), lines).alias("lines"), gone.alias("gone"), F.coalesce(F.size(lines), F.lit(0)).alias("n"))
    placed = placed.withColumn("kept", F.when(F.col("lines").isNotNull(), kept))
    text = F.when(F.col("kept").isNull(), F.col("text")).otherwise(F.array_join(F.transform("kept", lambda i: F.element_at("lines", i + 1)), "\n"))
    n = F.when(F.col("text").isNull(), 0).otherwise(F.col("n"))
    return placed.select("doc_id", n.cast("long").alias("n_lines"), F.when(F.col("kept").isNull(), 0).otherwise(n - F.size("kept")).cast("long").alias("n_removed"), text.alias("text"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three-line windows over all ``documents``."""
    return dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE_SQL = r"""
WITH split AS (
  SELECT doc_id, text, string_split(text, chr(10)) AS lines FROM documents
), found AS (
  SELECT doc_id, pos, concat_ws(chr(10), lines[pos + 1], lines[pos + 2], lines[pos + 3]) AS body
  FROM (SELECT doc_id, lines, unnest(range(len(lines) - 2)) AS pos FROM split WHERE len(lines) >= 3)
  WHERE greatest(length(trim(lines[pos + 1], ' ')), length(trim(lines[pos + 2], ' ')), length(trim(lines[pos + 3], ' '))) > 0
), later AS (
  SELECT doc_id, pos FROM (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, pos) AS r FROM found) WHERE r > 1
), gone AS (
  SELECT DISTINCT doc_id, unnest([pos, pos + 1, pos + 2]) AS pos FROM later
), kept AS (
  SELECT s.doc_id, string_agg(s.line, chr(10) ORDER BY s.pos) AS body, count(*) AS n
  FROM (SELECT doc_id, unnest(lines) AS line, unnest(range(len(lines))) AS pos FROM split) s
  ANTI JOIN gone g ON s.doc_id = g.doc_id AND s.pos = g.pos GROUP BY s.doc_id
)
SELECT s.doc_id, CAST(coalesce(len(s.lines), 0) AS BIGINT) AS n_lines,
       CAST(coalesce(len(s.lines), 0) - coalesce(k.n, 0) AS BIGINT) AS n_removed,
       CASE WHEN s.text IS NULL THEN NULL ELSE coalesce(k.body, '') END AS text
FROM split s LEFT JOIN kept k ON s.doc_id = k.doc_id
"""

"""Streaming forms over the event table: windows, interval pairs, and matching of leaf keys as rows arrive."""

from __future__ import annotations

from collections.abc import Callable

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from semkeys.operators.chase import merge
from semkeys.operators.entities import EntityGraph
from semkeys.operators.match import Scope, find_matches, signatures, star_edges
from semkeys.plans.keys import SemanticKey
from semkeys.plans.scratch import PLAIN, new_path, release, save

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1, glob: str = "events*.parquet") -> DataFrame:
    """The files below ``path`` as a stream; times become timestamps for watermarks."""
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", glob).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def with_watermark(events: DataFrame, delay: str = "1 hour", unique: bool = False) -> DataFrame:
    """Rows later than ``delay`` are dropped; ``unique`` also drops repeated ids within it."""
    marked = events.withWatermark("ts", delay)
    return marked.dropDuplicatesWithinWatermark(["event_id"]) if unique else marked


def windowed_counts(events: DataFrame, width: str, slide: str | None = None, session_gap: str | None = None) -> DataFrame:
    """Rows per window and event type: tumbling, sliding, or per user and session."""
    if session_gap:
        return events.groupBy(F.session_window("ts", session_gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return events.groupBy(F.window("ts", width, slide or width).alias("w"), "event_type").agg(F.count("*").alias("n"))


def interval_pairs(events: DataFrame, seconds: int, delay: str = "1 hour") -> DataFrame:
    """Stream-stream join: two events of one user and equal props at most ``seconds`` apart (a before b)."""
    a = events.select(F.col("event_id").alias("a"), F.col("ts").alias("ta"), "user_id", "props").withWatermark("ta", delay)
    b = events.select(F.col("event_id").alias("b"), F.col("ts").alias("tb"), F.col("user_id").alias("ub"), F.col("props").alias("pb")).withWatermark("tb", delay)
    near = (F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr(f"interval {seconds} seconds")) & (F.col("a") != F.col("b"))
    return a.join(b, (F.col("user_id") == F.col("ub")) & (F.col("props") == F.col("pb")) & near).select("a", "b")


def incremental_match(signed: DataFrame) -> DataFrame:
    """Leaf keys on a stream of ``center, sig``: each row gets the least centre (``eid``) that its signature has shown so far.

    The state is a table ``sig, low`` in the shared folder, to which a micro-batch adds the signatures whose least centre it
    lowers; only the rows of a batch and the state of its signatures are joined. A batch writes folders of its own number, so a
    batch that is run again replaces what it wrote and adds nothing. Returns the rows of all available batches.
    """
    spark, path = signed.sparkSession, new_path(signed.sparkSession, "stream-rows")
    lows, rows = new_path(spark, "stream-lows"), T.StructType([*(T.StructField(f.name, f.dataType) for f in signed.select("sig", "center").schema), T.StructField("eid", T.StringType())])

    def step(batch: DataFrame, batch_id: int) -> None:
        here, signed = batch.sparkSession, batch.select("sig", "center").persist(StorageLevel.DISK_ONLY)
        try:
            own = signed.groupBy("sig").agg(F.min("center").alias("low"))
            seen = here.read.schema("sig string, low string, batch long").parquet(lows).where(F.col("batch") < batch_id)
            before = seen.groupBy("sig").agg(F.min("low").alias("was"))
            known = own.alias("o").join(before.alias("s"), F.col("o.sig").eqNullSafe(F.col("s.sig")), "left")
            now = save(known.select("o.sig", F.least("low", "was").alias("low"), (F.col("was").isNull() | (F.col("low") < F.col("was"))).alias("fresh")), f"{path}-now")
            now.where("fresh").select("sig", "low").write.mode("overwrite").options(**PLAIN).parquet(f"{lows}/batch={batch_id}")
            given = signed.alias("r").join(now.alias("o"), F.col("r.sig").eqNullSafe(F.col("o.sig")))
            given.select("r.sig", "r.center", F.col("o.low").alias("eid")).write.mode("overwrite").options(**PLAIN).parquet(f"{path}/batch={batch_id}")
            release(here, f"{path}-now")
        finally:
            signed.unpersist()

    run = signed.writeStream.foreachBatch(step).option("checkpointLocation", new_path(spark, "stream-state")).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema(rows).parquet(path).select("sig", "center", "eid")


def merge_batch(sc_of: Callable[[DataFrame], Scope], keys: list[SemanticKey], entities: EntityGraph) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` sink: matches of a micro-batch are merged into the stored classes.

    Values seen before are kept as ``sig, center`` rows in the shared folder, so a new node meets old ones.
    """
    store: dict[str, str] = {}

    def run(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        sc = sc_of(batch)
        for k in keys:
            new = signatures(find_matches(sc, k), k, entities.parts)
            old = spark.read.schema(new.schema).parquet(store[k.key_id]) if k.key_id in store else None
            path = new_path(spark, "stream")
            (new if old is None else old.unionByName(new)).write.mode("overwrite").parquet(path)
            store[k.key_id] = path
            entities.parts[k.entity] = merge(entities.parts.get(k.entity), star_edges(spark.read.schema(new.schema).parquet(path), k))

    return run


def run_to_memory(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All available rows of a stream as a table of the session."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", new_path(stream.sparkSession, "stream-state")).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)

"""Streaming surface: a frozen model assigns arriving rows; windows, sessions, running histograms and late rows around it."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import LabelTable
from ..operators.methods import frozen_assignment
from ..operators.rounds import shared_root


def read_events(spark: SparkSession, path: str, max_files: int = 1) -> DataFrame:
    """A stream over a folder of event files; the event time becomes a timestamp that watermarks accept."""
    schema = spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def event_labels(df: DataFrame) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int")
    return df.select("event_id", "user_id", "ts", F.col("event_type").alias("kind"), F.dayofweek("ts").alias("day"), F.floor(F.hour("ts") / 6).alias("part"), F.floor(k / 25).alias("kb"), F.floor(F.col("value") / 100).alias("vb"))


def assign_stream(rows: DataFrame, labels: LabelTable, model: DataFrame) -> DataFrame:
    """rows (batch or stream) with cluster, null for a singleton; stateless, so it equals the batch result."""
    return frozen_assignment(rows, labels, model)


def window_counts(assigned: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Arrivals and singletons by event-time window and cluster; rows later than the watermark are dropped and counted by the query's progress."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return assigned.withWatermark("ts", late).groupBy(w.alias("w"), F.coalesce("cluster", F.lit(-1)).alias("cluster")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "cluster", "n")


def session_counts(assigned: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Bursts by user."""
    return assigned.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def without_replays(events: DataFrame, late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def running_histograms(assigned: DataFrame, sources: tuple[str, ...]) -> DataFrame:
    """Label counts of every cluster so far, kept in the state store (update or complete mode); singletons are left out."""
    entries = F.array(*(F.struct(F.lit(s).alias("src"), F.col(s).cast("string").alias("label")) for s in sources))
    long = assigned.filter("cluster is not null").select("cluster", F.inline(entries)).filter("label is not null")
    return long.groupBy("cluster", "src", "label").agg(F.count("*").alias("cnt"))


def with_known_clusters(rows: DataFrame, labels: LabelTable, model: DataFrame) -> DataFrame:
    """rows (a stream) with the cluster of exactly their label tuple in a static model, null where the model lacks the tuple."""
    known = model.select(*(F.col(s).alias("__" + s) for s in labels.sources), "cluster")
    cond = F.lit(True)
    for s in labels.sources:
        cond = cond & F.col(s).eqNullSafe(F.col("__" + s))
    return rows.join(known, cond, "left").drop(*("__" + s for s in labels.sources))


def known_counts(known: DataFrame) -> DataFrame:
    """Rows so far of every cluster of with_known_clusters (-1: the model lacks the tuple), kept in the state store (update or complete mode)."""
    return known.groupBy(F.coalesce("cluster", F.lit(-1)).alias("cluster")).agg(F.count("*").alias("n"))


def corrected(events: DataFrame, corrections: DataFrame, within: str = "10 minutes", late: str = "2 hours") -> DataFrame:
    """Pairs of an event and a correction of it (event_id, corrected_at) that arrives within an interval; both sides are streams with watermarks."""
    e = events.withWatermark("ts", late).alias("e")
    c = corrections.withWatermark("corrected_at", late).alias("c")
    near = (F.col("c.corrected_at") >= F.col("e.ts")) & (F.col("c.corrected_at") <= F.col("e.ts") + F.expr(f"interval {within}"))
    return e.join(c, (F.col("e.event_id") == F.col("c.event_id")) & near).select("e.*", "c.corrected_at")


def recluster_leftovers(assigned: DataFrame, labels: LabelTable, folder: str, method=None, least: int = 2):
    """A writer that keeps the singletons of every batch and fuses them all again into a new model version, once there are ``least`` tuples.

    Versions are folders <folder>/models/version=<batch> of (labels, cnt, cluster), singletons <folder>/singletons/batch=<batch>; a batch that is run again
    writes the same folders.  Start it with .start().
    """
    from ..operators.methods import average_merge

    solve = method or average_merge

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.filter("cluster is null").select(*labels.sources).write.mode("overwrite").parquet(f"{folder}/singletons/batch={number}")
        rows = spark.read.parquet(f"{folder}/singletons").select(*labels.sources)
        if rows.distinct().limit(least).count() < least:
            return
        table = LabelTable(rows, None, labels.sources, labels.weights, labels.scale, labels.missing)
        solved = solve(table).atoms
        solved.select(*labels.sources, "cnt", "cluster").write.mode("overwrite").parquet(f"{folder}/models/version={number}")
        solved.unpersist()  # the next batch reads the same folder, with more in it

    return assigned.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True)


def run_available(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over everything that is there, into a memory table; for replays and tests.  Its checkpoint is in the shared folder."""
    spark = stream.sparkSession
    place = checkpoint or f"{shared_root(spark)}/stream-{uuid.uuid4().hex}"
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", place).start()
    query.awaitTermination()
    return spark.table(name)


def as_of(events: DataFrame, versions: DataFrame, ts: Column, start: str = "valid_from", value: str = "version") -> DataFrame:
    """events with the newest model version that began at or before each; versions are few (checked) and broadcast."""
    if versions.limit(100_001).count() > 100_000:
        raise ValueError("too many versions to broadcast")
    both = events.withColumn("__t", ts).join(F.broadcast(versions), F.col(start) <= F.col("__t"), "left")
    return both.groupBy(*events.columns).agg(F.max_by(value, start).alias(value))

"""Edges and events that arrive as a stream, and levels kept up to date with them."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def stream_events(spark: SparkSession, path: str, files_per_trigger: int = 1, glob: str | None = None) -> DataFrame:
    """Events from the files of a folder as they come, or from those whose names match ``glob``."""
    reader = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger)
    return (reader.option("pathGlobFilter", glob) if glob else reader).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_counts(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """``(begin, event_type, n)`` per window; rows later than the watermark are dropped by Spark and counted in its progress."""
    span = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(span, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("begin"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("begin"), "user_id", "n")


def distinct_edges(edges: DataFrame, late: str = "1 hour") -> DataFrame:
    """``edges(ts, src, dst)`` without repeats inside the watermark."""
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def chain_edges(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """``(user_id, src, dst)``: each event of a user points to the user's next one, in order of time within a batch and across batches."""

    def follow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        ids = rows["event_id"].tolist()
        before = [last, *ids[:-1]]
        if ids:
            state.update((ids[-1],))
        pairs = [(key[0], a, b) for a, b in zip(before, ids) if a is not None]
        yield pd.DataFrame(pairs, columns=["user_id", "src", "dst"]).astype("int64")

    return events.withWatermark("ts", late).groupBy("user_id").applyInPandasWithState(follow, "user_id bigint, src bigint, dst bigint", "last bigint", "append", GroupStateTimeout.NoTimeout)


def with_customer(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream to static join: the customer of the same number."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id", "left")


def followed_within(events: DataFrame, first: str, then: str, span: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Stream to stream join: pairs of one user's events of two types, the second within ``span`` after the first."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.col("event_id").alias("src")).withWatermark("ta", late)
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.col("event_id").alias("dst")).withWatermark("tb", late)
    return a.join(b, (F.col("ua") == F.col("ub")) & (F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr(f"interval {span}"))).select("src", "dst")


def relax_batch(batch: DataFrame, edges: DataFrame, levels: DataFrame, checkpoint) -> DataFrame:
    """Levels after new edges: an edge matters only if it shortens its end's way, and improvements run on.

    ``edges`` must hold the batch already; ``checkpoint(df)`` writes and rereads
    a table. Insertions only; trimmed lists of an earlier run must not be used,
    as a new edge may start at a vertex that had fired.
    """
    known = levels.select("v", "level")
    frontier = batch.select("src", "dst").join(known.select(F.col("v").alias("src"), F.col("level").alias("from")), "src").groupBy(F.col("dst").alias("v")).agg((F.min("from") + 1).alias("level"))
    while True:
        better = frontier.join(known.withColumnRenamed("level", "old"), "v", "left").where("old is null or level < old").select("v", "level")
        better = checkpoint(better)
        if better.isEmpty():
            return known
        known = checkpoint(known.join(better.select("v"), "v", "left_anti").unionByName(better))
        frontier = edges.select("src", "dst").join(better.select(F.col("v").alias("src"), F.col("level").alias("from")), "src").groupBy(F.col("dst").alias("v")).agg((F.min("from") + 1).alias("level"))

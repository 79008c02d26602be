"""Streaming arrival: events become argument instances, sessions are frames, and counts are kept as state.

Histograms and sizes are additive, so a stream keeps only them; clusters are made anew from the counts
of changed verbs in each batch, never patched.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from rolegraph.graph.keys import syntactic_key
from rolegraph.io.sources import load_table
from rolegraph.partition.agglomerate import agglomerate

WATERMARK = "30 minutes"


def event_instances(events: DataFrame) -> DataFrame:
    """Events in the canonical schema, without frames: user bucket as verb, bucket of props.k as head."""
    return events.select(
        F.col("event_id").cast("string").alias("instance_id"),
        (F.col("user_id") % 10).cast("string").alias("verb"),
        F.concat(F.lit("k"), F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")).alias("head"),
        F.col("event_type").alias("pos"),
        F.lit("active").alias("voice"),
        F.when(F.col("value") > 50, "left").otherwise("right").alias("side"),
        F.col("event_type").alias("rel"),
        F.date_format("ts", "E").alias("prep"),
        "ts",
    )


def session_frames(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, end and events of each session; batch and stream alike."""
    session = F.session_window("ts", gap)
    return events.groupBy("user_id", session.alias("s")).agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def tumbling_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Histogram rows by time window: verb, value, window start, n."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return event_instances(events).groupBy("verb", "head", w.alias("w")).agg(F.count("*").alias("n")).select("verb", "head", F.col("w.start").alias("start"), "n")


def stream_stats(events: DataFrame, watermark: str = WATERMARK) -> DataFrame:
    """Streaming form of the counts; each id counts once while it is within the watermark."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need an instant
    return tumbling_counts(timed.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"]))


def running_counts(events: DataFrame, lateness: str = WATERMARK) -> DataFrame:
    """Histogram rows kept as state, in update mode: verb, head, n, late.

    late counts the rows that came more than `lateness` after the newest event of their verb and head in earlier
    batches; they are counted there and left out of n, so nothing is lost unseen. State is three numbers a histogram row.
    """
    bound = pd.Timedelta(lateness).value // 1_000
    rows = event_instances(events).select("verb", "head", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, late, newest = state.get if state.exists else (0, 0, None)
        seen = newest
        for batch in batches:
            behind = 0 if newest is None else int((batch["at"] < newest - bound).sum())
            n, late = n + len(batch) - behind, late + behind
            last = int(batch["at"].max())
            seen = last if seen is None else max(seen, last)
        state.update((n, late, seen))
        yield pd.DataFrame({"verb": [key[0]], "head": [key[1]], "n": [n], "late": [late]})

    return rows.groupBy("verb", "head").applyInPandasWithState(
        step, "verb string, head string, n long, late long", "n long, late long, newest long", "update", GroupStateTimeout.NoTimeout
    )


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Each event with the market segment of its user, null for an unknown one; the stream side keeps no state."""
    known = customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return events.join(known, "user_id", "left").select("event_id", "user_id", "event_type", "ts", "c_mktsegment")


def recluster_batch(store: str, on_result: Callable[[DataFrame], None]):
    """A foreachBatch function: adds a batch's instances to the store and clusters the verbs it touched anew."""

    def run(batch: DataFrame, batch_id: int) -> None:
        instances = event_instances(batch)
        instances.write.mode("append").parquet(store)
        touched = instances.select("verb").distinct()
        known = batch.sparkSession.read.parquet(store).join(touched, "verb", "left_semi").withColumn("frame_id", F.lit(None).cast("long"))
        on_result(agglomerate(syntactic_key(known)))

    return run


QUERIES = {
    "events_with_customers": lambda s, d: with_customers(load_table(s, d, "events"), load_table(s, d, "customer")),
    "session_frames": lambda s, d: session_frames(load_table(s, d, "events")),
    "tumbling_counts": lambda s, d: tumbling_counts(load_table(s, d, "events")),
    "sliding_counts": lambda s, d: tumbling_counts(load_table(s, d, "events"), "2 hours", "1 hour"),
}

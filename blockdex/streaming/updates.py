"""Feeds: index updates by micro-batch, windowed counts of events, and block occupancy as state."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.text import words
from ..operators.build import BuildSpec
from ..operators.maintain import append_batch
from ..sources.collections import stream_collection


def start_updates(spark: SparkSession, source: str, index: str, checkpoint: str, spec: BuildSpec, files_per_trigger: int = 1) -> StreamingQuery:
    """Append what arrives in ``source`` to the index, one index batch a micro-batch.

    The index batch is the feed's batch, and one that is committed already is skipped: a batch
    delivered again after a failure changes nothing."""

    def write(batch: DataFrame, batch_id: int) -> None:
        append_batch(batch.sparkSession, index, batch.select("doc_id", "text"), 1 + batch_id, spec)

    feed = stream_collection(spark, source, files_per_trigger=files_per_trigger)
    return feed.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def postings_of(events: DataFrame) -> DataFrame:
    """(event_id, ts, user_id, words): postings that each event adds."""
    text = F.concat_ws(" ", "event_type", "props")
    return events.select("event_id", "ts", "user_id", F.size(words(text)).cast("bigint").alias("words"))


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """(start, events, words) in windows of fixed width; batch or stream."""
    e = postings_of(events).withWatermark("ts", late)
    return e.groupBy(F.window("ts", width)).agg(F.count(F.lit(1)).alias("events"), F.sum("words").alias("words")).select(F.col("window.start").alias("start"), "events", "words")


def sliding(events: DataFrame, width: str = "1 hour", slide: str = "15 minutes", late: str = "10 minutes") -> DataFrame:
    e = postings_of(events).withWatermark("ts", late)
    return e.groupBy(F.window("ts", width, slide)).agg(F.count(F.lit(1)).alias("events"), F.sum("words").alias("words")).select(F.col("window.start").alias("start"), "events", "words")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """(user_id, start, events, words): runs of a user's events with pauses shorter than ``gap``."""
    e = postings_of(events).withWatermark("ts", late)
    return e.groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("events"), F.sum("words").alias("words")).select("user_id", F.col("session_window.start").alias("start"), "events", "words")


def occupancy(rows: DataFrame) -> DataFrame:
    """(block_id, used) kept as state over a feed of (block_id, n)."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        used = (state.get[0] if state.exists else 0) + int(sum(b["n"].sum() for b in batches))
        state.update((used,))
        yield pd.DataFrame({"block_id": [key[0]], "used": [used]})

    return rows.groupBy("block_id").applyInPandasWithState(step, "block_id int, used bigint", "used bigint", "update", GroupStateTimeout.NoTimeout)

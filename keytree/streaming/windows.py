"""Keyword roots over a stream of events: a time window is a tree level above users and events.

A user's window answers a query if its events hold every keyword and no single
event does; an event that holds all of them answers by itself.  That is the
smallest-root rule on the tree window / user / event, and needs one OR of keyword
masks per window and user, so the state is bounded by the watermark.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.state import GroupState

from keytree.sources.trees import event_nodes

KINDS = ("tumbling", "sliding", "session")


def _window(kind: str, length: str, slide: str | None) -> Column:
    if kind == "tumbling":
        return F.window("ts", length)
    if kind == "sliding":
        return F.window("ts", length, slide)
    if kind == "session":
        return F.session_window("ts", length)
    raise ValueError(f"kind must be one of {KINDS}")


def roots_by_window(events: DataFrame, words: list[str], kind: str = "tumbling", length: str = "1 hour", slide: str | None = None, watermark: str | None = "1 hour") -> DataFrame:
    """(start, end, user_id, level, n): per window and user, ``event`` answers (n events hold every keyword) or the ``user`` itself."""
    chunks = [words[j : j + 62] for j in range(0, len(words), 62)]  # a 64-bit mask for so many words
    if not chunks:
        raise ValueError("a query needs at least one keyword")
    leaves = event_nodes(events)
    if watermark and events.isStreaming:
        leaves = leaves.withWatermark("ts", watermark)
    for c, chunk in enumerate(chunks):
        leaves = leaves.withColumn(f"m{c}", reduce(Column.bitwiseOR, [F.when(F.array_contains("words", w), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, w in enumerate(chunk)]))
    every = lambda names: reduce(Column.__and__, [F.col(n) == (1 << len(chunk)) - 1 for n, chunk in zip(names, chunks)])
    own = [f"m{c}" for c in range(len(chunks))]
    some = reduce(Column.__or__, [F.col(n) != 0 for n in own])
    by = leaves.where(some).groupBy(_window(kind, length, slide).alias("w"), "user_id").agg(*[F.bit_or(n).alias(f"all_{n}") for n in own], F.count_if(every(own)).alias("whole"))
    answered = by.where(every([f"all_{n}" for n in own]))
    return answered.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", F.when(F.col("whole") > 0, "event").otherwise("user").alias("level"), F.greatest("whole", F.lit(1)).cast("long").alias("n"))


def stream_postings(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Postings (word, path, ts) of a stream of events, each event once within the watermark."""
    once = events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
    return event_nodes(once).select(F.explode("words").alias("word"), "path", "ts")


def near(events: DataFrame, first: str, second: str, minutes: int = 10) -> DataFrame:
    """(user_id, a, b): pairs of a user's events of two kinds at most so many minutes apart."""
    own = events.select("user_id", "event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type").where(F.col("event_type").isin(first, second))
    bucket = F.floor(F.unix_timestamp("ts") / (60 * minutes))
    a = own.where(F.col("event_type") == first).select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("slot"))
    b = own.where(F.col("event_type") == second).select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"), bucket.alias("slot"))
    gap = F.abs(F.unix_micros("ta") - F.unix_micros("tb"))
    return a.join(b, ["user_id", "slot"]).where((gap <= 60_000_000 * minutes) & (F.col("a") != F.col("b"))).select("user_id", "a", "b")


def first_roots(events: DataFrame, words: list[str], length: str = "1 hour", watermark: str = "1 hour") -> DataFrame:
    """(start, user_id, event_id): the event by which a user's tumbling window first holds every keyword, told at once.

    The state of a window and user is one mask of keywords; the watermark ends it.
    Late events beyond the watermark are dropped by it.
    """
    if not 0 < len(words) <= 62:
        raise ValueError("a query of this stream has 1 to 62 keywords")
    full = (1 << len(words)) - 1
    bits = [F.when(F.array_contains("words", w), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, w in enumerate(words)]
    leaves = event_nodes(events).withWatermark("ts", watermark).withColumn("mask", reduce(Column.bitwiseOR, bits)).where("mask != 0")
    leaves = leaves.select(F.window("ts", length).alias("w"), "user_id", F.col("src.id").alias("event_id"), "ts", "mask").select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "event_id", "ts", "mask")

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen = state.get[0] if state.exists else 0
        for rows in batches:
            for row in rows.sort_values(["ts", "event_id"]).itertuples():
                if seen == full:
                    break
                seen |= row.mask
                if seen == full:
                    yield pd.DataFrame({"start": [key[0]], "user_id": [key[1]], "event_id": [row.event_id]})
        state.update((seen,))
        state.setTimeoutTimestamp(max(int(key[2].timestamp() * 1000), state.getCurrentWatermarkMs() + 1))

    return leaves.groupBy("start", "user_id", "end").applyInPandasWithState(run, "start timestamp, user_id long, event_id long", "mask long", "append", "EventTimeTimeout")


def append_postings(postings: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Writes a stream of postings by batches, each under its own number, so that a repeated batch replaces itself."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return postings.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

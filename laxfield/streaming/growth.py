"""Catalogs that grow: mergeable statistics, windows over events, state per user, asks in a stream."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from laxfield.operators.search import search_onepass


def grow_counts(terms: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Appends each batch's term counts; sums of counts give the entropy of all batches (``entropy_of_counts``).

    A batch writes its own folder, so a batch that is repeated overwrites itself.
    """

    def merge(batch: DataFrame, number: int) -> None:
        batch.groupBy("source", "attr", "term").agg(F.sum("tf").alias("tf")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return terms.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def entropy_of_counts(counts: DataFrame) -> DataFrame:
    per = counts.groupBy("source", "attr", "term").agg(F.sum("tf").cast("double").alias("tf"))
    h = per.groupBy("source", "attr").agg(F.sum("tf").alias("n"), F.sum(F.col("tf") * F.log2("tf")).alias("s"))
    return h.select("source", "attr", F.greatest(F.lit(0.0), F.log2("n") - F.col("s") / F.col("n")).alias("h"))


def _timed(events: DataFrame, late: str) -> DataFrame:
    """Event time as an instant (tables may have it without a zone), with its watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def _plain(c: str) -> F.Column:
    return F.col(c).cast("timestamp_ntz").alias(c.split(".")[1])


def windowed(events: DataFrame, length: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts and sums of the event types of each window; batch and stream alike."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return _timed(events, late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(_plain("w.start"), _plain("w.end"), "event_type", "n", F.round("total", 4).alias("total"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    w = F.session_window("ts", gap)
    return _timed(events, late).groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", _plain("w.start"), _plain("w.end"), "n")


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return _timed(events, late).dropDuplicatesWithinWatermark(["event_id"])


def user_kinds(events: DataFrame, least: int = 3) -> DataFrame:
    """(user_id, kinds, n_kinds) whenever a user has shown ``least`` or more kinds of events; the set is kept as state."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        have = set(state.get[0].split("\t")) if state.exists else set()
        new = have | {k for b in batches for k in b["event_type"].dropna()}
        if new != have:
            state.update(("\t".join(sorted(new)),))
            if len(new) >= least:
                yield pd.DataFrame({"user_id": [key[0]], "kinds": [" ".join(sorted(new))], "n_kinds": [len(new)]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, kinds string, n_kinds int", "kinds string", "append", GroupStateTimeout.NoTimeout)


def answer_stream(asks: DataFrame, terms: DataFrame, transfer: DataFrame, path: str, checkpoint: str, top: int = 10) -> StreamingQuery:
    """Answers each micro batch of asks (query_id, pred_idx, attr, term) in one pass."""

    def answer(batch: DataFrame, number: int) -> None:
        search_onepass(batch, terms, transfer, top).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return asks.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

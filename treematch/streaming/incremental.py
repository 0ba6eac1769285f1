"""Stateful encoding: positions are given out as events arrive, and a document's own node follows when event time has passed its day.

What is kept of a user and day is one count. An event's position follows from its arrival in its document (events of one batch by time and id), so nothing is
held back and nothing is re-sent; consumers see an event's node at once and the day's node when the watermark closes it.
Documents are dealt to a fixed number of buckets, each one entry of the state store, so that Python is called for a bucket and not for a document.
"""

from __future__ import annotations

from collections.abc import Iterator
from uuid import uuid4

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treematch.runtime import ensure_checkpoint_dir
from treematch.streaming.sessions import DELAY, backfill, event_stream

#: Part of a running stream's state: it can't change between restarts.
BUCKETS = 256
DAY_MS = 86_400_000
NO_USER, NO_DAY = 1, 2


def encode_incrementally(events: DataFrame, delay: str = DELAY) -> DataFrame:
    """Element nodes of day > event for a stream of events (user_id, ts, event_id)."""
    day = F.unix_date(F.to_date("ts"))
    nulls = F.when(F.col("user_id").isNull(), NO_USER).otherwise(0) + F.when(day.isNull(), NO_DAY).otherwise(0)
    rows = events.select("user_id", "ts", "event_id").withWatermark("ts", delay).select(
        F.pmod(F.xxhash64("user_id", day), F.lit(BUCKETS)).alias("bucket"), nulls.cast("long").alias("nulls"), F.coalesce(F.col("user_id").cast("long"), F.lit(0)).alias("user"),
        F.coalesce(day.cast("long"), F.lit(0)).alias("day"), "ts", F.coalesce(F.col("event_id").cast("long"), F.lit((1 << 63) - 1)).alias("event"), F.col("event_id").cast("string").alias("node_key"),
    )
    document = ["nulls", "user", "day"]

    def step(key: tuple, batches: Iterator, state) -> Iterator:
        import pandas as pd

        # (nulls, user, day) -> events seen, of the bucket's open documents
        seen = {tuple(d): n for *d, n in zip(*state.get, strict=True)} if state.exists else {}
        fresh = {}
        if not state.hasTimedOut:
            pdf = pd.concat(list(batches)).sort_values([*document, "ts", "event"], ignore_index=True)
            columns = [pdf[c].to_numpy() for c in document]
            starts = np.concatenate([[0], np.flatnonzero(np.any([c[1:] != c[:-1] for c in columns], axis=0)) + 1])
            sizes = np.diff(np.append(starts, len(pdf)))
            docs = list(zip(*(c[starts].tolist() for c in columns), strict=True))
            base = np.array([seen.get(d, 0) for d in docs])
            begin = 2 + 4 * (np.arange(len(pdf)) + np.repeat(base - starts, sizes))
            yield pd.DataFrame({**{c: pdf[c] for c in document}, "level": np.int32(2), "begin": begin, "end": begin + 3, "node_key": pdf["node_key"]})
            fresh = dict(zip(docs, (base + sizes).tolist(), strict=True))
            seen |= fresh
        watermark = state.getCurrentWatermarkMs()
        # a document closes in a batch that brings none of its events
        closed = [d for d in seen if not d[0] & NO_DAY and (d[2] + 1) * DAY_MS < watermark and d not in fresh]
        if closed:
            own = dict(zip(document, np.array(closed).T, strict=True))
            yield pd.DataFrame({**own, "level": np.int32(1), "begin": 1, "end": [4 * seen.pop(d) + 2 for d in closed], "node_key": None})
        if not seen:
            state.remove()
            return
        state.update((*map(list, zip(*seen, strict=True)), list(seen.values())))
        ends = [(d[2] + 1) * DAY_MS for d in seen if not d[0] & NO_DAY]
        if ends:
            state.setTimeoutTimestamp(max(min(ends), watermark + 1))

    out = rows.groupBy("bucket").applyInPandasWithState(
        step, "nulls long, user long, day long, level int, begin long, end long, node_key string", "nulls array<long>, users array<long>, days array<long>, seen array<long>", "append", "EventTimeTimeout"
    )
    date = F.when(F.col("nulls").bitwiseAND(NO_DAY) == 0, F.date_from_unix_date(F.col("day").cast("int")))
    top = F.col("level") == 1
    return out.select(
        F.when(F.col("nulls").bitwiseAND(NO_USER) == 0, F.col("user")).alias("user_id"), date.alias("day"), F.when(top, "elem:day").otherwise("elem:event").alias("token"), "begin", "end", "level",
        F.when(top, 0).otherwise(1).cast("long").alias("parent_begin"), F.when(top, date.cast("string")).otherwise(F.col("node_key")).alias("node_key"),
    )


def incremental_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, day, event_id and position of every event, from a run over all events that are there now."""
    ensure_checkpoint_dir(spark)
    folder = f"{spark.sparkContext.getCheckpointDir()}/incremental-{uuid4().hex}"
    # in one trigger: files need not be in the order of their times
    out = backfill(encode_incrementally(event_stream(spark, sf_dir, None)), folder).filter("token = 'elem:event'")
    return out.select("user_id", F.col("day").cast("string").alias("day"), F.col("node_key").cast("long").alias("event_id"), "begin")

"""Event streams to documents: a user's day is a document, complete once the watermark has passed its end.

A tumbling window of a day collects a user's events; append mode emits it once, when no more of its events are accepted; later events are
late and dropped by the watermark. Emitted days are encoded (day > event with event_type and k) and can be matched batch by batch.
"""

from __future__ import annotations

from collections.abc import Callable
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treematch.operators import TreeIndex, twig_match
from treematch.runtime import ensure_checkpoint_dir
from treematch.sources.keyed import to_postings
from treematch.tree import QueryTree

DELAY, DAY = "1 hour", "1 day"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int | None = 1) -> DataFrame:
    """The events table as a stream of files; with None, all files that are there come in one trigger."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    reader = spark.readStream.schema(schema)
    reader = reader if files_per_trigger is None else reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def late_rows(run) -> int:
    """Rows that a running or finished query has dropped because they came behind the watermark."""
    return sum(s.get("numRowsDroppedByWatermark", 0) for p in run.recentProgress for s in p["stateOperators"])


def backfill(rows: DataFrame, folder: str) -> DataFrame:
    """What a run over all that is there now puts out, reread; it fails if the watermark dropped rows."""
    run = rows.writeStream.outputMode("append").option("checkpointLocation", f"{folder}/progress").trigger(availableNow=True).format("parquet").start(f"{folder}/rows")
    run.awaitTermination()
    if late := late_rows(run):
        raise RuntimeError(f"{late} rows came behind the watermark")
    return rows.sparkSession.read.schema(rows.schema).parquet(f"{folder}/rows")


def closed_days(events: DataFrame, delay: str = DELAY) -> DataFrame:
    """user_id, day, events (sorted by time and id) of every day that the watermark has closed; works on streams and batches."""
    rows = events.withWatermark("ts", delay) if events.isStreaming else events
    one = F.struct("ts", "event_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    days = rows.groupBy("user_id", F.window("ts", DAY).alias("w")).agg(F.array_sort(F.collect_list(one)).alias("events"))
    return days.select("user_id", F.to_date("w.start").alias("day"), "events")


def encode_days(days: DataFrame) -> DataFrame:
    """Postings of closed days; a document's id counts users and days together (user * 100000 + day number)."""
    doc = F.col("user_id") * 100000 + F.unix_date("day")
    # a day takes 1, each of its events 4 (open, two values, close)
    none = F.array().cast("array<array<string>>")
    size = 4 * F.size("events") + 2
    top = F.struct(F.lit("day").alias("tag"), F.lit(1).cast("long").alias("begin"), size.cast("long").alias("end"), F.lit(1).alias("level"), F.lit(0).cast("long").alias("parent_begin"), F.col("day").cast("string").alias("node_key"), none.alias("leaves"))

    def event(e, i):
        begin = (2 + 4 * i).cast("long")
        pairs = [F.array(F.lit(f"elem:{n}"), F.concat(F.lit(f"pair:{n}="), F.coalesce(e[n], F.lit("")))) for n in ("event_type", "k")]
        return F.struct(F.lit("event").alias("tag"), begin.alias("begin"), (begin + 3).alias("end"), F.lit(2).alias("level"), F.lit(1).cast("long").alias("parent_begin"), e["event_id"].cast("string").alias("node_key"), F.array(*pairs).alias("leaves"))

    rows = days.select(doc.cast("long").alias("doc_id"), F.explode(F.concat(F.array(top), F.transform("events", event))).alias("n")).select("doc_id", "n.*")
    return to_postings(rows)


def match_closed_days(days: DataFrame, q: QueryTree, sink: Callable[[DataFrame, int], None], checkpoint: str):
    """Start matching a stream of closed days batch by batch: `sink` gets the matches and the batch's number, once a batch."""

    def each(batch: DataFrame, number: int) -> None:
        sink(twig_match(TreeIndex(encode_days(batch)), q, strategy="kernel"), number)

    return days.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(each).trigger(availableNow=True).start()


def session_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, day, n_events and the day node's end for each day closed by a run over all events that are there now."""
    ensure_checkpoint_dir(spark)
    folder = f"{spark.sparkContext.getCheckpointDir()}/sessions-{uuid4().hex}"
    # in one trigger: files need not be in the order of their times
    done = backfill(closed_days(event_stream(spark, sf_dir, None)), folder)
    tops = encode_days(done).filter("token = 'elem:day'").select("doc_id", "end")
    keyed = done.select("user_id", "day", F.size("events").cast("long").alias("n_events"), (F.col("user_id") * 100000 + F.unix_date("day")).alias("doc_id"))
    return keyed.join(tops, "doc_id").select("user_id", F.col("day").cast("string").alias("day"), "n_events", "end")

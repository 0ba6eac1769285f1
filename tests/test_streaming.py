from __future__ import annotations

import pandas as pd
import pytest
from pyspark.sql import functions as F

from treematch.streaming import closed_days, encode_incrementally, late_rows
from treematch.streaming.incremental import BUCKETS, incremental_documents
from treematch.streaming.sessions import backfill, event_stream, session_documents

SF = "/root/testdata/sf0.001"


def drain(df, out, mark):
    run = df.writeStream.outputMode("append").option("checkpointLocation", mark).trigger(availableNow=True).format("parquet").start(out)
    run.awaitTermination()
    return run


def shuffled(spark, folder, order):
    """The events as several files, written one at a time in the given order of their time."""
    events = spark.read.parquet(f"{SF}/events.parquet").orderBy(order).toPandas()
    folder.mkdir()
    n = len(events) // 4 + 1
    for i in range(4):
        events.iloc[i * n : (i + 1) * n].to_parquet(folder / f"{i}.parquet", coerce_timestamps="us", allow_truncated_timestamps=True)
    schema = spark.read.parquet(str(folder)).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(folder)).withColumn("ts", F.col("ts").cast("timestamp"))


def test_incremental_encoding(spark, tmp_path):
    total = spark.read.parquet(f"{SF}/events.parquet").count()
    drain(encode_incrementally(shuffled(spark, tmp_path / "in", F.col("ts"))), str(tmp_path / "out"), str(tmp_path / "mark"))
    out = spark.read.parquet(str(tmp_path / "out")).toPandas()
    inside = out[out.token == "elem:event"]
    assert len(inside) == total
    assert not inside.duplicated(["user_id", "day", "begin"]).any()
    days = out[out.token == "elem:day"]
    assert len(days) > 0
    for d in days.itertuples():
        own = inside[(inside.user_id == d.user_id) & (inside.day == d.day)]
        assert sorted(own.begin) == list(range(2, 2 + 4 * len(own), 4))
        assert d.end == own.end.max() + 1


def test_incremental_state_is_kept_by_bucket(spark, tmp_path):
    """Python is called for a bucket of documents, over several batches, and rows without a user are a document of their day like others."""
    days = [f"2024-01-{d:02}" for d in range(1, 5)]
    rows = pd.DataFrame({"event_id": range(4000)})
    rows["user_id"] = (rows.event_id % 400).astype("Int64").replace(0, pd.NA)
    rows["ts"] = pd.to_datetime([days[e // 1000] for e in rows.event_id]) + pd.to_timedelta(rows.event_id % 1000, unit="s")
    (tmp_path / "in").mkdir()
    for i in range(4):
        rows.iloc[1000 * i : 1000 * (i + 1)].to_parquet(tmp_path / "in" / f"{i}.parquet", coerce_timestamps="us", allow_truncated_timestamps=True)
    stream = spark.readStream.schema("user_id long, ts timestamp, event_id long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    run = drain(encode_incrementally(stream), str(tmp_path / "out"), str(tmp_path / "mark"))
    assert max(s["numRowsTotal"] for p in run.recentProgress for s in p["stateOperators"]) <= BUCKETS
    out = spark.read.parquet(str(tmp_path / "out"))
    events = out.filter("token = 'elem:event'")
    assert events.count() == events.select("node_key").distinct().count() == 4000
    by = {(r.user_id, str(r.day)): (r.n, r.last) for r in events.groupBy("user_id", "day").agg(F.count("*").alias("n"), F.max("end").alias("last")).collect()}
    assert len(by) == 1600 and (None, days[0]) in by and all(last == 4 * n + 1 for n, last in by.values())
    closed = out.filter("token = 'elem:day'").collect()
    assert len(closed) == len({(r.user_id, r.day) for r in closed}) >= 800
    assert all(r.end == by[r.user_id, str(r.day)][1] + 1 and r.node_key == str(r.day) for r in closed)


def test_late_events_are_dropped_and_counted(spark, tmp_path):
    run = drain(closed_days(shuffled(spark, tmp_path / "in", F.col("ts").desc())), str(tmp_path / "out"), str(tmp_path / "mark"))
    assert late_rows(run) > 0
    on_time = drain(closed_days(event_stream(spark, SF)), str(tmp_path / "out2"), str(tmp_path / "mark2"))
    assert late_rows(on_time) == 0


def test_queries_are_whole_on_files_in_any_order(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    events.repartition(4, "event_id").write.parquet(f"{tmp_path}/events.parquet")
    for run in (incremental_documents, session_documents):
        assert sorted(map(tuple, run(spark, str(tmp_path)).collect())) == sorted(map(tuple, run(spark, SF).collect()))
    assert incremental_documents(spark, str(tmp_path)).count() == events.count()


def test_backfill_fails_on_late_rows(spark, tmp_path):
    with pytest.raises(RuntimeError, match="behind the watermark"):
        backfill(closed_days(shuffled(spark, tmp_path / "in", F.col("ts").desc())), str(tmp_path / "out"))

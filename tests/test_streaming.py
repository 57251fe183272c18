"""Streams give the batch answer, drop late rows and repeats, and survive a restart."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import functions as F

from label_resolver.functions import text
from label_resolver.plans import workloads
from label_resolver.streaming import stream


def _stream(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.repartitionByRange(3, "ts").sortWithinPartitions("ts").write.parquet(str(tmp_path / "events"))
    s = stream.event_stream(spark, str(tmp_path / "events"), events.schema)
    attrs = F.from_json("props", "map<string,string>")
    return s.withColumn("title_key", text.key_of(text.token_set(F.concat_ws(" ", "event_type", F.concat(F.lit("k"), text.attr(attrs, "k"))))))


def _run(df, name, tmp_path, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"cp-{name}")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


def test_stream_equals_batch(spark, sf, tmp_path):
    load = workloads.w9(spark, sf)
    keys = load.labels.select("label_key", "entity_id").persist()
    s = _stream(spark, sf, tmp_path)
    _run(stream.resolve_stream(s, keys).select("event_id", "entity_id"), "resolved", tmp_path)
    batch = workloads.events(spark, sf).withColumn("title_key", text.key_of(text.token_set("title"))).join(keys.withColumnRenamed("label_key", "title_key"), "title_key", "left")
    key = lambda d: sorted((r.event_id, r.entity_id or 0) for r in d.collect())
    assert key(spark.table("resolved")) == key(batch)
    counted = stream.entity_counts(stream.resolve_stream(s, keys).filter("entity_id is not null"), "tumbling")
    _run(counted, "daily", tmp_path, "complete")
    want = stream.entity_counts(batch.filter("entity_id is not null"), "tumbling")
    rows = lambda d: sorted((r.start, r.entity_id, r.n) for r in d.collect())
    assert rows(spark.table("daily")) == rows(want)
    _run(stream.cluster_state(stream.resolve_stream(s, keys).filter("entity_id is not null").select("entity_id")), "grown", tmp_path, "update")
    last = {r.entity_id: r.n for r in spark.table("grown").groupBy("entity_id").agg(F.max("n").alias("n")).collect()}
    assert last == {r.entity_id: r["count"] for r in batch.filter("entity_id is not null").groupBy("entity_id").count().collect()}
    q = stream.resolve_batches(s, lambda b: b.select("event_id", "title_key"), str(tmp_path / "out"), str(tmp_path / "cp-out"))
    q.awaitTermination(120)
    again = stream.resolve_batches(s, lambda b: b.select("event_id", "title_key"), str(tmp_path / "out"), str(tmp_path / "cp-out"))
    again.awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "out")).count() == batch.count()


def test_late_rows_and_repeats(spark, tmp_path):
    t = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    schema = "event_id long, ts timestamp, entity_id long"
    for i, rows in enumerate([[(1, t(1), 7), (1, t(1), 7), (2, t(20), 7)], [(3, t(2), 7), (4, t(21), 7)], [(5, t(23), 7)]]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        (tmp_path / f"{i}").touch()
    s = stream.event_stream(spark, str(tmp_path / "in"), schema, 1)
    _run(stream.dedup(s.select("event_id", "ts"), ["event_id"]), "once", tmp_path)
    got = [r.event_id for r in spark.table("once").collect()]
    assert sorted(set(got)) == sorted(got) and 1 in got and 5 in got


def test_as_of_and_gaps(spark):
    t = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    ev = spark.createDataFrame([(1, "a", t(1), 9), (2, "a", t(3), 9), (3, "b", t(3, 5), 9), (4, "a", t(3, 5), 9)], "event_id long, title_key string, ts timestamp, entity_id long")
    versions = spark.createDataFrame([("a", t(0), 10), ("a", t(2), 11)], "title_key string, valid_from timestamp, entity_id long")
    got = {r.event_id: r.entity_id for r in stream.resolve_as_of(ev.drop("entity_id"), versions).collect()}
    assert got == {1: 10, 2: 11, 3: None, 4: 11}
    assert sorted((r.left_id, r.right_id) for r in stream.co_events(ev).collect()) == [(2, 3), (2, 4), (3, 4)]
    assert sorted(stream.entity_counts(ev, "session").collect()[i].n for i in range(2)) == [1, 3]

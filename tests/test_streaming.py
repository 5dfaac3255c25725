from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from cohesion.plans.index import build_index
from cohesion.streaming import events as ev
from cohesion.streaming import maintenance as sm
from tests import graphs

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Events in three files by time."""
    path = f"file://{tmp_path_factory.mktemp('events')}/in"
    rows = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for part in range(3):
        rows.where((F.dayofmonth("ts") > 10 * part) & (F.dayofmonth("ts") <= (10 * part + 10 if part < 2 else 31))).coalesce(1).write.mode("append").parquet(path)
    return path


def run(spark, df, mode, name):
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def test_tumbling_counts_match_a_batch(spark, folder):
    stream = ev.event_edges(ev.event_stream(spark, folder))
    batch = ev.event_edges(spark.read.schema(ev.EVENTS).parquet(folder))
    out = run(spark, ev.tumbling_degree(stream), "complete", "tumbling")
    whole = batch.groupBy("u", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select("u", F.col("w.start").alias("start"), "n")
    assert {tuple(r) for r in out.collect()} <= {tuple(r) for r in whole.collect()} and out.count() > 0
    assert run(spark, ev.sliding_degree(stream), "complete", "sliding").count() > out.count()
    assert run(spark, ev.sessions(stream), "append", "sessions").count() > 0


def test_dedup_and_static_join(spark, folder):
    stream = ev.event_edges(ev.event_stream(spark, folder))
    once = run(spark, ev.first_arrivals(stream, "40 days"), "append", "once").select("u", "v")
    assert once.count() == once.distinct().count() > 0
    index = build_index(ev.event_edges(spark.read.schema(ev.EVENTS).parquet(folder)).select("u", "v"))
    joined = run(spark, ev.with_locator(stream, index.members), "append", "located")
    assert joined.count() > 0 and joined.where("entries < 1").count() == 0


def test_stream_stream_join(spark, folder):
    stream = ev.event_stream(spark, folder)
    out = run(spark, ev.followed(stream.where("event_type = 'click'"), stream.where("event_type = 'purchase'"), "48 hours"), "append", "followed")
    assert out.where("buy_ts < click_ts").count() == 0


def test_running_degree(spark, folder):
    out = run(spark, ev.running_degree(ev.event_edges(ev.event_stream(spark, folder)), "60 days"), "update", "running")
    exact = ev.event_edges(spark.read.schema(ev.EVENTS).parquet(folder)).groupBy("u").agg(F.countDistinct("v").alias("n"))
    assert {tuple(r) for r in out.groupBy("u").agg(F.max("n").alias("n")).collect()} == {tuple(r) for r in exact.collect()}


def test_streaming_maintenance_equals_rebuild(spark, tmp_path):
    edges = graphs.blocks(5)
    half = len(edges) // 2
    path = f"file://{tmp_path}"
    steps = [[(u, v, "+", 1) for u, v in edges[:half]], [(u, v, "+", 2) for u, v in edges[half:]] + [(*edges[0], "-", 2)], [(*edges[0], "+", 3), (*edges[1], "-", 3)]]
    for step in steps:
        spark.createDataFrame(step, "u long, v long, op string, ts long").coalesce(1).write.mode("append").parquet(f"{path}/changes")
        stream = spark.readStream.schema("u long, v long, op string, ts long").parquet(f"{path}/changes")
        sm.stream_updates(stream, f"{path}/index", f"{path}/checkpoint").awaitTermination()
    final = build_index(spark.createDataFrame([e for e in edges if e != edges[1]], "u long, v long"))
    found = sm.latest(spark, f"{path}/index")
    assert {tuple(r) for r in found.members.select("vid", "node_id", "gamma", "bar").collect()} == {tuple(r) for r in final.members.select("vid", "node_id", "gamma", "bar").collect()}
    assert sm.versions(spark, f"{path}/index") == [1, 2, 3]

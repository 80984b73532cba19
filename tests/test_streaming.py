"""Streams against batches."""

import pytest
from pyspark.sql import functions as F

from typedcom.operators.dynamic import window_changes
from typedcom.operators.search import search_local_indexed
from typedcom.rules import RuleSet
from typedcom.sources import builders as bd
from typedcom.streaming import stream as st
from typedcom.workloads import changed, gen_changes

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


@pytest.fixture()
def hours(spark, sf, tmp_path):
    """Events in a few files, in order of time."""
    e = bd.read(spark, sf, "events").where("event_type = 'purchase'").orderBy("ts").limit(60).toPandas()
    for k in range(0, len(e), 20):
        spark.createDataFrame(e.iloc[k : k + 20], st.EVENTS).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return str(tmp_path / "in"), spark.createDataFrame(e, st.EVENTS)


def test_windowed_activity_stream(spark, hours, tmp_path):
    folder, batch = hours
    q = st.windowed_activity(st.events_stream(spark, folder), "tumbling", late="1 hour").writeStream.outputMode("complete").format("memory").queryName("activity").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    want = sorted(map(tuple, st.windowed_activity(batch).collect()), key=str)
    assert sorted(map(tuple, spark.table("activity").collect()), key=str) == want


def test_edge_windows_by_keyed_state(spark, hours, tmp_path):
    folder, batch = hours
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    try:
        s = st.stream_window_changes(st.user_key_edges(st.events_stream(spark, folder, 100)), 86_400)
        q = s.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp2")).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    got = {tuple(r) for r in spark.read.parquet(str(tmp_path / "out")).select("op", "src", "dst", "t").collect()}
    want = {tuple(r) for r in window_changes(st.user_key_edges(batch), 86_400).select("op", "src", "dst", F.unix_micros("ts")).collect()}
    assert {x for x in got if x[0] == "add"} == {x for x in want if x[0] == "add"}
    assert {x for x in got if x[0] == "del"} <= {x for x in want if x[0] == "del"}  # the last ones wait for the watermark


def test_searches_kept_under_a_stream(spark, sf, tmp_path):
    g = bd.copurchase(spark, sf, 3).saved()
    s = RuleSet.of("ECONOMY>LARGE 1, LARGE>ECONOMY 1, MEDIUM>LARGE 1")
    ch = gen_changes(g, 0.2, 1)
    ch.coalesce(1).write.parquet(str(tmp_path / "changes"))
    queries = g.vertices.orderBy("id").limit(5).select(F.col("key").alias("query_id"), F.col("id").alias("q"))
    seen = []
    q = st.stream_search(spark.readStream.schema("op string, src long, dst long").parquet(str(tmp_path / "changes")), g, s, queries, lambda df, i: seen.append((i, {r["q"]: (r["status"], tuple(r["members"])) for r in df.collect()})), str(tmp_path / "cp3"))
    q.awaitTermination()
    want = {r["q"]: (r["status"], tuple(r["members"])) for r in search_local_indexed(changed(g, ch), s, queries).collect()}
    assert seen[-1][1] == want


def test_sliding_window_of_edges(spark):
    rows = spark.createDataFrame([(1, 2, 0), (1, 2, 5), (1, 2, 30), (3, 4, 7)], "src long, dst long, s long").select("src", "dst", F.timestamp_seconds("s").alias("ts"))
    got = sorted((r["op"], r["src"], r["t"]) for r in window_changes(rows, 10).withColumn("t", F.unix_seconds("ts")).collect())
    assert got == [("add", 1, 0), ("add", 1, 30), ("add", 3, 7), ("del", 1, 15), ("del", 1, 40), ("del", 3, 17)]

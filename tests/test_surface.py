"""Streams, table functions, the data source and the registry."""

import pandas as pd
import pytest
from pyspark.sql import functions as F

from frontier.functions import tables as functions
from frontier.plans import catalogue
from frontier.sources import datasource, generators
from frontier.sources.tables import GRAPHS
from frontier.streaming import growing, windows


@pytest.fixture(scope="module")
def feed(spark, sf, tmp_path_factory):
    """The events as six files in the order of their times."""
    path = str(tmp_path_factory.mktemp("feed"))
    events = windows.events(spark, sf)
    places = [r["at"] for r in events.select("at").orderBy("at").collect()]
    cuts = [places[len(places) * i // 6] for i in range(1, 6)]
    low = None
    for i, high in enumerate([*cuts, None]):
        part = events if low is None else events.where(F.col("at") >= low)
        part = part if high is None else part.where(F.col("at") < high)
        part.coalesce(1).write.mode("append").parquet(path)
        low = high
    return path, events


def drained(query):
    query.processAllAvailable()
    query.stop()


def test_windows_stream_as_they_batch(spark, feed, tmp_path):
    path, events = feed
    stream = growing.late_dropped(growing.event_stream(spark, path, events.schema, 2), "400 days")
    for name, f in (("tumbling", windows.tumbling), ("sliding", windows.sliding), ("sessions", windows.sessions)):
        out = f(stream).writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", f"{tmp_path}/{name}").start()
        drained(out)
        assert spark.table(name).exceptAll(f(events)).isEmpty() and f(events).exceptAll(spark.table(name)).isEmpty()


def test_late_rows_are_dropped(spark, tmp_path):
    rows = lambda ids, day: spark.createDataFrame([(i, 1, "x", 1, day) for i in ids], "event_id long, user_id long, event_type string, k long, at string").withColumn("at", F.to_timestamp("at"))
    path = f"{tmp_path}/late"
    out = windows.tumbling(growing.late_dropped(growing.event_stream(spark, _made(path, rows([1, 2], "2024-01-10 00:00:00")), rows([1], "2024-01-10").schema), "1 day"))
    query = out.writeStream.format("memory").queryName("late").outputMode("update").option("checkpointLocation", f"{tmp_path}/c").start()
    query.processAllAvailable()
    rows([3], "2024-01-20 00:00:00").write.mode("append").parquet(path)
    query.processAllAvailable()
    rows([4], "2024-01-01 00:00:00").write.mode("append").parquet(path)
    query.processAllAvailable()
    dropped = sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    query.stop()
    assert dropped == 1


def _made(path, df):
    df.write.parquet(path)
    return path


def test_growing_search_equals_a_fresh_one(spark, feed, tmp_path):
    path, events = feed
    n = 1000
    edges = events.where("k is not null").select(F.col("user_id").alias("src"), (F.col("k") + n).alias("dst"), "at")
    two_way = edges.select("src", "dst").union(edges.select("dst", "src")).distinct()
    root = two_way.agg(F.min("src")).first()[0]
    grown = growing.GrowingSearch(spark, f"{tmp_path}/grown", root)
    parts = two_way.withColumn("part", F.pmod(F.hash("src", "dst"), F.lit(3)))
    for number in (0, 1, 1, 2):  # batch 1 comes twice, as after a failure
        grown.take(parts.where(F.col("part") == number), number)
        assert grown.levels().exceptAll(grown.again()).isEmpty() and grown.again().exceptAll(grown.levels()).isEmpty()
    # A restart knows all batches; an empty batch and null ends change nothing.
    anew = growing.GrowingSearch(spark, f"{tmp_path}/grown", root)
    assert anew.levels().count() == grown.levels().count() > 1
    anew.take(parts.where("part < 0"), 3)
    anew.take(spark.createDataFrame([(None, 1), (1, None)], "src long, dst long"), 4)
    assert anew.levels().exceptAll(grown.again()).isEmpty() and grown.again().exceptAll(anew.levels()).isEmpty()


def test_next_event_sorts_all_frames_of_a_user():
    class Value:
        kept = None
        exists = lambda self: self.kept is not None
        get = lambda self: self.kept

        def update(self, value):
            self.kept = value

    processor = growing.NextEvent()
    processor.last = Value()
    frames = [pd.DataFrame({"at": [5, 1], "event_id": [50, 10]}), pd.DataFrame({"at": [3], "event_id": [30]})]
    got = pd.concat(processor.handleInputRows((1,), iter(frames), None))
    assert got.values.tolist() == [[10, 30], [30, 50]]
    got = pd.concat(processor.handleInputRows((1,), iter([pd.DataFrame({"at": [9], "event_id": [90]})]), None))
    assert got.values.tolist() == [[50, 90]]


def test_deduplicated_edges(spark, feed, tmp_path):
    path, events = feed
    stream = growing.event_stream(spark, path, events.schema)
    query = growing.new_edges(stream, "400 days").writeStream.format("memory").queryName("fresh").option("checkpointLocation", f"{tmp_path}/d").start()
    drained(query)
    want = events.where("k is not null").select(F.col("user_id").alias("src"), F.col("k").alias("dst")).distinct()
    assert spark.table("fresh").count() == want.count()


def test_stateful_event_edges(spark, sf, feed, tmp_path):
    path, events = feed
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        query = growing.event_edges(growing.event_stream(spark, path, events.schema)).writeStream.format("memory").queryName("chain").outputMode("append").option("checkpointLocation", f"{tmp_path}/s").start()
        drained(query)
        want = GRAPHS["event_chain"][0](spark, sf).select("src", "dst")
        assert spark.table("chain").exceptAll(want).isEmpty() and want.exceptAll(spark.table("chain")).isEmpty()
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_table_function(spark, sf):
    functions.register(spark)
    GRAPHS["conv_chain"][0](spark, sf).createOrReplaceTempView("chats")
    got = spark.sql("SELECT * FROM bfs_tvf(TABLE(chats) PARTITION BY graph_id)")
    assert got.where("level = 0").count() == spark.table("chats").select("graph_id").distinct().count()
    assert spark.sql("SELECT damped(2) AS w").first()["w"] == 0.25


def test_data_source(spark):
    datasource.register(spark)
    own = spark.read.format("frontier_graph").option("n", 60).option("d", 3).load()
    assert own.exceptAll(generators.uniform(spark, 60, 3)).isEmpty() and own.count() == 180
    grid = spark.read.format("frontier_graph").option("kind", "grid16").option("n", 36).load()
    assert grid.exceptAll(generators.grid(spark, 6, 16)).isEmpty()


def test_registry():
    import __spark_entry__ as entry

    names = entry.queries()
    assert set(entry.oracle_sql()) <= set(names) and set(catalogue.queries()) <= set(names)

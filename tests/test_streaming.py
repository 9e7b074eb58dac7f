"""Streams give what their batch twins give."""

from pyspark.sql import functions as F

from treesim.operators import bounds, search
from treesim.sources.synthetic import Shape, synthetic_trees
from treesim.streaming import streams


def written(df, tmp_path, name, parts=3):
    df.repartition(parts).write.parquet(f"{tmp_path}/{name}")
    return f"{tmp_path}/{name}"


def test_match_and_index_streams(spark, tmp_path):
    trees = synthetic_trees(spark, Shape(size=10, labels=3), 40, 4).cache()
    index = bounds.profiles(trees).cache()
    path = written(trees.filter("tree_id % 4 = 0"), tmp_path, "arrivals")
    found = []
    arrivals = spark.readStream.schema(trees.schema).option("maxFilesPerTrigger", 1).parquet(path)
    q = streams.match_stream(arrivals, index, 2, lambda df, i: found.extend(map(tuple, df.collect()))).option("checkpointLocation", f"{tmp_path}/c1").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted(found) == sorted(map(tuple, search.range_search(index.filter("tree_id % 4 = 0"), index, 2).collect()))

    q = streams.append_stream(arrivals, f"{tmp_path}/index").option("checkpointLocation", f"{tmp_path}/c2").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.read.parquet(f"{tmp_path}/index").select("tree_id").distinct().count() == 10


def test_standing_queries(spark):
    trees = synthetic_trees(spark, Shape(size=8, labels=3), 30, 3).cache()
    index = bounds.profiles(trees)
    asked = index.filter("tree_id in (0, 11)")
    state = None
    for part in range(3):
        state = streams.merge_nearest(state, asked, trees.filter(F.col("tree_id") % 3 == part), 4)
    assert sorted(map(tuple, state.select("query_id", "tree_id", "dist").collect())) == sorted(map(tuple, search.sequential_knn(asked, index, 4).select("query_id", "tree_id", "dist").collect()))


def test_session_trees_and_late_events(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    batch = streams.session_trees(events)
    islands = streams.sessions_batch(events)
    assert batch.count() == islands.count() and batch.agg(F.sum("n")).first()[0] == events.count() + islands.count()
    path = written(events.orderBy("ts"), tmp_path, "events", 1)
    far = events.limit(1).withColumn("ts", F.lit("2030-01-01").cast("timestamp"))
    far.write.mode("append").parquet(path)
    stream = spark.readStream.schema(events.schema).parquet(path)
    found = []

    def run():
        sink = streams.session_trees(stream, late="1 hour").writeStream.foreachBatch(lambda df, i: found.extend(df.collect())).outputMode("append")
        sink.option("checkpointLocation", f"{tmp_path}/c3").trigger(availableNow=True).start().awaitTermination()

    run()
    assert len(found) == batch.count()
    assert sorted(r.n for r in found) == sorted(r.n for r in batch.collect())
    found.clear()
    far.withColumn("ts", F.lit("2024-01-01").cast("timestamp")).write.mode("append").parquet(path)  # behind the watermark
    run()  # goes on from the checkpoint
    assert not found


def test_repeats_are_dropped(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    path = written(events.union(events), tmp_path, "twice")
    once = streams.drop_repeats(spark.readStream.schema(events.schema).parquet(path))
    q = once.writeStream.format("memory").queryName("once").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("once").count() == events.count()


def test_windows_and_intervals(spark, small):
    events = spark.read.parquet(f"{small}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    assert streams.windowed_counts(events).agg(F.sum("cnt")).first()[0] == events.count()
    assert streams.windowed_counts(events, "1 day", "6 hours").agg(F.sum("cnt")).first()[0] == 4 * events.count()
    a, b = events.filter("event_type = 'view'").alias("a"), events.filter("event_type = 'purchase'").alias("b")
    want = a.join(b, F.expr("a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour")).count()
    assert streams.follow_ups(events).count() == want

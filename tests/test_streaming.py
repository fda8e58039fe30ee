from pyspark.sql import functions as F

from intervalcube.plans import cubing
from intervalcube.plans.leaves import build_leaves
from intervalcube.spec import CubeSpec, Measure
from intervalcube.streaming import live

SPEC = CubeSpec(("user_id", "event_type"), (Measure("sum", "cents"),), order="given", resolved=True)


def parts(spark, sf, folder):
    events = spark.read.parquet(f"{sf}/events.parquet").select("user_id", "event_type", F.round(F.col("value") * 100).cast("long").alias("cents"), "ts", "event_id")
    for k in range(3):
        events.where(F.col("event_id") % 3 == k).coalesce(1).write.parquet(f"{folder}/part{k}")
    return events, spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(folder))


def test_stream_equals_batch(spark, sf, tmp_path):
    events, stream = parts(spark, sf, tmp_path / "in")
    live.stream_cube(stream, SPEC, f"{tmp_path}/cube", f"{tmp_path}/at").awaitTermination()
    got = live.latest_cube(spark, f"{tmp_path}/cube", SPEC).table()
    want = cubing.interval_cube(events, SPEC)
    assert sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))
    live.stream_leaves(stream, SPEC, f"{tmp_path}/rows", f"{tmp_path}/leaves").awaitTermination()
    now = live.streamed_leaves(spark, f"{tmp_path}/rows", SPEC)
    assert sorted(map(repr, now.collect())) == sorted(map(repr, build_leaves(events, SPEC).collect()))
    # three batches: a leaf is written again only by a batch that changes it
    assert now.count() <= spark.read.parquet(f"{tmp_path}/rows").count() <= events.selectExpr("event_id % 3", "user_id", "event_type").distinct().count()


def test_state_windows_and_late_rows(spark, sf, tmp_path):
    events, stream = parts(spark, sf, tmp_path / "in")
    query = live.stateful_tries(stream, CubeSpec(("event_type", "user_id"), order="given"), "event_type").writeStream.outputMode("update").format("memory").queryName("tries").option("checkpointLocation", f"{tmp_path}/tries").trigger(availableNow=True).start()
    query.awaitTermination()
    last = {r["event_type"]: r["n"] for r in spark.table("tries").groupBy("event_type").agg(F.max("n_tuples").alias("n")).collect()}
    assert last == {r["event_type"]: r["count"] for r in events.groupBy("event_type").count().collect()}
    rows = spark.createDataFrame([("a", None), ("a", "None"), ("a", "x"), (None, "x")], "k string, v string")
    rows.write.parquet(f"{tmp_path}/odd")
    odd = live.stateful_tries(spark.readStream.schema(rows.schema).parquet(f"{tmp_path}/odd"), CubeSpec(("k", "v"), order="given"), "k")
    odd.writeStream.outputMode("update").format("memory").queryName("odd").option("checkpointLocation", f"{tmp_path}/odd-at").trigger(availableNow=True).start().awaitTermination()
    assert {(r["k"], r["leaves"], r["n_tuples"]) for r in spark.table("odd").collect()} == {("a", 3, 3), (None, 1, 1)}
    assert live.stateful_tries(stream, CubeSpec(("event_type", "user_id"), order="given"), "event_type", idle="1 hour").isStreaming
    query = live.windowed_leaves(stream, SPEC, "ts", "1 day", "40 days").writeStream.outputMode("update").format("memory").queryName("win").option("checkpointLocation", f"{tmp_path}/win").trigger(availableNow=True).start()
    query.awaitTermination()
    total = spark.table("win").groupBy("window_start", "user_id", "event_type").agg(F.max("n_tuples").alias("n")).agg(F.sum("n")).first()[0]
    assert total == events.count()
    assert live.distinct_events(stream, "event_id", "ts", "1 day").isStreaming and live.with_table(stream, events.select("user_id").distinct(), "user_id").isStreaming
    assert live.pairs_within(stream, stream, "user_id", "ts", 60, "1 hour").isStreaming
    assert not live.windowed_cube(events, SPEC, "ts", "10 days", "5 days").isEmpty()

import glob

from conftest import SF, rows
from pyspark.sql import functions as F

from coreforest.operators import coreness, forest, graph
from coreforest.streaming import coactivity


def _replay(spark, tmp_path, parts=3):
    events = spark.read.parquet(f"{SF}/events.parquet").select("event_id", "ts", "user_id", "event_type")
    bounds = events.selectExpr(*[f"percentile_approx(unix_timestamp(cast(ts AS timestamp)), {i / parts})" for i in range(1, parts)]).first()
    cut = [0, *bounds, 1 << 40]
    for i in range(parts):
        at = F.unix_timestamp(F.col("ts").cast("timestamp"))
        events.where((at >= cut[i]) & (at < cut[i + 1])).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
    assert len(glob.glob(str(tmp_path / "events" / "*.parquet"))) == parts
    return events, str(tmp_path / "events")


def test_replay_equals_batch(spark, tmp_path):
    events, path = _replay(spark, tmp_path)
    stream = coactivity.pairs(coactivity.windows(coactivity.source(spark, path, events.schema), watermark="400 days"))
    refresher = coactivity.Refresher()
    q = stream.writeStream.foreachBatch(refresher).outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    batch = graph.normalise(coactivity.pairs(coactivity.windows(events.withColumn("ts", F.col("ts").cast("timestamp")))).select("u", "v"))
    assert rows(refresher.edges.select("u", "v")) == rows(batch)
    want = coreness.kernel(batch)
    assert rows(refresher.cores.select("v", "c")) == rows(want)
    assert rows(refresher.forest[0].select("pivot", "k", "parent")) == rows(forest.build(batch, want)[0].select("pivot", "k", "parent"))


def test_late_rows_are_dropped(spark, tmp_path):
    base = spark.createDataFrame([(1, "2024-01-01 10:00:00", 1, "a"), (2, "2024-01-01 10:10:00", 2, "a")], "event_id long, ts string, user_id long, event_type string").withColumn("ts", F.to_timestamp("ts").cast("timestamp_ntz"))
    later = base.withColumn("ts", F.col("ts") + F.expr("interval 10 hours"))
    late = base.withColumn("user_id", F.col("user_id") + 10)
    latest = later.withColumn("ts", F.col("ts") + F.expr("interval 1 hour"))  # late rows are judged by the last batch's watermark
    for df in (base, later, latest, late):
        df.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = coactivity.windows(coactivity.source(spark, str(tmp_path / "in"), base.schema))
    q = stream.writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    users = {u for r in spark.sql("SELECT users FROM late").collect() for u in r.users}
    assert users == {1, 2}


def test_running_degrees(spark, tmp_path):
    for pairs in ([(1, 2), (2, 3)], [(1, 2), (1, 4)]):
        spark.createDataFrame(pairs, "u long, v long").coalesce(1).write.mode("append").parquet(str(tmp_path / "edges"))
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        edges = spark.readStream.schema("u long, v long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "edges"))
        q = coactivity.running_degrees(edges).writeStream.format("memory").queryName("degrees").outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    assert {r.v: r.deg for r in spark.sql("SELECT v, max(deg) AS deg FROM degrees GROUP BY v").collect()} == {1: 2, 2: 2, 3: 1, 4: 1}

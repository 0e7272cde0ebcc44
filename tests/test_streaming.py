from pyspark.sql import functions as F

from relrank.sources import logs
from relrank.streaming import workload

SF = "/root/testdata/sf0.001"


def test_replayed_log_gives_the_batch_result(spark, tmp_path):
    events = logs.log_events(spark, SF).orderBy("ts").coalesce(1)
    parts = events.withColumn("part", F.ntile(3).over(__import__("pyspark").sql.Window.orderBy("ts")))
    for i in (1, 2, 3):
        parts.filter(F.col("part") == i).drop("part").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = workload.read_log(spark, str(tmp_path / "in"), events.schema)
    out = str(tmp_path / "out")
    q = workload.windowed_rqf(stream, "1 day", "3650 days").writeStream.outputMode("complete").format("memory").queryName("rqf").option("checkpointLocation", str(tmp_path / "c1")).trigger(availableNow=True).start()
    q.awaitTermination()
    batch = {tuple(r) for r in workload.windowed_rqf(events, "1 day").collect()}
    assert {tuple(r) for r in spark.table("rqf").collect()} == batch
    # merged parts hold the same totals
    plain = stream.groupBy("attr", "val").agg(F.count("*").alias("rqf"))
    q = plain.writeStream.outputMode("complete").foreachBatch(lambda b, i: workload.merge_into(out)(b, 0)).option("checkpointLocation", str(tmp_path / "c2")).trigger(availableNow=True).start()
    q.awaitTermination()
    total = {r.val: r.rqf for r in workload.totals(spark, out).collect()}
    assert total == {r.val: r.n for r in events.groupBy("val").agg(F.count("*").alias("n")).collect()}


def test_sessions_and_decay(spark):
    e = logs.log_events(spark, SF)
    assert workload.sessions(e, "1 hour").agg(F.sum("n")).first()[0] == e.count()
    w = workload.windowed_rqf(e, "1 day")
    fresh, all_ = workload.decayed(w, "2024-02-01 00:00:00", 1.0).agg(F.sum("rqf")).first()[0], w.agg(F.sum("rqf")).first()[0]
    assert 0 < fresh < all_

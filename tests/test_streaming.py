"""Streams end in the state that a batch gives."""

from pyspark.sql import functions as F

from earlyfold.functions import combiners as C
from earlyfold.operators import physical
from earlyfold.plans import verify
from earlyfold.streaming import collapse as S

CS = (C.sum_of("value", "total"), C.count_rows())


def files(spark, sf, path, n=3):
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for i in range(n):
        e.where(F.col("event_id") % n == i).coalesce(1).write.mode("append").parquet(path)
    return e


def finished(writer):
    q = writer.trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None


def test_running_collapse_and_persisted_accumulator(spark, sf, tmp_path):
    e = files(spark, sf, f"{tmp_path}/in")
    want = physical.native(e, ["event_type"], CS)
    src = S.source(spark, f"{tmp_path}/in", e.schema)
    finished(S.running_collapse(src, ["event_type"], CS).writeStream.outputMode("complete").format("memory").queryName("running").option("checkpointLocation", f"{tmp_path}/c1"))
    assert verify.same_rows(spark.table("running"), want)
    finished(S.fold_batches(src, ["event_type"], CS, f"{tmp_path}/acc", f"{tmp_path}/c2"))
    assert verify.same_rows(S.accumulator(spark, f"{tmp_path}/acc", 2, ["event_type"], CS), want)


def test_windows_drop_late_rows_in_append_mode(spark, tmp_path):
    parts = [("a", "2024-01-01 00:10:00", 1.0)], [("a", "2024-01-03 00:00:00", 2.0)], [("a", "2024-01-01 00:20:00", 4.0)], [("a", "2024-01-05 00:00:00", 8.0)]

    def add(part):
        spark.createDataFrame(part, "k string, t string, value double").select("k", F.to_timestamp("t").alias("ts"), "value").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")

    add(parts[0])
    src = S.source(spark, f"{tmp_path}/in", spark.read.parquet(f"{tmp_path}/in").schema)
    out = S.windowed(src, ["k"], (C.sum_of("value", "total"),), "ts", delay="1 hour")
    q = out.writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", f"{tmp_path}/c").start()
    q.processAllAvailable()
    for part in parts[1:]:  # one batch each, so that the watermark moves between them
        add(part)
        q.processAllAvailable()
    q.stop()
    got = {str(r["window_start"])[:10]: r["total"] for r in spark.table("late").collect()}
    assert got.get("2024-01-01") == 1.0


def test_dedup_forgets_repeats(spark, sf, tmp_path):
    e = files(spark, sf, f"{tmp_path}/in", 2)
    files(spark, sf, f"{tmp_path}/in", 2)
    src = S.source(spark, f"{tmp_path}/in", e.schema)
    finished(S.dedup(src, ["event_id"], "ts", "60 days").writeStream.outputMode("append").format("memory").queryName("once").option("checkpointLocation", f"{tmp_path}/c"))
    assert spark.table("once").count() == e.count()


def test_user_state(spark, sf, tmp_path):
    e = files(spark, sf, f"{tmp_path}/in")
    src = S.source(spark, f"{tmp_path}/in", e.schema)
    finished(S.user_topk(src, "user_id", "value", 3).writeStream.outputMode("update").format("memory").queryName("best").option("checkpointLocation", f"{tmp_path}/c"))
    got = {}
    for r in spark.table("best").collect():
        got[r["user_id"]] = max(got.get(r["user_id"], []), r["best"])
    want = {r["user_id"]: r["b"] for r in e.groupBy("user_id").agg(F.slice(F.sort_array(F.collect_list("value"), False), 1, 3).alias("b")).collect()}
    assert got == want


def test_stream_stream_interval_join(spark, sf, tmp_path):
    e = files(spark, sf, f"{tmp_path}/in", 2)
    src = S.source(spark, f"{tmp_path}/in", e.schema)
    clicks = src.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t1"))
    errors = src.where("event_type = 'error'").select("user_id", F.col("event_id").alias("error"), F.col("ts").alias("t2"))
    finished(S.interval_join(clicks, errors, "user_id", "t1", "t2", "10 hours", "60 days").writeStream.outputMode("append").format("memory").queryName("pairs").option("checkpointLocation", f"{tmp_path}/c"))
    a, b = (e.where(f"event_type = '{k}'").select("user_id", F.col("event_id").alias(k), F.col("ts").alias(t)) for k, t in (("click", "t1"), ("error", "t2")))
    want = a.join(b, "user_id").where("t2 >= t1 AND t2 <= t1 + INTERVAL 10 HOURS").count()
    assert spark.table("pairs").count() == want

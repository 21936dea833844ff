"""Streams over the given events: what they give when all is read equals the batch result."""

from pyspark.sql import Window
from pyspark.sql import functions as F

from calltrees.plans import given
from calltrees.streaming import profiles

DIR = "/root/testdata/sf0.001"


def source(spark, tmp_path, n=2):
    events = spark.read.parquet(f"{DIR}/events.parquet").orderBy("ts")
    rows = events.count()
    ordered = events.withColumn("k", F.ntile(n).over(Window.orderBy("ts")))
    for i in range(1, n + 1):
        ordered.where(f"k = {i}").drop("k").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    return profiles.event_stream(spark, f"{tmp_path}/in"), rows


def drained(spark, df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return spark.table(name)


def test_windows_equal_batch(spark, tmp_path):
    stream, rows = source(spark, tmp_path)
    out = drained(spark, profiles.windowed(stream, "1 day", delay="30 days"), "by_day", "complete")
    assert out.agg(F.sum("samples")).first()[0] == rows
    batch = spark.read.parquet(f"{DIR}/events.parquet").groupBy(F.to_date("ts").alias("day"), "event_type").agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    got = {(str(r.start.date()), r.event_type): r.cents for r in out.collect()}
    assert got == {(str(r.day), r.event_type): r.cents for r in batch.collect()}


def test_session_paths_roll_up_to_the_batch_tree(spark, tmp_path):
    stream, rows = source(spark, tmp_path, 1)
    q = profiles.roll_up(profiles.session_paths(stream, delay="30 days"), f"file://{tmp_path}/sums", f"file://{tmp_path}/cp")
    q.awaitTermination(200)
    got = {r.path: (r.samples, r.cents) for r in profiles.rolled(spark, f"file://{tmp_path}/sums").select(F.concat_ws("/", "trail").alias("path"), "samples", "cents").collect()}
    batch = given.session_tree(spark, DIR).per_node().where("depth > 0").select(F.concat_ws("/", "trail").alias("path"), "samples", "cents").collect()
    assert got == {r.path: (r.samples, r.cents) for r in batch}


def test_repeated_events_count_once(spark, tmp_path):
    stream, rows = source(spark, tmp_path)
    spark.read.parquet(f"{tmp_path}/in").limit(50).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    out = drained(spark, profiles.deduplicated(stream, "60 days"), "once", "append")
    assert out.count() == rows

from pyspark.sql import functions as F

from paretoscope.plans.skyline import nested_loop
from paretoscope.sources.tables import read_stream, write_distribution
from paretoscope.spec import spec
from paretoscope.streaming import events as E
from paretoscope.streaming.skyline import by_key, insert_only


def _events(spark, sf, tmp_path, parts=3):
    e = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "user_id", "event_type", F.col("value").cast("double").alias("value"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.col("ts").cast("timestamp").alias("ts"))
    e.repartition(parts).write.parquet(str(tmp_path / "in"))
    return e


def test_insert_only_equals_batch(spark, sf, tmp_path):
    e = _events(spark, sf, tmp_path)
    s = spec("+value", "+us")
    stream = read_stream(spark, str(tmp_path / "in"), e.schema)
    q = insert_only(stream, s, str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).start()
    q.processAllAvailable()
    last = q.lastProgress["batchId"] if q.lastProgress else 2
    q.stop()
    found = max(int(p.name) for p in (tmp_path / "out").iterdir())
    got = spark.read.parquet(str(tmp_path / "out" / str(found)))
    assert last >= 2 and sorted(r.event_id for r in got.collect()) == sorted(r.event_id for r in nested_loop(e, s).collect())


def test_front_by_key_and_windows(spark, sf, tmp_path):
    e = _events(spark, sf, tmp_path)
    stream = read_stream(spark, str(tmp_path / "in"), e.schema)
    q = by_key(stream.withColumn("sec", F.col("us") / 1e6), "event_type", "value", "sec").writeStream.outputMode("update").format("memory").queryName("fronts").start()
    q.processAllAvailable()
    q.stop()
    best = {r["key"]: r["b"] for r in spark.sql("SELECT key, max(best) AS b FROM fronts GROUP BY key").collect()}
    assert best == {r["event_type"]: r["b"] for r in e.groupBy("event_type").agg(F.max("value").alias("b")).collect()}
    w = E.tumbling(stream, late="10000 days").writeStream.outputMode("complete").format("memory").queryName("counts").start()
    w.processAllAvailable()
    w.stop()
    assert spark.sql("SELECT sum(n) AS n FROM counts").first().n == e.count()


def test_persisted_distribution(spark, sf, tmp_path):
    df = spark.read.parquet(f"{sf}/part.parquet").select("p_partkey", "p_size", "p_retailprice")
    n = write_distribution(df, spec("-p_size", "-p_retailprice"), str(tmp_path / "d"), n=4)
    back = spark.read.parquet(str(tmp_path / "d"))
    assert n == 4 and back.count() == df.count() and back.select("pid").distinct().count() == 4


def test_timers_expire_keys_without_new_rows(spark, tmp_path):
    schema = "k string, v double, sec double, ts timestamp"
    for i, rows in enumerate(([("a", 1.0, 10.0), ("b", 5.0, 12.0)], [("b", 4.0, 100.0)], [("b", 3.0, 130.0)], [("b", 2.0, 140.0)])):
        spark.createDataFrame(rows, "k string, v double, sec double").withColumn("ts", F.timestamp_seconds("sec")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in" / str(i)))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in" / "*")).withWatermark("ts", "1 second")
    q = by_key(stream, "k", "v", "sec", 20, timers=True).writeStream.outputMode("update").format("memory").queryName("timed").start()
    q.processAllAvailable()
    q.stop()
    got = [(r["key"], r["front"]) for r in spark.sql("SELECT key, front FROM timed").collect()]
    assert ("a", 1) in got and ("a", 0) in got and got[-1][0] == "b"


def test_streams_over_whole_tables(spark, sf, tmp_path):
    e = _events(spark, sf, tmp_path, 4)
    stream = E.events(spark, str(tmp_path / "in"))
    twice = stream.unionByName(stream).select("event_id", "ts")
    assert E.finished(E.deduplicated(twice, ["event_id"], "10000 days"), "append", "d").count() == e.count()
    users = spark.range(3).withColumnRenamed("id", "u")
    static = E.finished(E.with_static(stream.select("event_id", "user_id"), users, "user_id", "u", "inner"), "append", "s")
    assert static.count() == e.where("user_id < 3").count()

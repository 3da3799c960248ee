"""Windows, deduplication and joins over event streams, and runs of a stream over a whole table."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder that the cluster shares; a local session without one gets a temporary folder."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="paretoscope-stream-")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def events(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A Parquet table, of one file or a folder, as a stream, its ts as a timestamp. The pattern lets the source take one file."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", "*.parquet")
    return reader.parquet(f"{path}*").withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(stream: DataFrame, width: str = "1 day", late: str = "2 days") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n"))


def sliding(stream: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "2 days") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, gap: str = "6 hours", late: str = "2 days") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame, keys: list[str], late: str = "2 days") -> DataFrame:
    """The first row of each key; a key is forgotten once the watermark has passed it."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def with_static(stream: DataFrame, table: DataFrame, key: str, other: str, how: str = "left") -> DataFrame:
    return stream.join(table, stream[key] == table[other], how)


def within(left: DataFrame, right: DataFrame, key: str, time: str, then: str, span: str, late: str = "2 days") -> DataFrame:
    """Pairs of two streams with equal keys whose times are at most a span apart; state goes as both watermarks pass."""
    a, b = left.withWatermark(time, late), right.withWatermark(then, late)
    return a.join(b, (a[key] == b[f"{key}_2"]) & (F.col(then) >= F.col(time) - F.expr(f"INTERVAL {span}")) & (F.col(then) <= F.col(time) + F.expr(f"INTERVAL {span}")))


def finished(found: DataFrame, mode: str, name: str) -> DataFrame:
    """The stream's result over all that its source has now: rows as appended, or the table as it stands at the end."""
    spark = found.sparkSession
    out, done = scratch(spark, name), scratch(spark, f"{name}-progress")
    if mode == "append":
        found.writeStream.format("parquet").option("path", out).option("checkpointLocation", done).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(found.schema).parquet(out)
    last: dict[str, int] = {}

    def step(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{number}")
        last["n"] = number

    found.writeStream.outputMode("complete").option("checkpointLocation", done).foreachBatch(step).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(found.schema).parquet(f"{out}/{last['n']}")


def _days(df: DataFrame) -> DataFrame:
    return df.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def _tumbling(s: SparkSession, d: str) -> DataFrame:
    return _days(finished(tumbling(events(s, f"{d}/events.parquet"), late="10000 days"), "complete", "tumbling"))


def _sliding(s: SparkSession, d: str) -> DataFrame:
    return _days(finished(sliding(events(s, f"{d}/events.parquet"), late="10000 days"), "complete", "sliding"))


def _sessions(s: SparkSession, d: str) -> DataFrame:
    found = finished(sessions(events(s, f"{d}/events.parquet"), late="10000 days"), "complete", "sessions")
    return found.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def _dedup(s: SparkSession, d: str) -> DataFrame:
    both = events(s, f"{d}/events.parquet")
    twice = both.unionByName(both).select("event_id", "ts")
    return finished(deduplicated(twice, ["event_id"], "10000 days"), "append", "dedup").select("event_id")


def _static(s: SparkSession, d: str) -> DataFrame:
    c = s.read.parquet(f"{d}/customer.parquet").select("c_custkey", "c_mktsegment")
    return finished(with_static(events(s, f"{d}/events.parquet").select("event_id", "user_id"), c, "user_id", "c_custkey"), "append", "static").select("event_id", "c_mktsegment")


def _pairs(s: SparkSession, d: str) -> DataFrame:
    e = events(s, f"{d}/events.parquet")
    a, b = e.select("event_id", "user_id", "ts"), e.select(F.col("event_id").alias("other"), F.col("user_id").alias("user_id_2"), F.col("ts").alias("then"))
    found = finished(within(a, b, "user_id", "ts", "then", "1 HOUR", "10000 days").where("event_id < other"), "append", "pairs")
    return found.groupBy("user_id").agg(F.count("*").alias("pairs"))


QUERIES = {
    "stream_tumbling_window": (_tumbling, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, COUNT(*) AS n FROM events GROUP BY 1, 2"),
    "stream_sliding_window": (_sliding, "SELECT strftime(date_trunc('day', ts) - k * INTERVAL 1 DAY, '%Y-%m-%d') AS day, event_type, COUNT(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2"),
    "stream_session_window": (
        _sessions,
        """WITH e AS (SELECT user_id, ts, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 6 HOUR AS gap FROM events),
g AS (SELECT user_id, SUM(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM e),
c AS (SELECT user_id, k, COUNT(*) AS n FROM g GROUP BY 1, 2)
SELECT user_id, COUNT(*) AS sessions, max(n) AS longest FROM c GROUP BY user_id""",
    ),
    "stream_deduplication": (_dedup, "SELECT DISTINCT event_id FROM events"),
    "stream_static_join": (_static, "SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON user_id = c_custkey"),
    "stream_stream_join": (_pairs, "SELECT a.user_id, COUNT(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND a.ts - b.ts BETWEEN INTERVAL '-1 hour' AND INTERVAL '1 hour' GROUP BY a.user_id"),
}

"""Reading inputs and writing outputs, a persisted horizontal distribution among them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..plans.skyline import place
from ..spec import SkylineSpec, with_values

FORMATS = ("parquet", "orc", "json", "csv", "text", "jdbc", "kafka")


def read(spark: SparkSession, path: str | None, form: str = "parquet", schema: T.StructType | str | None = None, **options) -> DataFrame:
    """A batch source. JDBC and Kafka take their place from options."""
    if form not in FORMATS:
        raise ValueError(f"format {form!r} is none of {FORMATS}")
    reader = spark.read.format(form).options(**options)
    reader = reader.schema(schema) if schema is not None else reader
    return reader.load(path) if path else reader.load()


def read_stream(spark: SparkSession, path: str, schema: T.StructType, form: str = "parquet", files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.format(form).schema(schema).option("maxFilesPerTrigger", files_per_batch).load(path)


def write(df: DataFrame, path: str, form: str = "parquet", by: list[str] | None = None) -> None:
    out = df.write.mode("overwrite").format(form)
    (out.partitionBy(*by) if by else out).save(path)


def write_distribution(df: DataFrame, s: SkylineSpec, path: str, scheme: str = "angle_dynamic", n: int = 20) -> int:
    """Writes df partitioned by pid, for skylines over parts or subspaces later; returns the number of partitions."""
    ready = with_values(df, s)
    where = place(ready, s, scheme, n)
    placed = ready.withColumn("pid", where.pid).drop(*s.names)
    placed.repartition(where.n, "pid").write.mode("overwrite").partitionBy("pid").parquet(path)
    return where.n

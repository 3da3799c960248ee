"""Session helpers shared by the operators: reading tables and cutting lineage in shared storage."""

from __future__ import annotations

import atexit
import functools
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space that separates words in every operator of this package (fixed value).
WHITE = " \t\n\x0b\x0c\r"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a folder of our own where it is unset.

    Only a local session may lack the setting; on a cluster an unset folder raises rather than using a local disk.
    """
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    found = "file://" + tempfile.mkdtemp(prefix="paretoscope-")
    spark.conf.set("spark.checkpoint.dir", found)
    atexit.register(_remove_local, found[7:])
    return found


def _remove_local(path: str) -> None:
    import shutil

    shutil.rmtree(path, ignore_errors=True)


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, name: str, sort_within: list[str] | None = None) -> DataFrame:
    """Writes df as Parquet in the shared folder and reads it back, so that later reads survive lost executors."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    (df.sortWithinPartitions(*sort_within) if sort_within else df).write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def lean(func):
    """A function over Arrow batches that gives its worker's free memory back when it ends: workers stay for later tasks, and an
    executor holds several."""

    @functools.wraps(func)
    def run(batches):
        try:
            yield from func(batches)
        finally:
            release()

    return run


def release() -> None:
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # not every C library has it
    if trim:
        trim(0)


def _plain(uri: str) -> str:
    return "/" + uri.removeprefix("file:").lstrip("/") if uri.startswith(("file:", "/")) else uri


def discard(*tables: DataFrame) -> None:
    """Deletes tables made by materialize() once no later plan reads them, and has the driver drop finished plans, whose
    shuffle files then go too."""
    for df in tables:
        spark = df.sparkSession
        for folder in {f.rpartition("/")[0] for f in df.inputFiles()}:
            if not _plain(folder).startswith(_plain(shared_dir(spark)) + "/"):
                raise ValueError(f"not a scratch table: {folder}")
            path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    if tables:
        gc.collect()
        tables[0].sparkSession.sparkContext._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text):
    """Array of the words [^\\x20\\x09-\\x0D]+ of a string column; a null text has none."""
    plain = F.coalesce(text, F.lit(""))
    for c in WHITE[1:]:
        plain = F.replace(plain, F.lit(c), F.lit(" "))
    uneven = plain.contains("  ") | plain.startswith(" ") | plain.endswith(" ") | (plain == "")
    return F.when(uneven, F.array_remove(F.split(plain, " "), "")).otherwise(F.split(plain, " "))


def without(text, chars: str):
    """text less the characters in chars; plain replacements, which Spark does on bytes."""
    for c in chars[::-1]:
        text = F.replace(text, F.lit(c), F.lit(""))
    return text

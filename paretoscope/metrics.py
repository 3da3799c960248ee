"""Cost measures of a run: per partition, in total, modelled response time and network delay, and comparisons of schemes."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .plans.skyline import local_skyline, merge_skylines, place, score
from .spec import SkylineSpec, bounds, dominates, with_values

LINK_BITS = 100_000_000


def measure(df: DataFrame, s: SkylineSpec, scheme: str, n: int = 20, local: str | dict = "sfs", score_kind: str = "sum") -> tuple[DataFrame, DataFrame]:
    """(one row a partition, one row for the run), both run at once; the time that boundaries take is fit_ms, apart from the
    modelled response time. Partitions: pid, size, local_sky, global_local, comparisons, pages, cpu_ms."""
    ready = with_values(df, s)
    limits = bounds(ready, s)
    # equal rows are numbered, so that the random scheme spreads them; which is which doesn't matter
    again = F.row_number().over(W.partitionBy(*s.names).orderBy(F.lit(0)))
    ready = ready.select(*s.names).withColumn("__id", again if scheme == "random" else F.lit(0)).withColumn("__score", score(s, limits, score_kind))
    began = time.time()
    where = place(ready, SkylineSpec(s.dims, (*s.names, "__id"), s.nulls), scheme, n, limits)
    fit_ms = (time.time() - began) * 1000
    found = local_skyline(ready.withColumn("pid", where.pid), s, where.n, local, counted=True).cache()
    rows = found.where("m IS NULL").drop("m").withColumn("__from", F.col("pid"))
    done = merge_skylines(rows, s, where.n, counted=True).cache()
    mine = done.where("m IS NULL").groupBy(F.col("__from").alias("pid")).agg(F.count("*").alias("global_local"))
    each = found.where("m IS NOT NULL").select("m.*").join(mine, "pid", "left")
    parts = each.select("pid", F.col("rows").alias("size"), F.col("kept").alias("local_sky"), F.coalesce("global_local", F.lit(0)).cast("long").alias("global_local"), "comparisons", "pages", "cpu_ms")
    merge = done.where("m IS NOT NULL").select(F.col("m.comparisons").alias("merge_comparisons"), F.col("m.cpu_ms").alias("merge_ms"), F.col("m.kept").alias("global_sky"))
    run = summary(parts, s.d, where.n).crossJoin(merge).withColumn("fit_ms", F.lit(fit_ms))
    spark = df.sparkSession
    # a row a partition, and one
    results = tuple(spark.createDataFrame(x.collect(), x.schema) for x in (parts, run))
    found.unpersist()
    done.unpersist()
    return results


def summary(parts: DataFrame, d: int, n: int) -> DataFrame:
    """One row: totals, maxima, balance, compactness (empty partitions left out and counted) and delay."""
    return parts.agg(
        F.lit(n).alias("partitions"), (F.lit(n) - F.count(F.when(F.col("size") > 0, 1))).alias("empty"),
        F.min("size").alias("min_size"), F.max("size").alias("max_size"), F.stddev_samp("size").alias("dev_size"), (F.max("size") / F.avg("size")).alias("skew"),
        F.sum("size").alias("rows"), F.sum("local_sky").alias("total_local"), F.max("local_sky").alias("max_local"),
        F.when(F.count("*") < n, 0).otherwise(F.min("global_local")).alias("min_global_local"), F.max("global_local").alias("max_global_local"), F.stddev_samp("global_local").alias("dev_global_local"),
        F.avg(100 * F.col("global_local") / F.greatest("local_sky", F.lit(1))).alias("compactness"),
        F.avg("comparisons").alias("avg_comparisons"), F.avg("pages").alias("avg_io"), F.max("cpu_ms").alias("max_partition_ms"),
        (F.max("local_sky") * d * 8 * 8 / LINK_BITS * 1000).alias("delay_ms"), (F.sum("local_sky") * d * 8 * 8 / LINK_BITS * 1000).alias("shared_delay_ms"),
    )


def response_time(run: DataFrame, link: str = "per_server") -> DataFrame:
    """run with response_ms: the slowest partition, the merge, and the delay of the largest (or of all) local skylines; the
    merge's overhead (local skyline points a global one), the spread of contributions against an even share, and the share of
    rows in the skyline."""
    return run.withColumn("response_ms", F.col("max_partition_ms") + F.col("merge_ms") + F.col("delay_ms" if link == "per_server" else "shared_delay_ms")).withColumns(
        {"overhead": F.col("total_local") / F.col("global_sky"), "balance": F.col("dev_global_local") / F.greatest(F.col("global_sky") / F.col("partitions"), F.lit(1)), "fraction": F.col("global_sky") / F.col("rows")}
    )


def improvement(base, other):
    """100 * (base - other) / base; null where base is 0."""
    return F.when(base != 0, 100 * (base - other) / base)


def repeated(df: DataFrame, s: SkylineSpec, schemes: list[str], n: int = 20, local: str = "sfs", times: int = 10) -> DataFrame:
    """Mean and deviation of the measures of every scheme over so many runs."""
    runs = None
    for scheme in schemes:
        for k in range(times):
            one = response_time(measure(df, s, scheme, n, local)[1]).select(F.lit(scheme).alias("scheme"), F.lit(k).alias("run"), "response_ms", "max_partition_ms", "avg_comparisons", "merge_comparisons", "total_local", "compactness", "avg_io")
            runs = one if runs is None else runs.unionByName(one)
    names = [c for c in runs.columns if c not in ("scheme", "run")]
    return runs.groupBy("scheme").agg(*[f(c).alias(f"{c}_{k}") for c in names for k, f in (("avg", F.avg), ("dev", F.stddev_samp))])


def empirical_pruning(df: DataFrame, s: SkylineSpec, scheme: str, n: int) -> DataFrame:
    """Of each partition the average share of its rows that a row of its local skyline dominates; for small inputs."""
    ready = with_values(df, s)
    where = place(ready, SkylineSpec(s.dims, tuple(s.names), s.nulls), scheme, n)
    return pruning_of(ready.withColumn("pid", where.pid), s, where.n)


def pruning_of(placed: DataFrame, s: SkylineSpec, n: int) -> DataFrame:
    """pid, size, sky, pruning of rows with values and pid."""
    placed = placed.select("pid", *s.names).withColumn("__score", score(s, bounds(placed, s)))
    best = local_skyline(placed, s, n).select(F.col("pid").alias("q"), *[F.col(x).alias(f"b{x}") for x in s.names])
    hit = placed.join(best, (F.col("pid") == F.col("q")) & dominates([F.col(f"b{x}") for x in s.names], [F.col(x) for x in s.names]))
    pairs, sizes, sky = hit.groupBy("pid").agg(F.count("*").alias("pairs")), placed.groupBy("pid").agg(F.count("*").alias("size")), best.groupBy(F.col("q").alias("pid")).agg(F.count("*").alias("sky"))
    return sizes.join(sky, "pid").join(pairs, "pid", "left").select("pid", "size", "sky", (100.0 * F.coalesce("pairs", F.lit(0)) / F.col("size") / F.col("sky")).alias("pruning"))

"""Skylines and dominance as functions of Python and SQL: scalar, pandas and Arrow functions, an aggregate, a table function."""

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..local.kernels import Window, skyline_mask


def better_of(a, b, c, d):
    """Whether the point (a, b) dominates (c, d); null if a value is."""
    if None in (a, b, c, d):
        return None
    return a <= c and b <= d and (a < c or b < d)


def better_of_series(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> pd.Series:
    return (a <= c) & (b <= d) & ((a < c) | (b < d))


def better_of_arrow(a: pa.Array, b: pa.Array, c: pa.Array, d: pa.Array) -> pa.Array:
    x, y, z, w = (v.to_numpy(zero_copy_only=False) for v in (a, b, c, d))
    return pa.array((x <= z) & (y <= w) & ((x < z) | (y < w)))


def front_size(a: pd.Series, b: pd.Series) -> int:
    """Points of a group that no other of it dominates; the group's points are in memory, as a grouped aggregate has them."""
    rows = np.stack([a.to_numpy(np.float64), b.to_numpy(np.float64)], 1)
    return int(skyline_mask(rows).sum())


class Front:
    """A table function: the rows (id, x, y) of a partition that no other dominates. Rows come sorted by x + y, then x, so a
    row is final at once and only found rows are held."""

    def __init__(self):
        self.window = Window(2)

    def eval(self, row):
        if row["x"] is not None and row["y"] is not None and self.window.filter_sorted(np.array([[row["x"], row["y"]]], np.float64))[0]:
            yield row["id"], row["x"], row["y"]


def register(spark: SparkSession) -> None:
    """Names for SQL: dominates_row, dominates_pandas, dominates_arrow, front_size and skyline_front."""
    spark.udf.register("dominates_row", F.udf(better_of, "boolean"))
    spark.udf.register("dominates_pandas", F.pandas_udf(better_of_series, "boolean"))
    spark.udf.register("dominates_arrow", F.arrow_udf(better_of_arrow, "boolean"))
    spark.udf.register("front_size", F.pandas_udf(front_size, "long"))
    spark.udtf.register("skyline_front", F.udtf(Front, returnType="id long, x double, y double"))


def _parts(s: SparkSession, d: str) -> DataFrame:
    return s.read.parquet(f"{d}/part.parquet").select("p_partkey", "p_brand", F.col("p_size").cast("double").alias("x"), F.col("p_retailprice").cast("double").alias("y"))


def _scalar(name: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        register(s)
        best = _parts(s, d).groupBy("p_brand").agg(F.min_by(F.struct("x", "y"), F.struct("x", "y", "p_partkey")).alias("lead"))
        both = _parts(s, d).join(best, "p_brand").selectExpr("p_brand", f"{name}(lead.x, lead.y, x, y) AS hit")
        return both.groupBy("p_brand").agg(F.sum(F.col("hit").cast("long")).alias("dominated"))

    return run


_SCALAR_SQL = """WITH p AS (SELECT p_partkey, p_brand, p_size::DOUBLE AS x, p_retailprice AS y FROM part),
l AS (SELECT p_brand, arg_min(x, (x, y, p_partkey)) AS a, arg_min(y, (x, y, p_partkey)) AS b FROM p GROUP BY p_brand)
SELECT p_brand, SUM((a <= x AND b <= y AND (a < x OR b < y))::BIGINT)::BIGINT AS dominated FROM p JOIN l USING (p_brand) GROUP BY p_brand"""


def _aggregate(s: SparkSession, d: str) -> DataFrame:
    register(s)
    _parts(s, d).createOrReplaceTempView("surface_parts")
    return s.sql("SELECT p_brand, front_size(x, y) AS front FROM surface_parts GROUP BY p_brand")


def _table(s: SparkSession, d: str) -> DataFrame:
    register(s)
    _parts(s, d).select(F.col("p_partkey").alias("id"), "x", "y", "p_brand").createOrReplaceTempView("surface_points")
    local = s.sql("SELECT id, x, y FROM skyline_front(TABLE(SELECT id, x, y, x + y AS score, pmod(hash(id), 8) AS part FROM surface_points) PARTITION BY part ORDER BY (score, x))")
    local.createOrReplaceTempView("surface_local")
    return s.sql("SELECT id, x, y FROM skyline_front(TABLE(SELECT id, x, y, x + y AS score, 0 AS part FROM surface_local) PARTITION BY part ORDER BY (score, x))")


_FRONT = "NOT EXISTS (SELECT 1 FROM p o WHERE {same}o.x <= p.x AND o.y <= p.y AND (o.x < p.x OR o.y < p.y))"
_POINTS = "WITH p AS (SELECT p_partkey AS id, p_brand, p_size::DOUBLE AS x, p_retailprice AS y FROM part) "

QUERIES = {
    **{f"op_udf_{k}": (_scalar(f"dominates_{k}"), _SCALAR_SQL) for k in ("row", "pandas", "arrow")},
    "op_udaf_front_size": (_aggregate, _POINTS + f"SELECT p_brand, COUNT(*) AS front FROM p WHERE {_FRONT.format(same='o.p_brand = p.p_brand AND ')} GROUP BY p_brand"),
    "op_udtf_skyline": (_table, _POINTS + f"SELECT id, x, y FROM p WHERE {_FRONT.format(same='')}"),
}

"""The experiments' inputs on the given tables, each as a DataFrame, a specification, and SQL for the same rows."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .spec import SkylineSpec, spec

#: Fixed values of the integer generator: modulus, multiplier and range.
MODULUS, MULTIPLIER, RANGE = 2147483647, 48271, 1000003


def uniform(i: int, key: str = "o_orderkey", div: str = "DIV") -> str:
    """The i-th stream of numbers below RANGE, a function of the key alone; all products stay below 2^63."""
    a, b, c = 1103515245 + 15838 * i, 12345 + 104729 * i, 1013904223 + 15485863 * i
    h1 = f"((({key} % {MODULUS}) + 1) * {a} + {b}) % {MODULUS}"
    h2 = f"(({h1}) * ({h1}) + {c}) % {MODULUS}"
    return f"(({MULTIPLIER} * ({h2})) % {MODULUS}) % {RANGE}"


def synthetic(kind: str, d: int, div: str = "DIV", source: str = "orders", key: str = "o_orderkey", key_sql: str | None = None) -> str:
    """SQL of o_orderkey, x0..x(d-1). kind: unif, cor, anti, anti_thin. div: the engine's integer division."""
    k = f"CAST({key_sql or key} AS BIGINT)"
    streams = ", ".join(f"{uniform(i, k)} AS u{i}" for i in range(d + 1))
    inner = f"SELECT {key} AS k, {streams} FROM {source}"
    total = " + ".join(f"u{i}" for i in range(d))
    if kind == "unif":
        x = [f"u{i}" for i in range(d)]
    elif kind == "cor":
        x = [f"u{d} + u{i} {div} 10" for i in range(d)]
    elif kind in ("anti", "anti_thin"):
        v = f"(1000000 + u{d} {div} 2)" if kind == "anti" else f"(1500000 + u{d} {div} 10)"
        x = [f"(u{i} * {v}) {div} ({total} + 1)" for i in range(d)]
    else:
        raise ValueError(kind)
    return f"SELECT k, {', '.join(f'{e} AS x{i}' for i, e in enumerate(x))} FROM ({inner}) g"


@dataclass(frozen=True)
class Workload:
    """sql: Spark SQL of the input rows. duck: DuckDB's, where it differs. tables: those the SQL reads."""

    name: str
    sql: str
    spec: SkylineSpec
    tables: tuple[str, ...]
    duck: str | None = None

    def load(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in self.tables}
        return spark.sql(self.sql, **frames)

    def duck_sql(self) -> str:
        return (self.duck or self.sql).format(**{t: t for t in self.tables})


def _syn(kind: str, d: int) -> Workload:
    s = spec(*[f"-x{i}" for i in range(d)], keys=("k",))
    return Workload(f"{kind}{d}", synthetic(kind, d, "DIV", "{orders}"), s, ("orders",), synthetic(kind, d, "//", "{orders}"))


def enlarged(spark: SparkSession, sf_dir: str, name: str, times: int) -> DataFrame:
    """A generated workload over so many times the table's keys: keys beyond the table's are copies shifted by whole steps."""
    w = WORKLOADS[name]
    (source,) = w.tables
    keys = spark.read.parquet(f"{sf_dir}/{source}.parquet").select("o_orderkey")
    more = keys.withColumn("__i", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).select((F.col("o_orderkey") + F.col("__i").cast("bigint") * 1_000_000_007).alias("o_orderkey"))
    return spark.sql(w.sql, **{source: more})


def _emb(d: int) -> Workload:
    cols = ", ".join(f"CAST(embedding[{i}] AS DOUBLE) AS e{i}" for i in range(d))
    duck = ", ".join(f"CAST(embedding[{i + 1}] AS DOUBLE) AS e{i}" for i in range(d))
    return Workload(f"emb{d}", f"SELECT vec_id, {cols} FROM {{embeddings}}", spec(*[f"-e{i}" for i in range(d)], keys=("vec_id",)), ("embeddings",), f"SELECT vec_id, {duck} FROM {{embeddings}}")


_LI = "l_orderkey, l_linenumber, l_quantity, l_extendedprice, l_discount"

WORKLOADS = {
    w.name: w
    for w in (
        Workload("hotel", "SELECT p_partkey, p_size, p_retailprice FROM {part}", spec("-p_size", "-p_retailprice", keys=("p_partkey",)), ("part",)),
        Workload("ord2", "SELECT o_orderkey, o_totalprice, CAST(o_orderdate AS DATE) AS o_orderdate FROM {orders}", spec("-o_totalprice", "+o_orderdate", keys=("o_orderkey",)), ("orders",)),
        Workload("li3", f"SELECT {_LI} FROM {{lineitem}}", spec("+l_quantity", "-l_extendedprice", "+l_discount"), ("lineitem",)),
        Workload("real5", f"SELECT {_LI}, l_tax, CAST(l_shipdate AS DATE) AS l_shipdate FROM {{lineitem}}", spec("+l_quantity", "-l_extendedprice", "+l_discount", "-l_tax", "+l_shipdate"), ("lineitem",)),
        Workload(
            "supp3",
            "SELECT l_suppkey, CAST(SUM(CAST(ROUND(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS price, CAST(FLOOR(SUM(CAST(ROUND(l_discount * 100) AS BIGINT)) * 10000 / COUNT(*)) AS BIGINT) AS discount, CAST(FLOOR(SUM(CAST(ROUND(l_tax * 100) AS BIGINT)) * 10000 / COUNT(*)) AS BIGINT) AS tax FROM {lineitem} GROUP BY l_suppkey",
            spec("-price", "-discount", "-tax", keys=("l_suppkey",)), ("lineitem",),
        ),
        Workload(
            "cust4",
            "SELECT c_custkey, CAST(ROUND(c_acctbal * 100) AS BIGINT) AS acctbal, CAST(COALESCE(SUM(CAST(ROUND(o_totalprice * 100) AS BIGINT)), 0) AS BIGINT) AS total, COUNT(o_orderkey) AS n_orders, COALESCE(MAX(CAST(ROUND(o_totalprice * 100) AS BIGINT)), 0) AS top FROM {customer} c LEFT JOIN {orders} o ON c_custkey = o_custkey GROUP BY c_custkey, c_acctbal",
            spec("+acctbal", "+total", "+n_orders", "-top", keys=("c_custkey",)), ("customer", "orders"),
        ),
        *(_syn("unif", d) for d in range(3, 8)), *(_syn("cor", d) for d in range(3, 8)), *(_syn("anti", d) for d in (3, 4, 5)), _syn("anti_thin", 3),
        *(_emb(d) for d in range(3, 8)),
        Workload("doc", "SELECT doc_id, n_chars, SIZE(ARRAY_DISTINCT(SPLIT(text, ' '))) AS n_distinct FROM {documents}", spec("-n_chars", "+n_distinct", keys=("doc_id",)), ("documents",), "SELECT doc_id, n_chars, len(list_distinct(string_split(text, ' '))) AS n_distinct FROM {documents}"),
        Workload("doclab", "SELECT doc_id, n_chars, quality, toxic FROM {documents} JOIN {labels} USING (doc_id)", spec("-n_chars", "+quality", "-toxic", keys=("doc_id",)), ("documents", "labels")),
        Workload("page", "SELECT page_id, LENGTH(html) AS n_html, SIZE(SPLIT(url, '/')) AS n_parts FROM {pages}", spec("-n_html", "-n_parts", keys=("page_id",)), ("pages",), "SELECT page_id, length(html) AS n_html, len(string_split(url, '/')) AS n_parts FROM {pages}"),
        Workload("conv", "SELECT conv_id, COUNT(*) AS turns, CAST(SUM(LENGTH(text)) AS BIGINT) AS chars FROM {conversations} GROUP BY conv_id", spec("-turns", "+chars", keys=("conv_id",)), ("conversations",)),
    )
}

"""The experiments on the given tables: each returns a table of measures by scheme and parameter.

Two kinds: runs of the engine, with counted comparisons, page reads and the modelled response time; and counts over cells that
fixed boundaries make (equal-volume angles, a uniform grid, keys dealt in turn), which SQL gives as well.
"""

from __future__ import annotations

import math
from concurrent.futures import ThreadPoolExecutor
from functools import partial
from itertools import combinations

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import geometry
from .metrics import improvement, measure, repeated, response_time
from .plans import skyline as S
from .plans.boundaries import axis_splits, fit_equivolume
from .spec import SkylineSpec, bounds, with_values
from .workloads import RANGE, WORKLOADS, enlarged

SHOWN = (
    "partitions", "empty", "total_local", "max_local", "min_global_local", "max_global_local", "dev_global_local", "compactness", "avg_comparisons", "merge_comparisons", "global_sky",
    "avg_io", "max_partition_ms", "merge_ms", "delay_ms", "response_ms", "fit_ms", "overhead", "balance", "fraction",
)
SCHEMES = ("random", "grid_dynamic", "angle_dynamic")
COUNTS = (10, 20, 30, 40, 50)
#: Runs at once.
AT_ONCE = 3
#: Repetitions of a timed run.
TIMES = 10


def _run(df: DataFrame, name: str, scheme: str, n: int, local: str) -> DataFrame:
    found = response_time(measure(df, WORKLOADS[name].spec, scheme, n, local)[1])
    return found.select(F.lit(name).alias("workload"), F.lit(scheme).alias("scheme"), F.lit(n).alias("n"), F.lit(local).alias("local"), *SHOWN)


def _all(runs: list[DataFrame]) -> DataFrame:
    out = runs[0]
    for r in runs[1:]:
        out = out.unionByName(r)
    return out


def _at_once(spark: SparkSession, runs: list) -> DataFrame:
    """The runs' measures, some runs at a time: partitions' times are of CPU, so that runs beside each other don't add to them."""
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return _all(list(pool.map(inheritable_thread_target(spark)(lambda run: run()), runs)))


def distributions(spark: SparkSession, sf_dir: str, local: str = "bbs", n: int = 20) -> DataFrame:
    """Three distributions, and a thin form of one, by three schemes."""
    return _at_once(spark, [partial(_run, WORKLOADS[w].load(spark, sf_dir), w, s, n, local) for w in ("unif3", "cor3", "anti3", "anti_thin3") for s in SCHEMES])


def cardinality(spark: SparkSession, sf_dir: str, times: tuple[int, ...] = (1, 5, 10), local: str = "bbs", n: int = 20) -> DataFrame:
    """Anticorrelated data at growing sizes: the table's keys, and as many new ones again and again."""
    one = lambda k, s: _run(enlarged(spark, sf_dir, "anti3", k), "anti3", s, n, local).withColumn("times", F.lit(k))
    return _at_once(spark, [partial(one, k, s) for k in times for s in SCHEMES])


def dimensionality(spark: SparkSession, sf_dir: str, dims: tuple[int, ...] = (3, 4, 5, 6, 7), n: int = 20) -> DataFrame:
    """Improvement of angle over grid on uniform data as dimensions grow."""
    return gains(_all([_run(WORKLOADS[f"unif{d}"].load(spark, sf_dir), f"unif{d}", s, n, "sfs") for d in dims for s in SCHEMES[1:]]))


def partitions(spark: SparkSession, sf_dir: str, name: str = "anti5", counts: tuple[int, ...] = COUNTS) -> DataFrame:
    """Growing numbers of partitions; name='real5' gives the real-data experiment."""
    df = WORKLOADS[name].load(spark, sf_dir)
    return _at_once(spark, [partial(_run, df, name, s, n, "sfs") for n in counts for s in SCHEMES])


def gains(runs: DataFrame) -> DataFrame:
    """100 * (grid - angle) / grid of the measures."""
    pick = lambda s, k: F.max(F.when(F.col("scheme") == s, F.col(k)))
    names = ("response_ms", "max_partition_ms", "avg_comparisons", "total_local", "merge_comparisons")
    return runs.groupBy("workload", "n").agg(*[improvement(pick("grid_dynamic", k), pick("angle_dynamic", k)).alias(f"gain_{k}") for k in names])


def repetitions(spark: SparkSession, sf_dir: str, name: str = "real5", times: int = TIMES) -> DataFrame:
    """Means and deviations over repeated runs of the schemes."""
    w = WORKLOADS[name]
    return repeated(w.load(spark, sf_dir), w.spec, list(SCHEMES), times=times)


def subspaces(spark: SparkSession, sf_dir: str, name: str = "real5", size: int = 3) -> DataFrame:
    """The skyline's size in every subspace of so many dimensions, on one placement made for all of them."""
    w = WORKLOADS[name]
    ready = with_values(w.load(spark, sf_dir), w.spec)
    where = S.place(ready, w.spec, "angle_equivolume", 16)
    placed = ready.withColumn("pid", where.pid)
    sizes = [S.subspace_skyline(placed, w.spec, list(c), where.n).agg(F.count("*").alias("g")).select(F.lit("".join(map(str, c))).alias("dims"), "g") for c in combinations(range(w.spec.d), size)]
    return _all(sizes)


#: Fixed boundaries: keys dealt in turn, a uniform grid, equal-volume angles.
FIXED = ("turn", "grid", "angle")


def cell(name: str, scheme: str, n: int):
    """The cell of a row of a generated workload, by its raw coordinates, and the number of cells."""
    d = WORKLOADS[name].spec.d
    x = [F.col(f"x{i}") for i in range(d)]
    if scheme == "turn":
        return F.pmod(F.col("k"), F.lit(n)).cast("int"), n
    if scheme == "grid":
        k = axis_splits(n, d)
        return geometry.mixed_radix([F.least(F.floor(c * m / RANGE), F.lit(m - 1)).cast("int") for c, m in zip(x, k, strict=True)], k), n
    cuts = fit_equivolume(d, n)
    return geometry.mixed_radix(geometry.angle_buckets(x, cuts), [len(c) + 1 for c in cuts]), n


def cell_sql(name: str, scheme: str, n: int) -> str:
    """The same as an expression of DuckDB."""
    d = WORKLOADS[name].spec.d
    if scheme == "turn":
        return f"CAST(k % {n} AS INTEGER)"
    out = "0"
    if scheme == "grid":
        for i, m in enumerate(axis_splits(n, d)):
            out = f"({out}) * {m} + least(x{i} * {m} // {RANGE}, {m - 1})"
        return f"CAST({out} AS INTEGER)"
    for i, own in enumerate(fit_equivolume(d, n)):
        # the same order of additions as the expression's: from the last coordinate backwards
        squares = " + ".join(f"x{j} * x{j}" for j in range(d - 1, i, -1))
        bucket = " + ".join(f"CASE WHEN CAST({squares} AS DOUBLE) > {math.tan(b) ** 2!r}::DOUBLE * CAST(x{i} * x{i} AS DOUBLE) THEN 1 ELSE 0 END" for b in own) or "0"
        out = f"({out}) * {len(own) + 1} + ({bucket})"
    return f"CAST({out} AS INTEGER)"


def fixed(spark: SparkSession, sf_dir: str, runs: list[tuple[str, int]]) -> DataFrame:
    """Counts over fixed cells: workload, scheme, n, filled, largest, total_local, max_local, min_global_local,
    max_global_local, global_sky and compactness (over filled cells). The skyline is taken once a workload."""
    taken = {}
    for name in dict.fromkeys(k for k, _ in runs):
        w = WORKLOADS[name]
        ready = with_values(w.load(spark, sf_dir), w.spec)
        taken[name] = ready.withColumn("__score", S.score(w.spec, bounds(ready, w.spec)))

    def local_of(name: str, scheme: str, n: int) -> tuple[DataFrame, int]:
        pid, cells = cell(name, scheme, n)
        names = ["pid", "k", "__score", *WORKLOADS[name].spec.names]
        return S.local_skyline(taken[name].withColumn("pid", pid).select(*names), WORKLOADS[name].spec, cells, counted=True).cache(), cells

    # the skyline once a workload, from the cells that leave fewest rows to the merge
    tops, held = {}, {}
    for name, n in runs:
        if name not in tops:
            local, cells = held[name, FIXED[-1], n] = local_of(name, FIXED[-1], n)
            tops[name] = spark.createDataFrame(S.merge_skylines(local.where("m IS NULL").drop("m"), WORKLOADS[name].spec, cells).select("k").toArrow()).cache()

    def one(run: tuple[str, int, str]) -> tuple:
        name, n, scheme = run
        local, _ = held.pop((name, scheme, n), None) or local_of(name, scheme, n)
        own = local.where("m IS NULL").join(tops[name].withColumn("__g", F.lit(1)), "k", "left").groupBy("pid").agg(F.count("*").alias("local_sky"), F.count("__g").alias("global_local"))
        # the row of counts that ends each cell has its size
        parts = local.where("m IS NOT NULL").select("m.pid", F.col("m.rows").alias("size")).join(own, "pid")
        found = parts.agg(
            F.count("*").alias("filled"), F.max("size").alias("largest"), F.sum("local_sky").alias("total_local"), F.max("local_sky").alias("max_local"),
            F.min("global_local").alias("min_global_local"), F.max("global_local").alias("max_global_local"), F.sum("global_local").alias("global_sky"),
            F.round(F.avg(100.0 * F.col("global_local") / F.col("local_sky")), 6).alias("compactness"),
        )
        r = found.first()  # one row
        local.unpersist()
        return (name, scheme, n, *r)

    # some runs at once: the last cells of one leave cores to the next
    with ThreadPoolExecutor(AT_ONCE) as pool:
        rows = list(pool.map(inheritable_thread_target(spark)(one), [(name, n, scheme) for name, n in runs for scheme in FIXED]))
    for top in tops.values():
        top.unpersist()
    kinds = "workload string, scheme string, n int, filled long, largest long, total_local long, max_local long, min_global_local long, max_global_local long, global_sky long, compactness double"
    return spark.createDataFrame(rows, kinds)


def fixed_sql(runs: list[tuple[str, int]]) -> str:
    parts, views = [], []
    for name in dict.fromkeys(k for k, _ in runs):
        dims = WORKLOADS[name].spec.dims
        dom = " AND ".join(f"o.{c.expr} <= p.{c.expr}" for c in dims) + " AND (" + " OR ".join(f"o.{c.expr} < p.{c.expr}" for c in dims) + ")"
        views.append(f"w_{name} AS MATERIALIZED ({WORKLOADS[name].duck_sql()})")
        ranked = " + ".join(c.expr for c in dims)
        views.append(f"s_{name} AS MATERIALIZED (SELECT * FROM w_{name} ORDER BY {ranked} LIMIT 200)")
        views.append(f"c_{name} AS MATERIALIZED (SELECT * FROM w_{name} p WHERE NOT EXISTS (SELECT 1 FROM s_{name} o WHERE {dom}))")
        views.append(f"g_{name} AS MATERIALIZED (SELECT k FROM c_{name} p WHERE NOT EXISTS (SELECT 1 FROM c_{name} o WHERE {dom}))")
        for _, n in (r for r in runs if r[0] == name):
            for scheme in FIXED:
                v = f"{name}_{scheme}_{n}"
                views.append(f"p_{v} AS MATERIALIZED (SELECT *, {cell_sql(name, scheme, n)} AS pid FROM w_{name})")
                views.append(f"l_{v} AS MATERIALIZED (SELECT pid, k FROM p_{v} p WHERE NOT EXISTS (SELECT 1 FROM p_{v} o WHERE o.pid = p.pid AND {dom}))")
                parts.append(
                    f"SELECT '{name}' AS workload, '{scheme}' AS scheme, {n}::INTEGER AS n, COUNT(*) AS filled, max(size) AS largest, SUM(l)::BIGINT AS total_local, max(l) AS max_local, min(g) AS min_global_local, max(g) AS max_global_local, "
                    f"SUM(g)::BIGINT AS global_sky, round(avg(100.0::DOUBLE * g / l), 6) AS compactness FROM (SELECT pid, COUNT(*) AS size FROM p_{v} GROUP BY pid) "
                    f"JOIN (SELECT pid, COUNT(*) AS l, COUNT(*) FILTER (WHERE k IN (SELECT k FROM g_{name})) AS g FROM l_{v} GROUP BY pid) USING (pid)"
                )
    return f"WITH {', '.join(views)} {' UNION ALL '.join(parts)}"


#: Workloads and numbers of partitions of the counts that SQL checks.
BY_DISTRIBUTION = [("unif3", 20), ("cor3", 20), ("anti3", 20), ("anti_thin3", 20)]
BY_DIMENSION = [(f"unif{d}", 20) for d in range(3, 8)]
BY_COUNT = [("anti5", n) for n in COUNTS]

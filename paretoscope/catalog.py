"""Queries over the given tables, and SQL with the same results."""

from __future__ import annotations

import math
from collections.abc import Callable
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments, metrics
from .functions import geometry, pruning
from .operators import relational, surface
from .plans import index
from .plans import skyline as S
from .plans.boundaries import fit_equivolume
from .spec import SkylineSpec, spec, with_values
from .streaming import events
from .workloads import RANGE, WORKLOADS

Query = Callable[[SparkSession, str], DataFrame]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = WORKLOADS["real5"]
    return S.skyline(w.load(spark, sf_dir), w.spec)


def dominance_sql(dims, a: str = "o", b: str = "p") -> str:
    no_worse = " AND ".join(f"{a}.{d.expr} {'<=' if d.prefer == 'min' else '>='} {b}.{d.expr}" for d in dims)
    better = " OR ".join(f"{a}.{d.expr} {'<' if d.prefer == 'min' else '>'} {b}.{d.expr}" for d in dims)
    return f"{no_worse} AND ({better})"


def skyline_sql(source: str, s: SkylineSpec, by: str | None = None, seeds: bool = False) -> str:
    """Not-exists; with seeds, rows that one of 200 low-score rows dominates go first, which is exact by transitivity."""
    group = f"o.{by} = p.{by} AND " if by else ""
    if not seeds:
        return f"WITH w AS ({source}) SELECT * FROM w p WHERE NOT EXISTS (SELECT 1 FROM w o WHERE {group}{dominance_sql(s.dims)})"
    rank = " + ".join(f"percent_rank() OVER (ORDER BY {d.expr} {'ASC' if d.prefer == 'min' else 'DESC'})" for d in s.dims)
    return (
        f"WITH w AS ({source}), s AS (SELECT * EXCLUDE (r) FROM (SELECT *, {rank} AS r FROM w) ORDER BY r LIMIT 200), "
        f"c AS (SELECT * FROM w p WHERE NOT EXISTS (SELECT 1 FROM s o WHERE {dominance_sql(s.dims)})) "
        f"SELECT * FROM c p WHERE NOT EXISTS (SELECT 1 FROM c o WHERE {dominance_sql(s.dims)})"
    )


def _dated(df: DataFrame) -> DataFrame:
    """Dates as text, which engines print alike."""
    return df.select(*[F.date_format(c, "yyyy-MM-dd").alias(c) if k == "date" else F.col(c) for c, k in df.dtypes])


def _dated_sql(name: str, sql: str) -> str:
    dates = {"ord2": "o_orderdate", "real5": "l_shipdate"}
    return f"SELECT * REPLACE (strftime({dates[name]}, '%Y-%m-%d') AS {dates[name]}) FROM ({sql})" if name in dates else sql


def _default(name: str, **how) -> Query:
    w = WORKLOADS[name]
    return lambda spark, d: _dated(S.skyline(w.load(spark, d), w.spec, **how))


def _workload_sql(name: str) -> str:
    w = WORKLOADS[name]
    return _dated_sql(name, skyline_sql(w.duck_sql(), w.spec, seeds="lineitem" in w.tables and name != "supp3"))


def _cells_sql(name: str, d: int, n: int) -> str:
    """pid of each key by equal-volume angles of raw (unscaled) integer coordinates."""
    return f"SELECT *, {experiments.cell_sql(name, 'angle', n)} AS pid FROM ({WORKLOADS[name].duck_sql()}) g"


def _cells(spark: SparkSession, d: str, name: str, n: int) -> DataFrame:
    w = WORKLOADS[name]
    x = [F.col(k.expr) for k in w.spec.dims]
    cuts = fit_equivolume(w.spec.d, n)
    return w.load(spark, d).withColumn("pid", geometry.mixed_radix(geometry.angle_buckets(x, cuts), [len(c) + 1 for c in cuts]))


SIDE = 1_000_000


def _grid_cells(spark: SparkSession, d: str, name: str, k: int) -> DataFrame:
    w = WORKLOADS[name]
    x = [F.least(F.floor(F.col(c.expr) * k / SIDE), F.lit(k - 1)).cast("int") for c in w.spec.dims]
    return w.load(spark, d).withColumn("pid", geometry.mixed_radix(x, [k] * w.spec.d))


def _grid_cells_sql(name: str, k: int) -> str:
    w = WORKLOADS[name]
    cell = "0"
    for c in w.spec.dims:
        cell = f"({cell}) * {k} + least({c.expr} * {k} // {SIDE}, {k - 1})"
    return f"SELECT *, CAST({cell} AS INTEGER) AS pid FROM ({w.duck_sql()}) g"


def _local(placed: DataFrame, s: SkylineSpec, n: int) -> DataFrame:
    from .spec import bounds

    ready = with_values(placed, s)
    return S.local_skyline(ready.withColumn("__score", S.score(s, bounds(ready, s))), s, n)


def _parts(placed: DataFrame, s: SkylineSpec, n: int) -> DataFrame:
    """pid, size, local_sky, global_local of explicit cells."""
    local = _local(placed, s, n).cache()
    top = S.merge_skylines(local, s, n).select("k")
    size = placed.groupBy("pid").agg(F.count("*").alias("size"))
    own = local.groupBy("pid").agg(F.count("*").alias("local_sky"))
    both = local.join(top, "k", "left_semi").groupBy("pid").agg(F.count("*").alias("global_local"))
    return size.join(own, "pid").join(both, "pid", "left").select("pid", "size", "local_sky", F.coalesce("global_local", F.lit(0)).cast("long").alias("global_local"))


def _parts_sql(cells: str, s: SkylineSpec) -> str:
    dom = dominance_sql(s.dims)
    return (
        f"WITH w AS ({cells}), l AS (SELECT * FROM w p WHERE NOT EXISTS (SELECT 1 FROM w o WHERE o.pid = p.pid AND {dom})), "
        f"g AS (SELECT k FROM l p WHERE NOT EXISTS (SELECT 1 FROM l o WHERE {dom})) "
        "SELECT pid, size, local_sky, global_local FROM (SELECT pid, count(*) AS size FROM w GROUP BY pid) "
        "JOIN (SELECT pid, count(*) AS local_sky, count(*) FILTER (WHERE k IN (SELECT k FROM g)) AS global_local FROM l GROUP BY pid) USING (pid)"
    )


def _compact(parts: DataFrame) -> DataFrame:
    return parts.agg(F.round(F.avg(100.0 * F.col("global_local") / F.col("local_sky")), 6).alias("compactness"), F.sum("local_sky").alias("total_local"))


def _compact_sql(parts: str) -> str:
    return f"SELECT round(avg(100.0 * global_local / local_sky), 6) AS compactness, sum(local_sky)::BIGINT AS total_local FROM ({parts})"


ANTI = WORKLOADS["anti3"]
ANGLE_N, GRID_K = 9, 2
_angle_parts: Query = lambda s, d: _parts(_cells(s, d, "anti3", ANGLE_N), ANTI.spec, ANGLE_N)
_grid_parts: Query = lambda s, d: _parts(_grid_cells(s, d, "anti3", GRID_K), ANTI.spec, GRID_K**3)
_ANGLE_SQL = _parts_sql(_cells_sql("anti3", 3, ANGLE_N), ANTI.spec)
_GRID_SQL = _parts_sql(_grid_cells_sql("anti3", GRID_K), ANTI.spec)


def _improvement(s: SparkSession, d: str) -> DataFrame:
    a, g = _compact(_angle_parts(s, d)), _compact(_grid_parts(s, d)).withColumnRenamed("total_local", "grid")
    return a.select(F.col("total_local").alias("angle")).crossJoin(g.select("grid")).select("angle", "grid", F.round(metrics.improvement(F.col("grid"), F.col("angle")), 6).alias("gain"))


_IMPROVEMENT_SQL = f"SELECT angle, grid, round(100.0 * (grid - angle) / grid, 6) AS gain FROM (SELECT total_local AS angle FROM ({_compact_sql(_ANGLE_SQL)})), (SELECT total_local AS grid FROM ({_compact_sql(_GRID_SQL)}))"


def _delay(s: SparkSession, d: str) -> DataFrame:
    parts = _angle_parts(s, d)
    bits = 3 * 8 * 8
    return parts.agg(F.round(F.max("local_sky") * bits / 100_000, 6).alias("delay_ms"), F.round(F.sum("local_sky") * bits / 100_000, 6).alias("shared_delay_ms"))


_DELAY_SQL = f"SELECT round(max(local_sky) * 192 / 100000, 6) AS delay_ms, round(sum(local_sky) * 192 / 100000, 6)::DOUBLE AS shared_delay_ms FROM ({_ANGLE_SQL})"


def _fig5a(s: SparkSession, d: str) -> DataFrame:
    rows = WORKLOADS["unif3"].load(s, d).orderBy("k").select("x0", "x1").limit(100).collect()
    points = [((r[0] + 1) / (RANGE + 1), (r[1] + 1) / (RANGE + 1)) for r in rows]
    return s.createDataFrame([(i, round(a, 6), round(b, 6)) for i, a, b in pruning.pruning_ranked(points)], "rank int, angle double, grid double")


#: Steps of the curve over the table's rows.
STEPS = 20


def _fig5b(s: SparkSession, d: str) -> DataFrame:
    """Pruning power of points on the sectors' upper rays, at the first coordinate of every row: means over steps, x in their middle."""
    x = (F.col("x0") + 1) / F.lit(float(RANGE + 1))
    rows = WORKLOADS["unif3"].load(s, d).select(F.least(F.floor(x * STEPS), F.lit(STEPS - 1)).cast("int").alias("step"), *pruning.curve_columns(x))
    means = rows.groupBy("step").agg(*[F.round(F.avg(c), 6).alias(c) for c in ("first", "diagonal", "average", "grid")])
    return means.select(((F.col("step") + 0.5) / STEPS).cast("double").alias("x"), "first", "diagonal", "average", "grid")


def _sectors_sql(n: int) -> str:
    rows = ", ".join(f"({i}, {a!r}::DOUBLE, {b!r}::DOUBLE, {math.tan(a)!r}::DOUBLE, {math.tan(b)!r}::DOUBLE, {math.tan(math.pi / 2 - b)!r}::DOUBLE, {math.tan(math.pi / 2 - a)!r}::DOUBLE)" for i, (a, b) in enumerate(pruning.sectors(n)))
    return f"(VALUES {rows}) s(i, a, b, ta, tb, cb, ca)"


def _power_sql(x: str, y: str) -> str:
    """Pruning power of (x, y) in the unit square's sector s, below, above or across the diagonal."""

    def low(u: str, v: str, t: str, w: str) -> str:
        return f"(1 - {u} * {u}) / 2 * ({w} - {t}) - CASE WHEN {t} > 0 AND {v} <= {t} THEN 0.5 * ({v} / {t} - {u}) * ({v} - {u} * {t}) ELSE 0.5 * (1 - {u}) * (2 * {v} - (1 + {u}) * {t}) END"

    top, q = f"greatest({x}, {y})", repr(math.pi / 4)
    return (
        f"CASE WHEN b <= {q} THEN 100 * ({low(x, y, 'ta', 'tb')}) / (0.5 * (tb - ta)) WHEN a >= {q} THEN 100 * ({low(y, x, 'cb', 'ca')}) / (0.5 * (ca - cb)) "
        f"ELSE 100 * ({low(top, y, 'ta', '1')} + {low(top, x, 'cb', '1')}) / (0.5 * (2 - ta - cb)) END"
    )


def _cell_power_sql(x: str, y: str, k: int) -> str:
    u, v = (f"least(floor({c} * {k}), {k - 1})" for c in (x, y))
    return f"100 * (({u} + 1) / {k} - {x}) * (({v} + 1) / {k} - {y}) * {k * k}"


_FIG5A_SQL = f"""WITH u AS (SELECT (x0 + 1)::DOUBLE / {RANGE + 1} AS x, (x1 + 1)::DOUBLE / {RANGE + 1} AS y FROM ({WORKLOADS["unif3"].duck_sql()}) ORDER BY k LIMIT 100),
p AS (SELECT {_power_sql("x", "y")} AS angle, {_cell_power_sql("x", "y", 4)} AS grid FROM u JOIN {_sectors_sql(16)} ON atan2(y, x) >= a AND atan2(y, x) < b)
SELECT rank::INTEGER AS rank, round(angle, 6) AS angle, round(grid, 6) AS grid FROM (SELECT angle, row_number() OVER (ORDER BY angle) - 1 AS rank FROM p) JOIN (SELECT grid, row_number() OVER (ORDER BY grid) - 1 AS rank FROM p) USING (rank)"""

_FIG5B_SQL = f"""WITH u AS (SELECT (x0 + 1)::DOUBLE / {RANGE + 1} AS x FROM ({WORKLOADS["unif3"].duck_sql()})),
g AS (SELECT x, x * tb AS y, s.* FROM u, {_sectors_sql(16)} WHERE b <= {math.pi / 4 + 1e-12!r}),
p AS (SELECT least(floor(x * {STEPS}), {STEPS - 1})::INTEGER AS step, i, greatest(0, {_power_sql("x", "y")}) AS angle, {_cell_power_sql("x", "y", 4)} AS grid FROM (SELECT * REPLACE (least(b, {math.pi / 4!r}::DOUBLE) AS b) FROM g))
SELECT (step + 0.5::DOUBLE) / {STEPS} AS x, round(avg(angle) FILTER (WHERE i = 0), 6) AS first, round(avg(angle) FILTER (WHERE i = (SELECT max(i) FROM p)), 6) AS diagonal, round(avg(angle), 6) AS average, round(avg(grid), 6) AS grid FROM p GROUP BY step"""


#: Sector of the low-sector check, in radians.
LOW = (0.2, 0.6)


def _sector(s: SparkSession, d: str) -> DataFrame:
    """Pruning power of points in one sector, as an expression."""
    u = WORKLOADS["unif3"].load(s, d)
    x = (F.col("x0") + 1) / F.lit(float(RANGE + 1))
    y = x * F.tan(F.lit(LOW[0]) + (F.lit(LOW[1]) - F.lit(LOW[0])) * F.col("x1") / F.lit(float(RANGE)))
    return u.select("k", F.round(pruning.low_sector_power_column(x, y, F.lit(LOW[0]), F.lit(LOW[1])), 6).alias("power"))


_SECTOR_SQL = f"""
WITH u AS ({WORKLOADS["unif3"].duck_sql()}), p AS (SELECT k, (x0 + 1) / {RANGE + 1}.0::DOUBLE AS x, {LOW[0]}::DOUBLE + ({LOW[1]}::DOUBLE - {LOW[0]}::DOUBLE) * x1 / {RANGE}.0::DOUBLE AS phi FROM u),
q AS (SELECT k, x, x * tan(phi) AS y, tan({LOW[0]}::DOUBLE) AS ta, tan({LOW[1]}::DOUBLE) AS tb FROM p)
SELECT k, round(100 * ((1 - x * x) / 2 * (tb - ta) - CASE WHEN y <= ta THEN (y / ta - x) * (y - x * ta) / 2 ELSE (1 - x) * (2 * y - (1 + x) * ta) / 2 END) / ((tb - ta) / 2), 6) AS power FROM q"""


#: Leaves of the checked tree: a power of two, so that every leaf is split as often.
LEAVES = 16


def _all_sectors(s: SparkSession, d: str) -> DataFrame:
    """Pruning power of every point in its own one of 15 sectors, one of which crosses the diagonal, as an expression."""
    u = WORKLOADS["unif3"].load(s, d)
    x, y = ((F.col(c) + 1) / F.lit(float(RANGE + 1)) for c in ("x0", "x1"))
    return u.select("k", F.round(pruning.power_column(x, y, pruning.sectors(ODD)), 6).alias("power"))


#: An odd number of sectors: the middle one crosses the diagonal.
ODD = 15
_ALL_SECTORS_SQL = f"""WITH u AS (SELECT k, (x0 + 1)::DOUBLE / {RANGE + 1} AS x, (x1 + 1)::DOUBLE / {RANGE + 1} AS y FROM ({WORKLOADS["unif3"].duck_sql()}))
SELECT k, round({_power_sql("x", "y")}, 6) AS power FROM u JOIN {_sectors_sql(ODD)} ON atan2(y, x) >= a AND atan2(y, x) < b"""


def _tree(s: SparkSession, d: str) -> DataFrame:
    """Nodes of the tree of exact medians: the way to each (0 left, 1 right), its axis, cut and rows. Leaves have no cut."""
    w = WORKLOADS["ord2"]
    ready = with_values(w.load(s, d), w.spec)
    tree = S.place(ready, w.spec, "grid_dynamic", LEAVES, exact=True).tree
    rows, todo = [], [(0, "")]
    while todo:
        i, way = todo.pop()
        n = tree.nodes[i]
        rows.append((way, n.count, None if n.leaf else n.axis, None if n.leaf else round(n.cut, 9)))
        todo += [] if n.leaf else [(n.left, way + "0"), (n.right, way + "1")]
    return s.createDataFrame(rows, "way string, size long, axis int, cut double")


def _tree_sql() -> str:
    """Cuts at lower medians of scaled coordinates, level by level; late dates are small, as the order is reversed."""
    scaled = "(o_totalprice - min(o_totalprice) OVER ()) / (max(o_totalprice) OVER () - min(o_totalprice) OVER ()) AS c0, (date_diff('day', o_orderdate, max(o_orderdate) OVER ()))::DOUBLE / date_diff('day', min(o_orderdate) OVER (), max(o_orderdate) OVER ()) AS c1"
    views, out, depth = [f"l0 AS MATERIALIZED (SELECT {scaled}, '' AS way FROM ({WORKLOADS['ord2'].duck_sql()}))"], [], LEAVES.bit_length() - 1
    for k in range(depth):
        views.append(f"m{k} AS MATERIALIZED (SELECT way, COUNT(*) AS size, quantile_disc(c{k % 2}, 0.5) AS cut FROM l{k} GROUP BY way)")
        views.append(f"l{k + 1} AS MATERIALIZED (SELECT c0, c1, way || CASE WHEN c{k % 2} <= cut THEN '0' ELSE '1' END AS way FROM l{k} JOIN m{k} USING (way))")
        out.append(f"SELECT way, size, {k % 2}::INTEGER AS axis, round(cut, 9) AS cut FROM m{k}")
    out.append(f"SELECT way, COUNT(*) AS size, NULL::INTEGER AS axis, NULL::DOUBLE AS cut FROM l{depth} GROUP BY way")
    return f"WITH {', '.join(views)} {' UNION ALL '.join(out)}"


_TREE_SQL = _tree_sql()


def _empirical(s: SparkSession, d: str) -> DataFrame:
    """Of each equal-volume sector the average share of its rows that a row of its skyline dominates."""
    w = WORKLOADS["unif3"]
    placed = with_values(_cells(s, d, "unif3", ANGLE_N), w.spec)
    return metrics.pruning_of(placed, w.spec, ANGLE_N).select("pid", "size", "sky", F.round("pruning", 6).alias("pruning"))


_EMPIRICAL_SQL = f"""WITH w AS MATERIALIZED ({_cells_sql("unif3", 3, ANGLE_N)}),
l AS MATERIALIZED (SELECT * FROM w p WHERE NOT EXISTS (SELECT 1 FROM w o WHERE o.pid = p.pid AND {dominance_sql(WORKLOADS["unif3"].spec.dims)})),
h AS (SELECT o.pid, COUNT(*) AS pairs FROM l o JOIN w p ON o.pid = p.pid AND {dominance_sql(WORKLOADS["unif3"].spec.dims)} GROUP BY o.pid)
SELECT pid, size, sky, round(100.0::DOUBLE * coalesce(pairs, 0) / size / sky, 6) AS pruning FROM (SELECT pid, COUNT(*) AS size FROM w GROUP BY pid) JOIN (SELECT pid, COUNT(*) AS sky FROM l GROUP BY pid) USING (pid) LEFT JOIN h USING (pid)"""


def _indexed(s: SparkSession, d: str) -> DataFrame:
    df = ANTI.load(s, d)
    return index.indexed_skyline(df, index.build_index(df, ANTI.spec, events.scratch(s, "rtree"), n=20), ANTI.spec)


def _index_io(s: SparkSession, d: str) -> DataFrame:
    """Pages in each stored tree, and those that its skyline reads from the file."""
    built = index.build_index(ANTI.load(s, d), ANTI.spec, events.scratch(s, "rtree"), n=20)
    read = index.indexed_local(built, ANTI.spec).where("key IS NULL").select("pid", "comparisons", F.col("pages").alias("read"))
    return built.select("pid", "rows", "pages").join(read, "pid")


def _measured(name: str, scheme: str, local: str = "sfs") -> Query:
    w = WORKLOADS[name]
    return lambda s, d: metrics.measure(w.load(s, d), w.spec, scheme, local=local)[0].select("pid", "size", "local_sky", "global_local", "comparisons", "pages")


def _response(name: str, scheme: str) -> Query:
    w = WORKLOADS[name]
    return lambda s, d: metrics.response_time(metrics.measure(w.load(s, d), w.spec, scheme)[1]).select("response_ms", "max_partition_ms", "merge_ms", "delay_ms")


def _sub(dims: tuple[int, ...]) -> tuple[Query, str]:
    w = WORKLOADS["real5"]
    part = SkylineSpec(tuple(w.spec.dims[i] for i in dims))
    cols = [d.expr for d in part.dims]
    show = lambda df: _dated(df.select(*cols))

    def run(s: SparkSession, d: str) -> DataFrame:
        df = w.load(s, d)
        ready = with_values(df, w.spec)
        where = S.place(ready, w.spec, "angle_equivolume", 16)
        return show(S.subspace_skyline(ready.withColumn("pid", where.pid), w.spec, list(dims), where.n))

    sql = skyline_sql(f"SELECT {', '.join(cols)} FROM ({w.duck_sql()})", part, seeds=True)
    return run, _dated_sql("real5", sql) if "l_shipdate" in cols else sql


def _constrained(s: SparkSession, d: str) -> DataFrame:
    w = WORKLOADS["li3"]
    return S.skyline(w.load(s, d).where("l_quantity BETWEEN 10 AND 20"), w.spec)


_BRAND = spec("-p_size", "-p_retailprice")


def _all() -> dict[str, tuple[Query, str | None]]:
    out: dict[str, tuple[Query, str | None]] = {}
    for name in ("hotel", "ord2", "li3", "real5", "supp3", "cust4", "unif3", "cor3", "anti3", "anti_thin3", "cor4", "cor5", "cor6", "cor7", "anti4", "emb3", "emb4", "emb5", "emb6", "emb7", "doc", "doclab", "page", "conv", "unif4", "unif5", "unif6", "unif7", "anti5"):
        out[f"skyline_{name}"] = (_default(name), _workload_sql(name))
    for scheme in S.SCHEMES:
        out[f"skyline_real5_{scheme}"] = (_default("real5", scheme=scheme, mode="faithful", n_parts=20), _workload_sql("real5"))
        out[f"skyline_real5_{scheme}_scale"] = (_default("real5", scheme=scheme), _workload_sql("real5"))
    real, anti = WORKLOADS["real5"], _workload_sql("anti3")
    out["skyline_real5_grid_skip"] = (lambda s, d: _dated(S.grid_skip_skyline(real.load(s, d), real.spec)), _workload_sql("real5"))
    out["skyline_real5_exact_medians"] = (_default("real5", mode="faithful", n_parts=20, exact=True), _workload_sql("real5"))
    for local in ("sfs", "bnl", "bbs"):
        out[f"skyline_anti3_{local}"] = (_default("anti3", local=local, mode="faithful", n_parts=20), anti)
    out["skyline_anti3_bbs_stored"] = (_indexed, anti)
    out["io_bbs_stored_anti3"] = (_index_io, None)
    out["skyline_anti3_mixed"] = (_default("anti3", local={"default": "sfs", 3: "bbs", 5: "bnl"}), anti)
    for kind in S.SCORES[1:]:
        out[f"skyline_anti3_score_{kind}"] = (_default("anti3", score_kind=kind), anti)
    out["skyline_ord2_nested_loop"] = (lambda s, d: _dated(S.nested_loop(WORKLOADS["ord2"].load(s, d), WORKLOADS["ord2"].spec)), _workload_sql("ord2"))
    out["skyline_emb4_sql"] = (lambda s, d: S.skyline_sql(WORKLOADS["emb4"].load(s, d), WORKLOADS["emb4"].spec), _workload_sql("emb4"))
    out["skyline_ord2_window"] = (lambda s, d: _dated(S.planar_skyline(WORKLOADS["ord2"].load(s, d), WORKLOADS["ord2"].spec)), _workload_sql("ord2"))
    for dims in combinations(range(5), 3):
        out["subspace_real5_" + "".join(map(str, dims))] = _sub(dims)
    out["constrained_li3"] = (_constrained, skyline_sql(f"SELECT * FROM ({WORKLOADS['li3'].duck_sql()}) WHERE l_quantity BETWEEN 10 AND 20", WORKLOADS["li3"].spec))
    out["grouped_part_brand"] = (
        lambda s, d: S.grouped_skyline(s.read.parquet(f"{d}/part.parquet").select("p_partkey", "p_brand", "p_size", "p_retailprice"), _BRAND, ["p_brand"]),
        skyline_sql("SELECT p_partkey, p_brand, p_size, p_retailprice FROM part", _BRAND, by="p_brand"),
    )
    for name, n in (("anti3", ANGLE_N), ("anti5", 16)):
        d = WORKLOADS[name].spec.d
        out[f"cells_angle_equivolume_{name}"] = ((lambda s, f, name=name, n=n: _cells(s, f, name, n).select("k", "pid")), f"SELECT k, pid FROM ({_cells_sql(name, d, n)})")
    out["cells_grid_uniform_anti3"] = (lambda s, d: _grid_cells(s, d, "anti3", GRID_K).select("k", "pid"), f"SELECT k, pid FROM ({_grid_cells_sql('anti3', GRID_K)})")
    out["angles_unif3"] = (
        lambda s, d: WORKLOADS["unif3"].load(s, d).select("k", *[F.round(p, 9).alias(f"phi_{i + 1}") for i, p in enumerate(geometry.angles([F.col(f"x{j}").cast("double") for j in range(3)]))]),
        f"SELECT k, round(atan2(sqrt(x2::DOUBLE * x2 + x1::DOUBLE * x1), x0), 9) AS phi_1, round(atan2(x2, x1), 9) AS phi_2 FROM ({WORKLOADS['unif3'].duck_sql()})",
    )
    out["local_skyline_angle_anti3"] = (lambda s, d: _local(_cells(s, d, "anti3", ANGLE_N), ANTI.spec, ANGLE_N).select("pid", "k"), f"SELECT pid, k FROM ({skyline_sql(_cells_sql('anti3', 3, ANGLE_N), ANTI.spec, by='pid')})")
    out["local_skyline_grid_anti3"] = (lambda s, d: _local(_grid_cells(s, d, "anti3", GRID_K), ANTI.spec, GRID_K**3).select("pid", "k"), f"SELECT pid, k FROM ({skyline_sql(_grid_cells_sql('anti3', GRID_K), ANTI.spec, by='pid')})")
    out["metrics_angle_anti3"] = (_angle_parts, _ANGLE_SQL)
    out["metrics_grid_anti3"] = (_grid_parts, _GRID_SQL)
    out["compactness_angle_anti3"] = (lambda s, d: _compact(_angle_parts(s, d)), _compact_sql(_ANGLE_SQL))
    out["compactness_grid_anti3"] = (lambda s, d: _compact(_grid_parts(s, d)), _compact_sql(_GRID_SQL))
    out["improvement_anti3"] = (_improvement, _IMPROVEMENT_SQL)
    out["network_delay_anti3"] = (_delay, _DELAY_SQL)
    out["pruning_sector"] = (_sector, _SECTOR_SQL)
    out["pruning_sectors"] = (_all_sectors, _ALL_SECTORS_SQL)
    out["pruning_fig5a"] = (_fig5a, _FIG5A_SQL)
    out["pruning_fig5b"] = (_fig5b, _FIG5B_SQL)
    out["dynamic_tree_ord2"] = (_tree, _TREE_SQL)
    out["fairness_real5"] = (lambda s, d: metrics.summary(_measured("real5", "angle_dynamic")(s, d).withColumn("cpu_ms", F.lit(0.0)), 5, 20).select("partitions", "empty", "min_size", "max_size", "dev_size", "skew"), None)
    leaves = lambda s, d: _tree(s, d).where("axis IS NULL").agg(F.count("*").alias("leaves"), F.min("size").alias("least"), F.max("size").alias("most"), F.round(F.stddev_samp("size"), 6).alias("dev"), F.round(F.max("size") / F.avg("size"), 6).alias("skew"))
    out["fairness_ord2"] = (leaves, f"SELECT COUNT(*) AS leaves, min(size) AS least, max(size) AS most, round(stddev_samp(size), 6) AS dev, round(max(size) / avg(size), 6) AS skew FROM ({_TREE_SQL}) WHERE axis IS NULL")
    out["pruning_empirical_unif3"] = (_empirical, _EMPIRICAL_SQL)
    for name, runs in (("distributions", experiments.BY_DISTRIBUTION), ("dimensions", experiments.BY_DIMENSION), ("partitions", experiments.BY_COUNT)):
        out[f"counts_by_{name}"] = ((lambda s, d, runs=runs: experiments.fixed(s, d, runs)), experiments.fixed_sql(runs))
    out["runs_by_distribution"] = (experiments.distributions, None)
    out["runs_by_cardinality"] = (experiments.cardinality, None)
    out["runs_by_dimension"] = (experiments.dimensionality, None)
    out["runs_by_partitions_anti5"] = (experiments.partitions, None)
    out["runs_by_partitions_real5"] = (lambda s, d: experiments.partitions(s, d, "real5"), None)
    out["runs_repeated_real5"] = (experiments.repetitions, None)
    sizes = " UNION ALL ".join(f"SELECT '{''.join(map(str, c))}' AS dims, COUNT(*) AS g FROM ({_sub(c)[1]})" for c in combinations(range(5), 3))
    out["subspace_sizes_real5"] = (experiments.subspaces, sizes)
    for scheme in experiments.SCHEMES:
        out[f"comparisons_anti3_{scheme}"] = (_measured("anti3", scheme), None)
        out[f"comparisons_real5_{scheme}"] = (_measured("real5", scheme), None)
        out[f"io_bbs_anti3_{scheme}"] = (_measured("anti3", scheme, "bbs"), None)
        out[f"response_time_real5_{scheme}"] = (_response("real5", scheme), None)
    return out | relational.QUERIES | surface.QUERIES | events.QUERIES


CATALOG = _all()


def queries() -> dict[str, Query]:
    return {k: q for k, (q, _) in CATALOG.items()}


def oracle_sql() -> dict[str, str]:
    return {k: o for k, (_, o) in CATALOG.items() if o}

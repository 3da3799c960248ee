"""The two-phase plan: exact for every scheme, mode and algorithm; the worked example; measures; odd values."""

import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

from paretoscope import metrics
from paretoscope.plans import skyline as S
from paretoscope.plans.boundaries import fit_equivolume
from paretoscope.plans.tree import add_servers, fit_dynamic
from paretoscope.spec import spec, with_values
from paretoscope.workloads import WORKLOADS

FOUR_WAY = (
    (3.5, 4), (6, 8), (1.5, 6.5), (1, 8), (9.5, 6), (4.5, 4), (7.5, 3), (1.5, 4.5), (5.5, 8.5), (4.5, 6.5),
    (7.5, 1.5), (4.5, 9), (7, 1.5), (7.5, 0.5), (3, 2.5), (3, 0.5), (2.5, 3.5), (2, 4), (2, 7),
)
XY = spec("-x", "-y")


def rows(df):
    return Counter(map(str, df.collect()))


@pytest.fixture(scope="module")
def anti(spark):
    w = WORKLOADS["anti3"]
    df = w.load(spark, "/root/testdata/sf0.001").where("k < 2000").cache()
    return df, w.spec, rows(S.nested_loop(df, w.spec))


@pytest.mark.parametrize("scheme", S.SCHEMES)
def test_schemes_are_exact(anti, scheme):
    df, s, want = anti
    assert rows(S.skyline(df, s, scheme, n_parts=8)) == want


@pytest.mark.parametrize("how", [{"local": "bnl"}, {"local": "bbs"}, {"local": {"default": "sfs", 1: "bbs"}}, {"mode": "scale"}, {"score_kind": "min"}, {"score_kind": "norm"}, {"score_kind": "entropy"}])
def test_variants_are_exact(anti, how):
    df, s, want = anti
    assert rows(S.skyline(df, s, "angle_equivolume", n_parts=9, **how)) == want


def test_other_forms(anti, spark, sf):
    df, s, want = anti
    assert rows(S.skyline_sql(df, s)) == rows(S.grid_skip_skyline(df, s)) == want
    w = WORKLOADS["ord2"]
    o = w.load(spark, sf)
    assert rows(S.planar_skyline(o, w.spec)) == rows(S.nested_loop(o, w.spec))


def _placed(df, pid):
    s = XY
    from paretoscope.spec import bounds

    ready = with_values(df, s)
    return ready.withColumn("__score", S.score(s, bounds(ready, s))).withColumn("pid", pid.cast("int"))


def test_four_way_example(spark):
    """Four sectors keep six local points, five of them global; a two by two grid keeps eleven."""
    df = spark.createDataFrame([(float(a), float(b)) for a, b in FOUR_WAY], "x double, y double")
    phi = F.degrees(F.atan2("y", "x"))
    sector = F.least(F.floor(phi / 22.5), F.lit(3))
    cell = F.when(F.col("x") >= 5, 2).otherwise(0) + F.when(F.col("y") >= 5, 1).otherwise(0)
    count = lambda p: [r["count"] for r in S.local_skyline(_placed(df, p), XY, 4).groupBy("pid").count().orderBy("pid").collect()]
    assert count(sector) == [1, 1, 2, 2] and count(cell) == [4, 2, 2, 3]
    assert {(r.x, r.y) for r in S.skyline(df, XY, n_parts=4).collect()} == {(3, 0.5), (2.5, 3.5), (2, 4), (1.5, 4.5), (1, 8)}


def test_a_local_skyline_point_need_not_be_global(spark):
    df = spark.createDataFrame([(1.0, 1.0), (2.0, 2.0)], "x double, y double")
    assert S.local_skyline(_placed(df, F.col("x") - 1), XY, 2).count() == 2 and S.skyline(df, XY).count() == 1


def test_equal_rows_nulls_nan_zeros_and_infinities(spark):
    data = [(0.0, 1.0), (-0.0, 1.0), (0.0, 1.0), (1.0, 0.0), (None, 0.0), (float("nan"), 0.0), (float("-inf"), 5.0), (2.0, 2.0)]
    df = spark.createDataFrame(data, "x double, y double")
    got = Counter((r.x + 0.0, r.y) for r in S.skyline(df, XY, "random", n_parts=3).collect())
    assert got == {(0.0, 1.0): 3, (1.0, 0.0): 1, (float("-inf"), 5.0): 1}
    worst = spec("-x", "-y", nulls="worst")
    assert S.skyline(df, worst, "random", n_parts=2).count() == 5
    with pytest.raises(Exception):
        S.skyline(df, spec("-x", "-y", nulls="error"), "random").collect()


def test_types_and_empty(spark):
    df = spark.sql("SELECT CAST(a AS DECIMAL(8, 2)) AS a, DATE '2020-01-01' + CAST(a AS INT) AS b, TIMESTAMP_NTZ '2020-01-01 00:00:00' AS c, 'low' AS p FROM VALUES (1), (2) v(a)")
    from paretoscope.spec import Dim, SkylineSpec

    s = SkylineSpec((Dim("a"), Dim("b", "max"), Dim("c"), Dim("p", ranks=("low", "high"))))
    assert S.skyline(df, s, n_parts=2).count() == 2 and S.skyline(df.where("a < 0"), s, n_parts=2).count() == 0
    same = spark.createDataFrame([(3, 3)] * 5, "x int, y int")
    assert S.skyline(same, XY, n_parts=4).count() == 5


def test_one_partition_a_task(anti):
    df, s, _ = anti
    ready = with_values(df, s)
    where = S.place(ready, s, "angle_dynamic", 20)
    dealt = ready.withColumn("pid", where.pid).repartitionById(where.n, F.col("pid"))
    assert dealt.where(F.col("pid") != F.spark_partition_id()).count() == 0
    sizes = [r["count"] for r in dealt.groupBy("pid").count().collect()]
    n = sum(sizes)
    assert len(sizes) == 20 and max(sizes) < 2 * n / 20 and min(sizes) >= n / 40 - 1


def test_growth_moves_split_leaves_only(anti):
    df, s, _ = anti
    ready = with_values(df, s)
    coords = [F.col(n).cast("double") for n in s.names]
    tree = fit_dynamic(ready, coords, 8)
    before = {r.k: r.p for r in ready.select("k", tree.assign(coords).alias("p")).collect()}
    add_servers(tree, ready, coords, 2)
    after = {r.k: r.p for r in ready.select("k", tree.assign(coords).alias("p")).collect()}
    moved = {k for k in before if before[k] != after[k]}
    assert len(tree.pid) == 10 and {after[k] for k in moved} == {8, 9} and len({before[k] for k in moved}) == 2


def test_measures(spark, anti):
    df, s, want = anti
    parts, run = metrics.measure(df, s, "angle_dynamic", 8)
    p, r = parts.toPandas(), metrics.response_time(run).first()
    assert p["size"].sum() == df.count() and p.global_local.sum() == sum(want.values()) == r.global_sky
    assert r.total_local == p.local_sky.sum() and r.compactness == pytest.approx((100 * p.global_local / p.local_sky).mean())
    hand = spark.createDataFrame([(0, 10, 4, 2, 7, 1, 3.0), (1, 10, 5, 0, 9, 1, 5.0)], "pid int, size long, local_sky long, global_local long, comparisons long, pages long, cpu_ms double")
    h = metrics.summary(hand, 3, 3).first()
    assert (h.total_local, h.max_local, h.min_global_local, h.max_global_local, h.compactness, h.avg_comparisons, h.empty) == (9, 5, 0, 2, 25.0, 8.0, 1)
    assert h.delay_ms == pytest.approx(5 * 3 * 64 / 1e8 * 1000)


def test_angle_keeps_fewer_local_points_than_grid(spark, sf):
    w = WORKLOADS["unif3"]
    df = w.load(spark, sf)
    total = {k: metrics.measure(df, w.spec, k, 16)[1].first().total_local for k in ("grid_dynamic", "angle_dynamic")}
    assert total["angle_dynamic"] < total["grid_dynamic"]


def test_subspace_and_groups(spark, sf):
    w = WORKLOADS["li3"]
    df = w.load(spark, sf).limit(800)
    ready = with_values(df, w.spec)
    where = S.place(ready, w.spec, "angle_equivolume", 9)
    got = S.subspace_skyline(ready.withColumn("pid", where.pid), w.spec, [0, 1], where.n)
    assert rows(got.select(*df.columns)) == rows(S.nested_loop(df, spec("+l_quantity", "-l_extendedprice")))
    by = S.grouped_skyline(df, w.spec, ["l_linenumber"])
    one = S.nested_loop(df.where("l_linenumber = 1"), w.spec)
    assert rows(by.where("l_linenumber = 1")) == rows(one)


def test_cuts_by_squares_equal_cuts_by_angles(spark, sf):
    from paretoscope.functions import geometry as G

    df = WORKLOADS["unif3"].load(spark, sf)
    x = [F.col(f"x{i}") for i in range(3)]
    cuts = fit_equivolume(3, 9)
    phi = G.angles([c.cast("double") for c in x])
    for b, p, own in zip(G.angle_buckets(x, cuts), phi, cuts):
        n = sum((F.when(p > F.lit(c), 1).otherwise(0) for c in own), F.lit(0))
        assert df.where(b != n).count() == 0
    assert math.isclose(df.select(G.radius(x).alias("r")).first().r, sum(v * v for v in df.select(*x).first()) ** 0.5)


def test_the_null_filter_evaluates_no_dimension_again(spark, tmp_path):
    spark.range(50).select(F.col("id").alias("o_orderkey")).write.parquet(str(tmp_path / "orders.parquet"))
    w = WORKLOADS["anti5"]
    plan = with_values(w.load(spark, str(tmp_path)), w.spec)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("1103515245") == 2  # as often as the generator's own SQL names it, a square, not once a dimension


def test_exact_medians_hold_no_values(spark):
    """Ranks by counting, on values spread over many magnitudes and with many ties; the plan has no percentile."""
    from paretoscope.plans import tree as tree_module

    values = [1e-300, 2e-300, 5e-324, 0.0, 1e-9, 1e-9, 1e-9, 0.25, 0.25, 1.0, 1e300, -1.7e308, 1.7e308] * 3 + [float(i) for i in range(40)]
    own = spark.createDataFrame([(1 if i % 3 else 2, v) for i, v in enumerate(values)], "__leaf int, c double")
    for leaf in (1, 2):
        mine = sorted(v for i, v in enumerate(values) if (1 if i % 3 else 2) == leaf)
        for rank in (0, (len(mine) - 1) // 2, len(mine) - 1):
            assert tree_module._medians(own, [F.col("c")], {leaf: (0, mine[0], mine[-1], rank)}) == {leaf: mine[rank]}


def test_pruning_curve_is_of_the_tables_rows(spark):
    from paretoscope.functions import pruning

    got = spark.createDataFrame([(r[0],) for r in pruning.pruning_curve()], "x double").select("x", *pruning.curve_columns(F.col("x"))).collect()
    for row, want in zip(got, pruning.pruning_curve(), strict=True):
        assert all(math.isclose(a, b, abs_tol=1e-9) for a, b in zip(row, want, strict=True))

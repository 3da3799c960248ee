"""Stored trees, sampled boundaries, whole experiments on small inputs."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from paretoscope import experiments, metrics
from paretoscope.local.bbs import Bbs
from paretoscope.local.stored import StoredTree, store
from paretoscope.plans import index
from paretoscope.plans import skyline as S
from paretoscope.plans.tree import fit_dynamic, fit_points
from paretoscope.spec import spec, with_values
from paretoscope.workloads import WORKLOADS, enlarged

SMALL = "/root/testdata/sf0.001"


@pytest.mark.parametrize("kind", ["int", "float"])
def test_stored_tree_reads_what_memory_has(tmp_path, kind):
    rng = np.random.default_rng(1)
    rows = rng.integers(0, 50, (3000, 3)) if kind == "int" else rng.random((3000, 3))
    rows[5:9] = rows[5]
    keys = rng.permutation(3000) + 10_000
    pages = store(rows, keys, f"file://{tmp_path}/a.rtree", 1024)
    tree = StoredTree(f"{tmp_path}/a.rtree", 4, 1024)
    search = Bbs(3)
    found = {k: tuple(v.tolist()) for k, v in search.search(tree)}
    tree.close()
    want = Bbs(3).skyline(rows)
    assert found == {int(keys[i]): tuple(rows[i].tolist()) for i in want.tolist()}
    assert 0 < search.nodes <= search.pages and search.pages >= 1 and search.nodes < pages
    assert (tmp_path / "a.rtree").stat().st_size == (pages + 1) * 1024 and len(list(tmp_path.iterdir())) == 1


def test_indexed_skyline(spark, tmp_path):
    w = WORKLOADS["anti3"]
    df = w.load(spark, SMALL)
    built = index.build_index(df, w.spec, f"file://{tmp_path}/trees", n=6)
    assert built.agg(F.sum("rows")).first()[0] == df.count()
    rows = lambda x: Counter(map(str, x.collect()))
    assert rows(index.indexed_skyline(df, built, w.spec)) == rows(S.skyline(df, w.spec))
    read = index.indexed_local(built, w.spec).where("key IS NULL").collect()
    assert len(read) == 6 and all(r.pages > 0 for r in read)


def test_sampled_tree_is_the_exact_one_where_all_rows_are_drawn(spark):
    w = WORKLOADS["unif3"]
    ready = with_values(w.load(spark, SMALL), w.spec)
    coords = [F.col(n).cast("double") for n in w.spec.names]
    sizes = lambda t: sorted((t.nodes[i].depth, t.nodes[i].count) for i in t.leaves())
    assert sizes(fit_dynamic(ready, coords, 20)) == sizes(fit_dynamic(ready, coords, 20, exact=True))
    points = np.random.default_rng(2).random((4000, 2))
    tree = fit_points(points, 16, 4_000_000)
    assert len(tree.leaves()) == 16 and all(240_000 <= tree.nodes[i].count <= 260_000 for i in tree.leaves())
    same = fit_points(np.ones((50, 2)), 4)
    assert len(same.leaves()) == 1 and same.nodes[0].stuck and len(fit_points(np.zeros((0, 2)), 4).leaves()) == 1


def test_experiments_have_all_rows(spark):
    runs = experiments.cardinality(spark, SMALL, (1, 2), n=4).collect()
    assert Counter((r.scheme, r.times) for r in runs) == Counter((s, k) for s in experiments.SCHEMES for k in (1, 2))
    assert all(r.response_ms > 0 and r.overhead >= 1 and 0 < r.fraction <= 1 and r.global_sky <= r.total_local for r in runs)
    assert enlarged(spark, SMALL, "anti3", 3).select("k").distinct().count() == 3 * WORKLOADS["anti3"].load(spark, SMALL).count()
    gains = experiments.dimensionality(spark, SMALL, (3,), n=4).collect()
    assert len(gains) == 1 and gains[0].gain_total_local is not None
    w = WORKLOADS["cor3"]
    means = metrics.repeated(w.load(spark, SMALL), w.spec, ["random"], n=3, times=2).collect()
    assert len(means) == 1 and means[0].total_local_dev == 0


def test_scale_mode_and_derived_parts(spark):
    assert (S.parts_for(0), S.parts_for(40_000_000), S.parts_for(50_000_001)) == (20, 20, 26)
    df = spark.range(400).select((F.col("id") % 7).alias("x"), (F.col("id") % 5).alias("y"))
    got = S.skyline(df, spec("-x", "-y"), n_parts=40)
    assert Counter((r.x, r.y) for r in got.collect()) == Counter({(0, 0): 12})

"""Equal-volume cuts, angles, pruning areas, and the split tree in order of arrival."""

import math
import random

import pytest

from paretoscope.functions import pruning as P
from paretoscope.functions.geometry import cartesian
from paretoscope.plans.boundaries import axis_splits, equal_cuts, fit_equivolume, sine_power_integral
from paretoscope.plans.tree import insert_stream


def degrees(cuts):
    return [[round(math.degrees(c), 4) for c in own] for own in cuts]


def test_nine_cells_in_three_dimensions():
    cuts = degrees(fit_equivolume(3, 9))
    assert cuts == [[48.1897, 70.5288], [30.0, 60.0]]
    assert abs(cuts[0][0] - 48.24) < 0.06 and abs(cuts[0][1] - 70.55) < 0.06
    bounds = [[0, *own, math.pi / 2] for own in fit_equivolume(3, 9)]
    volumes = [(math.cos(a) - math.cos(b)) * (d - c) / 3 for a, b in zip(bounds[0], bounds[0][1:]) for c, d in zip(bounds[1], bounds[1][1:])]
    assert all(abs(v - math.pi / 6 / 9) < 1e-9 for v in volumes)


def test_other_cuts():
    assert degrees(fit_equivolume(4, 27)) == [[56.4068, 74.6371], [48.1897, 70.5288], [30.0, 60.0]]
    assert degrees(fit_equivolume(5, 16)) == [[69.678], [66.1732], [60.0], [45.0]]
    for m in range(5):
        cuts = [0, *equal_cuts(m, 4), math.pi / 2]
        parts = [sine_power_integral(m, b) - sine_power_integral(m, a) for a, b in zip(cuts, cuts[1:])]
        assert max(parts) - min(parts) < 1e-9


def test_axis_splits():
    assert axis_splits(9, 2) == [3, 3] and sorted(axis_splits(20, 2)) == [4, 5] and axis_splits(20, 2, "floor") == [4, 4]
    assert math.prod(axis_splits(30, 4)) == 30


def test_round_trip():
    rng = random.Random(2)
    for _ in range(50):
        x = [rng.random() for _ in range(5)]
        phi = [math.atan2(math.sqrt(sum(v * v for v in x[i + 1 :])), x[i]) for i in range(4)]
        assert all(0 <= p <= math.pi / 2 for p in phi)
        assert cartesian(math.sqrt(sum(v * v for v in x)), phi) == pytest.approx(x)


def area(x, y, a, b, n=900):
    """Dominated area of a sector by counting cell centres."""
    hit = 0
    for i in range(n):
        u = (i + 0.5) / n
        if u < x:
            continue
        for j in range(n):
            v = (j + 0.5) / n
            hit += v >= y and a <= math.atan2(v, u) < b
    return hit / n / n


@pytest.mark.parametrize("x,phi,a,b", [(0.6, 0.45, 0.25, 0.5), (0.2, 0.3, 0.25, 0.6), (0.1, 1.2, 1.1, 1.4), (0.3, math.atan2(0.5, 0.3), 0.6, 1.1), (0.4, 0.2, 0.0, 0.4)])
def test_pruned_area(x, phi, a, b):
    y = x * math.tan(phi)
    assert P.sector_pruned_area(x, y, a, b) == pytest.approx(area(x, y, a, b), abs=2e-3)


def test_printed_forms_differ():
    y = 0.6 * math.tan(0.45)
    assert P.sector_pruned_area(0.6, y, 0.25, 0.5, as_printed=True) == pytest.approx(0.1406, abs=1e-4)
    assert P.sector_pruned_area(0.6, y, 0.25, 0.5) == pytest.approx(0.0589, abs=1e-4)
    assert P.sector_pruned_area(0.3, 0.5, 0.6, 1.1) == pytest.approx(0.2823, abs=1e-4)
    assert P.sector_pruned_area(0.3, 0.5, 0.6, 1.1, as_printed=True) == pytest.approx(0.2623, abs=1e-4)


def test_sectors_cover_the_square():
    assert sum(P.sector_area(a, b) for a, b in P.sectors(16)) == pytest.approx(1)
    assert all(P.sector_area(a, b) == pytest.approx(1 / 16) for a, b in P.sectors(16))


def test_angle_prunes_more_than_grid():
    rng = random.Random(4)
    ranked = P.pruning_ranked([(rng.random(), rng.random()) for _ in range(100)])
    assert sum(r[1] for r in ranked) > sum(r[2] for r in ranked)


def test_arrival_tree():
    rng = random.Random(1)
    pts = [(rng.random(), rng.random()) for _ in range(2000)]
    tree = insert_stream(pts, 20)
    assert len(tree.pid) == 20 and sorted(tree.pid.values()) == list(range(20))
    same = insert_stream([(1.0, 1.0)] * 100, 8)
    assert len(same.pid) == 1 and same.nodes[0].stuck

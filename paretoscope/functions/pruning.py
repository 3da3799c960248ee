"""Pruning power in two dimensions: which share of its own partition a point dominates.

Areas are of sectors of the square [0, L]^2 between two angles, and of the part of them that a point dominates. Each function
has a plain-float form; the `_column` ones are expressions with the same branches.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

QUARTER, HALF = math.pi / 4, math.pi / 2


def sector_area(a: float, b: float, side: float = 1.0) -> float:
    """Area between the angles a < b: below, above or across the diagonal."""
    cot = lambda x: 1 / math.tan(x) if x > 0 else math.inf
    flat = lambda x: 0.0 if x >= HALF else cot(x)
    if b <= QUARTER:
        share = math.tan(b) - math.tan(a)
    elif a >= QUARTER:
        share = cot(a) - flat(b)
    else:
        share = 2 - math.tan(a) - flat(b)
    return side * side / 2 * share


def _low_part(x: float, y: float, a: float, b: float, side: float, as_printed: bool) -> float:
    """Dominated area of a sector below the diagonal: the sector beyond x less what lies under y."""
    ta, tb = math.tan(a), math.tan(b)
    if ta > 0 and y / ta <= side:
        return (side**2 - x**2) / 2 * (tb - ta) - 0.5 * (y / ta - x) * (y - x * ta)
    trapezoid = 0.5 * (side - x) * (2 * y - (side + x) * ta)
    # the form with tan(b) alone counts the strip under the lower ray twice; it is kept for comparison only
    return (side**2 - x**2) / 2 * (tb if as_printed else tb - ta) - trapezoid


def sector_pruned_area(x: float, y: float, a: float, b: float, side: float = 1.0, as_printed: bool = False) -> float:
    """Area that (x, y) dominates within the sector a..b that holds it."""
    if b <= QUARTER:
        return _low_part(x, y, a, b, side, as_printed)
    if a >= QUARTER:
        return _low_part(y, x, HALF - b, HALF - a, side, as_printed)
    if as_printed:
        return _low_part(x, y, a, QUARTER, side, True) + _low_part(y, x, HALF - b, QUARTER, side, True)
    # on either side of the diagonal the dominated part begins where that side is beyond both coordinates
    m = max(x, y)
    return _low_part(m, y, a, QUARTER, side, False) + _low_part(m, x, HALF - b, QUARTER, side, False)


def pruning_power_angle(x: float, y: float, a: float, b: float, side: float = 1.0) -> float:
    return 100 * sector_pruned_area(x, y, a, b, side) / sector_area(a, b, side)


def pruning_power_grid(x: float, y: float, cell: tuple[float, float, float, float]) -> float:
    """Of the cell (x1, x2, y1, y2) that holds the point."""
    x1, x2, y1, y2 = cell
    return 100 * (x2 - x) * (y2 - y) / ((x2 - x1) * (y2 - y1))


def box_cuts(n: int) -> list[float]:
    """Angles that cut the square into n sectors of equal area."""
    out = []
    for i in range(1, n):
        share = 2 * i / n
        out.append(math.atan(share) if share <= 1 else HALF - math.atan(2 - share))
    return out


def sectors(n: int) -> list[tuple[float, float]]:
    cuts = [0.0, *box_cuts(n), HALF]
    return list(zip(cuts, cuts[1:], strict=False))


def pruning_ranked(points: list[tuple[float, float]], n: int = 16) -> list[tuple[int, float, float]]:
    """Rank, and sorted pruning power by angle and by a square grid, of points of the unit square."""
    k = math.isqrt(n)
    cells = [sector for sector in sectors(n)]
    by_angle, by_grid = [], []
    for x, y in points:
        phi = math.atan2(y, x)
        a, b = next((s for s in cells if s[0] <= phi < s[1]), cells[-1])
        by_angle.append(pruning_power_angle(x, y, a, b))
        i, j = (min(int(v * k), k - 1) for v in (x, y))
        by_grid.append(pruning_power_grid(x, y, (i / k, (i + 1) / k, j / k, (j + 1) / k)))
    return [(i, p, q) for i, (p, q) in enumerate(zip(sorted(by_angle), sorted(by_grid), strict=True))]


def pruning_curve(n: int = 16, steps: int = 19) -> list[tuple[float, float, float, float, float]]:
    """x, and pruning power at each sector's upper ray: first sector, diagonal sector, average up to it, and grid."""
    low = [s for s in sectors(n) if s[1] <= QUARTER + 1e-12]
    k, out = math.isqrt(n), []
    for i in range(1, steps + 1):
        x = i / (steps + 1)
        power = [max(0.0, pruning_power_angle(x, x * math.tan(b), a, b)) for a, b in low]
        grid = []
        for _, b in low:
            y = x * math.tan(b)
            u, v = (min(int(z * k), k - 1) for z in (x, y))
            grid.append(pruning_power_grid(x, y, (u / k, (u + 1) / k, v / k, (v + 1) / k)))
        out.append((x, power[0], power[-1], sum(power) / len(power), sum(grid) / len(grid)))
    return out


def low_sector_power_column(x: Column, y: Column, a: Column, b: Column) -> Column:
    """pruning_power_angle of the unit square for sectors below the diagonal, as an expression."""
    ta, tb = F.tan(a), F.tan(b)
    whole = (1 - x * x) / 2 * (tb - ta)
    triangle = F.when(ta > 0, (y / ta - x) * (y - x * ta) / 2)
    trapezoid = (1 - x) * (2 * y - (1 + x) * ta) / 2
    return 100 * (whole - F.when((ta > 0) & (y <= ta), triangle).otherwise(trapezoid)) / ((tb - ta) / 2)


def power_column(x: Column, y: Column, parts: list[tuple[float, float]]) -> Column:
    """pruning_power_angle of the unit square's points, each in the one of these sectors that holds it, as an expression."""

    def low(u: Column, v: Column, a: float, b: float) -> Column:
        ta, tb = math.tan(a), math.tan(b)
        trapezoid = 0.5 * (1 - u) * (2 * v - (1 + u) * ta)
        less = F.when(v <= ta, 0.5 * (v / ta - u) * (v - u * ta)).otherwise(trapezoid) if ta > 0 else trapezoid
        return (1 - u * u) / 2 * (tb - ta) - less

    def area(a: float, b: float) -> Column:
        if b <= QUARTER:
            return low(x, y, a, b)
        if a >= QUARTER:
            return low(y, x, HALF - b, HALF - a)
        top = F.greatest(x, y)
        return low(top, y, a, QUARTER) + low(top, x, HALF - b, QUARTER)

    phi, out = F.atan2(y, x), F.lit(None).cast("double")
    for a, b in reversed(parts):
        out = F.when((phi >= a) & (phi < b), 100 * area(a, b) / sector_area(a, b)).otherwise(out)
    return out


def curve_columns(x: Column, n: int = 16) -> list[Column]:
    """The columns of pruning_curve after x, as expressions."""
    low, k = [s for s in sectors(n) if s[1] <= QUARTER + 1e-12], math.isqrt(n)
    power, grid = [], []
    for a, b in low:
        ta, tb = math.tan(a), math.tan(b)
        y = x * tb
        trapezoid = 0.5 * (1 - x) * (2 * y - (1 + x) * ta)
        less = F.when(y <= ta, 0.5 * (y / ta - x) * (y - x * ta)).otherwise(trapezoid) if ta > 0 else trapezoid
        power.append(F.greatest(F.lit(0.0), 100 * ((1 - x * x) / 2 * (tb - ta) - less) / sector_area(a, b)))
        u, v = (F.least(F.floor(z * k), F.lit(k - 1)) for z in (x, y))
        grid.append(100 * ((u + 1) / k - x) * ((v + 1) / k - y) * (k * k))
    mean = lambda c: sum(c[1:], c[0]) / len(c)
    return [power[0].alias("first"), power[-1].alias("diagonal"), mean(power).alias("average"), mean(grid).alias("grid")]

"""Hyperspherical coordinates as columns, and buckets of angles without trigonometry."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def suffix_squares(x: list[Column]) -> list[Column]:
    """Sums of the squares of all later coordinates, for each coordinate."""
    total, out = F.lit(0) * x[-1], []
    for c in reversed(x):
        out.append(total)
        total = total + c * c
    return out[::-1]


def radius(x: list[Column]) -> Column:
    return F.sqrt(suffix_squares(x)[0] + x[0] * x[0])


def angles(x: list[Column]) -> list[Column]:
    """phi_1 .. phi_(d-1), each in [0, pi/2]; both arguments 0 give 0."""
    return [F.atan2(F.sqrt(s), c) for s, c in zip(suffix_squares(x)[:-1], x[:-1], strict=True)]


def cartesian(r: float, phi: list[float]) -> list[float]:
    out, left = [], r
    for p in phi:
        out.append(left * math.cos(p))
        left *= math.sin(p)
    return [*out, left]


def angle_buckets(x: list[Column], cuts: list[list[float]]) -> list[Column]:
    """Bucket of each angle by rising cuts: phi > b holds where the squares' sum exceeds tan(b)^2 times the own square.

    Only + and * on the coordinates, so that other engines agree bit for bit.
    """
    out = []
    for s, c, own in zip(suffix_squares(x)[:-1], x[:-1], cuts, strict=True):
        n = F.lit(0)
        for b in own:
            n = n + F.when(s.cast("double") > F.lit(math.tan(b) ** 2) * (c * c).cast("double"), 1).otherwise(0)
        out.append(n)
    return out


def mixed_radix(buckets: list[Column], sizes: list[int]) -> Column:
    cell = F.lit(0)
    for b, k in zip(buckets, sizes, strict=True):
        cell = cell * k + b
    return cell.cast("int")

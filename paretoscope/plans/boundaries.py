"""Fixed boundaries: cuts per axis that give partitions of equal volume."""

from __future__ import annotations

import math

from ..functions.pruning import box_cuts


def axis_splits(n: int, axes: int, policy: str = "exact") -> list[int]:
    """Parts of each axis. A perfect power splits evenly; otherwise 'exact' deals prime factors so that the product is n,
    and 'floor' takes the largest even split that needs no more than n."""
    if axes < 1 or n < 1:
        raise ValueError("at least one axis and one part")
    k = round(n ** (1 / axes))
    if k**axes == n:
        return [k] * axes
    if policy == "floor":
        k = int(n ** (1 / axes) + 1e-9)
        return [max(1, k)] * axes
    out, left, p = [1] * axes, n, 2
    factors = []
    while left > 1:
        while left % p == 0:
            factors.append(p)
            left //= p
        p += 1
    for f in sorted(factors, reverse=True):
        i = out.index(min(out))
        out[i] *= f
    return out


def sine_power_integral(m: int, phi: float) -> float:
    """Integral of sin^m from 0 to phi, by the usual recurrence."""
    if m == 0:
        return phi
    if m == 1:
        return 1 - math.cos(phi)
    return -math.cos(phi) * math.sin(phi) ** (m - 1) / m + (m - 1) / m * sine_power_integral(m - 2, phi)


def equal_cuts(m: int, k: int) -> list[float]:
    """k - 1 angles that cut [0, pi/2] into parts of equal weight sin^m."""
    total, out = sine_power_integral(m, math.pi / 2), []
    for i in range(1, k):
        low, high = (out[-1] if out else 0.0), math.pi / 2
        for _ in range(100):
            mid = (low + high) / 2
            low, high = (mid, high) if sine_power_integral(m, mid) < total * i / k else (low, mid)
        out.append((low + high) / 2)
    return out


def fit_equivolume(d: int, n: int, region: str = "ball", policy: str = "exact") -> list[list[float]]:
    """Cuts of each of the d - 1 angles, such that all cells hold equal volumes of the positive part of a ball (or, in two
    dimensions, of a square). The volume element is a product over the angles, so each is cut alone."""
    if d < 2:
        raise ValueError("angles need two dimensions")
    if region == "box":
        if d != 2:
            raise ValueError("the square's cuts are for two dimensions")
        return [box_cuts(n)]
    return [equal_cuts(d - 2 - i, k) for i, k in enumerate(axis_splits(n, d - 1, policy))]

"""Dynamic boundaries: a tree of median cuts, on Cartesian coordinates or on angles."""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class Node:
    depth: int
    count: int
    axis: int = -1
    cut: float = 0.0
    left: int = -1
    right: int = -1
    #: No axis has two values.
    stuck: bool = False

    @property
    def leaf(self) -> bool:
        return self.left < 0


@dataclass
class SplitTree:
    """Rows go left where their coordinate is at most the cut. Leaves have numbers, which don't change when others split."""

    axes: int
    nodes: list[Node] = field(default_factory=list)
    pid: dict[int, int] = field(default_factory=dict)

    def leaves(self) -> list[int]:
        return [i for i, n in enumerate(self.nodes) if n.leaf]

    def split(self, i: int, axis: int, cut: float, left: int, right: int) -> None:
        node = self.nodes[i]
        node.axis, node.cut, node.left, node.right = axis, cut, len(self.nodes), len(self.nodes) + 1
        self.nodes += [Node(node.depth + 1, left), Node(node.depth + 1, right)]

    def number(self) -> None:
        """Leaves without a number get the next ones; the left child of a split leaf keeps its parent's."""
        for i, n in enumerate(self.nodes):
            if not n.leaf and i in self.pid:
                self.pid[n.left] = self.pid.pop(i)
        for i in self.leaves():
            self.pid.setdefault(i, len(self.pid))

    def assign(self, coords: list[Column]) -> Column:
        """The number of a row's leaf, as nested conditions."""

        def of(i: int) -> Column:
            n = self.nodes[i]
            return F.lit(self.pid[i]) if n.leaf else F.when(coords[n.axis] <= F.lit(n.cut), of(n.left)).otherwise(of(n.right))

        return of(0).cast("int")

    def locate(self, coords: list[Column]) -> Column:
        """The id of a row's leaf in the tree as it stands."""

        def of(i: int) -> Column:
            n = self.nodes[i]
            return F.lit(i) if n.leaf else F.when(coords[n.axis] <= F.lit(n.cut), of(n.left)).otherwise(of(n.right))

        return of(0)

    def rows(self) -> list[tuple]:
        return [(i, n.depth, n.axis, float(n.cut), n.left, n.right, self.pid.get(i, -1), n.count, n.stuck) for i, n in enumerate(self.nodes)]


NODE_SCHEMA = "node int, depth int, axis int, cut double, left int, right int, pid int, rows long, stuck boolean"


#: Rows of the sample for each leaf of the tree that it fits; half as many again are the most that reach the driver.
SAMPLED, SEED = 500, 17


def fit_dynamic(df: DataFrame, coords: list[Column], n: int, exact: bool = False, rows: int | None = None, n_max: float | None = None) -> SplitTree:
    """Splits every leaf of 2 * rows / n rows or more at its median, then the heaviest until there are n.

    The medians are those of one bounded random sample, drawn by one scan; the tree is built on the driver and its counts are
    estimates. rows saves a count where it is known. exact takes medians of all rows instead, level by level, by counting rows in
    ever narrower ranges: a few scans a level.
    """
    if not exact:
        total = df.count() if rows is None else rows
        wanted = SAMPLED * n
        share = min(1.0, wanted / max(1, total))
        drawn = df.select(*[c.cast("double").alias(f"__c{i}") for i, c in enumerate(coords)])
        drawn = (drawn.sample(False, share, SEED) if share < 1 else drawn).limit(wanted + wanted // 2).toArrow()
        points = np.stack([drawn.column(i).to_numpy() for i in range(len(coords))], 1)
        return fit_points(points, n, total, n_max)
    named = [f"__c{i}" for i in range(len(coords))]
    base = df.select(*[c.alias(k) for c, k in zip(coords, named, strict=True)]).cache()
    cols = [F.col(k) for k in named]
    tree = SplitTree(len(coords), [Node(0, base.count())])
    limit = n_max if n_max is not None else 2 * tree.nodes[0].count / n
    heavy = lambda: [i for i in tree.leaves() if tree.nodes[i].count >= limit and tree.nodes[i].count > 1 and not tree.nodes[i].stuck]
    while todo := heavy():
        _split_all(tree, base, cols, todo, exact)
    _top_up(tree, base, cols, n, exact)
    base.unpersist()
    tree.number()
    return tree


def fit_points(points: np.ndarray, n: int, total: int | None = None, n_max: float | None = None) -> SplitTree:
    """The same rules on points in memory, a sample of total rows, by which counts are scaled."""
    scale = (len(points) if total is None else total) / max(1, len(points))
    tree, held = SplitTree(points.shape[1], [Node(0, round(len(points) * scale))]), {0: np.arange(len(points))}
    limit = n_max if n_max is not None else 2 * tree.nodes[0].count / n

    def divide(i: int) -> None:
        for k in range(tree.axes):
            axis = (tree.nodes[i].depth + k) % tree.axes
            own = points[held[i], axis]
            if not len(own) or own.min() == own.max():
                continue
            cut = np.partition(own, (len(own) - 1) // 2)[(len(own) - 1) // 2]
            if cut == own.max():
                cut = own[own < cut].max()
            left = own <= cut
            tree.split(i, axis, float(cut), round(int(left.sum()) * scale), round(int((~left).sum()) * scale))
            rows = held.pop(i)
            held[tree.nodes[i].left], held[tree.nodes[i].right] = rows[left], rows[~left]
            return
        tree.nodes[i].stuck = True

    free = lambda: [i for i in tree.leaves() if len(held[i]) > 1 and not tree.nodes[i].stuck]
    while todo := [i for i in free() if tree.nodes[i].count >= limit]:
        for i in todo:
            divide(i)
    while len(tree.leaves()) < n and (rest := free()):
        divide(max(rest, key=lambda i: (len(held[i]), -i)))
    tree.number()
    return tree


def add_servers(tree: SplitTree, df: DataFrame, coords: list[Column], extra: int, exact: bool = False) -> SplitTree:
    """Splits the heaviest leaves until there are so many more; all other leaves keep their numbers."""
    named = [f"__c{i}" for i in range(len(coords))]
    base = df.select(*[c.alias(k) for c, k in zip(coords, named, strict=True)]).cache()
    _top_up(tree, base, [F.col(k) for k in named], len(tree.leaves()) + extra, exact)
    base.unpersist()
    tree.number()
    return tree


def _top_up(tree: SplitTree, base: DataFrame, cols: list[Column], n: int, exact: bool) -> None:
    """The heaviest leaf first. Leaves that would certainly be split before any child is are split in one job."""
    while len(tree.leaves()) < n:
        free = sorted((i for i in tree.leaves() if tree.nodes[i].count > 1 and not tree.nodes[i].stuck), key=lambda i: (-tree.nodes[i].count, i))
        if not free:
            return
        top = tree.nodes[free[0]].count
        batch = [i for i in free[: n - len(tree.leaves())] if tree.nodes[i].count * 2 > top] or free[:1]
        _split_all(tree, base, cols, batch, exact)


def _split_all(tree: SplitTree, base: DataFrame, cols: list[Column], todo: list[int], exact: bool) -> None:
    """One split of each leaf, on the axis its depth says or, where that has one value only, on the next."""
    located = base.withColumn("__leaf", tree.locate(cols))
    own = located.where(F.col("__leaf").isin(todo))
    names = base.columns
    # an exact median is looked for on the chosen axis only
    wanted = (("lo", F.min), ("hi", F.max)) if exact else (("m", lambda c: F.percentile_approx(c, F.lit(0.5), F.lit(10_000))), ("lo", F.min), ("hi", F.max))
    facts = own.groupBy("__leaf").agg(F.count("*").alias("n"), *[f(c).alias(f"{k}{i}") for i, c in enumerate(names) for k, f in wanted]).collect()
    cuts, chosen = {}, {}
    for r in facts:
        i = r["__leaf"]
        for k in range(tree.axes):
            axis = (tree.nodes[i].depth + k) % tree.axes
            if r[f"lo{axis}"] < r[f"hi{axis}"]:
                chosen[i] = (axis, r)
                break
        else:
            tree.nodes[i].stuck = True
    medians = _medians(own, cols, {i: (axis, r[f"lo{axis}"], r[f"hi{axis}"], (r["n"] - 1) // 2) for i, (axis, r) in chosen.items()}) if exact else {i: r[f"m{axis}"] for i, (axis, r) in chosen.items()}
    for i, (axis, r) in chosen.items():
        high = r[f"hi{axis}"]
        cuts[i] = (axis, medians[i] if medians[i] < high else None, high)
    # where the median is the largest value, rows below it go left: the cut is the largest value beneath
    late = {i: (axis, high) for i, (axis, mid, high) in cuts.items() if mid is None}
    if late:
        beneath = F.lit(None).cast("double")
        for i, (axis, high) in late.items():
            c = cols[axis]
            beneath = F.when((F.col("__leaf") == i) & (c < F.lit(high)), c.cast("double")).otherwise(beneath)
        for r in own.where(F.col("__leaf").isin(list(late))).groupBy("__leaf").agg(F.max(beneath).alias("b")).collect():
            cuts[r["__leaf"]] = (late[r["__leaf"]][0], r["b"], None)
    if not cuts:
        return
    goes_left = F.lit(False)
    for i, (axis, cut, _) in cuts.items():
        goes_left = F.when(F.col("__leaf") == i, cols[axis] <= F.lit(cut)).otherwise(goes_left)
    for r in own.groupBy("__leaf").agg(F.count(F.when(goes_left, 1)).alias("l"), F.count("*").alias("n")).collect():
        if r["__leaf"] in cuts:
            axis, cut, _ = cuts[r["__leaf"]]
            tree.split(r["__leaf"], axis, float(cut), r["l"], r["n"] - r["l"])


#: Ranges into which the values around a rank are counted at once.
RANGES = 4096


def _medians(own: DataFrame, cols: list[Column], todo: dict[int, tuple]) -> dict[int, float]:
    """The value at a rank of each leaf, todo being leaf: (axis, low, high, rank from 0). Each scan counts the rows between low and high
    in equal ranges and goes on with the range that has the rank; no task holds values. Ranges follow the values' order, whatever
    rounding does to their edges, so ranks are exact."""
    found: dict[int, float] = {}
    while todo:
        value, low, width, factor = (F.lit(None).cast("double") for _ in range(4))
        last = F.lit(None).cast("double")
        for i, (axis, lo, hi, _) in todo.items():
            here, k = F.col("__leaf") == i, 0.5 if math.isinf(hi - lo) else 1.0
            value, low, last = F.when(here, cols[axis].cast("double")).otherwise(value), F.when(here, F.lit(float(lo))).otherwise(low), F.when(here, F.lit(float(hi))).otherwise(last)
            width, factor = F.when(here, F.lit(float(hi * k - lo * k))).otherwise(width), F.when(here, F.lit(k)).otherwise(factor)
        inside = own.where(F.col("__leaf").isin(list(todo))).select("__leaf", value.alias("x"), low.alias("lo"), last.alias("hi"), width.alias("w"), factor.alias("k")).where("x BETWEEN lo AND hi")
        # the last value has a range of its own
        part = F.when(F.col("x") >= F.col("hi"), RANGES).otherwise(F.least(F.floor((F.col("x") * F.col("k") - F.col("lo") * F.col("k")) / F.col("w") * RANGES).cast("int"), F.lit(RANGES - 1)))
        counts: dict[int, list] = {}
        for r in inside.groupBy("__leaf", part.alias("p")).agg(F.count("*").alias("n"), F.min("x").alias("a"), F.max("x").alias("b")).collect():
            counts.setdefault(r["__leaf"], []).append((r["p"], r["n"], r["a"], r["b"]))
        rest = {}
        for i, (axis, _, _, rank) in todo.items():
            for _, n, a, b in sorted(counts[i]):
                if rank < n:
                    if a == b:
                        found[i] = a
                    else:
                        rest[i] = (axis, a, b, rank)
                    break
                rank -= n
        todo = rest
    return found


def insert_stream(points: list[tuple[float, ...]], n: int) -> SplitTree:
    """The same rules in order of arrival, for samples on the driver: a leaf splits when it holds 2 * rows / n rows."""
    axes = len(points[0])
    limit, held = 2 * len(points) / n, {0: []}
    tree = SplitTree(axes, [Node(0, 0)])

    def divide(i: int) -> bool:
        own = held[i]
        for k in range(axes):
            axis = (tree.nodes[i].depth + k) % axes
            values = sorted(p[axis] for p in own)
            if values[0] == values[-1]:
                continue
            cut = values[(len(values) - 1) // 2]
            if cut == values[-1]:
                cut = max(v for v in values if v < cut)
            left, right = [p for p in own if p[axis] <= cut], [p for p in own if p[axis] > cut]
            tree.split(i, axis, cut, len(left), len(right))
            held[tree.nodes[i].left], held[tree.nodes[i].right] = left, right
            del held[i]
            return True
        tree.nodes[i].stuck = True
        return False

    for p in points:
        i = 0
        while not tree.nodes[i].leaf:
            i = tree.nodes[i].left if p[tree.nodes[i].axis] <= tree.nodes[i].cut else tree.nodes[i].right
        held[i].append(p)
        tree.nodes[i].count += 1
        if len(held[i]) >= limit and not tree.nodes[i].stuck:
            divide(i)
    heap = [(-len(v), i) for i, v in held.items()]
    heapq.heapify(heap)
    while len(held) < n and heap:
        _, i = heapq.heappop(heap)
        if len(held[i]) > 1 and divide(i):
            for child in (tree.nodes[i].left, tree.nodes[i].right):
                heapq.heappush(heap, (-len(held[child]), child))
    tree.number()
    return tree

"""The two-phase plan: place rows in partitions, take every partition's skyline at once, merge the local skylines.

Exact for any partitioning. mode='scale', the default, drops rows that the skyline of a few low-score rows dominates before
the shuffle, takes as many partitions as the rows need, and merges in a tree of tasks; mode='faithful' moves all rows and
merges in one task, as the cost measures assume.
"""

from __future__ import annotations

import itertools
import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import geometry
from ..local.bbs import Bbs
from ..local.bnl import Bnl
from ..local.kernels import Window, first_dominator, matrix
from ..spec import Bounds, SkylineSpec, bounds, dominates, with_values
from .boundaries import axis_splits, fit_equivolume
from .tree import SplitTree, fit_dynamic

SCHEMES = ("random", "grid_uniform", "grid_dynamic", "angle_equivolume", "angle_dynamic", "centralized")
SCORES = ("sum", "entropy", "norm", "min")
#: Rows of the seed sample, whose skyline filters before the shuffle; its size is fixed.
SEEDS = 300
#: Partitions that one task of a merging tree takes.
FAN_IN = 32
#: Rows of one partition, where their number decides.
PART_ROWS = 2_000_000


@dataclass
class Placement:
    """A partition number for each row, and what it was made from."""

    pid: Column
    n: int
    scheme: str
    tree: SplitTree | None = None
    cuts: list = field(default_factory=list)


def place(df: DataFrame, s: SkylineSpec, scheme: str, n: int, limits: Bounds | None = None, exact: bool = False) -> Placement:
    """df has v0..v(d-1)."""
    if scheme not in SCHEMES:
        raise ValueError(f"scheme {scheme!r} is none of {SCHEMES}")
    if scheme == "centralized" or n == 1:
        return Placement(F.lit(0), 1, scheme)
    if scheme == "random":
        # a hash of the row: rand() would depend on how the input is split
        keys = [F.col(k) for k in (s.keys or df.columns)]
        return Placement(F.pmod(F.xxhash64(*keys, F.lit(42)), F.lit(n)).cast("int"), n, scheme)
    limits = limits or bounds(df, s)
    x = limits.scaled(s)
    if scheme.startswith("angle") and s.d < 2:
        raise ValueError("angles need two dimensions")
    if scheme == "grid_uniform":
        k = axis_splits(n, s.d)
        return Placement(geometry.mixed_radix([F.least(F.floor(c * m), F.lit(m - 1)).cast("int") for c, m in zip(x, k, strict=True)], k), n, scheme, cuts=k)
    if scheme == "angle_equivolume":
        cuts = fit_equivolume(s.d, n)
        return Placement(geometry.mixed_radix(geometry.angle_buckets(x, cuts), [len(c) + 1 for c in cuts]), n, scheme, cuts=cuts)
    coords = geometry.angles(x) if scheme == "angle_dynamic" else x
    tree = fit_dynamic(df, coords, n, exact, limits.rows)
    return Placement(tree.assign(coords), len(tree.pid), scheme, tree)


def score(s: SkylineSpec, limits: Bounds, kind: str = "sum") -> Column:
    """A number that never falls when a value grows; the raw values settle ties."""
    x = limits.scaled(s)
    if kind == "min":
        return F.least(*x) if len(x) > 1 else x[0]
    if kind not in SCORES:
        raise ValueError(f"score {kind!r} is none of {SCORES}")
    parts = {"sum": lambda c: c, "entropy": F.log1p, "norm": lambda c: c * c}[kind]
    total = parts(x[0])
    for c in x[1:]:
        total = total + parts(c)
    return total


def _rows_of(batch: pa.RecordBatch, names: list[str]) -> np.ndarray:
    return matrix([batch.column(n).to_numpy(zero_copy_only=False) for n in names])


def _algorithm(name: str, d: int):
    if name == "bbs":
        return Bbs(d)
    if name == "bnl":
        return Bnl(d)
    if name != "sfs":
        raise ValueError(f"local algorithm {name!r} is none of sfs, bnl, bbs")
    return None


def _kernel(s: SkylineSpec, choose: dict, counted: bool):
    """A mapInArrow function over partitions of rows with pid; sort-filter and block-nested-loop stream, branch-and-bound holds a
    partition."""
    names, d = s.names, s.d

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        began, window, held, pid, seen, kept = time.thread_time(), None, [], None, 0, 0
        algorithm, schema = None, None

        def out(batch: pa.RecordBatch) -> pa.RecordBatch:
            # all fields nullable, as those of the row of counts are
            return pa.RecordBatch.from_arrays([*batch.columns, pa.nulls(batch.num_rows, _METRIC_TYPE)], [*batch.schema.names, "m"]) if counted else batch

        def finish(comparisons: int, pages: int) -> pa.RecordBatch:
            empty = [pa.nulls(1, f.type) for f in schema]
            facts = pa.array([{"pid": pid, "comparisons": comparisons, "pages": pages, "cpu_ms": (time.thread_time() - began) * 1000, "rows": seen, "kept": kept}], _METRIC_TYPE)
            return pa.RecordBatch.from_arrays([*empty, facts], [*schema.names, "m"])

        def counting() -> Iterator[pa.RecordBatch]:
            nonlocal seen
            for more in batches:
                seen += more.num_rows
                yield more

        for batch in batches:
            if not batch.num_rows:
                continue
            schema, seen = batch.schema, seen + batch.num_rows
            if pid is None:
                pid = batch.column("pid")[0].as_py()
                algorithm = _algorithm(choose.get(pid, choose["default"]), d)
            if isinstance(algorithm, Bnl):
                for good in algorithm.stream(itertools.chain([batch], counting()), lambda b: _rows_of(b, names)):
                    kept += good.num_rows
                    yield out(good)
                break
            if algorithm is not None:
                held.append(batch)
                continue
            rows = _rows_of(batch, names)
            window = window or Window(d, rows.dtype)
            good = batch.filter(pa.array(window.filter_sorted(rows)))
            kept += good.num_rows
            if good.num_rows:
                yield out(good)
        if held:
            whole = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            good = whole.take(pa.array(algorithm.skyline(_rows_of(whole, names))))
            kept = good.num_rows
            yield out(good)
        if algorithm is not None and counted:
            yield finish(algorithm.comparisons, getattr(algorithm, "pages", 0))
        elif window is not None and counted:
            page = 8192 // (8 * d + 8)
            yield finish(window.comparisons, -(-seen // page))

    return run


_METRIC_TYPE = pa.struct([("pid", pa.int32()), ("comparisons", pa.int64()), ("pages", pa.int64()), ("cpu_ms", pa.float64()), ("rows", pa.int64()), ("kept", pa.int64())])
_METRIC_SPARK = T.StructType([T.StructField("pid", T.IntegerType()), T.StructField("comparisons", T.LongType()), T.StructField("pages", T.LongType()), T.StructField("cpu_ms", T.DoubleType()), T.StructField("rows", T.LongType()), T.StructField("kept", T.LongType())])


def local_skyline(df: DataFrame, s: SkylineSpec, n: int, algorithm: str | dict = "sfs", counted: bool = False) -> DataFrame:
    """The skyline of each partition. df has pid, __score and v0..; counted adds m, which is set on one row a partition."""
    choose = {"default": algorithm} if isinstance(algorithm, str) else {"default": "sfs"} | algorithm
    dealt = df.repartitionById(n, F.col("pid")).sortWithinPartitions("pid", "__score", *s.names)
    kept = [T.StructField(f.name, f.dataType) for f in df.schema.fields] if counted else df.schema.fields
    schema = T.StructType([*kept, *([T.StructField("m", _METRIC_SPARK)] if counted else [])])
    return dealt.mapInArrow(_kernel(s, choose, counted), schema)


def merge_skylines(local: DataFrame, s: SkylineSpec, n: int, fan_in: int | None = None, counted: bool = False) -> DataFrame:
    """The skyline of local skylines by sort-filter: in one task, or in a tree of tasks of fan_in partitions each."""
    out = local
    while fan_in and n > fan_in:
        n = -(-n // fan_in)
        out = local_skyline(out.withColumn("pid", F.floor(F.col("pid") / fan_in).cast("int")), s, n)
    return local_skyline(out.withColumn("pid", F.lit(0)), s, 1, "sfs", counted)


def seed_filter(df: DataFrame, s: SkylineSpec, seeds: int = SEEDS) -> DataFrame:
    """df less the rows that the skyline of a fixed number of low-score rows dominates; the rest holds the skyline."""
    rows = df.orderBy("__score", *s.names).select(*s.names).limit(seeds).toArrow()
    if not rows.num_rows:
        return df
    best = _rows_of(rows.combine_chunks().to_batches()[0], s.names)
    window = Window(s.d, best.dtype)
    best = best[window.filter_sorted(best)]
    names = s.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield batch.filter(pa.array(first_dominator(_rows_of(batch, names), best) == len(best)))

    return df.mapInArrow(run, df.schema)


def parts_for(rows: int) -> int:
    """Partitions for so many rows: PART_ROWS in each, 20 at least."""
    return max(20, -(-rows // PART_ROWS))


def skyline(df: DataFrame, s: SkylineSpec, scheme: str = "angle_dynamic", local: str | dict = "sfs", n_parts: int | None = None, mode: str = "scale", score_kind: str = "sum", exact: bool = False) -> DataFrame:
    """Rows of df that no other row dominates, with df's columns; equal rows all stay. n_parts follows the number of rows
    unless it is given."""
    if mode not in ("faithful", "scale"):
        raise ValueError("mode is 'faithful' or 'scale'")
    own = df.columns
    ready = with_values(df, s)
    limits = bounds(ready, s)
    ready = ready.withColumn("__score", score(s, limits, score_kind))
    n_parts = n_parts or parts_for(limits.rows)
    where = place(ready, s, scheme, n_parts, limits, exact)
    if mode == "scale":
        ready = seed_filter(ready, s)
    found = local_skyline(ready.withColumn("pid", where.pid), s, where.n, local)
    return merge_skylines(found, s, where.n, FAN_IN if mode == "scale" else None).select(*own)


def nested_loop(df: DataFrame, s: SkylineSpec) -> DataFrame:
    """Brute force by an anti-join on dominance; for small inputs and tests."""
    own = df.columns
    a = with_values(df, s)
    b = with_values(df, s).select(*[F.col(n).alias(f"o{n}") for n in s.names])
    return a.join(b, dominates([F.col(f"o{n}") for n in s.names], [F.col(n) for n in s.names]), "left_anti").select(*own)


def skyline_sql(df: DataFrame, s: SkylineSpec) -> DataFrame:
    """In higher-order functions, for small inputs: every value vector against the collected distinct ones."""
    own = df.columns
    ready = with_values(df, s).withColumn("__v", F.struct(*s.names))
    points = ready.select("__v").distinct().agg(F.collect_list("__v").alias("__all"))
    bad = F.exists("__all", lambda o: dominates([o[n] for n in s.names], [F.col("__v")[n] for n in s.names]))
    return ready.crossJoin(F.broadcast(points)).where(~bad).select(*own)


def subspace_skyline(placed: DataFrame, s: SkylineSpec, dims: list[int], n: int) -> DataFrame:
    """The skyline over some dimensions on a placement made for all: partitions stay, local and final skylines are new.

    placed has pid; the full skyline isn't a superset where values tie, so nothing but the placement is reused.
    """
    part = SkylineSpec(tuple(s.dims[i] for i in dims), s.keys, s.nulls)
    ready = with_values(placed.drop(*s.names, "__score"), part)
    ready = ready.withColumn("__score", score(part, bounds(ready, part)))
    return merge_skylines(local_skyline(ready, part, n), part, n).drop("pid", "__score", *s.names)


def grid_skip_skyline(df: DataFrame, s: SkylineSpec, n: int = 20) -> DataFrame:
    """Grid with skipping: cells that another cell's point dominates as a whole aren't read.

    A cell's best known point is its row of least score; cells are few, so comparing their corners is a small job.
    """
    own = df.columns
    ready = with_values(df, s)
    limits = bounds(ready, s)
    where = place(ready, s, "grid_uniform", n, limits)
    ready = ready.withColumn("__score", score(s, limits)).withColumn("pid", where.pid)
    cells = ready.groupBy("pid").agg(*[F.min(x).alias(f"l{x}") for x in s.names], F.min_by(F.struct(*s.names), F.struct("__score", *s.names)).alias("best"))
    best = cells.select(*[F.col("best")[x].alias(f"b{x}") for x in s.names])
    open_cells = cells.join(F.broadcast(best), dominates([F.col(f"b{x}") for x in s.names], [F.col(f"l{x}") for x in s.names]), "left_anti").select("pid")
    kept = ready.join(F.broadcast(open_cells), "pid", "left_semi").select(*ready.columns)
    return merge_skylines(local_skyline(kept, s, where.n), s, where.n).select(*own)


def grouped_skyline(df: DataFrame, s: SkylineSpec, by: list[str]) -> DataFrame:
    """A skyline for each group, all groups at once."""
    own = df.columns
    ready = with_values(df, s)
    ready = ready.withColumn("__score", score(s, bounds(ready, s)))
    schema, names = ready.schema, s.names

    def run(group: pa.Table) -> pa.Table:
        batch = group.sort_by([("__score", "ascending"), *[(x, "ascending") for x in names]]).combine_chunks().to_batches()[0]
        rows = _rows_of(batch, names)
        return pa.Table.from_batches([batch.filter(pa.array(Window(len(names), rows.dtype).filter_sorted(rows)))])

    return ready.groupBy(*by).applyInArrow(run, schema).select(*own)


def planar_skyline(df: DataFrame, s: SkylineSpec) -> DataFrame:
    """Two dimensions by one window: of each first value the least second one stays if it is below all earlier ones."""
    from pyspark.sql import Window as W

    own = df.columns
    ready = with_values(df, s)
    least = ready.groupBy("v0").agg(F.min("v1").alias("__y"))
    before = F.min("__y").over(W.orderBy("v0").rowsBetween(W.unboundedPreceding, -1))
    front = least.withColumn("__b", before).where(F.col("__b").isNull() | (F.col("__y") < F.col("__b"))).select(F.col("v0").alias("__x"), "__y")
    return ready.join(front, (F.col("v0") == F.col("__x")) & (F.col("v1") == F.col("__y")), "left_semi").select(*own)

"""Skylines over stored R-trees: every partition's tree is built once, and read page by page by each query."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..local.bbs import Bbs
from ..local.stored import StoredTree, store
from ..spec import SkylineSpec, bounds, with_values
from .skyline import _rows_of, merge_skylines, parts_for, place, score


def build_index(df: DataFrame, s: SkylineSpec, path: str, scheme: str = "angle_dynamic", n: int | None = None) -> DataFrame:
    """Writes a tree for each partition under path, a folder that executors share, and returns pid, file, rows, pages. Rows have
    a bigint key. A task packs one partition in memory; the number of partitions follows that of rows."""
    ready = with_values(df, s)
    limits = bounds(ready, s)
    where = place(ready, s, scheme, n or parts_for(limits.rows), limits)
    names = s.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if held:
            whole = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            pid = whole.column("pid")[0].as_py()
            file = f"{path}/part-{pid}.rtree"
            pages = store(_rows_of(whole, names), whole.column("__key").to_numpy(zero_copy_only=False), file)
            yield pa.RecordBatch.from_pydict({"pid": pa.array([pid], pa.int32()), "file": [file], "rows": [whole.num_rows], "pages": [pages]})

    placed = ready.select(where.pid.alias("pid"), F.col(s.keys[0]).cast("long").alias("__key"), *names)
    built = placed.repartitionById(where.n, F.col("pid")).mapInArrow(run, "pid int, file string, rows long, pages long")
    # a row a partition: the trees are built here, once
    return df.sparkSession.createDataFrame(built.collect(), built.schema)


def indexed_local(index: DataFrame, s: SkylineSpec) -> DataFrame:
    """pid, key, v0.. of each stored partition's skyline, and comparisons and pages on a row without key at its end."""
    names, kinds = s.names, None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for pid, file in zip(batch.column("pid").to_pylist(), batch.column("file").to_pylist(), strict=True):
                tree = StoredTree(file)
                algorithm = Bbs(len(names))
                found = list(algorithm.search(tree))
                tree.close()
                nothing = pa.nulls(len(found), pa.int64())
                values = np.array([x for _, x in found]).reshape(len(found), len(names))
                out = {"pid": pa.array([pid] * len(found), pa.int32()), "key": pa.array([k for k, _ in found], pa.int64())}
                out |= {v: pa.array(values[:, i].astype(np.float64)) for i, v in enumerate(names)}
                yield pa.RecordBatch.from_pydict(out | {"comparisons": nothing, "pages": nothing})
                last = {"pid": pa.array([pid], pa.int32()), "key": pa.nulls(1, pa.int64()), **{v: pa.nulls(1, pa.float64()) for v in names}}
                yield pa.RecordBatch.from_pydict(last | {"comparisons": [algorithm.comparisons], "pages": [algorithm.pages]})

    fields = ", ".join(f"{v} double" for v in names)
    return index.repartition(max(1, index.count()), "pid").mapInArrow(run, f"pid int, key long, {fields}, comparisons long, pages long")


def indexed_skyline(df: DataFrame, index: DataFrame, s: SkylineSpec) -> DataFrame:
    """The skyline of the rows that were indexed, with df's columns: trees give each partition's, whose values are joined back by
    key and merged."""
    own = df.columns
    ready = with_values(df, s)
    local = indexed_local(index, s).where("key IS NOT NULL").select("pid", F.col("key").alias("__key"))
    rows = ready.join(local, F.col(s.keys[0]).cast("long") == F.col("__key")).drop("__key")
    rows = rows.withColumn("__score", score(s, bounds(ready, s)))
    return merge_skylines(rows, s, index.count(), 16).select(*own)

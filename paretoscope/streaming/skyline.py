"""Skylines over streams: insert-only and sliding-window, kept up to date batch by batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans.skyline import skyline
from ..local.kernels import skyline_mask
from ..spec import SkylineSpec


def insert_only(stream: DataFrame, s: SkylineSpec, path: str, sink: Callable[[DataFrame, int], None] | None = None):
    """A writer whose table under path/<batch> is the skyline of all rows so far: that of the last one and the new rows.

    Each batch writes a table of its own, so a repeated batch replaces its own result only.
    """
    state: dict[str, int] = {}

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        before = spark.read.parquet(f"{path}/{state['last']}") if "last" in state and state["last"] < number else None
        found = skyline(batch if before is None else before.unionByName(batch), s)
        found.write.mode("overwrite").parquet(f"{path}/{number}")
        state["last"] = number
        if sink:
            sink(spark.read.parquet(f"{path}/{number}"), number)

    return stream.writeStream.foreachBatch(step)


def by_key(stream: DataFrame, key: str, value: str, seconds: str, window_s: float | None = None, timers: bool = False) -> DataFrame:
    """Per key, after each batch, how many rows are on the front of large values and late times.

    State is the front alone for insert-only streams. With a window, a row stays unless a row of the same age or younger
    dominates it, and goes when it is window_s older than the newest. With timers, which need a watermark on the stream, rows
    also go as the watermark passes them by window_s, so that a key without new rows expires too.
    """
    if timers and window_s is None:
        raise ValueError("timers need a window")

    def step(k: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = pd.DataFrame({"v": state.get[0], "t": state.get[1]}, dtype="float64") if state.exists else pd.DataFrame({"v": [], "t": []}, dtype="float64")
        rows = pd.concat([held, *[p.rename(columns={value: "v", seconds: "t"})[["v", "t"]] for p in parts]], ignore_index=True).astype("float64")
        if window_s is not None and len(rows):
            passed = state.getCurrentWatermarkMs() / 1000 if timers else float("-inf")
            rows = rows[rows.t > max(rows.t.max() if len(rows) else passed, passed) - window_s]
        rows = rows[skyline_mask((-rows[["v", "t"]]).to_numpy())] if len(rows) else rows
        if len(rows):
            state.update((rows.v.tolist(), rows.t.tolist()))
            if timers:
                state.setTimeoutTimestamp(max(int((rows.t.min() + window_s) * 1000), state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        yield pd.DataFrame({"key": [str(k[0])], "front": [len(rows)], "best": [rows.v.max()], "latest": [rows.t.max()]})

    kind = GroupStateTimeout.EventTimeTimeout if timers else GroupStateTimeout.NoTimeout
    return stream.groupBy(key).applyInPandasWithState(step, "key string, front long, best double, latest double", "v array<double>, t array<double>", "update", kind)

"""Block-nested-loop skyline with a bounded window and overflow passes; rows come in any order and are never all in memory."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from .kernels import first_dominator


class Bnl:
    """Rows that fit neither the window nor a dominator's shade go to an overflow file, a spill of the task's own, and are read
    in the next pass.

    A window row is final once every row that was read before it entered has been compared with it: rows that entered before
    the first overflow of a pass are final at its end, the others stay for the next pass.
    """

    name = "bnl"

    def __init__(self, d: int, window_rows: int = 4096):
        self.d, self.limit, self.comparisons, self.passes = d, window_rows, 0, 0

    def skyline(self, rows: np.ndarray) -> np.ndarray:
        """Indexes of the skyline rows."""
        batch = pa.RecordBatch.from_arrays([pa.array(np.arange(len(rows)))], ["i"])
        index = lambda b: b.column("i").to_numpy(zero_copy_only=False)
        found = [index(b) for b in self.stream(iter([batch] * bool(len(rows))), lambda b: rows[index(b)])]
        return np.sort(np.concatenate(found)) if found else np.zeros(0, np.int64)

    def stream(self, batches: Iterator[pa.RecordBatch], values_of: Callable[[pa.RecordBatch], np.ndarray]) -> Iterator[pa.RecordBatch]:
        """The skyline rows of the batches, at the end of the pass that makes them final."""
        window: np.ndarray | None = None  # values, with the clock at entry and each row as a batch of its own
        entered, rows = np.zeros(0, np.int64), []
        clock = 0
        while True:
            self.passes += 1
            first_spill = None
            spill = tempfile.TemporaryFile()
            writer = None
            for batch in batches:
                values = values_of(batch)
                window = np.empty((0, self.d), values.dtype) if window is None else window
                late = []
                for i in range(len(values)):
                    clock += 1
                    if len(window):
                        at = int(first_dominator(values[i : i + 1], window)[0])
                        self.comparisons += min(at + 1, len(window))
                        if at < len(window):
                            continue
                        beaten = (values[i] <= window).all(1) & (values[i] < window).any(1)
                        if beaten.any():
                            window, entered = window[~beaten], entered[~beaten]
                            rows = [r for r, b in zip(rows, beaten.tolist(), strict=True) if not b]
                    if len(window) < self.limit:
                        window, entered = np.concatenate([window, values[i : i + 1]]), np.append(entered, clock)
                        rows.append(i)
                    else:
                        first_spill = first_spill or clock
                        late.append(i)
                # rows of this batch that stay are copied, so that the batch can go
                rows = [batch.take(pa.array([r])) if isinstance(r, int) else r for r in rows]
                if late:
                    part = batch.take(pa.array(late))
                    writer = writer or pa.ipc.new_stream(spill, part.schema)
                    writer.write_batch(part)
            done = np.ones(len(rows), bool) if first_spill is None else entered < first_spill
            if done.any():
                yield pa.Table.from_batches([r for r, x in zip(rows, done.tolist(), strict=True) if x]).combine_chunks().to_batches()[0]
            if first_spill is None:
                spill.close()
                return
            window, entered, rows = window[~done], entered[~done], [r for r, x in zip(rows, done.tolist(), strict=True) if not x]
            writer.close()
            spill.seek(0)
            batches = _from(spill)


def _from(file) -> Iterator[pa.RecordBatch]:
    with file, pa.ipc.open_stream(file) as reader:
        yield from reader

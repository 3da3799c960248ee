"""Branch-and-bound skyline over an R-tree: entries by the sum of their lower corner, skyline points come out in order."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np

from .kernels import Window
from .rtree import BUFFER_PAGES, PAGE_BYTES, Buffer, pack


class MemoryTree:
    """Pages over rows in memory, with the reading of a stored tree."""

    def __init__(self, rows: np.ndarray, page_bytes: int, buffer_pages: int):
        self.rows, self.buffer = rows, Buffer(pack(rows, page_bytes), buffer_pages)
        self.low, self.high, self.root = rows.min(0), rows.max(0), len(self.buffer.pages) - 1

    @property
    def misses(self) -> int:
        return self.buffer.misses

    @property
    def reads(self) -> int:
        return self.buffer.reads

    def open(self, i: int) -> tuple[bool, np.ndarray, np.ndarray]:
        page = self.buffer.read(i)
        leaf = page.level == 0
        return leaf, self.rows[page.children] if leaf else np.array([self.buffer.pages[c].low for c in page.children]), page.children


class Bbs:
    name = "bbs"

    def __init__(self, d: int, page_bytes: int = PAGE_BYTES, buffer_pages: int = BUFFER_PAGES):
        self.d, self.page_bytes, self.buffer_pages = d, page_bytes, buffer_pages
        self.comparisons = self.pages = self.nodes = 0

    def skyline(self, rows: np.ndarray) -> np.ndarray:
        """Indexes of the skyline rows, in the order they are found. rows: int64 or float64, compared as they are."""
        if not len(rows):
            return np.zeros(0, np.int64)
        return np.array([i for i, _ in self.search(MemoryTree(rows, self.page_bytes, self.buffer_pages))], np.int64)

    def search(self, tree) -> Iterator[tuple[int, np.ndarray]]:
        """Keys and values of skyline points as they are found.

        Corners are kept in the rows' own type, so pruning is exact; sums only order the heap. On equal sums nodes come before
        points, and points in the order of their values: rounding may give a dominator its victim's sum.
        """
        low, high = tree.low.astype(np.float64), tree.high.astype(np.float64)
        scale = np.where(high > low, high - low, 1.0)

        def keys(x: np.ndarray) -> np.ndarray:
            scaled = (x.astype(np.float64) - low) / scale
            total = scaled[:, 0]
            for j in range(1, self.d):
                total = total + scaled[:, j]
            return total

        # an entry's last item is the number of window members it was compared with before
        heap: list[tuple] = [(float(keys(tree.low[None, :])[0]), 0, (), tree.root, tree.low, 0)] if tree.root >= 0 else []
        window = Window(self.d, tree.low.dtype)
        while heap:
            _, is_point, _, i, corner, met = heapq.heappop(heap)
            first = window.first_of_one(corner, met)
            self.comparisons += min(first + 1, window.n)
            if first < window.n:
                continue
            if is_point:
                window.add(corner[None, :])
                yield i, corner
                continue
            leaf, corners, below = tree.open(i)
            free = np.flatnonzero(~self._shaded(corners, window))
            corners = corners[free]
            for c, x, k, values in zip(below[free].tolist(), corners, keys(corners).tolist(), corners.tolist(), strict=True):
                heapq.heappush(heap, (k, 1, tuple(values), c, x, window.n) if leaf else (k, 0, (self.nodes, c), c, x, window.n))
            self.nodes += 1
        self.pages, self.nodes = tree.misses, tree.reads

    def _shaded(self, corners: np.ndarray, window: Window) -> np.ndarray:
        """Which corners a found point dominates. An equal corner isn't dominated, so a node may still hold an equal point."""
        first = window.first(corners)
        self.comparisons += int(np.minimum(first + 1, window.n).sum())
        return first < window.n

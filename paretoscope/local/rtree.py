"""Sort-tile-recursive packing of an R-tree into pages, and an LRU buffer over them."""

from __future__ import annotations

from collections import OrderedDict
from dataclasses import dataclass

import numpy as np

PAGE_BYTES, BUFFER_PAGES = 8192, 100


@dataclass
class Page:
    level: int
    low: np.ndarray
    high: np.ndarray
    #: Row indexes in a leaf, page ids above.
    children: np.ndarray


def capacities(d: int, page_bytes: int = PAGE_BYTES) -> tuple[int, int]:
    """Entries in a leaf page (coordinates and a key) and in an inner one (two corners and a page id)."""
    return page_bytes // (8 * d + 8), page_bytes // (16 * d + 8)


def _tiles(points: np.ndarray, order: np.ndarray, size: int, axis: int) -> list[np.ndarray]:
    if len(order) <= size:
        return [order]
    d = points.shape[1]
    order = order[np.argsort(points[order, axis], kind="stable")]
    if axis == d - 1:
        return [order[i : i + size] for i in range(0, len(order), size)]
    pages = -(-len(order) // size)
    slabs = int(np.ceil(pages ** (1 / (d - axis))))
    width = -(-len(order) // slabs)
    return [t for i in range(0, len(order), width) for t in _tiles(points, order[i : i + width], size, axis + 1)]


def pack(points: np.ndarray, page_bytes: int = PAGE_BYTES) -> list[Page]:
    """Pages with the root last. points: float64 rows."""
    leaf, inner = capacities(points.shape[1], page_bytes)
    pages = [Page(0, points[t].min(0), points[t].max(0), t) for t in _tiles(points, np.arange(len(points)), leaf, 0)] if len(points) else []
    level, ids = 0, np.arange(len(pages))
    while len(ids) > 1:
        level += 1
        middle = np.array([(pages[i].low + pages[i].high) / 2 for i in ids])
        made = []
        for t in _tiles(middle, np.arange(len(ids)), inner, 0):
            own = ids[t]
            pages.append(Page(level, np.min([pages[i].low for i in own], 0), np.max([pages[i].high for i in own], 0), own))
            made.append(len(pages) - 1)
        ids = np.array(made)
    return pages


class Buffer:
    """Reads pages through a least-recently-used buffer and counts misses."""

    def __init__(self, pages: list[Page], size: int = BUFFER_PAGES):
        self.pages, self.size, self.misses, self.reads = pages, size, 0, 0
        self.held: OrderedDict[int, None] = OrderedDict()

    def read(self, i: int) -> Page:
        self.reads += 1
        if i in self.held:
            self.held.move_to_end(i)
        else:
            self.misses += 1
            self.held[i] = None
            if len(self.held) > self.size:
                self.held.popitem(last=False)
        return self.pages[i]

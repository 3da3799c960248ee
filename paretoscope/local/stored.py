"""An R-tree in one file of fixed-size pages, read page by page through a least-recently-used buffer.

The first page is a header; every other holds a level, a number of entries and the entries: key and values in a leaf, page and
both corners above. Numbers are little-endian, 8 bytes each.
"""

from __future__ import annotations

import uuid
from collections import OrderedDict

import numpy as np
from pyarrow import fs

from .rtree import BUFFER_PAGES, PAGE_BYTES, pack

#: First number of a file, and the kinds of values.
MAGIC, KINDS = 0x5061726574, (np.dtype("<i8"), np.dtype("<f8"))


def _at(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri else "file://" + uri.removeprefix("file:"))


def store(rows: np.ndarray, keys: np.ndarray, uri: str, page_bytes: int = PAGE_BYTES) -> int:
    """Packs rows (int64 or float64) and writes the file, which appears under its name only when complete. Returns its pages."""
    d, kind = rows.shape[1], KINDS.index(rows.dtype.newbyteorder("<"))
    pages = pack(rows, page_bytes - 16)
    raw = rows.astype(KINDS[kind]).view("<i8").reshape(rows.shape)
    corner = lambda x: x.astype(KINDS[kind]).view("<i8")
    out, path = _at(uri)
    out.create_dir(path.rpartition("/")[0], recursive=True)
    part = f"{path}.{uuid.uuid4().hex}.tmp"
    with out.open_output_stream(part, compression=None) as f:
        root = pages[-1] if pages else None
        head = [MAGIC, d, kind, len(pages), *(corner(root.low).tolist() if root else []), *(corner(root.high).tolist() if root else [])]
        f.write(np.array(head, "<i8").tobytes().ljust(page_bytes, b"\0"))
        for p in pages:
            if p.level:
                entries = np.concatenate([p.children[:, None], corner(np.array([pages[c].low for c in p.children])), corner(np.array([pages[c].high for c in p.children]))], 1)
            else:
                entries = np.concatenate([keys[p.children][:, None], raw[p.children]], 1)
            f.write((np.array([p.level, len(entries)], "<i8").tobytes() + entries.astype("<i8").tobytes()).ljust(page_bytes, b"\0"))
    out.move(part, path)
    return len(pages)


class StoredTree:
    """A file's pages as branch-and-bound reads them: corners and the pages or keys behind them; misses are reads of the file."""

    def __init__(self, uri: str, size: int = BUFFER_PAGES, page_bytes: int = PAGE_BYTES):
        where, path = _at(uri)
        self.file, self.page_bytes, self.size = where.open_input_file(path), page_bytes, size
        head = np.frombuffer(self.file.read_at(page_bytes, 0), "<i8")
        if head[0] != MAGIC:
            raise ValueError(f"not a stored tree: {uri}")
        self.d, self.kind, self.root = int(head[1]), KINDS[head[2]], int(head[3]) - 1
        self.low, self.high = (head[4 + k * self.d : 4 + (k + 1) * self.d].view(self.kind) for k in (0, 1))
        self.held: OrderedDict[int, bytes] = OrderedDict()
        self.misses = self.reads = 0

    def open(self, i: int) -> tuple[bool, np.ndarray, np.ndarray]:
        """Whether page i is a leaf, the corners (or points) of its entries, and their pages (or keys)."""
        self.reads += 1
        if i in self.held:
            self.held.move_to_end(i)
        else:
            self.misses += 1
            self.held[i] = self.file.read_at(self.page_bytes, (i + 1) * self.page_bytes)
            if len(self.held) > self.size:
                self.held.popitem(last=False)
        x = np.frombuffer(self.held[i], "<i8")
        level, n = x[:2].tolist()
        wide = 1 + self.d * (2 if level else 1)
        entries = x[2 : 2 + n * wide].reshape(n, wide)
        return not level, np.ascontiguousarray(entries[:, 1 : 1 + self.d]).view(self.kind), entries[:, 0]

    def close(self) -> None:
        self.file.close()

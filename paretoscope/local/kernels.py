"""Dominance in blocks, with exact counts of the comparisons a row-at-a-time algorithm would make.

One comparison is a pair of a candidate and a window member, examined until the first dominator is found.
"""

from __future__ import annotations

import numpy as np

#: Window members examined at once; candidates at once.
CHUNK, ROWS = 1024, 2048


def matrix(columns: list[np.ndarray]) -> np.ndarray:
    """Rows of values as float64 or int64. Columns of both kinds become ranks, which keep the order exactly."""
    if all(c.dtype == np.int64 for c in columns) or all(c.dtype == np.float64 for c in columns):
        return np.stack(columns, 1)
    return np.stack([c if c.dtype == np.int64 else order_bits(c) for c in columns], 1)


def order_bits(x: np.ndarray) -> np.ndarray:
    """Integers in the order of the doubles; comparisons of several columns stay exact beside bigints."""
    b = (x + 0.0).view(np.int64)
    return np.where(b < 0, b ^ np.int64(0x7FFFFFFFFFFFFFFF), b)


def first_dominator(block: np.ndarray, window: np.ndarray) -> np.ndarray:
    """For each row of block the index of the first window row that dominates it, or len(window)."""
    n, m = len(block), len(window)
    found = np.full(n, m, np.int64)
    alive = np.arange(n)
    step = 32  # most rows fall to early members
    at = 0
    while at < m and len(alive):
        part = window[at : at + step]
        for k in range(0, len(alive), ROWS):
            rows = alive[k : k + ROWS]
            b = block[rows]
            no_worse, better = np.ones((len(rows), len(part)), bool), np.zeros((len(rows), len(part)), bool)
            for j in range(block.shape[1]):
                no_worse &= part[None, :, j] <= b[:, None, j]
                better |= part[None, :, j] < b[:, None, j]
            hit = no_worse & better
            any_hit = hit.any(1)
            found[rows[any_hit]] = at + hit[any_hit].argmax(1)
        alive = alive[found[alive] == m]
        at, step = at + len(part), min(CHUNK, step * 2)
    return found


#: Members of the smallest and of the largest table, tables that are joined into one, and marks of a table for each dimension.
LEAST, MOST, JOINED, MARKS = 256, 4096, 4, 512
#: Window members that all rows meet before tables are asked; bits of a row that are tried singly.
HEAD, TRIED = 64, 24


class Table:
    """Some window members as sets of bits: for each dimension and mark, those up to the mark. A row's dominators lie in the
    intersection of d such sets, which has few others: members beside the row's own places, and rows equal to it. Each member
    found is compared as a whole, so answers are exact."""

    def __init__(self, rows: np.ndarray):
        self.rows = np.ascontiguousarray(rows)
        m = len(rows)
        step = -(-m // MARKS)
        self.marks, self.sets = [], []
        for j in range(rows.shape[1]):
            order = np.argsort(rows[:, j], kind="stable")
            self.marks.append(rows[order[step - 1 :: step], j].copy())
            place = np.empty(m, np.int64)
            place[order] = np.arange(m) // step
            # set k has the members before the (k + 1)-th mark, that one included
            upto = np.zeros((len(self.marks[j]) + 1, -(-m // 64) * 64), bool)
            upto[:, :m] = place[None, :] <= np.arange(len(upto))[:, None]
            self.sets.append(np.packbits(upto, axis=1, bitorder="little").view(np.uint64))

    def first(self, block: np.ndarray) -> np.ndarray:
        """For each row the index of the first member that dominates it, or the number of members."""
        bits = self.sets[0][np.searchsorted(self.marks[0], block[:, 0], "right")]
        for j in range(1, block.shape[1]):
            bits &= self.sets[j][np.searchsorted(self.marks[j], block[:, j], "right")]
        found = np.full(len(block), len(self.rows), np.int64)
        left = np.nonzero(bits.any(1))[0]
        for _ in range(TRIED):
            if not len(left):
                return found
            own = bits[left]
            word = (own != 0).argmax(1)
            value = own[np.arange(len(left)), word]
            low = value & (~value + np.uint64(1))
            member = word * 64 + np.log2(low.astype(np.float64)).astype(np.int64)
            a, b = self.rows[member], block[left]
            hit = (a <= b).all(1) & (a < b).any(1)
            found[left[hit]] = member[hit]
            bits[left, word] = value ^ low
            left = left[~hit]
            left = left[bits[left].any(1)]
        if len(left):
            found[left] = first_dominator(block[left], self.rows)
        return found


class Window:
    """Skyline rows found so far. Nothing leaves it when rows arrive in an order that puts dominators first."""

    def __init__(self, d: int, dtype=np.float64):
        self.columns = np.empty((d, 256), dtype)
        self.n = 0
        self.comparisons = 0
        #: Tables of the first members, in order.
        self.tables: list[Table] = []
        self.tabled = 0

    @property
    def values(self) -> np.ndarray:
        return self.columns[:, : self.n].T

    def add(self, rows: np.ndarray) -> None:
        while self.n + len(rows) > self.columns.shape[1]:
            self.columns = np.concatenate([self.columns, np.empty_like(self.columns)], 1)
        self.columns[:, self.n : self.n + len(rows)] = rows.T
        self.n += len(rows)

    def _tables(self) -> list[Table]:
        """All whole runs of members in tables; small ones are joined as they become many."""
        while self.n - self.tabled >= LEAST:
            size = min(MOST, (self.n - self.tabled) // LEAST * LEAST)
            self.tables.append(Table(self.values[self.tabled : self.tabled + size]))
            self.tabled += size
            last = self.tables[-JOINED:]
            if len(last) == JOINED and sum(len(t.rows) for t in last) <= MOST and max(len(t.rows) for t in last) <= JOINED * min(len(t.rows) for t in last):
                self.tables[-JOINED:] = [Table(np.concatenate([t.rows for t in last]))]
        return self.tables

    def first(self, block: np.ndarray) -> np.ndarray:
        """For each row of block the index of the first member that dominates it, or the number of members."""
        if len(block) < 16 or self.n < 2 * LEAST:
            return first_dominator(block, self.values)
        found = np.full(len(block), self.n, np.int64)
        alive = np.arange(len(block))

        def settle(own: np.ndarray, at: int, size: int) -> None:
            nonlocal alive
            hit = own < size
            found[alive[hit]] = at + own[hit]
            alive = alive[~hit]

        settle(first_dominator(block, self.values[:HEAD]), 0, HEAD)
        at = 0
        for t in self._tables():
            if not len(alive):
                return found
            settle(t.first(block[alive]), at, len(t.rows))
            at += len(t.rows)
        if len(alive) and at < self.n:
            settle(first_dominator(block[alive], self.values[at:]), at, self.n - at)
        return found

    def first_of_one(self, row: np.ndarray, start: int = 0) -> int:
        """The index of the first member from start on that dominates a row, or the number of members."""
        at, step = start, 256
        while at < self.n:
            part = self.columns[:, at : min(self.n, at + step)]
            no_worse = part[0] <= row[0]
            for j in range(1, len(row)):
                no_worse &= part[j] <= row[j]
            near = np.flatnonzero(no_worse)
            if len(near):
                hit = (part[:, near] < row[:, None]).any(0)
                if hit.any():
                    return at + int(near[hit.argmax()])
            at, step = at + part.shape[1], step * 4
        return self.n

    def filter_sorted(self, block: np.ndarray) -> np.ndarray:
        """Which rows of a block stay, the block being in dominator-first order; they are added."""
        keep = np.zeros(len(block), bool)
        for k in range(0, len(block), 512):
            part = block[k : k + 512]
            before = self.n
            first = self.first(part)
            self.comparisons += int(np.minimum(first + 1, before).sum())
            rest = np.nonzero(first == before)[0]
            if len(rest):
                cand = np.asfortranarray(part[rest])
                inner = np.zeros((len(rest), len(rest)), bool)
                no_worse = np.ones_like(inner)
                for j in range(part.shape[1]):
                    no_worse &= cand[None, :, j] <= cand[:, None, j]
                    inner |= cand[None, :, j] < cand[:, None, j]
                inner &= no_worse  # inner[i, j]: j dominates i
                # a row that any other dominates is dominated by one that stays, and by the first of these a row loop ends
                bad = inner.any(1)
                own = np.nonzero(~bad)[0]
                self.comparisons += len(own) * (len(own) - 1) // 2
                if bad.any():
                    self.comparisons += int((inner[bad][:, own].argmax(1) + 1).sum())
                keep[k + rest[own]] = True
                self.add(cand[own])
        return keep


def skyline_mask(rows: np.ndarray) -> np.ndarray:
    """Which rows no other dominates; equal rows all stay."""
    order = np.lexsort((*rows.T[::-1], sort_key(rows)))
    window = Window(rows.shape[1], rows.dtype)
    out = np.zeros(len(rows), bool)
    out[order] = window.filter_sorted(rows[order])
    return out


def sort_key(rows: np.ndarray) -> np.ndarray:
    """A sum that grows with every value; ties and rounding are settled by the values themselves."""
    low, high = rows.min(0).astype(np.float64) if len(rows) else 0.0, rows.max(0).astype(np.float64) if len(rows) else 1.0
    wide = np.where(high > low, high - low, 1.0)
    return ((rows.astype(np.float64) - low) / wide).sum(1)

"""Local algorithms against a reference loop, their counts, and the R-tree."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from paretoscope.local.bbs import Bbs
from paretoscope.local.bnl import Bnl
from paretoscope.local.kernels import Table, Window, first_dominator, matrix, skyline_mask, sort_key
from paretoscope.local.rtree import capacities, pack


def brute(rows):
    return np.array([not any((o <= r).all() and (o < r).any() for o in rows) for r in rows], bool)


points = st.lists(st.tuples(*[st.integers(0, 6)] * 3), min_size=1, max_size=80)


@settings(max_examples=60, deadline=None)
@given(points, st.sampled_from([np.int64, np.float64]))
def test_all_algorithms_agree_with_brute_force(rows, kind):
    x = np.array(rows, kind)
    want = brute(x)
    assert (skyline_mask(x) == want).all()
    for got in (Bbs(3, page_bytes=128).skyline(x), Bnl(3, window_rows=3).skyline(x), Bnl(3).skyline(x)):
        assert sorted(got.tolist()) == np.nonzero(want)[0].tolist()


@settings(max_examples=40, deadline=None)
@given(points)
def test_sfs_counts_pairs_like_a_row_loop(rows):
    x = np.array(rows, np.int64)
    x = x[np.lexsort((*x.T[::-1], sort_key(x)))]
    window, count = [], 0
    for r in x:
        for w in window:
            count += 1
            if (w <= r).all() and (w < r).any():
                break
        else:
            window.append(r)
    kernel = Window(3, np.int64)
    kernel.filter_sorted(x)
    assert kernel.comparisons == count


def test_first_dominator_is_an_index():
    w = np.array([[5, 5], [1, 1], [0, 0]])
    assert first_dominator(np.array([[2, 2], [9, 9], [0, 0], [0, 5]]), w).tolist() == [1, 0, 3, 2]


def test_mixed_columns_keep_their_order_exactly():
    big = np.array([2**53, 2**53 + 1, -5], np.int64)
    real = np.array([-0.0, 0.0, -1.5])
    m = matrix([big, real])
    assert m[0, 0] < m[1, 0] and m[0, 1] == m[1, 1] > m[2, 1]


def test_page_capacities_and_tree():
    assert capacities(3) == (256, 146) and capacities(5) == (170, 93)
    x = np.random.default_rng(1).random((3000, 3))
    pages = pack(x)
    leaves = [p for p in pages if p.level == 0]
    assert sorted(np.concatenate([p.children for p in leaves]).tolist()) == list(range(3000))
    assert all((x[p.children] >= p.low).all() and (x[p.children] <= p.high).all() for p in leaves)
    bbs = Bbs(3)
    bbs.skyline(x)
    assert 0 < bbs.nodes <= len(pages)


@pytest.mark.parametrize("n", [0, 1])
def test_small_inputs(n):
    x = np.zeros((n, 2))
    assert len(Bbs(2).skyline(x)) == len(Bnl(2).skyline(x)) == skyline_mask(x).sum() == n


@pytest.mark.parametrize("rows", [
    np.random.default_rng(1).integers(0, 4, (6000, 4)), np.random.default_rng(2).integers(0, 10**6, (9000, 3)), np.ones((5000, 2), np.int64),
    np.random.default_rng(3).random((5000, 5)), np.array([[-(1 << 63), (1 << 63) - 1], [0, 0]] * 300),
])
def test_tables_find_the_first_dominator(rows):
    members, block = rows[: len(rows) // 2], rows[len(rows) // 2 :][:700]
    expected = first_dominator(block, members)
    assert (Table(members[:4096]).first(block) == first_dominator(block, members[:4096])).all()
    window = Window(rows.shape[1], rows.dtype)
    for k in range(0, len(members), 100):  # tables of several sizes, joined as they become many
        window.add(members[k : k + 100])
        window.first(block[:20])
    assert (window.first(block) == expected).all()
    assert [window.first_of_one(r) for r in block[:50]] == expected[:50].tolist()

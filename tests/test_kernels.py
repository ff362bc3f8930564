"""Array kernels against the definition, on small sets full of ties."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from ivskyline.functions import kernels, rpst
from ivskyline.functions.local import LocalIndex
from ivskyline.operators.orderlist import reinsert


def beats(q, s):
    return (q >= s).all() and (q > s).any()


def skyline(x):
    return [k for k, s in enumerate(x) if not any(beats(q, s) for q in x)]


sets = st.integers(1, 40).flatmap(lambda n: st.integers(1, 6).flatmap(lambda m: st.integers(2, 50).flatmap(lambda top: st.lists(st.lists(st.integers(-top, top), min_size=m, max_size=m), min_size=n, max_size=n)))).map(lambda rows: np.array(rows, dtype=np.int64))


@settings(max_examples=150, deadline=None)
@given(sets)
def test_every_kernel_is_the_definition(x):
    want = skyline(x)
    assert kernels.sort_filter(x).tolist() == want
    assert kernels.divide_conquer(x, leaf=2).tolist() == want
    assert kernels.ordered_scan(x, x.max(axis=1) + 3, x.min(axis=1)).tolist() == want
    assert np.flatnonzero(~kernels.dominated(x, x)).tolist() == want


@settings(max_examples=100, deadline=None)
@given(sets)
def test_levels_of_a_path(x):
    m = x.shape[1]
    want = np.full(len(x), -1)
    for k in range(m - 1, -1, -1):
        for s in skyline(x[:, k:]):
            if want[s] < 0:
                want[s] = k
    assert (kernels.shared_path(x, leaf=2) == want).all()
    assert (kernels.levels_one_by_one(x) == want).all()
    assert (kernels.reduced_path(x) == want).all()
    assert (kernels.first_levels(kernels.unblocked(x, x)) == want).all()


def test_sums_that_round_alike_keep_their_order():
    big = 2.0**53
    x = np.array([[big, 0.5], [big, 0.25], [big, 1.0]])
    assert kernels.sort_filter(x).tolist() == [2]


def test_shared_path_tests_less_than_all_pairs():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 1000, (400, 12))
    c = kernels.Counters()
    kernels.shared_path(x, c)
    assert c.pairs_skipped > 0
    assert c.tests < 400 * 400 * 12


def test_the_scan_stops_early():
    x = np.array([[9, 9], [8, 8], [1, 2], [2, 1]])
    c = kernels.Counters()
    assert kernels.ordered_scan(x, x.max(axis=1), x.min(axis=1), c).tolist() == [0]
    assert c.examined == 1


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 13), st.integers(1, 40), st.integers(0, 10**6))
def test_trees_answer_range_minima_while_they_slide(w, lo, seed):
    rng = np.random.default_rng(seed)
    v = rng.integers(-3, 4, (3, w))
    xs, ys = rpst.build(rpst.circular_values(v, lo, w))
    for _ in range(w + 2):
        for _ in range(3):
            i = int(rng.integers(lo, lo + w))
            j = int(rng.integers(i, lo + w))
            assert (rpst.interval_min(xs, ys, i, j, w) == v[:, i - lo : j - lo + 1].min(axis=1)).all()
        for r in range(len(xs)):
            assert sorted(x for x in xs[r] if x >= 0) == list(range(w))
            for p in range(1, xs.shape[1]):
                if xs[r, p] >= 0:
                    assert xs[r, (p - 1) // 2] >= 0 and ys[r, (p - 1) // 2] <= ys[r, p]
        new = rng.integers(-3, 4, 3)
        rpst.replace(xs, ys, (lo + w) % w, new, w)
        v = np.concatenate([v[:, 1:], new[:, None]], axis=1)
        lo += 1


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 30), st.integers(1, 7), st.sampled_from([2, 4, 40]), st.integers(0, 10**6))
def test_local_methods_agree_through_slides(n, w, top, seed):
    rng = np.random.default_rng(seed)
    v = rng.integers(0, top, (n, w + 9))
    index = LocalIndex(v[:, :w], w)
    for s in range(9):
        for _ in range(3):
            i = int(rng.integers(index.t_c - w + 1, index.t_c + 1))
            j = int(rng.integers(i, index.t_c + 1))
            want = skyline(v[:, i - 1 : j])
            assert index.naive(i, j).tolist() == index.fly(i, j).tolist() == index.view(i, j).tolist() == want
        index.slide_fly(v[:, w + s])
        index.slide_view()
    with pytest.raises(ValueError):
        index.view(1, 1)


def test_circular_ranges():
    assert rpst.circular(1, 3, 3) == [(1, 2), (0, 0)]
    assert rpst.circular(70, 75, 24) == [(22, 23), (0, 3)]
    with pytest.raises(ValueError):
        rpst.circular(1, 9, 3)


def test_height_is_logarithmic():
    for w in (1, 2, 3, 8, 9, 300):
        assert rpst.height(w) == int(np.ceil(np.log2(w)))


def test_insertion_counts_inversions():
    order, undone = reinsert(["a", "b", "c"], {"a": 1, "b": 3, "c": 2})
    assert order == ["b", "c", "a"] and undone == 2
    assert reinsert(order, {"a": 1, "b": 3, "c": 2})[1] == 0

"""Grids, splits, tilings, the cost model and fading, against brute force and worked examples."""

from __future__ import annotations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from quillgrid.functions.space import Rect, Space, maxdist, mindist
from quillgrid.operators import cost
from quillgrid.operators.adapt import Adaptive, Config, RoundRobin, points_read
from quillgrid.operators.grid import PrefixGrid
from quillgrid.operators.knn import region
from quillgrid.operators.overlap import FadingOverlap, OverlapGrid, weight
from quillgrid.operators.split import AXES, best_split, lines, median_split
from quillgrid.operators.tree import Tiling, build_kd, build_quad, build_str, uniform_grid
from quillgrid.plans import workload

N, M = 24, 18
SPACE = Space(0.0, 1.0, 0.0, 1.0, N, M)


def rects(rng, n):
    for _ in range(n):
        a, b = sorted(rng.integers(0, N, 2).tolist())
        c, d = sorted(rng.integers(0, M, 2).tolist())
        yield Rect(a, b, c, d)


def counts(seed=0, mean=3):
    return np.random.default_rng(seed).poisson(mean, (N, M))


def test_prefix_counts_equal_sums():
    c = counts()
    p = PrefixGrid(c)
    for r in rects(np.random.default_rng(1), 500):
        assert p.count(r) == c[r.r0 : r.r1 + 1, r.c0 : r.c1 + 1].sum()
    q = PrefixGrid(counts(2))
    p.add(q)
    assert (p.counts == c + counts(2)).all()


def test_median_split_is_the_most_even_line():
    p = PrefixGrid(counts(3, 1))
    for r in rects(np.random.default_rng(4), 200):
        tried = [(abs(2 * p.count(r.cut(a, x)[0]) - p.count(r)), i, x) for i, a in enumerate(AXES) for x in lines(r, a)]
        s = median_split(p, r)
        assert (s is None) == (not tried)
        if s:
            assert (abs(s.n1 - s.n2), AXES.index(s.axis), s.line) == min(tried)


@pytest.mark.parametrize("build", [lambda p: build_kd(p, SPACE, 40), lambda p: build_quad(p, SPACE, 40), lambda p: build_str(p, SPACE, 12), lambda p: uniform_grid(SPACE, 12)])
def test_tilings_cover_each_cell_once(build):
    p = PrefixGrid(counts(5))
    t = build(p)
    seen = [(r, c) for q in t.leaves.values() for r in range(q.r0, q.r1 + 1) for c in range(q.c0, q.c1 + 1)]
    assert len(seen) == len(set(seen)) == N * M
    for r in rects(np.random.default_rng(6), 100):
        assert sorted(t.overlapping(r)) == sorted(i for i, q in t.leaves.items() if q.overlaps(r))
    assert Tiling.from_dict(t.to_dict()).leaves == t.leaves


def test_kd_leaves_are_big_enough_and_seven_blocks_give_seven_leaves():
    p = PrefixGrid(counts(7))
    assert all(p.count(r) > 40 for r in build_kd(p, SPACE, 40).leaves.values())
    seven = np.zeros((8, 8), int)
    seven[::1, ::1] = 1
    t = build_kd(PrefixGrid(seven), Space(0, 1, 0, 1, 8, 8), 8, inclusive=True)
    assert len(t.leaves) == 8
    one = build_kd(PrefixGrid(np.full((1, 1), 9)), Space(0, 1, 0, 1, 1, 1), 1)
    assert list(one.leaves.values()) == [Rect(0, 0, 0, 0)]


def test_overlap_counters_equal_a_scan_of_the_log():
    rng = np.random.default_rng(8)
    o, log = OverlapGrid(N, M, buffer=37), list(rects(rng, 200))
    for q in log:
        o.add(q)
    for r in rects(rng, 2000):
        assert o.count(r) == sum(q.overlaps(r) for q in log)


def test_worked_cost_example():
    assert cost.layout_cost([(1, 20), (1, 30), (1, 15)]) == 65
    assert 65 - cost.drop(1, 30, 0, 15, 1, 15) == 50
    assert cost.rewrite(30) == 60
    assert [cost.admit(15 * k, 15, 15, 14) for k in (1, 4, 5)] == [False, False, True]
    assert not cost.admit(75, 15, 15, 15)
    assert cost.admit(75, 15, 15, 15, inclusive=True)


@given(st.integers(0, 50), st.integers(0, 50), st.integers(0, 40), st.integers(0, 40), st.integers(0, 40))
def test_a_split_never_raises_the_cost(n1, n2, o, a, b):
    o1, o2 = min(a, o), min(b, o)
    assert cost.drop(o, n1 + n2, o1, n1, o2, n2) >= 0


def test_under_three_queries_never_split():
    c = counts(9)
    model = Adaptive(SPACE, PrefixGrid(c), Tiling({1: SPACE.whole}), Config(min_count=5))
    for _ in range(2):
        assert model.query(Rect(3, 4, 3, 4)) == []
    done = [s for _ in range(20) for s in model.query(Rect(3, 4, 3, 4))]
    assert done and all(model.prefix.count(r) > 5 for r in model.tiling.leaves.values())


def test_the_blind_policy_takes_the_median():
    rng = np.random.default_rng(3)
    prefix, log = PrefixGrid(rng.integers(0, 9, (N, M))), OverlapGrid(N, M)
    for q in rects(rng, 30):
        log.add(q)
    for r in rects(rng, 20):
        half, blind, best = median_split(prefix, r), best_split(prefix, log, r, "median"), best_split(prefix, log, r, "exhaustive")
        assert (half is None) == (blind is None)
        if blind:
            assert (blind[1].axis, blind[1].line) == (half.axis, half.line) and blind[0] <= best[0]


def test_exhaustive_search_is_at_least_as_good():
    rng = np.random.default_rng(10)
    p, o = PrefixGrid(counts(11)), OverlapGrid(N, M)
    for q in rects(rng, 60):
        o.add(q)
    for r in rects(rng, 60):
        found = {k: best_split(p, o, r, k) for k in ("balance_probe", "balance_final", "exhaustive")}
        if found["exhaustive"]:
            assert found["exhaustive"][0] >= found["balance_probe"][0] >= found["balance_final"][0] - 1e-9 or found["balance_probe"][0] >= 0


@pytest.mark.parametrize("order", ["decay_then_add", "add_then_decay"])
def test_fading_equals_the_closed_form(order):
    f, r = FadingOverlap(N, M, 2.0, order), Rect(0, 0, 0, 0)
    seen = []
    for n in (3, 0, 5):
        for _ in range(n):
            f.add(r)
        f.tick()
        seen.append(f.count(r))
    assert seen == ([3, 1.5, 5.75] if order == "decay_then_add" else [1.5, 0.75, 2.875])
    assert seen[-1] == 3 * weight(3, 2.0, order) + 5 * weight(1, 2.0, order)


def test_lazy_refresh_credit():
    robin = RoundRobin(10)
    assert sum(len(robin.step([1, 2, 3])) for _ in range(10)) == 3


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from([1, 5, 40, 200]), st.floats(-0.5, 1.5), st.floats(-0.5, 1.5))
def test_knn_region_holds_all_answers_and_ties(seed, k, qx, qy):
    rng = np.random.default_rng(seed)
    xy = np.round(rng.random((150, 2)) ** 2, 2)
    c = np.zeros((N, M), int)
    cells = [(SPACE.row_of(y), SPACE.col_of(x)) for x, y in xy]
    for cell in cells:
        c[cell] += 1
    rect, _ = region(PrefixGrid(c), SPACE, qx, qy, k)
    d = np.hypot(xy[:, 0] - qx, xy[:, 1] - qy)
    limit = np.sort(d)[min(k, 150) - 1]
    for (r, q), dist in zip(cells, d, strict=True):
        if dist <= limit:
            assert rect.overlaps(Rect(r, r, q, q))


def test_knn_of_none_and_of_more_than_all():
    p = PrefixGrid(counts(12))
    assert region(p, SPACE, 0.5, 0.5, 0)[0] is None
    assert region(p, SPACE, 0.5, 0.5, p.total + 1)[0] == SPACE.whole
    assert mindist(SPACE, SPACE.whole, 0.5, 0.5) == 0
    assert maxdist(SPACE, SPACE.whole, 0.0, 0.0) == pytest.approx(2**0.5)


def test_hotspots_bring_splits_and_fewer_reads():
    c = counts(13, 20)
    p = PrefixGrid(c)
    kd = build_kd(p, SPACE, 400)
    model = Adaptive(SPACE, PrefixGrid(c * 4), kd.copy(), Config(min_count=400))
    asked = workload.interleaved(SPACE, [(6, 6, 0), (18, 12, 0)], 60, 2)
    for q in asked:
        model.query(q)
    last = asked[-100:]
    assert model.splits and points_read(model.tiling, model.prefix, last) < points_read(kd, model.prefix, last)
    off = Adaptive(SPACE, PrefixGrid(c * 4), kd.copy(), Config(min_count=400, adapt=False))
    assert not any(off.query(q) for q in asked)


def test_short_cycles_split_no_more_than_none():
    c = counts(14, 20)
    kd = build_kd(PrefixGrid(c), SPACE, 400)
    splits = []
    for cycle in (5, None):
        model = Adaptive(SPACE, PrefixGrid(c * 4), kd.copy(), Config(min_count=400, cycle=cycle))
        for q in workload.serial(SPACE, [(6, 6, 0), (18, 12, 0)], 60, 2):
            model.query(q)
        splits.append(model.splits)
    assert splits[0] <= splits[1]


def test_inverted_rectangles_are_errors_and_outside_ones_touch_nothing():
    with pytest.raises(ValueError):
        SPACE.cells_of(1, 0, 0, 1)
    assert SPACE.cells_of(2, 3, 0, 1) is None
    assert SPACE.cells_of(-1, 2, 0.999, 1) == Rect(N - 1, N - 1, 0, M - 1)

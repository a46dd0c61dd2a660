"""Properties of the half-plane tests, the zone and the arcs, against counting."""

import itertools

import numpy as np
import pytest

from revnear.geom import kernels as K
from revnear.replay.run import METHODS, answer, strategy
from revnear.replay.tree import PageTree, buffer_misses


def members(rng, m):
    g = rng.integers(-200, 200, (m, 2))
    return g[g.any(1)]


def sampled_all_pruned(box, g, k):
    pts = itertools.product(np.linspace(box[0], box[2], 12), np.linspace(box[1], box[3], 12))
    return all(K.pruners(p, g) >= k for p in pts)


@pytest.mark.parametrize("k", [1, 2, 3])
def test_box_tests_are_sound_and_equal_at_one(k):
    rng = np.random.default_rng(k)
    for _ in range(60):
        g = members(rng, 7)
        a = rng.integers(-300, 300, 2)
        box = [*a.tolist(), *(a + rng.integers(1, 80, 2)).tolist()]
        cover = K.covered_k_times(box, g, k)
        windows = K.window_trims(box, g, k, repeat=False, shape="polygon")
        subsets = K.subset_trims(box, g, k)
        for found in (cover, windows, subsets, K.covered_k_times(box, g, k, shape="box"), K.window_trims(box, g, k)):
            assert not found or sampled_all_pruned(box, g, k)
        if k == 1:
            assert cover == windows


def test_points_by_counter_equal_all_subsets():
    rng = np.random.default_rng(5)
    for _ in range(200):
        g, p, k = members(rng, 6), rng.integers(-300, 300, 2).tolist(), int(rng.integers(1, 4))
        assert K.subset_trims([*p, *p], g, k) == (K.pruners(p, g) >= k) == K.covered_k_times([*p, *p], g, k)


def test_adding_a_member_can_unfilter_a_point_by_windows():
    # a and c prune p and are neighbours in the cycle a, b, c; a fourth member between c and a that doesn't prune p parts them
    a, b, c, e = (10, 0), (-10, 0), (10, 4), (0, -40)
    p = np.array([[30, 5]])
    assert [K.pruners(p[0], np.array([x])) for x in (a, b, c, e)] == [1, 0, 1, 0]
    s = strategy("keepall_only", 2, [-500, -500, 500, 500])
    s.g = np.array([a, b, c])
    assert s.window_points(p)[0] and K.window_trims([30, 5, 30, 5], s.g, 2)
    s.g = np.array([a, b, c, e])
    assert not s.window_points(p)[0] and K.pruners(p[0], s.g) == 2


def test_separation_of_whole_coverers_wins_a_box():
    # a and b cover the box only together, c covers it alone; in the order a, c, b one group is lost without separation
    box, a, b, c = [10, -10, 14, 10], (2, 2), (2, -2), (4, 0)
    assert K.whole_pruners(box, np.array([a, b, c])).tolist() == [False, False, True]
    assert K.covered_k_times(box, np.array([a, c, b]), 2)
    assert not K.covered_k_times(box, np.array([a, c, b]), 2, separate=False)
    assert K.covered_k_times(box, np.array([a, b, c]), 2, separate=False)


def test_zone_is_the_set_of_answers():
    rng = np.random.default_rng(7)
    for k in (1, 2, 5):
        g = members(rng, 40)
        z = K.Zone(g, k, [-400, -400, 400, 400])
        p = rng.integers(-390, 390, (500, 2))
        exact = np.array([K.pruners(x, g) < k for x in p])
        assert not (exact & ~z.may_hold(p)).any()
        assert (z.may_hold(p) & ~exact).sum() <= 1
        f = K.Fence(z)
        assert not (exact & ~f.may_hold(p)).any()
        for x in g[[z.irrelevant([*r, *r]) for r in g.tolist()]]:
            assert not (z.may_hold(p) & (2 * (p @ x) > x @ x))[exact].any()


def test_arcs_bound_pruning():
    rng = np.random.default_rng(8)
    g = members(rng, 30)
    upper, lower = K.arcs(g, 12)
    p = rng.integers(-600, 600, (400, 2))
    s, r = K.sector(p, 12), np.hypot(p[:, 0], p[:, 1])
    for i, x in enumerate(g):
        hit = 2 * (p @ x) > x @ x
        assert hit[r > upper[i, s] * 1.0001].all()
        assert not hit[r < lower[i, s] * 0.9999].any()


@pytest.mark.parametrize("mono", [False, True])
@pytest.mark.parametrize("k", [1, 2, 10, 300])
def test_every_method_gives_the_definition(k, mono):
    rng = np.random.default_rng(k)
    for kind in range(2):
        n = 220
        xy = rng.integers(-500, 500, (2 * n, 2)) if kind else np.c_[rng.integers(-20, 20, 2 * n), rng.integers(0, 6, 2 * n) * 5]
        f = PageTree(np.arange(n), xy[:n], 8)
        u = f if mono else PageTree(np.arange(n) + n, xy[n:], 8)
        own, ids = (xy[:n], np.arange(n)) if mono else (xy[n:], np.arange(n) + n)
        for site, sid in ((xy[3], 3), (np.array([900, -40]), None)):
            d = ((own[:, None] - xy[None, :n]) ** 2).sum(2) < ((own - site) ** 2).sum(1)[:, None]
            if mono:
                np.fill_diagonal(d, False)
            want = ids[(d.sum(1) < k) & (ids != sid if mono else True)]
            for m in METHODS:
                got, trace, _ = answer(m, k, tuple(map(int, site)), f, u, mono, sid)
                assert got.tolist() == want.tolist(), (m, k, kind, sid)


def test_empty_sets_and_buffers():
    none = PageTree(np.zeros(0, np.int64), np.zeros((0, 2), np.int64))
    some = PageTree(np.arange(5), np.arange(10).reshape(5, 2))
    for m in METHODS:
        assert answer(m, 2, (0, 0), none, some)[0].tolist() == [0, 1, 2, 3, 4]
        assert answer(m, 2, (0, 0), some, none)[0].tolist() == []
    assert buffer_misses(list("abcab"), [0, 1, 2, 3]) == {0: 5, 1: 5, 2: 5, 3: 3}

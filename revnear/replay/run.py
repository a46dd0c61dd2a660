"""The methods, query by query, over page trees."""

from __future__ import annotations

import time
from bisect import insort
from collections import Counter

import numpy as np

from revnear.geom import kernels as K
from revnear.replay.tree import PageTree, Trace, best_first, descend

METHODS = ("sextant", "window_trim", "disjoint_cover", "cover_only", "keepall_only", "hull_fence", "exact_zone", "arc_wedge")


class Sextant:
    verify = "range"

    def __init__(self, k, world, t=6):
        self.k, self.t, self.best = k, t, [[] for _ in range(t)]
        self.members = 0

    def bound2(self, s):
        return self.best[s][self.k - 1] if len(self.best[s]) >= self.k else float("inf")

    def out_box(self, box):
        near = K.mindist2(box)
        return all(near > self.bound2(s) for s in K.sectors_of_box(box, self.t))

    def add(self, g):
        own, n2 = self.best[int(K.sector(g[None, :], self.t)[0])], int(g @ g)
        if len(own) < self.k or n2 < own[-1]:
            insort(own, n2)
            del own[self.k :]
            self.members += 1

    def keep_points(self, p):
        bounds = np.array([self.bound2(s) for s in range(self.t)])
        return (p * p).sum(1) <= bounds[K.sector(p, self.t)]


class HalfPlanes:
    """Filtering by half-planes; `cover` chooses the group test, `keep_all` lets every facility point in."""

    verify = "concurrent"

    def __init__(self, k, world, cover, keep_all, repeat=True):
        self.k, self.cover, self.keep_all, self.repeat = k, cover, keep_all, repeat
        self.g, self.keys, self.world = np.zeros((0, 2), np.int64), [], world

    @property
    def members(self):
        return len(self.g)

    def out_box(self, box):
        if self.cover:
            return K.covered_k_times(box, self.g, self.k)
        return K.window_trims(box, self.g, self.k, self.repeat)

    def out_point(self, p):
        if self.cover:
            return K.pruners(p, self.g) >= self.k
        return bool(self.window_points(p[None, :])[0])

    def window_points(self, p):
        """A point is trimmed off if some window prunes it as a whole."""
        m = len(self.g)
        if m < self.k:
            return np.zeros(len(p), bool)
        hit = 2 * (p @ self.g.T) > (self.g * self.g).sum(1)[None, :]
        run = np.cumsum(np.c_[np.zeros(len(p), np.int64), hit, hit[:, : self.k - 1]], axis=1)
        return ((run[:, self.k :] - run[:, : -self.k]) == self.k).any(1)

    def add(self, g):
        if not self.keep_all and self.out_point(g):
            return
        if self.cover:
            self.g = np.vstack([self.g, g])
            return
        low = np.array(self.world[:2])
        key = int(K.hilbert(*(np.maximum(g - low, 0)[:, None]))[0])
        at = int(np.searchsorted(self.keys, key))
        self.keys.insert(at, key)
        self.g = np.insert(self.g, at, g, axis=0)

    def keep_points(self, p):
        if not self.cover:
            return ~self.window_points(p)
        return (2 * (p @ self.g.T) > (self.g * self.g).sum(1)[None, :]).sum(1) < self.k


class Region:
    """Zone or fence, rebuilt as members come in by at least a tenth; an old one is larger, so never wrong."""

    def __init__(self, k, world, fence):
        self.k, self.world, self.fence = k, world, fence
        self.verify = "range" if fence else "zone"
        self.rows, self.built = [], -1
        self.refresh()

    @property
    def members(self):
        return len(self.rows)

    @property
    def g(self):
        return np.array(self.rows, np.int64).reshape(-1, 2)

    def refresh(self):
        self.built = len(self.rows)
        self.zone = K.Zone(self.g, self.k, self.world)
        self.shape = K.Fence(self.zone) if self.fence else self.zone

    def out_box(self, box):
        return self.shape.misses_box(box) if self.fence or self.done else self.zone.irrelevant(box)

    done = False

    def add(self, g):
        point = [*g.tolist(), *g.tolist()]
        if self.shape.misses_box(point) if self.fence else self.zone.irrelevant(point):
            return
        self.rows.append(g)
        if len(self.rows) >= max(self.k, self.built * 1.1, self.built + 1) or self.built < self.k:
            if len(self.rows) >= self.k:
                self.refresh()

    def finish(self):
        self.refresh()
        self.done = True

    def keep_points(self, p):
        return self.shape.may_hold(p)


class Arcs:
    """No bound goes beyond the world: a wedge that no k facilities bound, as at the edge of the data, ends there."""

    verify = "list"

    def __init__(self, k, world, t=12):
        self.k, self.t = k, t
        self.ends = K.wedge_ends(np.array([world], np.float64), t)[0] * (1 + K.EPS) + 1
        self.best, self.rows, self.low = [[] for _ in range(t)], [], []

    @property
    def members(self):
        return len(self.rows)

    def bounds(self):
        return np.minimum([b[self.k - 1] if len(b) >= self.k else np.inf for b in self.best], self.ends)

    def out_box(self, box):
        near, bounds = K.mindist2(box) ** 0.5, self.bounds()
        if self.done:
            return bool((near > bounds[K.sectors_of_box(box, self.t)]).all())
        # a facility matters in a wedge only if half its distance, at least, is within the bound there
        return bool((near / 2 > bounds).all())

    done = False

    def add(self, g):
        upper, lower = K.arcs(g[None, :], self.t)
        if (lower[0] >= self.bounds()).all():
            return
        for s in range(self.t):
            if np.isfinite(upper[0, s]):
                insort(self.best[s], float(upper[0, s]))
                del self.best[s][self.k :]
        self.rows.append(g)
        self.low.append(lower[0])

    def finish(self):
        self.done = True
        bounds, low = self.bounds(), np.array(self.low).reshape(-1, self.t)
        g = np.array(self.rows, np.int64).reshape(-1, 2)
        self.lists = []
        for s in range(self.t):
            own = np.flatnonzero(low[:, s] < bounds[s])
            own = own[np.argsort(low[own, s], kind="stable")]
            self.lists.append((low[own, s], g[own]))

    def keep_points(self, p):
        return np.hypot(p[:, 0], p[:, 1]) <= self.bounds()[K.sector(p, self.t)]


def strategy(method: str, k: int, world, **options):
    if method == "sextant":
        return Sextant(k, world)
    if method == "arc_wedge":
        return Arcs(k, world, options.get("t", 12))
    if method in ("hull_fence", "exact_zone"):
        return Region(k, world, method == "hull_fence")
    cover, keep = {"window_trim": (0, 0), "disjoint_cover": (1, 1), "cover_only": (1, 0), "keepall_only": (0, 1)}[method]
    return HalfPlanes(k, world, bool(cover), bool(keep), options.get("repeat", True))


def answer(method: str, k: int, site, facilities: PageTree, users: PageTree, mono: bool = False, own_id=None, **options):
    """(ids of answers, trace, counters) of one site. One-set queries run as two-set ones for k + 1, for every user is a
    facility that prunes itself; their candidates are the facilities met while filtering, and no tree is gone down again."""
    depth = k + 1 if mono else k
    site_xy = np.array(site, np.int64)
    corners = [t.boxes[-1][0] for t in (facilities, users) if t.top >= 0] or [np.array([*site, *site])]
    world = np.r_[np.min([c[:2] for c in corners], 0), np.max([c[2:] for c in corners], 0)]
    world = np.r_[np.minimum(world[:2], site_xy) - 1, np.maximum(world[2:], site_xy) + 1] - np.r_[site_xy, site_xy]
    trace, count = Trace(), Counter()
    s = strategy(method, depth, world.tolist(), **options)
    calls = Counter()

    def out_box(box):
        calls["box"] += 1
        return s.out_box(box)

    met = []

    def on_point(i, g):
        count["facility_points"] += 1
        met.append(i)
        if g.any():
            s.add(g)

    clock = time.thread_time_ns
    began = clock()
    best_first(facilities, site, out_box, on_point, trace, "filter", "F")
    if hasattr(s, "finish"):
        s.finish()
    found = np.array(met, np.int64) if mono else descend(users, site, out_box, trace, "filter", "U")
    p = users.xy[found] - site_xy
    kept = found[s.keep_points(p)] if len(found) else found
    count["filter_ns"] = clock() - began
    began = clock()
    p = users.xy[kept] - site_xy
    right = VERIFY[s.verify](s, p, facilities, site_xy, depth, trace) if len(kept) else np.zeros(0, bool)
    ids = users.ids[kept[right]]
    if mono and own_id is not None:
        ids = ids[ids != own_id]
    count["verify_ns"] = clock() - began
    count.update(members=s.members, candidates=len(kept), answers=len(ids), filter_calls=calls["box"])
    return np.sort(ids), trace, count


#: Places that go down the tree together.
TOGETHER = 2048


def range_test(s, p, tree: PageTree, site, k, trace):
    """Boolean range query for each candidate: fewer than k facilities in the open disc through the site?

    Each goes down the tree depth first and stops at k, and its pages count for it alone; the places of many candidates
    go down together, candidates of one place once, since pages come in the same order for all.
    """
    places, of = np.unique(p, axis=0, return_inverse=True)
    closer, read = np.zeros(len(places), np.int64), []
    for low in range(0, len(places), TOGETHER):
        own = places[low : low + TOGETHER]
        closer[low : low + TOGETHER], pages = down_together(own + site, (own * own).sum(1), tree, k)
        read += pages
    for i in of.ravel():
        for page in read[i].tolist():
            trace.read("verify", "F", page)
    return (closer < k)[of.ravel()]


def down_together(at, r2, tree: PageTree, k) -> tuple[np.ndarray, list[np.ndarray]]:
    """Facilities in each open disc, counted until there are k, and the pages that each opens, in its order."""
    closer, who, pages = np.zeros(len(at), np.int64), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    stack = [(tree.top, 0, np.flatnonzero(meets(tree, tree.top, range(1), at, r2)[:, 0]))] if tree.top >= 0 else []
    while stack:
        level, page, own = stack.pop()
        own = own[closer[own] < k]
        if not len(own):
            continue
        who.append(own)
        pages.append(np.full(len(own), tree.page_id(level, page)))
        below = tree.children(level, page)
        if level == 0:
            d = tree.xy[below.start : below.stop][None] - at[own][:, None]
            closer[own] += ((d * d).sum(2) < r2[own][:, None]).sum(1)
        else:
            hit = meets(tree, level - 1, below, at[own], r2[own])
            stack.extend((level - 1, c, own[hit[:, i]]) for i, c in enumerate(below) if hit[:, i].any())
    who, pages = np.concatenate(who), np.concatenate(pages)
    order = np.argsort(who, kind="stable")
    cuts = np.searchsorted(who[order], np.arange(len(at) + 1))
    pages = pages[order]
    return closer, [pages[a:b] for a, b in zip(cuts[:-1], cuts[1:])]


def meets(tree: PageTree, level: int, pages: range, at, r2) -> np.ndarray:
    """Which of these pages of a level each open disc meets: a row for each disc."""
    b = tree.boxes[level][pages.start : pages.stop][None]
    d = np.maximum(np.maximum(b[..., :2] - at[:, None], at[:, None] - b[..., 2:]), 0)
    return (d * d).sum(2) < r2[:, None]


def concurrent(s, p, tree: PageTree, site, k, trace):
    """All candidates together: each page is opened at most once, the one that matters to most candidates first.

    Pages read while filtering are known already and cost nothing again.
    """
    seen = {page for _, name, page in trace.rows if name == "F"}
    r2, at = (p * p).sum(1), p + site
    sure, pending = np.zeros(len(p), np.int64), np.ones(len(p), bool)
    pages: dict[tuple[int, int], np.ndarray] = {}

    def meet(level, page):
        b = tree.boxes[level][page]
        d = np.maximum(np.maximum(b[:2] - at, at - b[2:]), 0)
        return pending & ((d * d).sum(1) < r2)

    if tree.top >= 0:
        pages[tree.top, 0] = meet(tree.top, 0)
    while pages:
        free = [x for x in pages if tree.page_id(*x) in seen]
        key = free[0] if free else max(pages, key=lambda x: (int((pages[x] & pending).sum()), -x[0], -x[1]))
        who = pages.pop(key) & pending
        if not who.any():
            continue
        level, page = key
        if not free:
            trace.read("verify", "F", tree.page_id(level, page))
        own = tree.children(level, page)
        if level == 0:
            d = at[who][:, None, :] - tree.xy[own.start : own.stop][None]
            sure[who] += ((d * d).sum(2) < r2[who][:, None]).sum(1)
            pending &= sure < k
        else:
            for c in own:
                if (m := meet(level - 1, c)).any():
                    pages[level - 1, c] = m
    return sure < k


def zone_test(s, p, tree, site, k, trace):
    """Inside the zone means answer; the exact count over its members settles the border."""
    g = s.g
    return (2 * (p @ g.T) > (g * g).sum(1)[None, :]).sum(1) < k


def list_test(s, p, tree, site, k, trace):
    """Significant facilities of the candidate's wedge in order of lower arc: stop at k, or where the arc is beyond it."""
    out, wedge, r = np.zeros(len(p), bool), K.sector(p, s.t), np.hypot(p[:, 0], p[:, 1])
    for i, u in enumerate(p):
        low, g = s.lists[wedge[i]]
        g = g[: int(np.searchsorted(low, r[i], "right"))]
        out[i] = int((2 * (g @ u) > (g * g).sum(1)).sum()) < k
    return out


VERIFY = {"range": range_test, "concurrent": concurrent, "zone": zone_test, "list": list_test}


def floor_pages(ids, k, site, facilities: PageTree, users: PageTree, min_subtree: int | None = None) -> Trace:
    """Pages that any method must read: those of F near enough to an answer and too small to be skipped, and those of U
    that meet the exact zone."""
    trace, site_xy = Trace(), np.array(site, np.int64)
    mine = users.xy[users.rows_of(ids)]
    r2 = ((mine - site_xy) ** 2).sum(1)
    least = k if min_subtree is None else min_subtree
    for level in range(facilities.top, -1, -1):
        for page, b in enumerate(facilities.boxes[level]):
            d = np.maximum(np.maximum(b[:2] - mine, mine - b[2:]), 0)
            if facilities.n_points(level, page) > least and ((d * d).sum(1) < r2).any():
                trace.read("floor", "F", facilities.page_id(level, page))
    corners = [t.boxes[-1][0] for t in (facilities, users) if t.top >= 0]
    world = np.r_[np.min([c[:2] for c in corners], 0) - 1, np.max([c[2:] for c in corners], 0) + 1] - np.r_[site_xy, site_xy]
    region = Region(k, world.tolist(), False)  # the exact zone, from all facilities that can matter to it
    best_first(facilities, site, region.out_box, lambda i, g: region.add(g) if g.any() else None, Trace(), "zone", "F")
    region.finish()
    descend(users, site, region.zone.misses_box, trace, "floor", "U")
    return trace

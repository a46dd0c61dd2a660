"""NumPy kernels around one site, in coordinates shifted so that the site is the origin.

Facilities are rows (gx, gy); those on the site prune nothing and must be left out. A facility g prunes p when
2 p.g > g.g. Boxes are (xmin, ymin, xmax, ymax).
"""

from __future__ import annotations

import math
from itertools import combinations

import numpy as np

EPS = 1e-9


def pruners(p, g: np.ndarray) -> int:
    """How many facilities are strictly closer to p than the site."""
    return int((2 * (g @ np.asarray(p)) > (g * g).sum(1)).sum()) if len(g) else 0


def whole_pruners(box, g: np.ndarray) -> np.ndarray:
    """Which facilities prune every point of the box."""
    corner = np.where(g >= 0, np.array(box[:2])[None, :], np.array(box[2:])[None, :])
    return 2 * (corner * g).sum(1) > (g * g).sum(1)


def mindist2(box) -> int:
    dx, dy = max(box[0], -box[2], 0), max(box[1], -box[3], 0)
    return dx * dx + dy * dy


def rectangle(box) -> list[tuple[float, float]]:
    a, b, c, d = map(float, box)
    return [(a, b), (c, b), (c, d), (a, d)]


def clip(polygon: list[tuple[float, float]], g) -> list[tuple[float, float]]:
    """The closed part of a convex polygon that g does not prune."""
    if not polygon:
        return polygon
    limit = float(g[0] * g[0] + g[1] * g[1])
    side = [2 * (x * float(g[0]) + y * float(g[1])) - limit for x, y in polygon]
    if max(side) <= 0:
        return polygon
    if min(side) > 0:
        return []
    out = []
    for i, (p, s) in enumerate(zip(polygon, side)):
        q, t = polygon[(i + 1) % len(polygon)], side[(i + 1) % len(polygon)]
        if s <= 0:
            out.append(p)
        if (s <= 0) != (t <= 0):
            u = s / (s - t)
            out.append((p[0] + u * (q[0] - p[0]), p[1] + u * (q[1] - p[1])))
    return out


def trim(polygon, g, shape: str = "polygon"):
    """What g leaves of the residual; with shape 'box', the rectangle around that."""
    left = clip(polygon, g)
    if shape == "box" and left and left is not polygon:
        xs, ys = zip(*left)
        return [(min(xs), min(ys)), (max(xs), min(ys)), (max(xs), max(ys)), (min(xs), max(ys))]
    return left


def covered_k_times(box, g: np.ndarray, k: int, separate: bool = True, shape: str = "polygon") -> bool:
    """Disjoint groups of facilities, each of whose half-planes together cover the box: are there k at least?

    Facilities that cover the box alone are counted in one vector step; only if they are too few, the others trim a
    running residual, and each time that nothing is left, one more group is complete.
    """
    if len(g) < k:
        return False
    alone = whole_pruners(box, g) if separate else np.zeros(len(g), bool)
    need = k - int(alone.sum())
    if need <= 0:
        return True
    others = g[~alone]
    if separate and len(others) < 2 * need:
        return False
    start = residual = rectangle(box)
    for i, f in enumerate(others):
        residual = trim(residual, f, shape)
        if not residual:
            need -= 1
            if not need:
                return True
            if separate and len(others) - i - 1 < 2 * need:
                return False
            residual = start
    return False


def window_trims(box, g: np.ndarray, k: int, repeat: bool = True, shape: str = "box") -> bool:
    """g in cyclic order: each window of k neighbours cuts off what all of it prunes; is nothing left?"""
    m = len(g)
    if m < k:
        return False
    residual = rectangle(box)
    windows = [range(i, i + k) for i in range(m if m > k else 1)]
    while residual:
        before = residual
        for w in windows:
            residual = minus_common(residual, g[[i % m for i in w]], shape)
            if not residual:
                return True
        if not repeat or residual == before:
            return False
    return True


def minus_common(residual, g: np.ndarray, shape: str):
    """The rectangle (shape 'box') or hull around what is left of the residual without the common half-planes of g.

    What is left is the union of the parts that single members leave, so its bounding box is that of those parts.
    """
    parts = [p for f in g if (p := clip(residual, f))]
    if any(p is residual or p == residual for p in parts):
        return residual
    points = [v for p in parts for v in p]
    if not points:
        return []
    if shape == "polygon":
        return hull(points)
    xs, ys = zip(*points)
    return [(min(xs), min(ys)), (max(xs), min(ys)), (max(xs), max(ys)), (min(xs), max(ys))]


def subset_trims(box, g: np.ndarray, k: int, cap: int = 10_000) -> bool:
    """All subsets of k members; refused above the cap. For points this is exact."""
    if math.comb(len(g), k) > cap:
        raise ValueError(f"{math.comb(len(g), k)} subsets; the cap is {cap}")
    if box[0] == box[2] and box[1] == box[3]:
        return any(all(2 * (box[0] * x + box[1] * y) > x * x + y * y for x, y in s) for s in combinations(g.tolist(), k))
    residual = rectangle(box)
    while residual:
        before = residual
        for s in combinations(range(len(g)), k):
            residual = minus_common(residual, g[list(s)], "polygon")
            if not residual:
                return True
        if residual == before:
            return False
    return True


def hull(points) -> list[tuple[float, float]]:
    """Convex hull, counter-clockwise."""
    pts = sorted(set(points))
    if len(pts) < 3:
        return pts

    def chain(seq):
        out = []
        for p in seq:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) <= (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]):
                out.pop()
            out.append(p)
        return out[:-1]

    return chain(pts) + chain(reversed(pts))


class Zone:
    """Star-shaped region of points that fewer than k facilities prune, within the world box.

    In direction d a facility's bisector is met at radius 1 / (w.d) with w = 2g / g.g, so the region's edge is the k-th
    largest w.d, a curve that is followed from crossing to crossing. Walls of the world count at any level.
    """

    def __init__(self, g: np.ndarray, k: int, world):
        n2 = (g * g).sum(1)[:, None].astype(float) if len(g) else np.ones((0, 1))
        self.w = 2 * g / n2 if len(g) else np.zeros((0, 2))
        h = np.maximum(np.array([world[2], world[3], -world[0], -world[1]], float), 1.0)
        self.walls = np.array([[1, 0], [0, 1], [-1, 0], [0, -1]], float) / h[:, None]
        self.k = k
        rows = np.vstack([self.w, self.walls])
        at, cur, vertices = 0.0, self._row(0.0), []
        while at < 2 * math.pi:
            gap = rows - rows[cur]
            keep = (np.abs(gap) > 0).any(1)
            if not keep.any():
                break
            turn = np.mod(np.arctan2(gap[keep, 1], gap[keep, 0]) + math.pi / 2 - at, math.pi)
            turn[turn < 1e-12] += math.pi
            at += float(turn.min())
            new = self._row(at + 1e-11)
            if new != cur:
                d = (math.cos(at), math.sin(at))
                r = 1 / max(rows[cur] @ d, 1e-300)
                if at <= 2 * math.pi + 1e-11:
                    vertices.append((at % (2 * math.pi), r))
                cur = new
        vertices.sort()
        self.angle = np.array([a for a, _ in vertices])
        self.radius = np.array([r for _, r in vertices])
        self.xy = np.c_[self.radius * np.cos(self.angle), self.radius * np.sin(self.angle)] if vertices else np.zeros((0, 2))
        self.outer = float(self.radius.max(initial=0)) * (1 + EPS)

    def _row(self, phi: float) -> int:
        d = np.array([math.cos(phi), math.sin(phi)])
        wall = self.walls @ d
        best = len(self.w) + int(wall.argmax())
        if len(self.w) >= self.k:
            v = self.w @ d
            i = int(np.argpartition(v, len(v) - self.k)[len(v) - self.k])
            if v[i] > wall.max():
                return i
        return best

    def reach(self, angles: np.ndarray) -> np.ndarray:
        """Radius of the region in some directions, a little enlarged."""
        d = np.stack([np.cos(angles), np.sin(angles)])
        edge = (self.walls @ d).max(0)
        if len(self.w) >= self.k:
            v = self.w @ d
            edge = np.maximum(edge, np.partition(v, len(v) - self.k, axis=0)[len(v) - self.k])
        return (1 + EPS) / edge

    def may_hold(self, p: np.ndarray) -> np.ndarray:
        """Points (n, 2) that aren't surely outside: the outer circle first, the edge for those within it."""
        r = np.hypot(p[:, 0], p[:, 1])
        out = r <= self.outer
        on = np.flatnonzero(out)
        out[on] = r[on] <= self.reach(np.arctan2(p[on, 1], p[on, 0]))
        return out

    def misses_box(self, box) -> bool:
        near = mindist2(box)
        if near == 0:
            return False
        corners = np.arctan2([box[1], box[1], box[3], box[3]], [box[0], box[2], box[0], box[2]])
        mid = math.atan2((box[1] + box[3]) / 2, (box[0] + box[2]) / 2)
        off = np.mod(corners - mid + math.pi, 2 * math.pi) - math.pi
        low, high = off.min(), off.max()
        inner = np.mod(self.angle - mid + math.pi, 2 * math.pi) - math.pi
        far = self.reach(mid + np.array([low, high])).max()
        some = (inner >= low - EPS) & (inner <= high + EPS)
        return math.sqrt(near) > max(far, float(self.radius[some].max(initial=0)) * (1 + EPS))

    def irrelevant(self, box) -> bool:
        """No facility in the box can prune anything of the region: it is no closer to any vertex than the site."""
        dx = np.maximum(np.maximum(box[0] - self.xy[:, 0], self.xy[:, 0] - box[2]), 0)
        dy = np.maximum(np.maximum(box[1] - self.xy[:, 1], self.xy[:, 1] - box[3]), 0)
        return bool((np.hypot(dx, dy) > self.radius * (1 + EPS)).all())


class Fence:
    """Convex polygon around a zone."""

    def __init__(self, zone: Zone):
        ring = np.array(hull([(float(x), float(y)) for x, y in zone.xy])).reshape(-1, 2)
        nxt = np.roll(ring, -1, axis=0)
        self.normal = np.c_[nxt[:, 1] - ring[:, 1], ring[:, 0] - nxt[:, 0]]
        size = np.hypot(self.normal[:, 0], self.normal[:, 1])
        self.normal /= np.where(size > 0, size, 1)[:, None]
        self.offset = (self.normal * ring).sum(1) * (1 + EPS) + EPS

    def may_hold(self, p: np.ndarray) -> np.ndarray:
        return (p @ self.normal.T <= self.offset).all(1) if len(self.normal) else np.ones(len(p), bool)

    def misses_box(self, box) -> bool:
        if not len(self.normal):
            return False
        nearest = np.where(self.normal > 0, np.array(box[:2], float), np.array(box[2:], float))
        return bool(((nearest * self.normal).sum(1) > self.offset).any())


def hilbert(x: np.ndarray, y: np.ndarray, bits: int = 27) -> np.ndarray:
    """Hilbert key of non-negative lattice coordinates."""
    x, y = x.astype(np.int64).copy(), y.astype(np.int64).copy()
    out = np.zeros(len(x), np.int64)
    for b in reversed(range(bits)):
        rx, ry = (x >> b) & 1, (y >> b) & 1
        out = (out << 2) | ((3 * rx) ^ ry)
        flip = (ry == 0) & (rx == 1)
        side = (1 << b) - 1
        x, y = x & side, y & side
        x[flip], y[flip] = side - x[flip], side - y[flip]
        swap = ry == 0
        x[swap], y[swap] = y[swap].copy(), x[swap].copy()
    return out


def arcs(g: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
    """Upper and lower radius of each facility in each of t wedges, (m, t)."""
    turn = 2 * np.pi * np.arange(t + 1) / t
    along = g @ np.stack([np.cos(turn), np.sin(turn)])
    a, b = along[:, :-1], along[:, 1:]
    n2 = (g * g).sum(1)[:, None].astype(float)
    with np.errstate(divide="ignore"):
        upper = np.where(np.minimum(a, b) > 0, n2 / (2 * np.minimum(a, b)), np.inf)
        lower = np.where(np.maximum(a, b) > 0, n2 / (2 * np.maximum(a, b)), np.inf)
    own = sector(g, t)
    lower[np.arange(len(g)), own] = np.sqrt(n2[:, 0]) / 2
    return upper * (1 + EPS), lower * (1 - EPS)


def wedge_ends(boxes: np.ndarray, t: int) -> np.ndarray:
    """The largest distance of a point of each box in each of t wedges, (m, t); the boxes hold the site.

    A convex box is farthest where a border of the wedge leaves it, or in a corner of its own within the wedge.
    """
    turn = 2 * np.pi * np.arange(t + 1) / t
    rays = np.stack([np.cos(turn), np.sin(turn)], 1)
    with np.errstate(divide="ignore", invalid="ignore"):
        sides = np.where(rays > 0, boxes[:, None, 2:], boxes[:, None, :2]) / rays
    sides = np.where(np.abs(rays) > 1e-12, sides, np.inf).min(2)
    far = np.maximum(sides[:, :-1], sides[:, 1:])
    for i, j in ((0, 1), (0, 3), (2, 1), (2, 3)):
        x, y = boxes[:, i], boxes[:, j]
        at = np.mod(np.arctan2(y, x), 2 * np.pi) * t / (2 * np.pi)
        off = np.mod(at[:, None] - np.arange(t) + 1e-9, t)  # a corner on a border belongs to both sides
        far = np.where(off <= 1 + 2e-9, np.maximum(far, np.hypot(x, y)[:, None]), far)
    return far


def sector(p: np.ndarray, t: int) -> np.ndarray:
    turn = np.mod(np.arctan2(p[:, 1], p[:, 0]), 2 * np.pi) * t / (2 * np.pi)
    return np.minimum(turn.astype(np.int64), t - 1)


def sectors_of_box(box, t: int) -> np.ndarray:
    """Wedges that a box may meet; all if it holds the site."""
    if mindist2(box) == 0:
        return np.arange(t)
    corners = np.arctan2([box[1], box[1], box[3], box[3]], [box[0], box[2], box[0], box[2]])
    mid = math.atan2((box[1] + box[3]) / 2, (box[0] + box[2]) / 2)
    off = np.mod(corners - mid + math.pi, 2 * math.pi) - math.pi
    first = math.floor((mid + off.min() - EPS) * t / (2 * math.pi))
    last = math.floor((mid + off.max() + EPS) * t / (2 * math.pi))
    return np.arange(first, last + 1) % t

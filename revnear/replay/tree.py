"""A packed page tree over points in Hilbert order, and the cost of reading it."""

from __future__ import annotations

import heapq
from collections import OrderedDict

import numpy as np

from revnear.geom.kernels import hilbert, mindist2

FANOUT = 68  # children of a page of 4,096 bytes on average


def fanout_for(page_bytes: int) -> int:
    return max(2, page_bytes * FANOUT // 4096)


class PageTree:
    """Level 0 holds the leaves; page p of a level has children p * fanout ... of the level below."""

    def __init__(self, ids: np.ndarray, xy: np.ndarray, fanout: int = FANOUT):
        low = xy.min(0) if len(xy) else np.zeros(2, np.int64)
        order = np.lexsort((ids, hilbert(xy[:, 0] - low[0], xy[:, 1] - low[1]))) if len(xy) else np.zeros(0, np.int64)
        self.ids, self.xy, self.fanout = ids[order], xy[order], fanout
        cuts = np.arange(0, len(xy), fanout)
        self.pack(np.c_[np.minimum.reduceat(self.xy, cuts), np.maximum.reduceat(self.xy, cuts)] if len(xy) else np.zeros((0, 4), np.int64))

    def pack(self, leaves: np.ndarray) -> None:
        """The levels above the leaves' boxes."""
        self.boxes, below = [leaves] if len(leaves) else [], leaves
        while len(below) > 1:
            cuts = np.arange(0, len(below), self.fanout)
            below = np.c_[np.minimum.reduceat(below[:, :2], cuts), np.maximum.reduceat(below[:, 2:], cuts)]
            self.boxes.append(below)
        self.top = len(self.boxes) - 1

    def rows_of(self, ids: np.ndarray) -> np.ndarray:
        """Rows of the points with these ids, ascending."""
        return np.flatnonzero(np.isin(self.ids, ids))

    def children(self, level: int, page: int) -> range:
        size = len(self.xy) if level == 0 else len(self.boxes[level - 1])
        return range(page * self.fanout, min(size, (page + 1) * self.fanout))

    def n_points(self, level: int, page: int) -> int:
        step = self.fanout ** (level + 1)
        return min(len(self.xy), (page + 1) * step) - page * step

    def page_id(self, level: int, page: int) -> int:
        return level << 40 | page


class Trace:
    """Accesses in order: (phase, tree, page), of which equal ones are one object, for there may be millions."""

    def __init__(self):
        self.rows: list[tuple[str, str, int]] = []
        self.known: dict[tuple[str, str, int], tuple[str, str, int]] = {}

    def read(self, phase: str, tree: str, page: int) -> None:
        row = (phase, tree, page)
        self.rows.append(self.known.setdefault(row, row))


def best_first(tree: PageTree, site, out_box, on_point, trace: Trace, phase: str, name: str) -> None:
    """Entries in order of distance from the site; on_point(i, p) gets points, pages that out_box drops stay closed."""
    if tree.top < 0:
        return
    sx, sy = site
    shift = np.array([sx, sy, sx, sy])
    heap = [(0, tree.top, 0)]
    while heap:
        _, level, page = heapq.heappop(heap)
        if level < 0:
            on_point(page, tree.xy[page] - shift[:2])
            continue
        if out_box((tree.boxes[level][page] - shift).tolist()):
            continue
        trace.read(phase, name, tree.page_id(level, page))
        for c in tree.children(level, page):
            if level == 0:
                p = tree.xy[c] - shift[:2]
                heapq.heappush(heap, (int(p @ p), -1, c))
            else:
                heapq.heappush(heap, (mindist2((tree.boxes[level - 1][c] - shift).tolist()), level - 1, c))


def descend(tree: PageTree, site, out_box, trace: Trace, phase: str, name: str) -> np.ndarray:
    """Indices of the points in pages that out_box never drops."""
    if tree.top < 0:
        return np.zeros(0, np.int64)
    shift = np.array([*site, *site])
    stack, found = [(tree.top, 0)], []
    while stack:
        level, page = stack.pop()
        if out_box((tree.boxes[level][page] - shift).tolist()):
            continue
        trace.read(phase, name, tree.page_id(level, page))
        own = tree.children(level, page)
        if level == 0:
            found.append(np.arange(own.start, own.stop))
        else:
            stack.extend((level - 1, c) for c in reversed(own))
    return np.concatenate(found) if found else np.zeros(0, np.int64)


def buffer_misses(pages: list, frames: list[int]) -> dict[int, int]:
    """Misses under least-recently-used buffers of several sizes in one pass, by stack distance; 0 frames: all miss."""
    stack: OrderedDict = OrderedDict()
    depth: list[int | None] = []
    for p in pages:
        if p in stack:
            depth.append(sum(1 for _ in iter_after(stack, p)))
            stack.move_to_end(p)
        else:
            depth.append(None)
            stack[p] = True
    return {b: sum(1 for d in depth if d is None or d >= b) for b in frames}


def iter_after(stack: OrderedDict, key):
    for k in reversed(stack):
        if k == key:
            return
        yield k

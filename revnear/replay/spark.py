"""Replays spread over the cluster by site; a task holds small page trees whole, of others the boxes and a few blocks."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnear.replay.run import METHODS, answer, floor_pages
from revnear.replay.stored import store
from revnear.replay.tree import FANOUT, PageTree, buffer_misses

#: Points of one set that a task holds whole at most; larger sets lie in the shared folder (`stored`).
WHOLE = 200_000
FRAMES = (0, 1, 10, 50, 100, 500, 1000)


def tree(points: DataFrame, fanout: int = FANOUT, whole: int = WHOLE) -> PageTree:
    points = points.select("id", "x", "y")
    n, *low = points.agg(F.count("*"), F.min("x"), F.min("y")).first()
    if n > whole:
        return store(points, tuple(low), fanout)
    rows = points.toPandas()
    return PageTree(rows["id"].to_numpy(np.int64), rows[["x", "y"]].to_numpy(np.int64).reshape(-1, 2), fanout)


def replay_answers(users: DataFrame, facilities: DataFrame, sites: DataFrame, k: int, method: str) -> DataFrame:
    f, u = tree(facilities), tree(users)

    def run(batches):
        for pdf in batches:
            for q in pdf.itertuples():
                ids, _, _ = answer(method, k, (q.qx, q.qy), f, u)
                rows = u.rows_of(ids)
                xy, own = u.xy[rows] - np.array([q.qx, q.qy]), u.ids[rows]
                yield pd.DataFrame({"qid": q.qid, "uid": own, "d2": (xy * xy).sum(1), "closer": 0}, dtype="int64")

    return sites.select("qid", "qx", "qy").repartition(8).mapInPandas(run, "qid long, uid long, d2 long, closer long")


COSTS = (
    "qid long, method string, k int, phase string, tree string, accesses long, pages long, "
    + ", ".join(f"misses_{b} long" for b in FRAMES)
    + ", members long, candidates long, answers long, filter_calls long, filter_ms double, verify_ms double"
)


def costs(users: DataFrame, facilities: DataFrame, sites: DataFrame, ks=(10,), methods=METHODS, mono: bool = False, floor: bool = False, fanout: int = FANOUT) -> DataFrame:
    """A row for each site, method, k, phase and tree: accesses, distinct pages, misses under LRU buffers, and the
    counters of the run. Each run starts cold."""
    f = tree(facilities, fanout)
    u = f if mono else tree(users, fanout)

    def run(batches):
        for pdf in batches:
            rows = []
            for q in pdf.itertuples():
                for k in ks:
                    for m in methods:
                        site = (q.qx, q.qy)
                        ids, trace, n = answer(m, k, site, f, u, mono, q.qid)
                        rows += cost_rows(q.qid, m, k, trace.rows, n)
                    if floor:
                        best = floor_pages(ids, k, site, f, u)
                        rows += cost_rows(q.qid, "io_floor", k, [("filter", t, p) for _, t, p in best.rows], Counter(answers=len(ids)))
            yield pd.DataFrame(rows)

    return sites.select("qid", "qx", "qy").repartition(8, "qid").mapInPandas(run, COSTS)


def cost_rows(qid, method, k, trace, n) -> list[dict]:
    out = []
    # misses depend on the whole run's order: mark each access, then count it for its part
    missed = {b: miss_marks(trace, b) for b in FRAMES}
    pages = np.fromiter((page for _, _, page in trace), np.int64, len(trace))
    for phase in ("filter", "verify"):
        for name in ("F", "U"):
            own = np.fromiter(((p, t) == (phase, name) for p, t, _ in trace), bool, len(trace))
            row = {"qid": qid, "method": method, "k": k, "phase": phase, "tree": name, "accesses": int(own.sum()), "pages": len(np.unique(pages[own]))}
            row |= {f"misses_{b}": int((missed[b] & own).sum()) for b in FRAMES}
            row |= {c: n[c] for c in ("members", "candidates", "answers", "filter_calls")}
            out.append(row | {"filter_ms": n["filter_ns"] / 1e6, "verify_ms": n["verify_ns"] / 1e6})
    return out


def miss_marks(trace, frames: int) -> np.ndarray:
    held: dict = {}
    out = np.zeros(len(trace), bool)
    for i, (_, name, page) in enumerate(trace):
        key = (name, page)
        out[i] = frames == 0 or key not in held
        held.pop(key, None)
        held[key] = True
        if len(held) > frames:
            held.pop(next(iter(held)))
    return out


__all__ = ["COSTS", "FRAMES", "buffer_misses", "costs", "replay_answers", "tree"]

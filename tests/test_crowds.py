"""Crowded places and skewed sets: counts stop at k, places count once, grids fit the crowd."""

import re

import numpy as np
import pytest

from revnear.wave import engine as W


@pytest.fixture(scope="module")
def sets(spark):
    rng = np.random.default_rng(8)
    crowd = np.r_[rng.integers(0, 40, (500, 2)), rng.integers(0, 90_000, (12, 2))]
    frame = lambda xy, base: spark.createDataFrame([(base + i, int(x), int(y)) for i, (x, y) in enumerate(xy)], "id long, x long, y long")
    f, u = crowd[rng.permutation(len(crowd))], np.r_[crowd[rng.integers(0, len(crowd), 400)], rng.integers(0, 90_000, (5, 2))]
    return f, u, frame(f, 0), frame(u, 10_000)


def nearest(f, u):
    return np.sort(((u[:, None] - f[None]) ** 2).sum(2), axis=1)


def test_kth_distance_of_crowds(spark, sets, monkeypatch):
    f, u, facilities, users = sets
    grids = []
    crowded = W.crowded
    monkeypatch.setattr(W, "crowded", lambda *a: grids.append(a[2]) or crowded(*a))
    got = {r["id"]: r["kd2"] for r in W.kth_distance(users, facilities, 7).collect()}
    assert [got[10_000 + i] for i in range(len(u))] == nearest(f, u)[:, 6].tolist()
    assert grids[-1] < grids[0]  # a grid for the mean density would put the crowd into one cell


def test_scan_meets_the_facilities_in_steps(spark, sets, monkeypatch):
    f, u, facilities, users = sets
    monkeypatch.setattr(W, "SCANNED", 256 * 3)
    sites = spark.createDataFrame([(1, 20, 20), (2, 50_000, 40_000)], "qid long, qx long, qy long")
    got = {(r["qid"], r["uid"], r["closer"]) for r in W.by_scan(users, facilities, sites, 6).collect()}
    near, want = nearest(f, u), set()
    for qid, x, y in ((1, 20, 20), (2, 50_000, 40_000)):
        closer = (near < ((u - (x, y)) ** 2).sum(1)[:, None]).sum(1)
        want |= {(qid, 10_000 + int(i), int(closer[i])) for i in np.flatnonzero(closer < 6)}
    assert got == want and want


def test_candidates_of_one_place_share_a_disc(spark, sets):
    _, u, facilities, _ = sets
    rows = [(1, i, 20, 21, 400) for i in range(50)] + [(2, 0, 20, 21, 900)]
    kept = spark.createDataFrame(rows, "qid long, uid long, ux long, uy long, d2 long")
    out = W.range_verify(kept, facilities)
    assert len({r["closer"] for r in out.where("qid = 1").collect()}) == 1 and out.count() == 51
    assert not re.search(r"keys=\[qid#\d+L?, uid", out._jdf.queryExecution().executedPlan().toString())


def test_crowded_discs_are_dropped_by_counts_of_cells(spark):
    rng = np.random.default_rng(6)
    xy = np.r_[rng.integers(0, 300, (400, 2)), rng.integers(0, 20_000, (200, 2)), [[5000, 5000]] * 20]
    facilities = spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(xy)], "id long, x long, y long")
    site = np.array([9000, 9000])
    d2 = ((xy - site) ** 2).sum(1)
    kept = spark.createDataFrame([(0, i, int(x), int(y), int(d)) for i, ((x, y), d) in enumerate(zip(xy, d2))], "qid long, uid long, ux long, uy long, d2 long")
    closer = (((xy[:, None] - xy[None]) ** 2).sum(2) < d2[:, None]).sum(1)
    got = {r["uid"]: r["closer"] for r in W.range_verify(kept, facilities, 8).collect()}
    assert all(got[i] == closer[i] for i in got) and set(np.flatnonzero(closer < 8)) <= set(got)
    assert 8 > closer.min() and len(got) < 60

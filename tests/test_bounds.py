"""Bounds at the edge of the data, the page floor on clustered sets, and one-set page counts."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from revnear.model.adapters import fixture
from revnear.replay.run import answer, floor_pages, range_test
from revnear.replay.tree import PageTree, Trace
from revnear.wave import engine as W

METHODS = ("sextant", "window_trim", "disjoint_cover", "hull_fence", "exact_zone", "arc_wedge")


def test_lists_of_edge_sites_do_not_grow_with_the_facilities(spark):
    users, facilities, _ = fixture(spark, "/root/testdata/sf0.1", "orders")
    box = facilities.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    edge = facilities.where(F.col("x").isin(box[0], box[1]) | F.col("y").isin(box[2], box[3])).orderBy("id").limit(8)
    sites = edge.select(F.col("id").alias("qid"), F.col("x").alias("qx"), F.col("y").alias("qy"), F.col("id").alias("site_id"))
    _, sets = W.members_of(users, facilities, W.checked(sites), 10)
    sizes = [r[0] for r in sets.select(F.size("members")).collect()]
    assert sizes and max(sizes) <= 60 * 10


@pytest.mark.parametrize("t", [6, 12, 24])
def test_no_user_is_beyond_the_end_of_its_sector(spark, t):
    rng = np.random.default_rng(t)
    xy = rng.integers(-500, 500, (300, 2))
    users = spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(xy)], "id long, x long, y long")
    sites = spark.createDataFrame([(0, 0, 0), (1, 499, -200), (2, 900, 900), (3, int(xy[5][0]), int(xy[5][1]))], "qid long, qx long, qy long")
    ends = sites.withColumn("ends", W.farthest(W.extent(users), t))
    gx, gy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    pairs = ends.join(users).where((gx != 0) | (gy != 0)).withColumn("s", W.G.sector_t(gx, gy, t))
    assert pairs.where(F.sqrt(gx * gx + gy * gy) > F.get("ends", F.col("s"))).count() == 0
    assert pairs.count() > 1000


def clustered(rng, n):
    return (rng.integers(0, 100_000, (6, 2))[rng.integers(0, 6, n)] + rng.normal(0, 800, (n, 2))).astype(np.int64)


@pytest.mark.parametrize("seed", [1, 2])
def test_no_method_reads_fewer_pages_than_the_floor(seed):
    rng = np.random.default_rng(seed)
    f, u = PageTree(np.arange(1500), clustered(rng, 1500), 16), PageTree(np.arange(1500), clustered(rng, 1500), 16)
    pages = lambda trace, name: {page for _, tree, page in trace.rows if tree == name}
    for site in (*f.xy[:: 500], np.array([50_000, 50_000])):
        site = tuple(map(int, site))
        found = {m: answer(m, 5, site, f, u) for m in METHODS}
        floor = floor_pages(found["exact_zone"][0], 5, site, f, u)
        for m, (ids, trace, _) in found.items():
            assert ids.tolist() == found["exact_zone"][0].tolist()
            assert len(pages(floor, "U")) <= len(pages(trace, "U")), m
            assert len(pages(floor, "F")) <= len(pages(trace, "F")), m


def test_one_set_queries_go_down_one_tree_once():
    rng = np.random.default_rng(4)
    f = PageTree(np.arange(900), clustered(rng, 900), 16)
    for m in METHODS:
        _, trace, _ = answer(m, 5, tuple(map(int, f.xy[3])), f, f, True, int(f.ids[3]))
        assert not [row for row in trace.rows if row[1] == "U"]
        if m in ("exact_zone", "arc_wedge"):
            assert not [row for row in trace.rows if row[0] == "verify"]


@pytest.mark.parametrize("mono", [False, True])
def test_arcs_of_a_site_at_the_edge_leave_most_facilities_unread(mono):
    rng = np.random.default_rng(9)
    f, u = (PageTree(np.arange(20_000), rng.integers(0, 100_000, (20_000, 2)), 16) for _ in range(2))
    u = f if mono else u
    for row in (f.xy[:, 0].argmin(), f.xy.sum(1).argmax()):
        site, own = tuple(map(int, f.xy[row])), int(f.ids[row])
        ids, _, n = answer("arc_wedge", 5, site, f, u, mono, own)
        assert ids.tolist() == answer("exact_zone", 5, site, f, u, mono, own)[0].tolist() and len(ids)
        assert n["facility_points"] < 4000


def test_candidates_of_one_place_are_verified_once():
    rng = np.random.default_rng(8)
    xy = clustered(rng, 3000)
    site, places = xy[5], xy[rng.integers(0, 3000, 40)] + 3
    opened = []

    class Counted(PageTree):
        def children(self, level, page):
            opened.append((level, page))
            return super().children(level, page)

    tree, p = Counted(np.arange(3000), xy, 16), rng.permutation(np.repeat(places, 30, axis=0)) - site
    one_by_one, right = Trace(), []
    for u in p:
        right += range_test(None, u[None, :], tree, site, 5, one_by_one).tolist()
    d = ((xy[None] - (p + site)[:, None]) ** 2).sum(2)
    assert right == ((d < (p * p).sum(1)[:, None]).sum(1) < 5).tolist()
    apart, trace = len(opened), Trace()
    opened.clear()
    assert range_test(None, p, tree, site, 5, trace).tolist() == right
    assert trace.rows == one_by_one.rows and len(trace.rows) == apart
    assert len(opened) * 30 <= apart
    assert len(set(map(id, trace.rows))) == len(set(trace.rows))

"""Page-pruned plans against the definition, with small pages, and what they read."""

import random

import pytest

from revnear.index.pack import build_index
from revnear.methods.api import reverse_nearest
from revnear.wave import engine as W
from revnear.wave.paged import by_pages, page_share
from tests.test_wave import POINTS, SITES, brute


@pytest.mark.parametrize("n", [0, 1, 3, 120])
def test_small_pages_agree_with_the_definition(spark, n):
    r = random.Random(n)
    at = lambda i: (i, r.choice((0, 0, r.randint(-40, 40))), r.randint(-40, 40), 1)
    facilities, users = [at(i) for i in range(n)], [at(1000 + i) for i in range(60)]
    sites = [(0, facilities[0][1], facilities[0][2], 0)] if n else []
    sites += [(7, 0, 0, None), (8, 500, -3, None)]
    u, f = spark.createDataFrame(users, POINTS), spark.createDataFrame(facilities, POINTS)
    s = W.checked(spark.createDataFrame(sites, SITES))
    for k in (1, 4):
        found = by_pages(build_index(u, 4), build_index(f, 4), s, k).where(f"closer < {k}")
        assert {tuple(x) for x in found.select("qid", "uid", "d2").collect()} == brute(users, facilities, sites, k, False)


def test_one_set_and_no_users(spark):
    rows = [(i, i % 5, i // 5, 1) for i in range(20)]
    sites = [(3, 3, 0, 3)]
    f, s = spark.createDataFrame(rows, POINTS), spark.createDataFrame(sites, SITES)
    got = reverse_nearest(f, f, s, 2, "arc_wedge", "mono", "paged").select("qid", "uid", "d2").collect()
    assert {tuple(x) for x in got} == brute(rows, rows, sites, 2, True)
    none = spark.createDataFrame([], POINTS)
    assert reverse_nearest(none, f, s, 2, "arc_wedge", "bi", "paged").count() == 0


def test_most_pages_stay_closed(spark):
    r = random.Random(5)
    rows = [(i, r.randint(0, 10**6), r.randint(0, 10**6), 1) for i in range(6000)]
    p = spark.createDataFrame(rows, POINTS)
    index = build_index(p, 16)
    s = W.checked(spark.createDataFrame([(1, 500_000, 500_000, None)], SITES))
    got = page_share(index, index, s, 5).first()
    assert 0 < got["met"] < got["leaves"] / 10

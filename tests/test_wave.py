"""Wave plans against the definition, their edge cases, and their shape."""

import itertools

import pytest

from revnear.methods.api import WAVE, choose, reverse_nearest

POINTS = "id long, x long, y long, weight long"
SITES = "qid long, qx long, qy long, site_id long"


def brute(users, facilities, sites, k, mono):
    out = set()
    for (qid, qx, qy, sid), (uid, ux, uy, _) in itertools.product(sites, facilities if mono else users):
        if mono and uid == sid:
            continue
        d = (ux - qx) ** 2 + (uy - qy) ** 2
        closer = sum((ux - x) ** 2 + (uy - y) ** 2 < d for fid, x, y, _ in facilities if not (mono and fid == uid))
        if closer < k:
            out.add((qid, uid, d))
    return out


@pytest.mark.parametrize("method", list(WAVE))
def test_ties_borders_and_few_facilities(spark, method):
    ring = [(1, 0), (0, 1), (-1, 0), (0, -1), (1, 1), (-1, 1), (0, 0), (0, 0), (3, 0), (0, -3)]
    facilities = [(i, 10 * x, 10 * y, 1) for i, (x, y) in enumerate(ring)]
    users = [(100 + i, x, y, 1) for i, (x, y) in enumerate(itertools.product((-25, -5, 0, 5, 10), (-10, 0, 5, 30)))]
    sites = [(6, 0, 0, 6), (0, 10, 0, 0), (50, 400, -300, None)]
    u, f = spark.createDataFrame(users + [(999, None, 1, 1)], POINTS), spark.createDataFrame(facilities, POINTS)
    s = spark.createDataFrame(sites, SITES)
    for k in (2, 20):
        for mono in (False, True):
            got = reverse_nearest(u, f, s, k, method, "mono" if mono else "bi").select("qid", "uid", "d2").collect()
            assert {tuple(r) for r in got} == brute(users, facilities, sites, k, mono), (k, mono)


@pytest.mark.parametrize("method", ["arc_wedge", "sextant", "exact_zone", "disjoint_cover", "inverse_knn"])
def test_empty_sets(spark, method):
    none, one = spark.createDataFrame([], POINTS), spark.createDataFrame([(1, 2, 3, 1)], POINTS)
    s = spark.createDataFrame([(6, 0, 0, 6)], SITES)
    assert reverse_nearest(none, one, s, 2, method).count() == 0
    assert reverse_nearest(one, none, s, 2, method).count() == 1


def test_too_many_sites_are_refused(spark):
    from revnear.wave.engine import checked

    with pytest.raises(ValueError):
        checked(spark.range(5), 4)


def test_choice_of_method():
    assert choose(1000, 10, 10**5, 10**4) == "inverse_knn"
    assert choose(10, 10, 10**6, 10**6) == "arc_wedge"
    assert choose(10, 10, 10**6, 10**6, 10) == "disjoint_cover"
    assert choose(10, 10, 10**7, 10**6, 10) == "exact_zone"


def test_verification_has_no_nested_loop_and_top_k_is_limited_early(spark):
    from revnear.model.adapters import fixture
    from revnear.wave import engine as W

    u, f, s = fixture(spark, "/root/testdata/sf0.001", "orders")
    kept = W.sextant_candidates(u, f, W.checked(s), 5)
    plan = W.range_verify(kept, f)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    plan = W.sextant_bounds(f, W.checked(s), 5)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("WindowGroupLimit") == 2

"""As-of and interval joins: ties, nulls, a hot key over many buckets, empty sides, clashing names."""

import random
from datetime import datetime, timedelta

from revnear.ops.temporal import asof_join, interval_join

START = datetime(2024, 1, 1)


def test_asof_and_interval_agree_with_plain_loops(spark):
    r = random.Random(3)
    at = lambda: START + timedelta(minutes=r.randint(0, 60 * 24 * 9))
    left = [(i, r.choice((7, 7, 7, 8, None)), r.choice((at(), at(), None))) for i in range(200)]
    left += [(900, 7, START + timedelta(days=8)), (901, 9, START)]
    right = [(r.choice((7, 7, 8, None)), r.choice((at(), None)), 500 + i) for i in range(60)] + [(9, START, 1), (9, START, 2)]
    l = spark.createDataFrame(left, "id long, key long, ts timestamp")
    p = spark.createDataFrame(right, "key long, ts timestamp, v long")
    got = {x["id"]: x["v"] for x in asof_join(l, p, "key", "ts", "v", 3600 * 24).collect()}
    for i, k, t in left:
        fit = [(rt, v) for rk, rt, v in right if k is not None and t is not None and rk == k and rt is not None and rt <= t]
        assert got[i] == (max(fit)[1] if fit else None)
    pairs = sorted((x["l"]["id"], x["r"]["v"]) for x in interval_join(l, p, "key", "ts", 7200).collect())
    gap = lambda a, b: None not in (a, b) and timedelta(0) <= a - b <= timedelta(hours=2)
    assert pairs == sorted((i, v) for i, k, t in left for rk, rt, v in right if k is not None and rk == k and gap(t, rt))
    assert asof_join(l, p.limit(0), "key", "ts", "v").where("v IS NOT NULL").count() == 0
    assert asof_join(l.limit(0), p, "key", "ts", "v").count() == 0

"""Page trees in files against those in memory."""

import numpy as np
import pytest

from revnear.replay import spark as replay
from revnear.replay import stored
from revnear.replay.run import METHODS, answer, floor_pages


def points(spark, n, span=400):
    rng = np.random.default_rng(n)
    return spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(rng.integers(-span, span, (n, 2)))], "id long, x long, y long")


@pytest.mark.parametrize("n", [1, 16, 17, 1500])
def test_stored_trees_are_the_same_page_for_page(spark, monkeypatch, n):
    monkeypatch.setattr(stored, "BLOCK", 100)
    df = points(spark, n)
    whole, files = replay.tree(df, 16), replay.tree(df.repartition(3), 16, 0)
    assert isinstance(files, stored.StoredTree) and files.top == whole.top
    assert all((a == b).all() for a, b in zip(files.boxes, whole.boxes, strict=True))
    assert (files.ids[:] == whole.ids).all() and (files.xy[:] == whole.xy).all()
    some = np.array([n - 1, 0, n // 2])
    assert (files.xy[some] == whole.xy[some]).all() and (files.xy[n - 1] == whole.xy[n - 1]).all()
    assert (files.rows_of(some) == whole.rows_of(some)).all()


def test_replays_read_the_same_pages_from_files(spark, monkeypatch):
    monkeypatch.setattr(stored, "BLOCK", 100)
    f, u = points(spark, 900), points(spark, 901)
    held = replay.tree(f, 16), replay.tree(u, 16)
    files = replay.tree(f, 16, 0), replay.tree(u, 16, 0)
    for site in ((0, 0), (390, -200)):
        for m in METHODS:
            (a, t, _), (b, o, _) = answer(m, 3, site, *held), answer(m, 3, site, *files)
            assert a.tolist() == b.tolist() and t.rows == o.rows, m
        assert floor_pages(a, 3, site, *held).rows == floor_pages(a, 3, site, *files).rows


def test_no_set_is_too_large_for_a_replay(spark, monkeypatch):
    from revnear.methods.api import reverse_nearest

    f, u = points(spark, 300), points(spark, 301)
    s = spark.createDataFrame([(0, 0, 0, None), (1, 50, -90, None)], "qid long, qx long, qy long, site_id long")
    monkeypatch.setattr(replay.tree, "__defaults__", (68, 100))
    got = reverse_nearest(u, f, s, 4, "exact_zone", engine="replay").select("qid", "uid", "d2").collect()
    want = reverse_nearest(u, f, s, 4, "arc_wedge").select("qid", "uid", "d2").collect()
    assert sorted(got) == sorted(want) and got

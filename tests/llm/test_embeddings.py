"""Embedding near-duplicates and exact top-k against all pairs: hot groups, outliers, odd rows, many labels."""

import itertools

import numpy as np
import pytest

from revnear.llm import covertree, topk

KIND = "vec_id long, embedding array<double>, label int, rep long, node string"


def brute(rows, cosine=0.93):
    """vec_id list in row order -> (n_links, component) by all pairs."""
    n = len(rows)
    ok = [r[0] is not None and r[2] is not None and r[1] and all(v is not None and np.isfinite(v) for v in r[1]) and any(r[1]) for r in rows]
    units = [covertree.unit(np.array([r[1]], float))[0] if k else None for r, k in zip(rows, ok)]
    links, parent = [0] * n, {r[0]: r[0] for r in rows}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, j in itertools.combinations(range(n), 2):
        if ok[i] and ok[j] and rows[i][2] == rows[j][2] and len(units[i]) == len(units[j]) and units[i] @ units[j] >= cosine:
            links[i] += 1
            links[j] += 1
            a, b = sorted((find(rows[i][0]), find(rows[j][0])))
            parent[b] = a
    return sorted(((r[0] is not None, r[0] or 0, n_links, find(r[0])) for r, n_links in zip(rows, links)), key=str)


def crowd():
    rng = np.random.default_rng(3)
    hot = rng.normal(size=8)
    rows = [(hot + 0.01 * rng.normal(size=8), 0) for _ in range(150)]  # near throughout: pairs of nodes that are certain
    rows += [(hot * s, 0) for s in np.linspace(1, 9, 60)]  # one direction, which no distance cuts
    rows += [(rng.normal(size=8), 0) for _ in range(60)]
    rows += [(c + 0.25 * rng.normal(size=8), 1) for c in rng.normal(size=(4, 8)) for _ in range(25)]
    rows += [(rng.normal(size=3), 10 + k) for k in range(40) for _ in range(2)]  # many labels
    order = rng.permutation(len(rows))
    return [(int(i), [float(x) for x in rows[k][0]], rows[k][1], 7, "x") for i, k in enumerate(order)]


def odd_vectors():
    v = [1.0, 2.0, 3.0]
    return [
        (1, v, 0, None, None), (1, [1.0, 2.0, 3.1], 0, 1, ""), (1, [-9.0, 1.0, 0.0], 0, 1, ""), (2, v, 0, 1, ""), (2, v, 0, 1, ""), (None, v, 0, 1, ""),
        (3, None, 0, 1, ""), (4, [0.0, 0.0, 0.0], 0, 1, ""), (5, [1.0, None, 3.0], 0, 1, ""), (6, [1.0, float("nan"), 3.0], 0, 1, ""),
        (7, [1.0, float("inf"), 3.0], 0, 1, ""), (8, v, None, 1, ""), (9, v, 1, 1, ""), (10, [1.0, 2.0, 3.0, 0.0], 0, 1, ""), (11, [], 0, 1, ""),
        (12, [1e200, 2e200, 3e200], 0, 1, ""), (13, [-9.0, 1.0, 0.0], 0, 1, ""),
    ]


@pytest.mark.parametrize("block", [16, 40, 8192])
def test_links_of_hot_groups_outliers_and_many_labels(spark, block):
    rows = crowd()
    got = covertree.near_duplicates(spark.createDataFrame(rows, KIND), block=block).collect()
    assert sorted(((r["vec_id"] is not None, r["vec_id"], r["n_links"], r["component_id"]) for r in got), key=str) == brute(rows)


@pytest.mark.parametrize("block", [2, 8192])
def test_links_of_odd_vectors(spark, block):
    rows = odd_vectors()
    got = covertree.near_duplicates(spark.createDataFrame(rows, KIND), block=block).collect()
    assert sorted(((r["vec_id"] is not None, r["vec_id"] or 0, r["n_links"], r["component_id"]) for r in got), key=str) == brute(rows)
    assert all(r["kept"] == (r["vec_id"] == r["component_id"] and r["vec_id"] is not None) for r in got)


def test_certain_pairs_are_not_looked_at():
    rng = np.random.default_rng(5)
    x = covertree.unit(rng.normal(size=16) + 0.003 * rng.normal(size=(900, 16)))
    tree, certain = covertree.CoverTree(x), []
    looked = sum(len(i) for i, _, _ in covertree.dual_traversal(tree, tree, covertree.reach_of(0.93), lambda *pair: certain.append(pair)))
    assert looked == 0 and certain
    links, root = covertree.linked(x, None, 0.93, np.ones(900, int), None)
    assert (links == 899).all() and (root == 0).all()


def integers(d):
    import pyarrow.parquet as pq

    t = pq.read_table(f"{d}/embeddings.parquet")
    return np.array(t["vec_id"]), np.floor(1024 * covertree.to_matrix(t["embedding"]))


def test_no_query_reads_its_lists_to_the_end_on_the_given_table():
    ids, x = integers("/root/testdata/sf0.1")
    asked = np.flatnonzero(ids % 100 == 0)
    lists = topk.SortedLists(ids, x)
    found = lists.search(x[asked], 10, ids[asked])
    assert max(share for _, _, share in found) < 0.99
    scores = x[asked] @ x.T
    scores[np.arange(len(asked)), asked] = -np.inf
    for (hits, score, _), row in zip(found, scores):
        want = np.lexsort((ids, -row))[:10]
        assert hits.tolist() == ids[want].tolist() and score.tolist() == row[want].tolist()
    # a bar from another block: fewer hits, less to read
    bar = np.array([score[0] + 1 for _, score, _ in found])
    again = lists.search(x[asked], 10, ids[asked], bar)
    assert all(len(hits) == 0 for hits, _, _ in again)
    assert np.mean([s for _, _, s in again]) < np.mean([s for _, _, s in found])


def test_groups_of_near_vectors_let_lists_end_early():
    rng = np.random.default_rng(2)
    x = np.floor(1024 * np.vstack([rng.normal(size=16) + 0.05 * rng.normal(size=(40, 16)), 0.3 * rng.normal(size=(4000, 16))]))
    (hits, score, share), = topk.SortedLists(np.arange(len(x)), x).search(x[:1], 10, np.zeros(1, int))
    assert hits.max() < 40 and share < 0.8 and score.tolist() == sorted(score, reverse=True)


def test_top_k_over_many_blocks_ties_and_repeats(spark):
    rng = np.random.default_rng(7)
    x = rng.integers(-3, 4, (300, 5))
    x[250:] = x[:50]
    rows = [(int(i) if i < 290 else 7, [float(v) / 1024 for v in row], 1) for i, row in enumerate(x)]
    v = topk.integer_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, rank int"))
    got = {}
    for r in topk.top_k(v, v.where("vec_id % 50 = 0"), 6, 32, 4).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((r["score"], r["vec_id"]))
    ids = np.array([r[0] for r in rows])
    for q in range(0, 290, 50):
        s = x @ x[q]
        order = [i for i in np.lexsort((ids, -s)) if ids[i] != q][:6]
        assert got[q] == [(int(s[i]), int(ids[i])) for i in order]

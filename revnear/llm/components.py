"""Connected components over edges too many for one machine."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnear.plans.shared import materialise


def connected_components(edges: DataFrame, tag: str = "components") -> DataFrame:
    """(a, b) long edges to (node, component): component is the smallest node reachable.

    Only nodes with an edge to another node appear. Alternates the large-star and small-star rewirings; every
    round is written to the shared folder, and only a count and a checksum come to the driver.
    Nulls and self-loops are ignored; repeated edges count once.
    """
    e = materialise(
        edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), tag
    )
    seen = None
    while True:
        now = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == seen or not now[0]:
            return e.select(F.col("u").alias("node"), F.col("v").alias("component"))
        seen = now
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        small = small.unionByName(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        e = materialise(small, tag)


#: Edges of a forest that one task takes at most.
IN_ONE_TASK = 1_000_000


def forest_of(batches):
    """Batches of edges (a, b) to stars (node, component) of the same components: component is the smallest node."""
    parent: dict[int, int] = {}

    def top(x: int) -> int:
        root = x
        while (up := parent.setdefault(root, root)) != root:
            root = up
        while parent[x] != root:
            parent[x], x = root, parent[x]
        return root

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            if a is not None and b is not None and (x := top(a)) != (y := top(b)):
                parent[max(x, y)] = min(x, y)
    node = [x for x, up in parent.items() if up != x]
    yield pa.RecordBatch.from_arrays([pa.array(node, pa.int64()), pa.array(map(top, node), pa.int64())], ["a", "b"])


def contracted_components(edges: DataFrame, most: int = IN_ONE_TASK) -> DataFrame:
    """`connected_components`, after each task has cut its edges down to a forest: what is left goes to one task, if it is
    no more than `most` edges, or through the rounds. The smallest nodes have no row of their own in the first case."""
    stars = materialise(edges.select("a", "b").mapInArrow(forest_of, "a long, b long"), "forest")
    if stars.count() > most:
        return connected_components(stars)
    stars = stars.repartition(1).mapInArrow(forest_of, "a long, b long")
    return materialise(stars.select(F.col("a").alias("node"), F.col("b").alias("component")), "components")


def spanning_forest(adjacent: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of a boolean adjacency matrix: (children, root of each), roots being the first node of each component."""
    n = len(adjacent)
    free = np.ones(n, dtype=bool)
    child, root = [], []
    for s in range(n):
        if not free[s]:
            continue
        free[s] = False
        frontier = np.array([s])
        while len(frontier):
            found = np.flatnonzero(adjacent[frontier].any(axis=0) & free)
            free[found] = False
            child.append(found)
            root.append(np.full(len(found), s))
            frontier = found
    none = np.zeros(0, dtype=np.int64)
    return np.concatenate(child or [none]), np.concatenate(root or [none])

"""Operator 4: near-duplicates of embeddings by dual traversal of cover trees.

Vectors are scaled to length one, where cosine >= C is distance <= sqrt(2 - 2C). Equal vectors of a label form one class;
the classes of a label and a vector length are the root of a tree.

Upper levels are tables. A node of more than BLOCK classes gets centres: its own centre first, then again and again the
vector of a sample that is farthest from all centres so far, up to FAN. Each class goes to its nearest centre; the node's
covering radius is the distance of its farthest class, and the next round cuts the children that are still too big. What
distance can't cut (vectors of one direction) is cut by hash. The traversal of two trees at once is a join: pairs of nodes,
a round for each level, become the pairs of their children. A pair whose centres are farther apart than the threshold and
both radii is dropped; a pair that is certain to be near throughout counts without a look at its vectors; the other pairs
of leaves are meetings. A class goes to a meeting only if its distance from the other leaf's centre allows a partner.

Lower levels are in memory: a meeting (2 * BLOCK classes at most) builds a cover tree of each side, nested levels whose
radii halve, and goes down both at once by the same rules. Pairs left at the leaves are decided by the cosine in double
precision. A meeting gives each class's number of links and a spanning forest, never the pairs.

Cost: vectors in groups cost rows in proportion to the groups; where a label's vectors have no structure (all far apart, at
about the same distance), no bound separates upper nodes, and each class is compared with all of its label, in products of
matrices. Any exact method by distances has that limit.

Edge cases: vectors that are null, of length zero, or hold a null or non-finite component, and those with a null label or a
null vec_id, link with nothing (the latter have a null component); vectors of different lengths don't link; equal vectors
link with each other; repeated vec_ids are separate vectors in n_links and one node in components; an empty table gives an
empty result. Extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from revnear.llm.components import connected_components
from revnear.plans.shared import load, materialise

COSINE = 0.93
#: Classes of a leaf of the upper levels at most.
BLOCK = 8_192
#: Children of a node of the upper levels at most.
FAN = 64
#: Classes that one task deals to centres, about.
DEALT = 50_000
#: Added to every bound, so rounding can't drop a pair before the exact test or take one for certain.
SLACK = 1e-9
#: Products of two matrices have so many entries at most; pairs of nodes are gathered in smaller portions.
STRIP, GATHER = 1 << 20, 1 << 15


class CoverTree:
    """Levels of centres: level 0 has radius 2, each next half of it; every point is within the radius of its centre.

    levels[i] holds (index of the point at each node, parent node in level i - 1), numbered in the order of the parents;
    owners[i] is the node of each point, radii[i] the covering radius of each node. The last level has each point alone.
    """

    def __init__(self, x: np.ndarray, least: float = 0.05):
        self.x, n = x, len(x)
        node, radius = np.zeros(n, np.int64), 1.0
        self.levels, self.owners = [(np.zeros(min(n, 1), np.int64),) * 2], [node]
        while radius >= least and len(self.levels[-1][0]) < n:
            node = self.descend(node, radius)
            radius /= 2
        if len(self.levels[-1][0]) < n:
            order = np.argsort(node, kind="stable")
            self.levels.append((order, node[order]))
            self.owners.append(np.argsort(order))
        self.radii, self.spans = [], []
        for d, (centres, _) in enumerate(self.levels):
            own = self.owners[d]
            r = np.zeros(len(centres))
            if n:
                np.maximum.at(r, own, np.sqrt(((x - x[centres[own]]) ** 2).sum(1)))
            self.radii.append(r)
            below = self.levels[d + 1][1] if d + 1 < len(self.levels) else np.arange(len(centres))
            self.spans.append(np.r_[0, np.cumsum(np.bincount(below, minlength=len(centres)))])

    def descend(self, node: np.ndarray, radius: float) -> np.ndarray:
        """Add a level; the node of each point in it. A node of one point stays as it is."""
        first = self.levels[-1][0]
        order, counts = np.argsort(node, kind="stable"), np.bincount(node)
        ends = np.cumsum(counts)
        alone = np.flatnonzero(counts == 1)
        centres, parents, members = [], [], []
        for parent in np.flatnonzero(counts > 1).tolist():
            group = order[ends[parent] - counts[parent] : ends[parent]]
            # the parent's own point stays a centre: levels are nested
            for c, inside in cover(self.x, np.r_[first[parent], group[group != first[parent]]], radius):
                centres.append(c)
                parents.append(parent)
                members.append(inside)
        above = np.r_[np.array(parents, np.int64), alone]
        at = np.r_[np.array(centres, np.int64), first[alone]]
        by_parent = np.argsort(above, kind="stable")
        rank = np.argsort(by_parent)
        new = np.zeros(len(node), np.int64)
        if members:
            new[np.concatenate(members)] = np.repeat(rank[: len(members)], [len(m) for m in members])
        new[first[alone]] = rank[len(members) :]
        self.levels.append((at[by_parent], above[by_parent]))
        self.owners.append(new)
        return new

    def children(self, level: int, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First child and number of children of nodes; at the last level a node is its own child."""
        if level + 1 >= len(self.levels):
            return nodes, np.ones(len(nodes), np.int64)
        span = self.spans[level]
        return span[nodes], span[nodes + 1] - span[nodes]


def cover(x: np.ndarray, todo: np.ndarray, radius: float, strip: int = 1024) -> list[tuple[int, np.ndarray]]:
    """Greedy centres within todo, each with its points: each point goes to the first centre within the radius."""
    least = 1 - radius * radius / 2
    centres, owner = np.zeros(0, np.int64), np.zeros(len(todo), np.int64)
    for k in range(0, len(todo), strip):
        some = np.arange(k, min(k + strip, len(todo)))
        if len(centres):
            near = x[todo[some]] @ x[centres].T >= least
            met = near.any(1)
            owner[some[met]] = near[met].argmax(1)
            some = some[~met]
        if not len(some):
            continue
        near = x[todo[some]] @ x[todo[some]].T >= least
        np.fill_diagonal(near, True)
        if near.sum() == len(some):  # nobody is near anybody: each is a centre
            owner[some] = len(centres) + np.arange(len(some))
            centres = np.r_[centres, todo[some]]
            continue
        free, new = np.ones(len(some), bool), []
        for i in range(len(some)):
            if free[i]:
                own = near[i] & free
                owner[some[own]] = len(centres) + len(new)
                free[own] = False
                new.append(todo[some[i]])
        centres = np.r_[centres, np.array(new, np.int64)]
    order = np.argsort(owner, kind="stable")
    groups = np.split(todo[order], np.cumsum(np.bincount(owner))[:-1])
    return list(zip(centres.tolist(), groups))


def dual_traversal(a: CoverTree, b: CoverTree, distance: float, sure: Callable | None = None) -> Iterator[tuple[np.ndarray, ...]]:
    """(i, j, cosine) of point pairs that no bound excludes; with a is b, each pair once and no point with itself.

    A pair of nodes that is near throughout goes to sure(level of a, nodes of a, level of b, nodes of b) and no deeper.
    With a is b, a level keeps i <= j; that loses nothing, as nodes are numbered in the order of their parents.
    """
    last_a, last_b, same = len(a.levels) - 1, len(b.levels) - 1, a is b

    def kept(d: int, i: np.ndarray, j: np.ndarray, dot: np.ndarray):
        la, lb = min(d, last_a), min(d, last_b)
        wide = a.radii[la][i] + b.radii[lb][j]
        gap = np.sqrt(np.maximum(0, 2 - 2 * dot))
        keep = gap <= distance + wide + SLACK
        if same:
            keep &= i <= j
        if sure is not None and d < max(last_a, last_b):
            whole = keep & (gap + wide <= distance - SLACK)
            if whole.any():
                sure(la, i[whole], lb, j[whole])
                keep &= ~whole
        return i[keep], j[keep], dot[keep]

    def below(d: int, i: np.ndarray, j: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        """What is left of the pairs of children of node pairs of level d, in portions."""
        la, lb = min(d, last_a), min(d, last_b)
        ca, cb = a.levels[min(d + 1, last_a)][0], b.levels[min(d + 1, last_b)][0]
        (fa, na), (fb, nb) = a.children(la, i), b.children(lb, j)
        each = na * nb
        for k in np.flatnonzero(each > GATHER // 8).tolist():
            right = np.arange(fb[k], fb[k] + nb[k])
            rows = max(1, STRIP // len(right))
            for s in range(fa[k], fa[k] + na[k], rows):
                left = np.arange(s, min(s + rows, fa[k] + na[k]))
                dot = a.x[ca[left]] @ b.x[cb[right]].T
                reach = distance + SLACK + a.radii[min(d + 1, last_a)][left][:, None] + b.radii[min(d + 1, last_b)][right]
                p, q = np.nonzero(dot >= 1 - reach * reach / 2 - SLACK)
                yield kept(d + 1, left[p], right[q], dot[p, q])
        few = np.flatnonzero(each <= GATHER // 8)
        for own in np.split(few, np.flatnonzero(np.diff(np.cumsum(each[few]) // GATHER)) + 1):
            times = each[own]
            pair = np.repeat(own, times)
            within = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
            p, q = fa[pair] + within // nb[pair], fb[pair] + within % nb[pair]
            yield kept(d + 1, p, q, np.einsum("ij,ij->i", a.x[ca[p]], b.x[cb[q]]))

    def walk(d: int, i: np.ndarray, j: np.ndarray, dot: np.ndarray):
        if not len(i):
            return
        if d == max(last_a, last_b):
            i, j = a.levels[last_a][0][i], b.levels[last_b][0][j]
            keep = i != j if same else np.ones(len(i), bool)
            yield i[keep], j[keep], dot[keep]
            return
        for portion in below(d, i, j):
            yield from walk(d + 1, *portion)

    if len(a.x) and len(b.x):
        root = np.zeros(1, np.int64)
        yield from walk(0, root, root, np.einsum("ij,ij->i", a.x[a.levels[0][0]], b.x[b.levels[0][0]]))


class Groups:
    """Components of points, joined by arrays of links."""

    def __init__(self, n: int):
        self.root = np.arange(n)

    def join(self, u: np.ndarray, v: np.ndarray) -> None:
        while True:
            u, v = self.root[u], self.root[v]
            open_ = u != v
            if not open_.any():
                return
            u, v = u[open_], v[open_]
            np.minimum.at(self.root, np.maximum(u, v), np.minimum(u, v))
            while (self.root[self.root] != self.root).any():
                self.root = self.root[self.root]


def linked(x: np.ndarray, y: np.ndarray | None, cosine: float, wx: np.ndarray, wy: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Of unit vectors x and y (None: x among themselves) with weights: the weight that each row links with, rows of x
    before those of y, and a component of each row."""
    a = CoverTree(x)
    b, w = (a, wx) if y is None else (CoverTree(y), wy)
    links, shift = np.zeros(len(x) + (0 if y is None else len(y)), np.int64), 0 if y is None else len(x)
    groups = Groups(len(links))
    members = {}

    def inside(tree: CoverTree, level: int, node: int) -> np.ndarray:
        key = (tree is a, level)
        if key not in members:
            own = tree.owners[level]
            members[key] = np.argsort(own, kind="stable"), np.r_[0, np.cumsum(np.bincount(own))]
        order, start = members[key]
        return order[start[node] : start[node + 1]]

    def certain(la: int, i: np.ndarray, lb: int, j: np.ndarray) -> None:
        for p, q in zip(i.tolist(), j.tolist()):
            left, right = inside(a, la, p), inside(b, lb, q)
            if a is b and p == q:
                links[left] += wx[left].sum() - wx[left]
            else:
                links[left] += w[right].sum()
                links[right + shift] += wx[left].sum()
            groups.join(np.r_[left, right + shift], np.full(len(left) + len(right), left[0]))

    for i, j, dot in dual_traversal(a, b, reach_of(cosine), certain):
        edge = np.flatnonzero(np.abs(dot - cosine) <= SLACK)
        dot[edge] = np.einsum("ij,ij->i", a.x[i[edge]], b.x[j[edge]])
        right = dot >= cosine
        i, j = i[right], j[right]
        np.add.at(links, i, w[j])
        np.add.at(links, j + shift, wx[i])
        groups.join(i, j + shift)
    return links, groups.root


def near_pairs(x: np.ndarray, y: np.ndarray | None, cosine: float) -> tuple[np.ndarray, np.ndarray]:
    """The pairs of rows of unit vectors x and y (None: of x) that link; for few rows."""
    a = CoverTree(x)
    parts = [(i[dot >= cosine], j[dot >= cosine]) for i, j, dot in dual_traversal(a, a if y is None else CoverTree(y), reach_of(cosine))]
    i, j = (np.concatenate([np.zeros(0, np.int64), *(p[k] for p in parts)]) for k in (0, 1))
    return (np.minimum(i, j), np.maximum(i, j)) if y is None else (i, j)


def reach_of(cosine: float) -> float:
    return math.sqrt(max(0.0, 2 - 2 * cosine))


def unit(vectors: np.ndarray) -> np.ndarray:
    vectors = vectors / np.abs(vectors).max(1, initial=0, keepdims=True)  # no component's square overflows
    return vectors / np.sqrt(np.einsum("ij,ij->i", vectors, vectors))[:, None]


def usable(vector: str = "embedding") -> Column:
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    v = F.col(vector)
    return F.coalesce(~F.exists(v, bad) & F.exists(v, lambda x: x != 0), F.lit(False))


def to_matrix(column) -> np.ndarray:
    flat = column.values if isinstance(column, pa.ListArray) else column.combine_chunks().values
    return flat.to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)


TREE = ["label", "dim"]


def spread_centres(sample: np.ndarray, most: int, least: float = 1e-3) -> np.ndarray:
    """Rows of the sample: the first, then each time the farthest from all chosen, up to `most` rows."""
    chosen, near = [0], sample @ sample[0]
    while len(chosen) < most and 2 - 2 * near.min() > least * least:
        chosen.append(int(near.argmin()))
        near = np.maximum(near, sample @ sample[chosen[-1]])
    return sample[chosen]


def upper_levels(classes: DataFrame, block: int, fan: int = FAN) -> tuple[DataFrame, DataFrame, int]:
    """(classes with their leaf, nodes, depth). Node "" is the root; a child's name is its parent's and ".number"."""
    label = classes.schema["label"].dataType.simpleString()
    names = [f.name for f in classes.schema.fields]
    tree = f"label {label}, dim int, node string"
    nothing = F.lit(None).cast("array<double>")
    totals = [F.count("*").alias("n"), F.sum("copies").alias("weight"), F.min("rep").alias("least")]
    open_ = classes.withColumn("node", F.lit(""))
    nodes = open_.groupBy(*TREE, "node").agg(*totals, F.max_by("v", "h").cast("array<double>").alias("far")).withColumn("parent", F.lit(None).cast("string")).withColumn("centre", nothing).withColumn("radius", F.lit(2.0))
    nodes = materialise(nodes, "nodes")
    found, done, depth = nodes, None, 0

    def choose(batches):
        for batch in batches:
            rows = []
            for r in batch.to_pylist():
                given = [*([r["centre"]] if r["centre"] else []), r["far"], *r["sample"]]
                centres = spread_centres(unit(np.array(given, np.float64)), r["fan"])
                if len(centres) < 2:  # one direction: equal centres, dealt by hash
                    centres = np.repeat(centres, r["fan"], axis=0)
                rows += [(r["label"], r["dim"], r["node"], i, c.tolist()) for i, c in enumerate(centres)]
            columns = list(zip(*rows)) if rows else [[]] * 5
            kinds = [batch.schema.field("label").type, pa.int32(), pa.string(), pa.int32(), pa.list_(pa.float64())]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], [*TREE, "node", "i", "centre"])

    def deal(points: pa.Table, centres: pa.Table) -> pa.Table:
        order = np.argsort(centres["i"].to_numpy())
        c = to_matrix(centres["centre"])[order]
        if not len(points):
            return points.append_column("child", pa.array([], pa.int32())).append_column("away", pa.array([], pa.float64()))
        x = unit(to_matrix(points["v"]))
        if len(c) > 1 and (c == c[0]).all():
            child = np.mod(points["h"].to_numpy() >> 8, len(c))
            dot = x @ c[0]
        else:
            dots = x @ c.T
            child, dot = dots.argmax(1), dots.max(1)
        away = np.sqrt(np.maximum(0, 2 - 2 * dot))
        return points.append_column("child", pa.array(child, pa.int32())).append_column("away", pa.array(away))

    while True:
        big = nodes.where(F.col("n") > block).select(*TREE, "node", "n", "centre", "far")
        big = big.withColumn("fan", F.least(F.lit(fan), F.greatest(F.lit(4), F.ceil(2 * F.col("n") / block))).cast("int"))
        if big.isEmpty():
            break
        depth += 1
        rest = open_.join(big.select(*TREE, "node"), [*TREE, "node"], "left_anti").select(*names, "node")
        done = rest if done is None else done.unionByName(rest)
        salts = F.ceil(F.col("n") / DEALT)
        todo = open_.select(*names, "node").join(big.select(*TREE, "node", "fan", salts.alias("salts")), [*TREE, "node"])
        # a hash threshold leaves some 8 * fan rows of a node; the farthest class and the own centre make at least two
        chance = F.pmod(F.col("h"), F.lit(1 << 53)) * (F.col("n") / float(1 << 53)) < 8 * F.col("fan")
        few = open_.select(*TREE, "node", "h", "v").join(big.select(*TREE, "node", "fan", "n"), [*TREE, "node"]).where(chance)
        sample = few.groupBy(*TREE, "node").agg(F.collect_list("v").alias("sample"))
        asked = big.join(sample, [*TREE, "node"], "left").select(*TREE, "node", "fan", "centre", "far", F.coalesce(F.col("sample").cast("array<array<double>>"), F.array()).alias("sample"))
        centres = materialise(asked.mapInArrow(choose, f"{tree}, i int, centre array<double>"), "centres")
        salted = centres.join(big.select(*TREE, "node", salts.alias("salts")), [*TREE, "node"])
        salted = salted.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts") - 1)))
        todo = todo.withColumn("salt", F.pmod(F.col("h"), F.col("salts"))).drop("fan", "salts")
        keys = [*TREE, "node", "salt"]
        kind = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in todo.schema.fields) + ", child int, away double"
        dealt = todo.groupBy(*keys).cogroup(salted.select(*keys, "i", "centre").groupBy(*keys)).applyInArrow(deal, kind)
        dealt = dealt.withColumn("parent", F.col("node")).withColumn("node", F.concat_ws(".", "node", F.col("child").cast("string")))
        open_ = materialise(dealt.select(*names, "node", "parent", "child", "away"), "dealt")
        new = open_.groupBy(*TREE, "node", "parent", F.col("child").alias("i")).agg(*totals, F.max("away").alias("radius"), F.max_by("v", "away").alias("far"))
        new = new.join(centres.withColumnRenamed("node", "parent"), [*TREE, "parent", "i"])
        new = new.select(*[c for c in found.columns if c != "far"], F.col("far").cast("array<double>").alias("far"))
        nodes = materialise(new, "nodes")
        found = found.unionByName(nodes)
    rest = open_.select(*names, "node")
    return (rest if done is None else done.unionByName(rest)), found.drop("far"), depth


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def meetings(nodes: DataFrame, depth: int, block: int, reach: float) -> tuple[DataFrame, DataFrame]:
    """(pairs of leaves that may hold links, pairs of nodes that are near throughout), each pair once: label, dim, a, b."""
    nodes = nodes.withColumn("leaf", F.col("n") <= block)
    pairs = nodes.where("parent IS NULL").select(*TREE, F.col("node").alias("a"), F.col("node").alias("b"))
    if not depth:
        return pairs, pairs.limit(0)
    down = nodes.where("parent IS NOT NULL").select(*TREE, F.col("parent").alias("up"), F.col("node").alias("to"), "centre", "radius", "leaf")
    down = down.unionByName(nodes.where("leaf").select(*TREE, F.col("node").alias("up"), F.col("node").alias("to"), "centre", "radius", "leaf"))
    down = materialise(down, "steps")
    near = None
    for level in range(depth):
        one, other = (down.select(*TREE, *[F.col(c).alias(f"{c}_{s}") for c in ("up", "to", "centre", "radius", "leaf")]) for s in "ab")
        met = pairs.withColumnRenamed("a", "up_a").join(one, [*TREE, "up_a"])
        met = met.withColumnRenamed("b", "up_b").join(other, [*TREE, "up_b"]).where("up_a <> up_b OR to_a <= to_b")
        gap = F.when(F.col("to_a") == F.col("to_b"), 0.0).otherwise(F.sqrt(F.greatest(F.lit(0.0), 2 - 2 * dot(F.col("centre_a"), F.col("centre_b")))))
        wide = F.col("radius_a") + F.col("radius_b")
        # a root that is a leaf has no centre and only itself to meet
        met = met.withColumn("gap", F.coalesce(gap, F.lit(0.0))).withColumn("wide", wide).where(F.col("gap") <= reach + F.col("wide") + SLACK)
        met = met.select(*TREE, F.col("to_a").alias("a"), F.col("to_b").alias("b"), (F.col("gap") + F.col("wide") <= reach - SLACK).alias("sure"))
        met = materialise(met, "pairs")
        whole = met.where("sure").drop("sure")
        near = whole if near is None else near.unionByName(whole)
        pairs = met.where("NOT sure").drop("sure")
    return pairs, near


def near_duplicates(vectors: DataFrame, cosine: float = COSINE, block: int = BLOCK) -> DataFrame:
    """vec_id, embedding, label to vec_id, n_links, component_id, kept."""
    kind = vectors.schema["embedding"].dataType.simpleString()
    kind = kind if kind in ("array<float>", "array<double>") else "array<double>"
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "label", F.col("embedding").cast(kind).alias("v"))
    good = usable("v") & F.col("label").isNotNull() & F.col("vec_id").isNotNull()
    classes = v.where(good).groupBy("label", "v").agg(F.count("*").alias("copies"), F.min("vec_id").alias("rep"))
    # a class is known by its smallest vec_id and a hash, as a vec_id may stand for several vectors
    classes = materialise(classes.select("label", F.size("v").alias("dim"), "v", "copies", "rep", F.xxhash64("rep", "v").alias("h")), "classes")
    reach = reach_of(cosine)
    placed, nodes, depth = upper_levels(classes, block)
    pairs, near = meetings(nodes, depth, block, reach)
    leaf = nodes.select(*TREE, "node", "centre", "radius")
    if depth:
        other = lambda own, side: pairs.join(leaf.withColumnRenamed("node", side), [*TREE, side]).withColumnRenamed(own, "node")
        scale = F.array_max(F.transform("v", lambda x: F.abs(x).cast("double")))
        size = F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + (x / F.col("scale")) * (x / F.col("scale"))))
        rows = materialise(placed.withColumn("scale", scale).withColumn("size", size), "placed")
        cos = dot(F.transform("v", lambda x: x / F.col("scale")), F.col("centre")) / F.col("size")
        may = F.col("centre").isNull() | (F.sqrt(F.greatest(F.lit(0.0), 2 - 2 * cos)) <= reach + F.col("radius") + SLACK)
        one = rows.join(other("a", "b"), [*TREE, "node"]).withColumn("a", F.col("node")).where((F.col("a") == F.col("b")) | may)
        two = rows.join(other("b", "a"), [*TREE, "node"]).withColumn("b", F.col("node")).where((F.col("a") != F.col("b")) & may)
        cols = [*TREE, "a", "b", "rep", "h", "copies", "v"]
        met = one.select(F.lit(0).alias("side"), *cols).unionByName(two.select(F.lit(1).alias("side"), *cols))
    else:
        met = placed.select(F.lit(0).alias("side"), *TREE, F.col("node").alias("a"), F.col("node").alias("b"), "rep", "h", "copies", "v")

    def meet(table: pa.Table) -> pa.Table:
        side, same = table["side"].to_numpy(), table["a"][0] == table["b"][0]
        table = table.take(pa.array(np.argsort(side, kind="stable")))
        rep, h, copies, x = table["rep"].to_numpy(), table["h"].to_numpy(), table["copies"].to_numpy(), unit(to_matrix(table["v"]))
        cut = int((side == 0).sum())
        y, wy = (None, None) if same else (x[cut:], copies[cut:])
        links, root = linked(x[:cut], y, cosine, copies[:cut], wy)
        some, child = np.flatnonzero(links), np.flatnonzero(root != np.arange(len(root)))
        none = lambda n: np.full(n, -1)
        return pa.table({
            "rep": np.r_[rep[some], none(len(child))], "h": np.r_[h[some], none(len(child))], "links": np.r_[links[some], none(len(child))],
            "a": np.r_[none(len(some)), rep[child]], "b": np.r_[none(len(some)), rep[root[child]]],
            "edge": np.r_[np.zeros(len(some), bool), np.ones(len(child), bool)],
        })

    found = materialise(met.groupBy(*TREE, "a", "b").applyInArrow(meet, "rep long, h long, links long, a long, b long, edge boolean"), "met")
    edges, links = found.where("edge").select("a", "b"), found.where("NOT edge").select("rep", "h", "links")
    if depth and not near.isEmpty():
        more, joined = certain_links(placed, nodes, near, depth)
        edges, links = edges.unionByName(joined), links.unionByName(more)
    stars = connected_components(edges)
    links = links.groupBy("rep", "h").agg(F.sum("links").alias("links"))
    whole = classes.join(links, ["rep", "h"], "left").join(stars, F.col("rep") == F.col("node"), "left")
    whole = whole.select(F.col("label").alias("l"), F.col("v").alias("w"), (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n"), F.coalesce("component", "rep").alias("c"))
    key = F.when(good, F.xxhash64("label", "v"))
    out = v.withColumn("k", key).join(whole.withColumn("q", F.xxhash64("l", "w")), (F.col("k") == F.col("q")) & (F.col("label") == F.col("l")) & (F.col("v") == F.col("w")), "left")
    component = F.coalesce("c", "vec_id")
    return out.select("vec_id", F.coalesce("n", F.lit(0)).alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"))


def certain_links(placed: DataFrame, nodes: DataFrame, near: DataFrame, depth: int) -> tuple[DataFrame, DataFrame]:
    """Links (rep, h, links) and edges (a, b) of pairs of nodes that are near throughout, without their pairs of classes."""
    near = materialise(near, "near")
    about = nodes.select(*TREE, "node", "weight", "least")
    both = near.unionByName(near.where("a <> b").select(*TREE, F.col("b").alias("a"), F.col("a").alias("b")))
    sums = both.join(about.withColumnRenamed("node", "b"), [*TREE, "b"]).groupBy(*TREE, "a").agg(F.sum("weight").alias("gain"), F.max(F.col("a") == F.col("b")).alias("own"))
    sums = materialise(sums.withColumnRenamed("a", "up").join(about.withColumnRenamed("node", "up").select(*TREE, "up", "least"), [*TREE, "up"]), "sums")
    steps = F.size(F.split("node", r"\.")) - 1
    above = F.transform(F.sequence(F.lit(0), steps), lambda i: F.array_join(F.slice(F.split("node", r"\."), 1, i + 1), "."))
    rows = placed.select(*TREE, "rep", "h", "copies", F.explode(above).alias("up")).join(sums, [*TREE, "up"])
    links = rows.select("rep", "h", (F.col("gain") - F.when(F.col("own"), F.col("copies")).otherwise(0)).alias("links"))
    across = near.where("a <> b").join(about.select(*TREE, F.col("node").alias("a"), F.col("least").alias("p")), [*TREE, "a"])
    across = across.join(about.select(*TREE, F.col("node").alias("b"), F.col("least").alias("q")), [*TREE, "b"])
    edges = rows.select(F.col("rep").alias("a"), F.col("least").alias("b")).unionByName(across.select(F.col("p").alias("a"), F.col("q").alias("b")))
    return links, edges


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(load(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))

"""Operator 5: exact top-k inner products by sequential access to sorted lists, without random access.

For each dimension the candidates of a block stand in a list sorted by their component; each entry carries the vector's
length. A query reads a list from the end that its sign prefers, and never looks a candidate up. What has been read of a
candidate is its partial score; the rest adds, and takes away, at most the length of the rest of the vector times that of
the query's rest, and adds at most what the lists' last values give. Candidates whose upper bound is below the k-th best
lower bound are out for good. All lists are read in steps until few candidates are left; then in smaller steps, each list
until none of those few is missing in it, so their scores are known in full.

Queries and candidates meet in blocks of bounded size, so nothing that grows with the data is broadcast or collected. The
first block gives each query k scores; the k-th of them is the bar for all other blocks, where most queries stop early and
give no row at all. A ranking of what was found gives the result.

Vectors of many independent dimensions are the hard case for this method: a candidate's last entries come late, so most of
the lists are read where something is to be found (measured in the README).

Edge cases: vectors that are null or hold a null or non-finite component take no part, neither do vectors of another
length than the query; ties go to the smaller vec_id; repeated vec_ids are separate candidates, and a query is not its
own candidate under any row of its vec_id; null vec_ids take no part; an empty table gives an empty result. Extra
columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revnear.plans.shared import load, materialise

SCALE = 1024
K = 10
EVERY = 100
CANDIDATES = 8_192
QUERIES = 512
#: Queries whose bounds are worked out together.
BATCH = 128
#: Shares of the lists that have been read after each step.
READS = (0.5, 0.625, 0.75, 0.875, 1.0)
#: So many times k candidates are few.
FEW = 12
#: Steps in which whole lists would be read for those.
STEPS = 32


class SortedLists:
    """A block of integer vectors (n, d) as one sorted list for each dimension, read from either end.

    Bounds of all candidates for many queries are products of matrices that hold what has been read and nothing else.
    Scores are sums of integers below 2^53 and so are exact.
    """

    def __init__(self, ids: np.ndarray, x: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids = ids[order]
        x = x[order].astype(np.float64)
        self.n = len(x)
        up = np.argsort(x, axis=0, kind="stable")
        #: Reading order from the top (columns 0 to d) and from the end (d to 2d): candidates and their values.
        self.entries = np.hstack([up[::-1], up])
        self.values = np.take_along_axis(np.hstack([x, x]), self.entries, axis=0)
        self.length2 = np.einsum("ij,ij->i", x, x)

    def read(self, depth: int) -> tuple[np.ndarray, np.ndarray]:
        """(value, 0 where not read; whether read), each (n, 2d), after reading `depth` entries of each list."""
        value, seen = np.zeros(self.entries.shape), np.zeros(self.entries.shape, bool)
        np.put_along_axis(value, self.entries[:depth], self.values[:depth], axis=0)
        np.put_along_axis(seen, self.entries[:depth], True, axis=0)
        return value, seen

    def search(self, queries: np.ndarray, k: int, own: np.ndarray, bar: np.ndarray | None = None) -> list[tuple[np.ndarray, np.ndarray, float]]:
        """For each query (ids, scores) of its k best, bar at least, and the share of its lists that was read.

        own: the id that a query must not find.
        """
        q = queries.astype(np.float64)
        bar = np.full(len(q), -np.inf) if bar is None else bar.astype(np.float64)
        sides = np.hstack([np.maximum(q, 0), np.minimum(q, 0)])
        out: list = [None] * len(q)
        open_ = np.arange(len(q))
        for share in READS:
            depth = max(1, min(self.n, int(np.ceil(self.n * share))))
            value, seen = self.read(depth)
            squares, unread, bound = value * value, 1.0 - seen, np.where(seen, value, self.values[depth - 1])
            later = []
            for some in np.split(open_, range(BATCH, len(open_), BATCH)):
                s = sides[some]
                score = s @ value.T
                rest = np.sqrt((s * s) @ unread.T * np.maximum(0, self.length2 - (s != 0) @ squares.T)) * (1 + 1e-9)
                upper, lower = np.minimum(s @ bound.T, score + rest), score - rest
                at = np.searchsorted(self.ids, own[some])
                for i in np.flatnonzero(self.ids[np.minimum(at, self.n - 1)] == own[some]):
                    self_ = slice(at[i], np.searchsorted(self.ids, own[some[i]], "right"))
                    upper[i, self_] = lower[i, self_] = -np.inf
                if self.n > k:
                    bar[some] = np.maximum(bar[some], np.partition(lower, self.n - k, axis=1)[:, self.n - k])
                alive = (upper >= bar[some, None]) & (upper > -np.inf)
                few = (alive.sum(1) <= FEW * k) | (depth == self.n)
                for i in np.flatnonzero(few):
                    left = np.flatnonzero(alive[i])
                    out[some[i]] = self.resolve(s[i], left, depth, score[i, left], seen[left], squares[left], bar[some[i]], k)
                later.append(some[~few])
            open_ = np.concatenate(later)
            if not len(open_):
                break
        return out

    def resolve(self, side, left, depth, score, seen, squares, bar, k) -> tuple[np.ndarray, np.ndarray, float]:
        """Read on in the lists where one of the candidates left hasn't come, until what remains is known in full."""
        lists = np.flatnonzero(side)
        weight, seen = side[lists], seen[:, lists]
        rest_q, rest2 = ~seen @ (weight * weight), self.length2[left] - squares[:, lists].sum(1)
        place = np.full(self.n, -1)
        place[left] = np.arange(len(left))
        read, alive = np.full(len(lists), depth), np.ones(len(left), bool)
        step = max(1, -(-self.n // STEPS))
        while True:
            rest = np.sqrt(np.maximum(0, rest_q) * np.maximum(0, rest2)) * (1 + 1e-9)
            rest[seen.all(1)] = 0
            if len(left) > k:
                bar = max(bar, np.partition(np.where(alive, score - rest, -np.inf), len(left) - k)[len(left) - k])
            alive &= score + np.minimum(rest, ~seen @ (weight * self.values[depth - 1, lists])) >= bar
            on = np.flatnonzero((~seen[alive]).any(0))
            if not len(on):
                break
            entries = self.entries[depth : depth + step, lists[on]]
            at, which = np.nonzero(place[entries] >= 0)
            who, what = place[entries[at, which]], self.values[depth + at, lists[on[which]]]
            score += np.bincount(who, what * weight[on[which]], len(left))
            rest_q -= np.bincount(who, weight[on[which]] ** 2, len(left))
            rest2 -= np.bincount(who, what * what, len(left))
            seen[who, on[which]] = True
            depth = min(self.n, depth + step)
            read[on] = depth
        found = left[alive]
        best = np.lexsort((self.ids[found], -score[alive]))[:k]
        return self.ids[found][best], score[alive][best].astype(np.int64), float(read.sum()) / max(1, self.n * len(lists))


def integer_vectors(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    """vec_id, v (array<long>), dim of the vectors that take part."""
    v = F.col("embedding").cast("array<double>")
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    ok = F.coalesce(~F.exists(v, bad), F.lit(False)) & F.col("vec_id").isNotNull()
    return vectors.where(ok).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform(v, lambda x: F.floor(x * scale)).alias("v"), F.size(v).alias("dim"))


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K, candidates: int = CANDIDATES, per_block: int = QUERIES) -> DataFrame:
    """vectors and queries (vec_id, v, dim) to query_id, rank, vec_id, score."""
    blocks = lambda df, n, name: df.groupBy("dim").agg(F.ceil(F.count("*") / n).alias(name))
    plan = blocks(queries, per_block, "q_blocks").join(blocks(vectors, candidates, "c_blocks"), "dim")
    plan = materialise(plan, "blocks")  # a row for each vector length
    h = F.xxhash64("vec_id", F.lit(1))
    each = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    asked = queries.join(plan, "dim").withColumn("qb", F.pmod(h, "q_blocks")).withColumn("cb", each("c_blocks"))
    given = vectors.join(plan, "dim").withColumn("cb", F.pmod(h, "c_blocks")).withColumn("qb", each("q_blocks"))
    cols = ["dim", "qb", "cb", "vec_id", "v"]
    none = F.lit(None).cast("long")

    def meet(table: pa.Table) -> pa.Table:
        asks = table["asks"].to_numpy()
        ids = table["vec_id"].to_numpy()
        x = table["v"].combine_chunks().values.to_numpy().reshape(len(ids), -1)
        out: dict[str, list] = {"query_id": [], "vec_id": [], "score": []}
        if asks.any() and not asks.all():
            bar = table["bar"].to_numpy().astype(np.float64)[asks]
            lists = SortedLists(ids[~asks], x[~asks])
            found = lists.search(x[asks], k, ids[asks], np.where(np.isnan(bar), -np.inf, bar))
            for qid, (hits, score, _) in zip(ids[asks].tolist(), found):
                out["query_id"] += [qid] * len(hits)
                out["vec_id"] += hits.tolist()
                out["score"] += score.tolist()
        return pa.table({name: pa.array(values, pa.int64()) for name, values in out.items()})

    def met(asked: DataFrame, given: DataFrame) -> DataFrame:
        both = asked.select(F.lit(True).alias("asks"), *cols, "bar").unionByName(given.select(F.lit(False).alias("asks"), *cols, none.alias("bar")))
        return both.groupBy("dim", "qb", "cb").applyInArrow(meet, "query_id long, vec_id long, score long")

    first = materialise(met(asked.where("cb = 0").withColumn("bar", none), given.where("cb = 0")), "first-block")
    bars = ranked(first).where(F.col("rank") == k).select(F.col("query_id").alias("vec_id"), F.col("score").alias("bar"))
    later = met(asked.where("cb > 0").join(bars, "vec_id", "left"), given.where("cb > 0"))
    return ranked(first.unionByName(later)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def ranked(found: DataFrame) -> DataFrame:
    return found.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = materialise(integer_vectors(load(spark, sf_dir, "embeddings", "vec_id", "embedding")), "integers")
    return top_k(vectors, vectors.where(F.col("vec_id") % EVERY == 0))


SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(1024::DOUBLE * x::DOUBLE)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v)
), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM r WHERE rank <= 10
"""

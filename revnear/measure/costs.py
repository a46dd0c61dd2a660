"""Measures over the replay's cost rows (see revnear.replay.spark.COSTS)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from revnear.geom.kernels import covered_k_times
from revnear.replay.run import HalfPlanes
from revnear.replay.tree import PageTree, Trace, best_first, descend

#: Candidates expected on uniform data, over k |U| / |F|: least and most.
EXPECTED = {"sextant": (6.0, 6.0), "window_trim": (1.0, 6.0), "disjoint_cover": (1.0, 3.1), "hull_fence": (1.0, 6.0), "exact_zone": (1.0, 1.0), "arc_wedge": (1.0, 3.1)}


def io_cost(costs: DataFrame, frames: int = 0) -> DataFrame:
    """Mean page reads per query by method, k, phase and tree, with subtotals; under a buffer of so many frames."""
    whole = costs.groupBy("qid", "method", "k", "phase", "tree").agg(F.sum(f"misses_{frames}").alias("io"))
    return whole.rollup("method", "k", "phase", "tree").agg((F.sum("io") / F.count_distinct("qid")).alias("io"), F.grouping_id().alias("depth"))


def per_query(costs: DataFrame) -> DataFrame:
    """One row for each site, method and k."""
    return costs.groupBy("qid", "method", "k").agg(
        F.sum("accesses").alias("accesses"), F.sum("pages").alias("pages"), F.sum("misses_100").alias("misses_100"),
        *[F.max(c).alias(c) for c in ("members", "candidates", "answers", "filter_calls")],
        F.max(F.col("filter_ms") + F.col("verify_ms")).alias("cpu_ms"),
    )


def buffer_curve(costs: DataFrame) -> DataFrame:
    """Mean misses per query for each buffer size."""
    names = [c for c in costs.columns if c.startswith("misses_")]
    each = costs.groupBy("qid", "method", "k").agg(*[F.sum(c).alias(c) for c in names])
    long = each.unpivot(["qid", "method", "k"], names, "frames", "misses")
    frames = F.regexp_extract("frames", r"\d+", 0).cast("int").alias("frames")
    return long.groupBy("method", "k", frames).agg(F.avg("misses").alias("misses"))


def penalised_totals(costs: DataFrame, penalties=(10.0, 0.1)) -> DataFrame:
    """CPU and page reads at a price for each: mean milliseconds per query."""
    price = F.explode(F.array(*map(F.lit, penalties))).alias("penalty_ms")
    each = per_query(costs).select("qid", "method", "k", "cpu_ms", "accesses", price)
    return each.groupBy("method", "k", "penalty_ms").agg(F.avg("cpu_ms").alias("cpu_ms"), F.avg("accesses").alias("io"), F.avg(F.col("cpu_ms") + F.col("accesses") * F.col("penalty_ms")).alias("total_ms"))


def candidate_ratio(costs: DataFrame, n_users: int, n_facilities: int) -> DataFrame:
    """Candidates over k |U| / |F|, beside what is expected on uniform data."""
    model = costs.sparkSession.createDataFrame([(m, *v) for m, v in EXPECTED.items()], "method string, least double, most double")
    ratio = F.avg("candidates") / (F.col("k") * n_users / n_facilities)
    return per_query(costs).groupBy("method", "k").agg(ratio.alias("ratio"), F.avg("members").alias("members"), F.avg("answers").alias("answers"), F.avg("filter_calls").alias("filter_calls")).join(F.broadcast(model), "method", "left")


def floor_gap(costs: DataFrame) -> DataFrame:
    """Page reads of each method over those of the floor, by tree."""
    each = costs.groupBy("qid", "method", "k", "tree").agg(F.sum("accesses").alias("io"))
    floor = each.where("method = 'io_floor'").select("qid", "k", "tree", F.col("io").alias("floor"))
    gap = each.where("method <> 'io_floor'").join(floor, ["qid", "k", "tree"])
    return gap.groupBy("method", "k", "tree").agg(F.avg("io").alias("io"), F.avg("floor").alias("floor"), F.avg(F.col("io") - F.col("floor")).alias("gap"))


def rank_methods(costs: DataFrame, band: float = 0.05) -> DataFrame:
    """Ranks with ties: values within a band of each other (on a log scale) share a rank."""
    each = per_query(costs).groupBy("method", "k").agg(F.avg("accesses").alias("io_no_buffer"), F.avg("misses_100").alias("io_buffer_100"), F.avg("cpu_ms").alias("cpu_ms"))
    long = each.unpivot(["method", "k"], ["io_no_buffer", "io_buffer_100", "cpu_ms"], "criterion", "value")
    step = F.floor(F.log(F.greatest("value", F.lit(1e-6))) / F.log(F.lit(1 + band)))
    return long.withColumn("rank", F.dense_rank().over(Window.partitionBy("criterion", "k").orderBy(step)))


POWER = ("nodes_cover_only", "nodes_window_only", "points_cover_only", "points_window_only")


def filter_power(facilities: PageTree, users: PageTree, site, k: int) -> dict[str, int]:
    """Entries that one half-plane test filters and the other does not. window_trim runs over both trees and decides what
    is opened and what joins the members; at each entry that it meets, both tests see the same members."""
    count = dict.fromkeys(POWER, 0)
    s = HalfPlanes(k, [-(1 << 26)] * 2 + [1 << 26] * 2, cover=False, keep_all=False)

    def tally(kind, by_cover, by_window):
        count[f"{kind}_cover_only"] += int((by_cover & ~by_window).sum())
        count[f"{kind}_window_only"] += int((by_window & ~by_cover).sum())

    def out_box(box):
        by_window = bool(s.out_box(box))
        tally("nodes", np.array([covered_k_times(box, s.g, k)], bool), np.array([by_window]))
        return by_window

    def both(p):
        by_window = s.window_points(p)
        tally("points", (2 * (p @ s.g.T) > (s.g * s.g).sum(1)[None, :]).sum(1) >= k, by_window)

    def on_point(_, g):
        both(g[None, :])
        if g.any():
            s.add(g)

    best_first(facilities, site, out_box, on_point, Trace(), "filter", "F")
    found = descend(users, site, out_box, Trace(), "filter", "U")
    both(users.xy[found] - np.array(site, np.int64))
    return count

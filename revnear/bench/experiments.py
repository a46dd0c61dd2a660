"""The experiments, re-expressed on the given tables. Each gives a DataFrame of the measures it compares."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnear.measure import costs as C
from revnear.model.adapters import fixture, points
from revnear.replay.run import METHODS
from revnear.replay.spark import costs, tree
from revnear.replay.tree import fanout_for

SITES = 10


def measured(spark: SparkSession, sf_dir: str, name: str, sites: int = SITES, **options) -> DataFrame:
    own = {k: options.pop(k) for k in ("facilities", "users") if k in options}
    u, f, s = fixture(spark, sf_dir, name, sites, **own)
    return costs(u, f, s, **options)


def tagged(frames: list[tuple[str, object, DataFrame]]) -> DataFrame:
    out = None
    for name, value, df in frames:
        df = df.withColumn(name, F.lit(value))
        out = df if out is None else out.unionByName(df)
    return out


def e01_penalty(spark, sf_dir):
    five = ("sextant", "window_trim", "disjoint_cover", "hull_fence", "exact_zone")
    return C.penalised_totals(measured(spark, sf_dir, "embedding", methods=five))


def e02_filter_power(spark, sf_dir, name="orders", ks=(1, 2, 5, 10), sites=SITES):
    """Nodes and points that one half-plane test filters and the other doesn't, on the same members, over whole runs of
    window_trim."""
    u, f, s = fixture(spark, sf_dir, name, sites)
    ft, ut = tree(f), tree(u)

    def run(batches):
        for pdf in batches:
            rows = [{"qid": q.qid, "k": k, **C.filter_power(ft, ut, (q.qx, q.qy), k)} for q in pdf.itertuples() for k in ks]
            yield pd.DataFrame(rows, columns=["qid", "k", *C.POWER])

    each = s.select("qid", "qx", "qy").repartition(4).mapInPandas(run, "qid long, k int, " + ", ".join(f"{c} long" for c in C.POWER))
    return each.groupBy("k").agg(*[F.avg(c).alias(c) for c in C.POWER])


def e03_ablation(spark, sf_dir):
    four = ("window_trim", "cover_only", "keepall_only", "disjoint_cover")
    return C.per_query(measured(spark, sf_dir, "orders", 4, methods=four, ks=(2, 5, 10))).groupBy("method", "k").agg(F.avg("accesses").alias("io"), F.avg("cpu_ms").alias("cpu_ms"), F.avg("members").alias("members"))


def e04_distribution(spark, sf_dir, name="events", cells=16):
    p = points(spark, sf_dir, name)
    box = p.agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1"))
    at = lambda v, a, b: F.least(F.floor((F.col(v) - F.col(a)) * cells / (F.col(b) - F.col(a) + 1)), F.lit(cells - 1)).cast("int")
    return p.join(F.broadcast(box)).groupBy(at("x", "x0", "x1").alias("cx"), at("y", "y0", "y1").alias("cy")).agg(F.count("*").alias("n"))


def e05_buffer(spark, sf_dir):
    return C.buffer_curve(measured(spark, sf_dir, "lineitem", 4, ks=(25,), methods=("sextant", "disjoint_cover", "hull_fence", "exact_zone", "arc_wedge")))


def e06_floor(spark, sf_dir):
    quick = ("sextant", "disjoint_cover", "hull_fence", "exact_zone", "arc_wedge")
    sets = [("r", r, C.floor_gap(measured(spark, sf_dir, "lineitem", 3, methods=quick, floor=True, users=c))) for r, c in ((1, "TRUE"), (16, "(x / 4 + y / 20000) % 16 = 0"), (0, "FALSE"))]
    return tagged(sets)


def k_sweep(spark, sf_dir, name, ks=(1, 5, 10, 25), mono=False, methods=METHODS, sites=3):
    each = measured(spark, sf_dir, name, sites, ks=ks, mono=mono, methods=methods)
    return each.groupBy("method", "k", "phase", "tree").agg(F.avg("accesses").alias("io"), F.avg("candidates").alias("candidates"), F.avg(F.when(F.col("phase") == "filter", F.col("filter_ms")).otherwise(F.col("verify_ms"))).alias("cpu_ms"))


QUICK = ("sextant", "disjoint_cover", "hull_fence", "exact_zone", "arc_wedge")


def e07_k_io(spark, sf_dir):
    return tagged([("data", n, k_sweep(spark, sf_dir, n, methods=QUICK)) for n in ("events", "documents", "embedding")])


def e08_k_cpu(spark, sf_dir):
    return k_sweep(spark, sf_dir, "orders").groupBy("method", "k", "phase").agg(F.avg("cpu_ms").alias("cpu_ms"))


def e09_size(spark, sf_dir):
    sizes = [("r", r, k_sweep_thin(spark, sf_dir, r)) for r in (16, 4, 1)]
    return tagged(sizes)


def k_sweep_thin(spark, sf_dir, r):
    each = measured(spark, sf_dir, "orders", 4, methods=QUICK, facilities=f"id % {2 * r} = 0", users=f"id % {2 * r} = 1")
    return C.per_query(each).groupBy("method", "k").agg(F.avg("accesses").alias("io"), F.avg("cpu_ms").alias("cpu_ms"))


def e10_vary_users(spark, sf_dir):
    return tagged([("r", r, C.per_query(measured(spark, sf_dir, "lineitem", 3, methods=QUICK, users=f"(x / 4 + y / 20000) % {r} = 0")).groupBy("method").agg(F.avg("accesses").alias("io"), F.avg("cpu_ms").alias("cpu_ms"))) for r in (1, 4, 16)])


def e11_vary_facilities(spark, sf_dir):
    return tagged([("r", r, C.per_query(measured(spark, sf_dir, "lineitem", 3, methods=QUICK, facilities=f"id % {r} = 0")).groupBy("method").agg(F.avg("accesses").alias("io"), F.avg("cpu_ms").alias("cpu_ms"))) for r in (1, 4, 16)])


def e12_mono(spark, sf_dir):
    return k_sweep(spark, sf_dir, "events", ks=(1, 10), mono=True)


def e13_large_k(spark, sf_dir):
    return k_sweep(spark, sf_dir, "orders", ks=(25, 50, 100, 200), methods=("sextant", "disjoint_cover", "exact_zone", "arc_wedge"), sites=2)


def e14_counters(spark, sf_dir):
    n = 1  # both halves are of the same size
    return C.candidate_ratio(measured(spark, sf_dir, "orders", 20, methods=QUICK), n, n)


def e15_ranks(spark, sf_dir):
    return C.rank_methods(measured(spark, sf_dir, "orders", 4, ks=(10, 25), methods=("sextant", "window_trim", "disjoint_cover", "hull_fence", "exact_zone", "arc_wedge")))


def e16_moderate_size(spark, sf_dir):
    return tagged([("r", r, k_sweep_thin(spark, sf_dir, r)) for r in (4, 2, 1)])


def e17_page_size(spark, sf_dir):
    return tagged([("fanout", f, C.per_query(measured(spark, sf_dir, "orders", 4, methods=QUICK, fanout=f)).groupBy("method").agg(F.avg("accesses").alias("io"))) for f in (fanout_for(2048), fanout_for(4096), fanout_for(8192))])


EXPERIMENTS = {n: f for n, f in list(globals().items()) if n[0] == "e" and n[1:3].isdigit()}

"""Registered queries against their SQL on the smallest tables, and the experiments' trends."""

import os
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

from revnear.bench import catalogue
from revnear.bench import experiments as X

DIR = "/root/testdata/sf0.001"
SOME = ["bi_arc_wedge_orders", "bi_exact_zone_part", "bi_disjoint_cover_market", "bi_arc_wedge_foreign", "mono_sextant_documents", "replay_arc_wedge_events", "influence", "site_gain_loss", "sextant_bounds_orders", "points_lineitem", "points_events", "page_stats_orders", "page_directory_invariants", "e04_distribution", "stream_sliding"]


def rows(cursor):
    names = [d[0] for d in cursor.description]
    order = sorted(range(len(names)), key=names.__getitem__)
    return [names[i] for i in order], sorted(str(tuple(r[i] for i in order)) for r in cursor.fetchall())


@pytest.mark.parametrize("name", SOME)
def test_sql_agrees(spark, name):
    c = duckdb.connect()
    for p in Path(DIR).glob("*.parquet"):
        c.execute(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    df = catalogue.QUERIES[name](spark, DIR)
    names = sorted(df.columns)
    assert (names, sorted(str(tuple(r)) for r in df.select(*names).collect())) == rows(c.execute(catalogue.ORACLE_SQL[name]))


def test_index_reads_a_box_by_blocks(spark, tmp_path):
    from revnear.index.pack import build_index, in_box, open_index, write_index
    from revnear.model.adapters import points

    p = points(spark, DIR, "orders")
    write_index(*build_index(p, 16), str(tmp_path), per_block=8)
    box = (0, -(10**7), 10**7, 10**7)
    got = in_box(*open_index(spark, str(tmp_path)), box).count()
    assert got == p.where(f"x BETWEEN {box[0]} AND {box[2]} AND y BETWEEN {box[1]} AND {box[3]}").count() > 0


def test_trends(spark):
    power = X.e02_filter_power(spark, DIR, ks=(1, 5)).collect()
    assert all(r["nodes_cover_only"] + r["points_cover_only"] >= r["nodes_window_only"] + r["points_window_only"] for r in power)
    ratio = {r["method"]: r["ratio"] for r in X.e14_counters(spark, DIR).collect()}
    assert ratio["exact_zone"] <= ratio["disjoint_cover"] <= ratio["arc_wedge"] <= ratio["sextant"]
    curve = {(r["method"], r["frames"]): r["misses"] for r in X.e05_buffer(spark, DIR).collect()}
    assert curve["sextant", 1] >= curve["sextant", 100] == curve["sextant", 1000]


def test_workers_need_nothing_but_the_driver_path(tmp_path):
    """Queries run from any folder, without PYTHONPATH: no function imports the package late, on a worker."""
    code = """
import sys; sys.path.insert(0, sys.argv[1])
import __spark_entry__
from pyspark.sql import SparkSession
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
for name in ("bi_hull_fence_events", "e02_filter_power", "replay_exact_zone_events"):
    assert __spark_entry__.queries()[name](s, sys.argv[2]).count() > 0
"""
    root = Path(__file__).resolve().parents[1]
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    subprocess.run([sys.executable, "-c", code, str(root), DIR], cwd=tmp_path, env=env, check=True, timeout=300)

"""Bulk packing of points into pages: one range shuffle by Morton key, then counts, never a global window."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from revnear.geom.lattice import morton
from revnear.plans.shared import materialise
from revnear.replay.tree import FANOUT

OFFSET = 1 << 26


def positions(points: DataFrame) -> DataFrame:
    """points plus pos, their place in Morton order."""
    key = morton(F.col("x") + OFFSET, F.col("y") + OFFSET)
    rows = points.withColumn("zkey", key).repartitionByRange("zkey", "id").sortWithinPartitions("zkey", "id")
    rows = materialise(rows.withColumn("at", F.monotonically_increasing_id()), "sorted")
    part = F.shiftrightunsigned("at", 33)
    counts = rows.groupBy(part.alias("part")).agg(F.count("*").alias("n"))  # a row for each partition
    past = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("part", F.coalesce(F.sum("n").over(past), F.lit(0)).alias("base"))
    rows = rows.withColumn("part", part).join(F.broadcast(base), "part")
    return rows.withColumn("pos", F.col("base") + F.col("at").bitwiseAND(F.lit((1 << 33) - 1))).drop("part", "base", "at")


def build_index(points: DataFrame, fanout: int = FANOUT) -> tuple[DataFrame, DataFrame]:
    """(pages, page_rows): the directory of all levels, leaves at level 0, and the points with their page and slot."""
    rows = materialise(positions(points), "positions")
    page_rows = rows.select(F.floor(F.col("pos") / fanout).alias("page_id"), F.pmod("pos", F.lit(fanout)).cast("int").alias("slot"), "id", "x", "y")
    box = [F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax")]
    level = rows.select(F.col("pos").alias("page_id"), F.col("x").alias("xmin"), F.col("y").alias("ymin"), F.col("x").alias("xmax"), F.col("y").alias("ymax"), F.lit(1).cast("long").alias("n_points"))
    made, n, depth = [], rows.count(), 0
    while n > 1 or not made:
        level = level.groupBy(F.floor(F.col("page_id") / fanout).alias("page_id")).agg(*box, F.count("*").cast("int").alias("n_children"), F.sum("n_points").alias("n_points"))
        level = materialise(level, "pages")
        made.append(level.withColumn("level", F.lit(depth)).withColumn("parent_id", F.floor(F.col("page_id") / fanout)))
        level, n, depth = level.drop("n_children"), -(-n // fanout), depth + 1
        if n == 0:
            break
    pages = reduce(DataFrame.unionByName, made)
    return pages.select("level", "page_id", "parent_id", "xmin", "ymin", "xmax", "ymax", "n_children", "n_points"), page_rows


def write_index(pages: DataFrame, page_rows: DataFrame, path: str, per_block: int = 1 << 14) -> None:
    """Directory and leaves as Parquet; leaves lie in blocks, so a box reads only the blocks that it meets."""
    pages.write.mode("overwrite").parquet(f"{path}/pages")
    block = F.floor(F.col("page_id") / per_block).cast("int")
    rows = page_rows.withColumn("block", block).repartitionByRange("block", "page_id").sortWithinPartitions("block", "page_id", "slot")
    rows.write.mode("overwrite").partitionBy("block").parquet(f"{path}/page_rows")


def open_index(spark, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/pages"), spark.read.parquet(f"{path}/page_rows")


def in_box(pages: DataFrame, page_rows: DataFrame, box) -> DataFrame:
    """Points of a box: leaf pages by their rectangles first, then their rows."""
    xmin, ymin, xmax, ymax = map(int, box)
    hit = pages.where("level = 0").where((F.col("xmin") <= xmax) & (F.col("xmax") >= xmin) & (F.col("ymin") <= ymax) & (F.col("ymax") >= ymin))
    rows = page_rows.join(hit.select("page_id"), "page_id", "left_semi")
    return rows.where(F.col("x").between(xmin, xmax) & F.col("y").between(ymin, ymax))

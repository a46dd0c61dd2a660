"""Answers per site and time window over a stream of users; the batch form gives the same rows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnear.plans.shared import new_path


def capture(events: DataFrame, sites_with_radius: DataFrame) -> DataFrame:
    """Events within a site's reach (r2); the sites are a checked small set."""
    e = events.join(F.broadcast(sites_with_radius))
    dx, dy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    return e.where(dx * dx + dy * dy <= F.col("r2"))


def windowed(captured: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = captured.withWatermark("ts", "1 hour") if captured.isStreaming else captured
    return out.groupBy(w.alias("w"), "qid").agg(F.count("*").alias("n"), F.sum("weight").alias("w_sum")).select(F.col("w.start").alias("start"), "qid", "n", "w_sum")


def sessions(captured: DataFrame, gap: str) -> DataFrame:
    """Bursts of captures of each site: a session ends where nothing comes for the gap."""
    out = captured.withWatermark("ts", "1 hour") if captured.isStreaming else captured
    out = out.groupBy(F.session_window("ts", gap).alias("w"), "qid").agg(F.count("*").alias("n"), F.sum("weight").alias("w_sum"))
    return out.select(F.col("w.start").alias("start"), "qid", "n", "w_sum")


def run_once(stream: DataFrame, spark: SparkSession) -> DataFrame:
    """Run a stream over what there is, in complete mode, into a table."""
    name = f"s{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", new_path(spark, "stream")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)

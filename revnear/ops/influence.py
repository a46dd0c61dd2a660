"""Influence of sites, comparison of sites and reports over answers (qid, uid, d2, closer)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def influence(answers: DataFrame, users: DataFrame, sites: DataFrame) -> DataFrame:
    """Per site: users captured, their weight, mean distance; sites without answers keep a row."""
    w = answers.join(users.select(F.col("id").alias("uid"), "weight"), "uid")
    n = w.groupBy("qid").agg(F.count("*").alias("n"), F.sum("weight").alias("w"), F.sum("d2").alias("d2_sum"))
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return sites.select("qid").join(n, "qid", "left").select("qid", zero("n"), zero("w"), zero("d2_sum"))


def top_sites(found: DataFrame, n: int) -> DataFrame:
    return found.orderBy(F.desc("n"), "qid").limit(n)


def overlap(answers: DataFrame) -> DataFrame:
    """Pairs of sites that share users, by an equality join on the user."""
    a, b = answers.select("uid", F.col("qid").alias("a")), answers.select("uid", F.col("qid").alias("b"))
    return a.join(b, "uid").where("a < b").groupBy("a", "b").agg(F.count("*").alias("shared"))


def k_curve(answers: DataFrame, k: int) -> DataFrame:
    """Answers of each site for every smaller k at once: the count of closer facilities is kept."""
    n = answers.withColumn("k", F.explode(F.sequence(F.col("closer") + 1, F.lit(k).cast("long"))))
    return n.groupBy("qid", "k").agg(F.count("*").alias("n"))


def gain_loss(before: DataFrame, after: DataFrame) -> DataFrame:
    """Answers won and lost between two states."""
    pair = lambda df: df.select("qid", "uid")
    won = pair(after).exceptAll(pair(before)).withColumn("change", F.lit("gain"))
    return won.unionByName(pair(before).exceptAll(pair(after)).withColumn("change", F.lit("loss")))


def captured(users: DataFrame, answers: DataFrame, never: bool = False) -> DataFrame:
    return users.join(answers.select(F.col("uid").alias("id")), "id", "left_anti" if never else "left_semi").select("id", "x", "y")


def nearest_site(answers: DataFrame) -> DataFrame:
    """The closest site of each captured user."""
    return answers.groupBy("uid").agg(F.min(F.struct("d2", "qid")).alias("best")).select("uid", "best.qid", "best.d2")

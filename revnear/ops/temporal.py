"""As-of and interval joins on a key and a time, without range joins and without a task that holds a whole hot key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def bucket_of(ts: Column, seconds: int) -> Column:
    return F.floor(F.unix_micros(ts.cast("timestamp")) / F.lit(seconds * 1_000_000)).cast("long")


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, seconds: int = 86_400) -> DataFrame:
    """left plus `value` and `as_of` of the last row of right with the same key at or before left's time, else null.

    Rows are dealt by key and time bucket, so a hot key is spread over its buckets; what a bucket inherits comes from one
    row for each key and bucket. Of right rows at the same time the largest value counts. Null keys or times match nothing.
    """
    at = F.struct(F.col(ts).alias("as_of"), F.col(value).alias("v"))
    r = right.where(F.col(key).isNotNull() & F.col(ts).isNotNull()).select(key, ts, bucket_of(F.col(ts), seconds).alias("_b"), at.alias("_at"))
    l = left.withColumn("_b", bucket_of(F.col(ts), seconds))
    last = r.groupBy(key, "_b").agg(F.max("_at").alias("_top"))
    wanted = l.select(key, "_b").distinct().join(last, [key, "_b"], "full")
    past = Window.partitionBy(key).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    inherited = wanted.withColumn("_from", F.max("_top").over(past)).select(key, "_b", "_from")
    marks = r.select(key, "_b", ts, "_at", F.lit(0).alias("_side"), F.lit(None).cast(row_type(l)).alias("_row"))
    rows = l.select(key, "_b", ts, F.lit(None).cast(r.schema["_at"].dataType).alias("_at"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"))
    seen = Window.partitionBy(key, "_b").orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = marks.unionByName(rows).withColumn("_near", F.max("_at").over(seen)).where("_side = 1")
    out = found.join(inherited, [key, "_b"], "left").withColumn("_best", F.coalesce("_near", "_from"))
    return out.select("_row.*", F.col("_best.v").alias(value), F.col("_best.as_of").alias("as_of"))


def row_type(df: DataFrame):
    """The type of a whole row of df without the bucket."""
    return df.drop("_b").select(F.struct(*[c for c in df.columns if c != "_b"]).alias("s")).schema["s"].dataType


def interval_join(left: DataFrame, right: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of equal key with right at most so many seconds before left, or at its time; columns l and r.

    An equality join on key and time bucket: each right row goes to its own and the next bucket, and a pair meets in
    left's bucket alone, so none comes twice.
    """
    l = left.select(key, bucket_of(F.col(ts), seconds).alias("_b"), F.struct(*left.columns).alias("l"))
    r = right.select(key, F.explode(F.sequence(bucket_of(F.col(ts), seconds), bucket_of(F.col(ts), seconds) + 1)).alias("_b"), F.struct(*right.columns).alias("r"))
    gap = F.unix_micros(F.col(f"l.{ts}").cast("timestamp")) - F.unix_micros(F.col(f"r.{ts}").cast("timestamp"))
    return l.join(r, [key, "_b"]).where(gap.between(0, seconds * 1_000_000)).select("l", "r")

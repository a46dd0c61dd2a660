"""Operator 1: mix sources to target weights along a time-varying curriculum.

Each source has a weight schedule over training time 0..1, linear between knots. Its integral is the source's share of
the word budget; no source goes beyond `max_repeats` passes over its own words, and the excess goes to the others by
weight. Within a source, documents stand in a fixed pseudo-random order; a document's cumulative word demand, put
through the inverse of the schedule's integral, is its training position. Rows are then range-sorted by position.

Edge cases: null text has size 0; a null source is a source of its own, last in order; documents of size 0 and sources
of total size 0 take nothing; repeated rows are separate documents, next to each other in the order; null doc_id is
ordered first among equals; an empty table gives an empty result. Extra columns are carried along whatever their names,
but for those that the result names itself (MADE), which `mix` replaces; `stage` returns all columns as they were. Names
that start with `_mix_` are reserved.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revnear.llm.text import WORD, word_count
from revnear.plans.shared import load, materialise

CYCLE = (5.0, 2.0, 1.0)
SHARE = 1.5
MAX_REPEATS = 2
#: Early sources fade out and late ones fade in by this share of their weight; the integral stays the weight.
TILT = 0.5
#: Leading hexadecimal digits of the order key that cut a source into separately summed buckets.
BUCKET_DIGITS = 3
MADE = ("source_size", "target", "taken", "positions")


def order_key(doc_id: Column) -> Column:
    return F.md5(F.coalesce(doc_id.cast("string"), F.lit("")))


def schedule(rank: Column) -> Column:
    """Knots (t, w) of the production curriculum for the source of this rank (from 0), of integral 5, 2, 1, repeating."""
    w = F.element_at(F.array(*map(F.lit, CYCLE)), (F.pmod(rank, F.lit(len(CYCLE))) + 1).cast("int"))
    tilt = F.when(F.pmod(rank, F.lit(2)) == 0, F.lit(TILT)).otherwise(F.lit(-TILT))
    knot = lambda t, x: F.struct(F.lit(t).alias("t"), x.alias("w"))
    return F.array(knot(0.0, w * (1 + tilt)), knot(1.0, w * (1 - tilt)))


def source_targets(buckets: DataFrame, knots=schedule, share: float = SHARE, cap: float = MAX_REPEATS) -> DataFrame:
    """One row per source: source, source_size, knots, weight, target. A table as small as the list of sources.

    With sources in order of cap / weight, the level L at which sum(min(cap, L * weight)) is the budget has a closed
    form, so no round of resharing is needed.
    """
    sources = buckets.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    s = sources.withColumn("knots", knots(F.row_number().over(by_name) - 1))
    trapezia = F.aggregate(
        F.sequence(F.lit(1), F.size("knots") - 1),
        F.lit(0.0),
        lambda a, i: a
        + (F.get("knots", i)["t"] - F.get("knots", i - 1)["t"])
        * (F.get("knots", i)["w"] + F.get("knots", i - 1)["w"])
        / 2,
    )
    s = s.withColumn("weight", trapezia).withColumn("most", F.lit(float(cap)) * F.col("source_size"))
    total = F.lit(float(share)) * F.sum("source_size").over(Window.partitionBy())
    by_ratio = Window.orderBy(F.col("most") / F.col("weight"), F.col("source").asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    after = by_ratio.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    s = s.withColumn("level", (total - F.coalesce(F.sum("most").over(before), F.lit(0.0))) / F.sum("weight").over(after))
    # the first source whose cap is above its level sets the level of all that follow
    free = F.min(F.when(F.col("level") * F.col("weight") <= F.col("most"), F.struct(F.col("most") / F.col("weight"), "level")))
    s = s.withColumn("level", free.over(Window.partitionBy())["level"])
    target = F.least("most", F.coalesce(F.col("level") * F.col("weight"), F.col("most")))
    return s.select("source", "source_size", "knots", "weight", target.alias("target"))


def invert(knots: Column, weight: Column, demand: Column) -> Column:
    """The time at which the schedule's integral reaches demand (0..1) of its whole."""
    area = lambda i: (
        (F.get(knots, i)["t"] - F.get(knots, i - 1)["t"]) * (F.get(knots, i)["w"] + F.get(knots, i - 1)["w"]) / 2
    )
    start = F.struct(F.lit(0.0).alias("past"), F.lit(None).cast("double").alias("t"))

    def step(a, i):
        t0, t1 = F.get(knots, i - 1)["t"], F.get(knots, i)["t"]
        w0, w1 = F.get(knots, i - 1)["w"], F.get(knots, i)["w"]
        left = demand * weight - a["past"]
        slope = (w1 - w0) / (t1 - t0)
        root = 2 * left / (w0 + F.sqrt(F.greatest(w0 * w0 + 2 * slope * left, F.lit(0.0))))
        here = a["t"].isNull() & ((left <= area(i)) | (i == F.size(knots) - 1))
        t = F.when(here, F.least(t1, t0 + F.coalesce(root, F.lit(0.0)))).otherwise(a["t"])
        return F.struct((a["past"] + area(i)).alias("past"), t.alias("t"))

    return F.aggregate(F.sequence(F.lit(1), F.size(knots) - 1), start, step)["t"]


def mix(sized: DataFrame, knots=schedule, share: float = SHARE, max_repeats: int = MAX_REPEATS, whole: bool = False, key: str = "doc_id", stats: DataFrame | None = None) -> DataFrame:
    """Rows with source and size (words) to the same rows plus source_size, target, taken, positions.

    positions: the training positions of the row's passes, one for each. Without `whole`, the document at the end of a
    source's share gives just the words still wanted; with it, it comes in whole or not at all by where its middle lies.
    stats: a narrower frame of the same rows (key, source, size), if counting should not read the wide one.
    """
    mark = lambda df: df.withColumn("_mix_key", order_key(F.col(key))).withColumn(
        "_mix_bucket", F.substring("_mix_key", 1, BUCKET_DIGITS)
    )
    carried = [c for c in sized.columns if c not in (key, "source", "size", *MADE)]
    row = F.struct(*[F.col(f"`{c}`") for c in carried]) if carried else F.lit(None)
    rows = mark(sized.select(key, "source", "size", row.alias("_mix_row")))
    buckets = mark((sized if stats is None else stats).select(key, "source", "size")).groupBy("source", "_mix_bucket").agg(F.sum("size").alias("size"))
    buckets = materialise(buckets, "mix-buckets")
    targets = source_targets(buckets, knots, share, max_repeats)
    past = Window.partitionBy("source").orderBy("_mix_bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = buckets.select("source", "_mix_bucket", F.coalesce(F.sum("size").over(past), F.lit(0)).alias("_mix_base"))
    base = base.withColumnRenamed("source", "_mix_source").join(targets, F.col("_mix_source").eqNullSafe(F.col("source"))).drop("source")
    base = base.withColumnRenamed("_mix_bucket", "_mix_b")
    within = Window.partitionBy("source", "_mix_bucket").orderBy("_mix_key", F.col(key), "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.withColumn("_mix_in", F.coalesce(F.sum("size").over(within), F.lit(0)))
    placed = placed.join(base, F.col("source").eqNullSafe(F.col("_mix_source")) & (F.col("_mix_bucket") == F.col("_mix_b")))
    before = F.col("_mix_base") + F.col("_mix_in")
    passes = F.sequence(F.lit(0), F.lit(max_repeats - 1))
    start = lambda p: p * F.col("source_size") + before
    if whole:
        some = lambda p: F.when(start(p) + F.col("size") / 2 < F.col("target"), F.col("size")).otherwise(0)
    else:
        some = lambda p: F.greatest(F.lit(0), F.least("size", F.floor("target") - start(p)))
    parts = F.transform(passes, lambda p: F.struct(some(p).cast("long").alias("words"), start(p).cast("double").alias("start")))
    parts = F.filter(parts, lambda x: x["words"] > 0)
    out = placed.withColumn("_mix_parts", parts)
    taken = F.aggregate("_mix_parts", F.lit(0).cast("long"), lambda a, x: a + x["words"])
    at = F.transform("_mix_parts", lambda x: F.round(invert(F.col("knots"), F.col("weight"), x["start"] / F.col("target")), 6))
    out = out.withColumn("taken", taken).withColumn("positions", at)
    names = [key, "source", "size", *[F.col("_mix_row").getField(c).alias(c) for c in carried], *MADE]
    return out.select(*names)


def training_order(mixed: DataFrame, position: str = "position") -> DataFrame:
    """A row for each pass of each document, range-sorted by training position."""
    rows = mixed.withColumn(position, F.explode("positions")).drop("positions")
    return rows.repartitionByRange(position).sortWithinPartitions(position)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text", "source")
    sized = materialise(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")), "mix-sizes")
    mixed = mix(sized).withColumn("position", F.get("positions", F.lit(0))).withColumn("position_again", F.get("positions", F.lit(1)))
    mixed = mixed.select("doc_id", "size", "source_size", "target", "taken", "position", "position_again")
    return mixed.repartitionByRange(F.col("position").asc_nulls_last(), "doc_id").sortWithinPartitions(F.col("position").asc_nulls_last(), "doc_id")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents in training order, repeated or left out as the mix decides; columns unchanged."""
    stats = materialise(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")), "mix-sizes")
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_mix_doc")
    mixed = mix(docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), whole), whole=True, stats=stats)
    return training_order(mixed.select("_mix_doc", "positions"), "_mix_position").select("_mix_doc.*")


SQL = rf"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '{WORD}')), 0)::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, '')) AS k FROM documents
), src AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS r FROM src),
weighed AS (
  SELECT *, CASE r % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w,
         CASE r % 2 WHEN 0 THEN {TILT}::DOUBLE ELSE -{TILT}::DOUBLE END AS tilt, {float(MAX_REPEATS)}::DOUBLE * source_size AS most FROM ranked
), levels AS (
  SELECT *, ({SHARE}::DOUBLE * (SELECT sum(source_size) FROM src)
    - coalesce(sum(most) OVER (ORDER BY most / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
    / sum(w) OVER (ORDER BY most / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM weighed
), cut AS (SELECT arg_min(level, most / w) AS level FROM levels WHERE level * w <= most),
targets AS (SELECT l.source, l.source_size, l.w, l.tilt, least(l.most, coalesce(cut.level * l.w, l.most)) AS target FROM levels l, cut),
placed AS (
  SELECT s.*, t.source_size, t.target, t.w, t.tilt, (coalesce(sum(s.size) OVER (PARTITION BY s.source ORDER BY s.k, s.doc_id NULLS FIRST, s.size
    ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::BIGINT AS c
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source
), cutup AS (
  SELECT *, greatest(0, least(size, floor(target)::BIGINT - c)) AS t0, greatest(0, least(size, floor(target)::BIGINT - source_size - c)) AS t1,
    c::DOUBLE / target AS u0, (source_size + c)::DOUBLE / target AS u1 FROM placed
)
SELECT doc_id, size, source_size, target, (t0 + t1)::BIGINT AS taken,
  CASE WHEN t0 > 0 THEN round(2 * u0 / ((1 + tilt) + sqrt((1 + tilt) * (1 + tilt) - 4 * tilt * u0)), 6) END AS position,
  CASE WHEN t1 > 0 THEN round(2 * u1 / ((1 + tilt) + sqrt(greatest(0, (1 + tilt) * (1 + tilt) - 4 * tilt * u1))), 6) END AS position_again
FROM cutup
"""

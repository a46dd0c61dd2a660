"""Word counts shared by several operators."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    """Number of words between ASCII white space; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def sampled(key: Column, wanted: int, total: int) -> Column:
    """Whether a row is of a sample of about `wanted` of `total` rows, by 63 bits of the key's hash."""
    return F.xxhash64(key).bitwiseAND(F.lit((1 << 63) - 1)) <= F.lit(threshold(wanted, total))


def threshold(wanted: int, total: int) -> int:
    """The largest 63-bit hash of a sample of about `wanted` of `total` rows; above 0 however many there are."""
    return min((1 << 63) - 1, (wanted << 63) // max(wanted, total, 1))


def sample_key(doc_id: Column, text: Column) -> Column:
    """What a row is sampled by: its id, or where that is null its text, so rows without id don't all share one hash."""
    return F.struct(doc_id.alias("id"), F.when(doc_id.isNull(), text).alias("text"))

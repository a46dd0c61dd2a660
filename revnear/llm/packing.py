"""Operator 8: shortest-pack-first packing over the length histogram.

Documents are tokenised and cut into pieces of at most `SEQUENCE` tokens. Only the histogram of piece lengths (at most
SEQUENCE rows) comes to the driver, where lengths are placed longest first into the pattern with the most room left,
with counts: a pattern that gets fewer pieces than it has copies is split in two. So the work and the result depend on
SEQUENCE alone, never on the number of documents. Pieces are ranked within their length by counts over (part, length),
and the rank gives the sequence and the offset.

Edge cases: a null or empty text is one piece with the end id; repeated rows are separate documents; an empty table
gives an empty result; very long texts give many pieces. Extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revnear.llm.tokens import CACHE_WORDS, encoder, give_back, groups, in_slices, tokenizer_file
from revnear.plans.shared import load, materialise

SEQUENCE = 1024
STAGE_REMEMBERS = 150_000
NAMES = ["start", "length", "ids_crc32", "doc_tokens", "part", "rank_in_part"]


def shortest_pack_first(histogram: dict[int, int], room: int = SEQUENCE) -> list[tuple[int, tuple[int, ...]]]:
    """Length -> count to patterns (copies, lengths in order); each pattern's lengths sum to room at most."""
    open_: dict[int, list[tuple[int, tuple[int, ...]]]] = defaultdict(list)  # by room left
    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left > 0:
            free = max((r for r, p in open_.items() if p and r >= length), default=None)
            if free is None:
                open_[room - length].append((left, (length,)))
                left = 0
                continue
            copies, lengths = open_[free].pop()
            used = min(copies, left)
            if used < copies:
                open_[free].append((copies - used, lengths))
            open_[free - length].append((used, (*lengths, length)))
            left -= used
    merged: dict[tuple[int, ...], int] = defaultdict(int)
    for patterns in open_.values():
        for copies, lengths in patterns:
            merged[lengths] += copies
    return [(c, p) for p, c in sorted(merged.items(), reverse=True)]


def slots(patterns: list[tuple[int, tuple[int, ...]]]) -> pd.DataFrame:
    """(length, first rank, copies, first sequence, offset, total): consecutive ranks of a length go to one slot."""
    rank: dict[int, int] = defaultdict(int)
    rows, sequence = [], 0
    for copies, lengths in patterns:
        offset = 0
        for length in lengths:
            rows.append((length, rank[length], copies, sequence, offset, sum(lengths)))
            rank[length] += copies
            offset += length
        sequence += copies
    names = ["length", "first", "copies", "sequence", "offset", "total"]
    return pd.DataFrame(rows, columns=names, dtype="int64").sort_values(["length", "first"], ignore_index=True)


def pieces(docs: DataFrame, key: list[str], room: int = SEQUENCE, tokenizer: str | None = None, remember: int = CACHE_WORDS) -> DataFrame:
    """key columns, start, length, ids_crc32, doc_tokens, part and rank_in_part (within part and length)."""
    vocabulary = tokenizer or tokenizer_file()
    schema = ", ".join(f"`{k}` {docs.schema[k].dataType.simpleString()}" for k in key)
    schema += ", start long, length long, ids_crc32 long, doc_tokens long, part int, rank_in_part long"

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back()
        encode, part, seen = encoder(vocabulary, remember), TaskContext.get().partitionId(), defaultdict(int)
        for batch in in_slices(batches):
            texts = batch.column("_pack_text").to_pylist()
            rows = []
            for a, b in groups(texts):
                for i, raw in zip(range(a, b), encode(texts[a:b])):
                    n = len(raw) // 4
                    for s in range(0, n, room):
                        length = min(room, n - s)
                        rows.append((i, s, length, zlib.crc32(memoryview(raw)[4 * s : 4 * (s + length)]), n, part, seen[length]))
                        seen[length] += 1
            i, *columns = map(list, zip(*rows)) if rows else [[]] * 7
            yield pa.RecordBatch.from_arrays(
                [batch.column(k).take(pa.array(i, pa.int64())) for k in key]
                + [pa.array(c, pa.int32() if n == "part" else pa.int64()) for n, c in zip(NAMES, columns)],
                [*key, *NAMES],
            )

    return docs.select(*key, F.col("text").cast("string").alias("_pack_text")).mapInArrow(cut, schema)


def pack(docs: DataFrame, key: list[str], room: int = SEQUENCE, tokenizer: str | None = None, remember: int = CACHE_WORDS) -> DataFrame:
    """The pieces of each document with sequence_id, offset and the sequence's filled length."""
    cut = materialise(pieces(docs, key, room, tokenizer, remember), "pieces")
    counts = materialise(cut.groupBy("part", "length").agg(F.count("*").alias("n")), "piece-counts")
    histogram = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    table = slots(shortest_pack_first(histogram, room))
    past = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("part", "length", F.coalesce(F.sum("n").over(past), F.lit(0)).alias("base"))
    lengths = table["length"].to_numpy()
    firsts = table["first"].to_numpy()
    order = {n: (int(np.searchsorted(lengths, n, "left")), int(np.searchsorted(lengths, n, "right"))) for n in histogram}
    copies, sequences, offsets, totals = (table[c].to_numpy() for c in ("copies", "sequence", "offset", "total"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length = batch.column("length").to_numpy()
            rank = batch.column("base").to_numpy() + batch.column("rank_in_part").to_numpy()
            at = np.zeros(len(rank), dtype=np.int64)
            for n in np.unique(length).tolist():
                own, (a, b) = np.flatnonzero(length == n), order[n]
                at[own] = a + np.searchsorted(firsts[a:b], rank[own], "right") - 1
            assert ((rank >= firsts[at]) & (rank < firsts[at] + copies[at])).all()
            kept = [*key, "start", "length", "ids_crc32", "doc_tokens"]
            made = [sequences[at] + rank - firsts[at], offsets[at], totals[at]]
            yield pa.RecordBatch.from_arrays(
                [*map(batch.column, kept), *map(pa.array, made)], [*kept, "sequence_id", "offset", "sequence_tokens"]
            )

    names = ", ".join(f"`{k}` {docs.schema[k].dataType.simpleString()}" for k in key)
    names += ", start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, sequence_tokens long"
    ranked = cut.join(base, ["part", "length"]).select(*key, "start", "length", "ids_crc32", "doc_tokens", "rank_in_part", "base")
    return ranked.mapInArrow(place, names)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(load(spark, sf_dir, "documents", "doc_id", "text"), ["doc_id"])


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Last pipeline stage: where each piece of each document of the mix goes. Workers keep what earlier stages made them
    hold, so this one remembers fewer pieces than the operator by itself."""
    return pack(docs, ["doc_id"], remember=STAGE_REMEMBERS)

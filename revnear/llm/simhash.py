"""Operator 7: SimHash near-duplicates by covering locality-sensitive hashing.

A 64-bit fingerprint is the majority of the XXH64 values (seed 42) of the text's 3-word shingles. Each bit gets a
non-zero vector of RADIUS + 1 bits; for each non-zero vector v, the mask of v holds the bits whose vector has an odd
inner product with v. Up to RADIUS differing bits span too small a space to leave no v orthogonal to all of them, so
each pair within the radius has equal masked values in some of the 2^(RADIUS+1) - 1 tables: nothing is missed.

Only distinct fingerprints are hashed into tables, so groups of copies cost one row. In a bucket, a spanning forest of
the links goes on, never all pairs. A bucket of more than BUCKET fingerprints is cut by blocks of the bits that are
still free: two fingerprints that differ in at most RADIUS of those agree in one of RADIUS + 1 blocks. Each round is
exact and leaves fewer free bits, until a bucket can't hold more than BUCKET distinct values.

Edge cases: null and empty texts have fingerprint zero and link like any other; repeated rows have equal fingerprints;
rows with null doc_id get their fingerprint's component but can't be its representative (null, if there is no other);
an empty table gives an empty result; very long texts are hashed whole, in blocks. Extra columns are ignored by
`near_duplicates` and kept by `stage`; there, rows that repeat a doc_id count as one document.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window
from pyspark.sql import functions as F

from revnear.llm.components import connected_components, spanning_forest
from revnear.plans.shared import load, materialise, small_batches

RADIUS = 3
SHINGLE = 3
SEED = 42
BITS = 64
#: Distinct fingerprints that one bucket compares at most.
BUCKET = 2048


def shingle_hashes(text: str | None, shingle: int) -> np.ndarray:
    """XXH64 values of the text's shingles in their order; fewer words than a shingle are one."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return np.zeros(0, dtype="<u8")
    if len(words) < shingle:
        hashes = [xxhash.xxh64_intdigest(b" ".join(words), SEED)]
    else:
        joined = b" ".join(words)
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        starts = [0, *ends[: len(words) - shingle].tolist()]
        digest = xxhash.xxh64_intdigest
        hashes = [digest(joined[a:b], SEED) for a, b in zip(starts, (ends[shingle - 1 :] - 1).tolist())]
    return np.array(hashes, dtype="<u8")


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """Signed 64-bit fingerprint of a text."""
    return majority(shingle_hashes(text, shingle))


def majority(h: np.ndarray) -> int:
    """Signed 64-bit fingerprint of unsigned hashes."""
    if not len(h):
        return 0
    ones = np.zeros(BITS, dtype=np.int64)
    for k in range(0, len(h), 1 << 16):
        bits = np.unpackbits(h[k : k + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, text: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """docs plus the column _fp."""

    @F.pandas_udf("long")
    def of(texts: pd.Series) -> pd.Series:
        return pd.Series([fingerprint(t if isinstance(t, str) else None, shingle) for t in texts], dtype="int64")

    return docs.withColumn("_fp", of(F.col(text).cast("string")))


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def covering_masks(radius: int = RADIUS, bits: int = BITS) -> list[int]:
    """Unsigned masks such that any two values within the radius agree under one of them."""
    whole = (1 << (radius + 1)) - 1
    return [sum(1 << i for i in range(bits) if ((i % whole + 1) & v).bit_count() % 2) for v in range(1, whole + 1)]


def blocks(free: int, n: int) -> list[int]:
    """The free bits dealt into n masks."""
    places = [i for i in range(BITS) if free >> i & 1]
    return [sum(1 << i for i in places[k::n]) for k in range(n)]


def forest_edges(radius: int):
    """Buckets (arrays fps, reps) to edges a, b that connect what lies within the radius."""

    def run(batches):
        for batch in batches:
            a, b = [], []
            for fps, reps in zip(batch.column("fps"), batch.column("reps")):
                fp, rep = fps.values.to_numpy(), reps.values.to_numpy()
                if len(fp) == 2:
                    if (int(fp[0]) ^ int(fp[1])) & 0xFFFFFFFFFFFFFFFF and ((int(fp[0]) ^ int(fp[1])) & 0xFFFFFFFFFFFFFFFF).bit_count() <= radius:
                        a.append(max(rep))
                        b.append(min(rep))
                    continue
                order = np.argsort(rep, kind="stable")
                fp, rep = fp[order].view(np.uint64), rep[order]
                child, root = spanning_forest(np.bitwise_count(fp[:, None] ^ fp[None, :]) <= radius)
                a.extend(rep[child].tolist())
                b.extend(rep[root].tolist())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return run


def links(classes: DataFrame, radius: int = RADIUS, bucket: int = BUCKET) -> DataFrame:
    """Distinct (fp, rep) to edges (a, b) between representatives whose components are those of all links."""
    spark = classes.sparkSession
    masks = covering_masks(radius)
    tables = F.explode(F.array(*[F.struct(F.lit(v).alias("t"), F.col("fp").bitwiseAND(F.lit(signed(m))).alias("key")) for v, m in enumerate(masks)])).alias("x")
    rows = classes.select("fp", "rep", tables).select("x.t", "x.key", "fp", "rep")
    free = {v: ~m & (1 << 64) - 1 for v, m in enumerate(masks)}
    found = None
    while True:
        sized = rows.withColumn("n", F.count("*").over(Window.partitionBy("t", "key"))).where("n > 1")
        sized = materialise(sized, "buckets")
        light = sized.where(F.col("n") <= bucket).groupBy("t", "key").agg(F.collect_list("fp").alias("fps"), F.collect_list("rep").alias("reps"))
        edges = light.select("fps", "reps").mapInArrow(forest_edges(radius), "a long, b long")
        found = edges if found is None else found.unionByName(edges)
        heavy = sized.where(F.col("n") > bucket)
        if heavy.isEmpty():
            return found
        # deeper tables of the heavy buckets: the old mask and one block of the bits that were free
        deeper = [(t, t * (radius + 1) + j, signed((~f | block) & (1 << 64) - 1), f & ~block) for t, f in free.items() for j, block in enumerate(blocks(f, radius + 1))]
        free = {new: rest for _, new, _, rest in deeper}
        small = spark.createDataFrame([x[:3] for x in deeper], "t int, new int, mask long")  # a row for each table
        rows = heavy.join(F.broadcast(small), "t").select(F.col("new").alias("t"), F.col("fp").bitwiseAND(F.col("mask")).alias("key"), "fp", "rep")


def near_duplicates(prints: DataFrame, key: str = "doc_id", radius: int = RADIUS, confirmed=None) -> DataFrame:
    """(key, _fp) to the same rows plus component_id: the smallest key reachable over links.

    With `confirmed`, rows aren't copies because their fingerprints are near: the pairs (a, b) of keys that the tables
    connect, equal fingerprints included, go to it, and it gives (node, component) of those that hold.
    """
    classes = prints.groupBy(F.col("_fp").alias("fp")).agg(F.min(key).alias("rep"))
    classes = materialise(classes.where("rep IS NOT NULL"), "classes")
    edges = links(classes, radius)
    if confirmed:
        same = prints.select("_fp", F.col(key).alias("a")).join(classes, F.col("_fp") == F.col("fp")).select("a", F.col("rep").alias("b"))
        stars = confirmed(edges.unionByName(same.where("a <> b")))
        return prints.join(stars, F.col(key) == F.col("node"), "left").withColumn("component_id", F.coalesce("component", key)).drop("node", "component")
    stars = connected_components(edges)
    whole = classes.join(stars, F.col("rep") == F.col("node"), "left")
    whole = whole.select("fp", F.coalesce("component", "rep").alias("component_id"))
    return prints.join(whole, F.col("_fp") == F.col("fp"), "left").drop("fp")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    prints = fingerprints(load(spark, sf_dir, "documents", "doc_id", "text")).select("doc_id", "_fp")
    out = near_duplicates(materialise(prints, "prints"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("_fp")), 16, "0").alias("fingerprint"), "component_id")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the document with the smallest doc_id of each component of near copies stays; columns unchanged.

    The tables take fingerprints of five-word shingles, and links are similar sets of them (`jaccard`); fingerprints of
    three words serve the query alone.
    """
    from revnear.llm.jaccard import near_copies

    with small_batches(spark):
        kept = near_copies(docs.select("doc_id", "text")).where(F.col("component_id").isNull() | (F.col("doc_id") == F.col("component_id")))
    kept = materialise(kept.select(F.col("doc_id").alias("_kept")).distinct(), "kept")
    once = F.row_number().over(Window.partitionBy("doc_id").orderBy("doc_id"))
    # joined and numbered by the same column: the texts are dealt once
    stay = docs.where("doc_id IS NOT NULL").join(kept.where("_kept IS NOT NULL").hint("merge"), F.col("doc_id") == F.col("_kept"), "left_semi")
    stay = stay.withColumn("_once", once).where("_once = 1").drop("_once")
    return stay if kept.where("_kept IS NULL").isEmpty() else stay.unionByName(docs.where("doc_id IS NULL"))

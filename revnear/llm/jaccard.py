"""Near copies of documents: equal or similar sets of word shingles, Jaccard similarity SIMILAR at least, exactly.

Documents with the same set of SHINGLE-word shingles form one class; the rest works on one document of each class, its
representative. The covering hash tables of `simhash` find the classes whose fingerprints lie within its radius, and
each of those pairs counts only if its whole sets are similar. Similar sets may lie further apart than that radius, so an
exact join finds the rest, and only pairs that the tables haven't connected are compared there.

In the join all shingles (64-bit XXH64 values) have one order, rare ones first. Two sets of similarity 4/5 share a shingle
among the first n - ceil(4n / 5) + 1 of each, n being its size, and neither is smaller than 4/5 of the other; so only
documents that meet in such a prefix are compared, and each of those pairs by its whole sets. Of the shingles that two
such sets share, the first in this order leaves no more in common than the rest of the shorter remainder; where that is
too little for 4/5, the pair isn't compared. So documents that only share a frequent passage behind shingles of their own
aren't. Which shingles are frequent is taken from a bounded sample: any one order gives the same result, a bad one only
costs time.

Documents that share a prefix shingle lie sorted by size. Each is first compared with its NEAR - 1 followers; where more
share it, the pairs further apart follow in rounds, but only those whose documents aren't in one component yet and whose
sketches (below) let them be similar: at first each document meets NEAR such others, then those that it connects are left
out, and a document that has more to meet goes on where it stopped, with GROWTH times as many. So a big group of near
copies costs rows in proportion to its members, while of unconnected documents that share rare shingles all sketches are
compared, and all sets that these don't tell apart.

Before whole sets are compared, sketches are: of the shingles that fall on each of some places (two or more for each
shingle, up to MOST_PLACES), whether their number is odd. Two sets differ in no fewer shingles than their sketches in
places, so a pair that differs in too many for 4/5 is dropped for sure.

Texts aren't shuffled for any of this: where only some documents are wanted, each task drops the others by a bitmap of
hashed ids, and a join of the small rows that are left is exact.

Edge cases: texts of fewer than SHINGLE words have one shingle, all their words; null and empty texts have none and are
copies of each other; of rows with null ids, copies of others get their component, the rest a null one; rows that repeat
an id with other texts are one node.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnear.llm.components import contracted_components
from revnear.llm.simhash import majority, near_duplicates, shingle_hashes
from revnear.llm.text import sampled
from revnear.llm.tokens import give_back
from revnear.plans.shared import materialise

SHINGLE = 5
#: Similarity of linked documents at least, as a fraction: 0.8.
SIMILAR = (4, 5)
SAMPLE = 10_000
FREQUENT = 200_000
NEAR = 8
GROWTH = 8
#: Bits of a bitmap for each id in it, and at most; a wrong hit only costs the rows that a join drops again.
SPREAD = 16
MOST_BITS = 1 << 28
#: Places of a sketch, powers of two.
LEAST_PLACES, MOST_PLACES = 256, 1 << 15
#: Places that go with each row of a shingle that many documents share, at most.
CARRIED = 1 << 11
CHUNK = 1 << 15


def shingle_set(text) -> np.ndarray:
    """Sorted distinct shingles, unsigned."""
    return np.unique(shingle_hashes(text if isinstance(text, str) else None, SHINGLE))


def similar(common: int, a: int, b: int) -> bool:
    p, q = SIMILAR
    return (p + q) * common >= p * (a + b)


def can_be(m, i, n, j):
    """Whether sets of m and n shingles can be similar if the first they share is number i of one and j of the other."""
    p, q = SIMILAR
    return (p + q) * (1 + np.minimum(m - i - 1, n - j - 1)) >= p * (m + n)


def prefix(n: int) -> int:
    p, q = SIMILAR
    return n - -(-p * n // q) + 1 if n else 0


def hinted(docs: DataFrame, ids: DataFrame):
    """docs with a place in a bitmap, and a function that drops rows of a batch whose doc_id surely isn't one of the ids."""
    bits = 1 << min(max(SPREAD * ids.count() - 1, CHUNK).bit_length(), MOST_BITS.bit_length() - 1)
    place = lambda c: F.xxhash64(c).bitwiseAND(F.lit(bits - 1))

    def packed(key, rows):
        own = np.zeros(CHUNK, np.uint8)
        own[rows.column("at").to_numpy() % CHUNK] = 1
        return pa.table({"chunk": [key[0].as_py()], "bits": [np.packbits(own, bitorder="little").tobytes()]})

    at = ids.select(place(F.col(ids.columns[0])).alias("at")).distinct()
    at = at.withColumn("chunk", F.shiftright("at", CHUNK.bit_length() - 1))
    bitmap = np.zeros(bits // 8, np.uint8)
    for r in at.groupBy("chunk").applyInArrow(packed, "chunk long, bits binary").collect():
        bitmap[r["chunk"] * (CHUNK // 8) :][: CHUNK // 8] = np.frombuffer(r["bits"], np.uint8)

    def keep(batch):
        at = batch.column("_at").to_numpy()
        return batch.filter(pa.array((bitmap[at >> 3] >> (at & 7).astype(np.uint8)) & 1 > 0))

    return docs.select("doc_id", F.col("text").cast("string").alias("text"), place(F.col("doc_id")).alias("_at")).where("doc_id IS NOT NULL"), keep


def sets_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(doc_id, text) to (rep, shingles as bytes) of the wanted ids, and of a few others."""
    rows, keep = hinted(docs, ids)

    def run(batches):
        give_back()
        for batch in map(keep, batches):
            sets = [shingle_set(t).tobytes() for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(sets, pa.binary())], ["rep", "s"])

    return rows.mapInArrow(run, "rep long, s binary")


def frequent(docs: DataFrame, total: int) -> tuple[np.ndarray, np.ndarray]:
    """The frequent shingles of a sample, sorted, and in how many of its documents they stand."""
    some = docs.where(sampled(F.col("doc_id"), SAMPLE, total))

    def run(batches):
        give_back()
        for batch in batches:
            for t in batch.column("text").to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(shingle_set(t).view(np.int64))], ["token"])

    tokens = some.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "token long")
    top = tokens.groupBy("token").count().where("count > 1").orderBy(F.desc("count"), "token").limit(FREQUENT).toPandas()
    top = top.assign(token=top["token"].to_numpy(np.int64).view(np.uint64)).sort_values("token")
    return top["token"].to_numpy(np.uint64), top["count"].to_numpy(np.int64)


def prefixes(docs: DataFrame, reps: DataFrame, often: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """(doc_id, text) to (token, n, i, rep): a row for each shingle of the prefix of each set, i being its place in it;
    of the representatives, and of a few other documents."""
    known, counts = often
    rows, keep = hinted(docs, reps)

    def first(s: np.ndarray) -> np.ndarray:
        if len(known):
            at = np.minimum(np.searchsorted(known, s), len(known) - 1)
            s = s[np.argsort(np.where(known[at] == s, counts[at], 0), kind="stable")]
        return s[: prefix(len(s))]

    def run(batches):
        give_back()
        for batch in map(keep, batches):
            ids = batch.column("doc_id").cast(pa.int64()).to_numpy()
            sets = [shingle_set(t) for t in batch.column("text").to_pylist()]
            heads = [first(s) for s in sets]
            times = np.fromiter(map(len, heads), np.int64, len(heads))
            sizes = np.fromiter(map(len, sets), np.int32, len(sets))
            token = np.concatenate(heads or [np.zeros(0, np.uint64)]).view(np.int64)
            place = np.concatenate([np.arange(k, dtype=np.int32) for k in times] or [np.zeros(0, np.int32)])
            columns = [token, np.repeat(sizes, times), place, np.repeat(ids, times)]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], ["token", "n", "i", "rep"])

    return rows.mapInArrow(run, "token long, n int, i int, rep long")


def whole_runs(batches, names: list[str]):
    """Batches sorted by token, as arrays that never cut the rows of a token."""
    held: list[list[np.ndarray]] = []
    for batch in batches:
        own = [batch.column(c).to_numpy(zero_copy_only=False) for c in names]
        if not len(own[0]):
            continue
        cut = np.searchsorted(own[0], own[0][-1])
        if cut or (held and held[-1][0][-1] != own[0][0]):
            head = [*held, [x[:cut] for x in own]]
            yield [np.concatenate(x) for x in zip(*head)]
            held = []
        held.append([x[cut:] for x in own])
    if held:
        yield [np.concatenate(x) for x in zip(*held)]


def neighbours(near: int):
    """Sorted (token, n, rep, i) to pairs (a, b), and the rows of tokens that more than `near` documents share: each with
    its place among them, and the first place that is left to meet."""
    p, q = SIMILAR

    def run(batches):
        give_back()
        for token, n, rep, at in whole_runs(batches, ["token", "n", "rep", "i"]):
            once = np.r_[True, (token[1:] != token[:-1]) | (n[1:] != n[:-1]) | (rep[1:] != rep[:-1]) | (at[1:] != at[:-1])]
            token, n, rep, at = token[once], n[once].astype(np.int64), rep[once], at[once].astype(np.int64)
            pairs = [np.zeros((0, 2), np.int64)]
            for d in range(1, min(near, len(token))):
                i = np.flatnonzero((token[d:] == token[:-d]) & (q * n[:-d] >= p * n[d:]) & (rep[d:] != rep[:-d]) & can_be(n[:-d], at[:-d], n[d:], at[d:]))
                pairs.append(np.stack([np.minimum(rep[i], rep[i + d]), np.maximum(rep[i], rep[i + d])], axis=1))
            a, b = np.unique(np.concatenate(pairs), axis=0).T
            start = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
            sizes = np.diff(np.r_[start, len(token)])
            hot = np.repeat(sizes > near, sizes)
            place = (np.arange(len(token)) - np.repeat(start, sizes))[hot]
            yield met_rows(a, b, token[hot], n[hot], at[hot], rep[hot], place, place + near)

    return run


MET = "a long, b long, token long, n long, i long, place long, seen long, hot boolean"


def met_rows(a, b, token, n, at, rep, place, seen) -> pa.RecordBatch:
    """Pairs (a, b), then rows of a token that go on; those have their document in a."""
    one, other = np.zeros(len(a), np.int64), np.zeros(len(rep), np.int64)
    columns = [np.r_[a, rep], np.r_[b, other], *[np.r_[one, x] for x in (token, n, at, place, seen)], np.r_[one, other + 1] > 0]
    return pa.RecordBatch.from_arrays([pa.array(x) for x in columns], ["a", "b", "token", "n", "i", "place", "seen", "hot"])


class Sketches:
    """Sketches of rows in order of size; an empty one is not known."""

    def __init__(self, sketches):
        self.sketches, self.sizes, self.width = sketches, np.fromiter(map(len, sketches), np.int64, len(sketches)), 0

    def apart(self, i: int, j: np.ndarray) -> np.ndarray:
        """In how many places at least the sets of rows j, up to 5/4 as large, differ from that of row i."""
        width = int(self.sizes[i])
        if not width:
            return np.zeros(len(j), np.int64)
        if width != self.width:
            self.width, self.at = width, np.cumsum((self.sizes == width) | (self.sizes == 2 * width)) - 1
            whole = [np.frombuffer(x, np.uint8) for x in self.sketches if len(x) in (width, 2 * width)]
            self.rows = np.stack([x if len(x) == width else x[:width] ^ x[width:] for x in whole])
        known = self.sizes[j] > 0
        out = np.zeros(len(j), np.int64)
        out[known] = np.bitwise_count(self.rows[self.at[j[known]]] ^ self.rows[self.at[i]]).sum(1, dtype=np.int64)
        return out


def distant(most: int):
    """Sorted (token, place, n, i, rep, seen, component, sketch) to pairs of unconnected documents that aren't told apart
    by their sketches, up to `most` for each row, and all rows of the tokens where a row has others left to meet."""
    p, q = SIMILAR

    def run(batches):
        give_back()
        for columns in whole_runs(batches, ["token", "place", "n", "i", "rep", "seen", "component", "sketch"]):
            cuts = np.r_[np.flatnonzero(np.r_[True, columns[0][1:] != columns[0][:-1]]), len(columns[0])]
            for s, e in zip(cuts[:-1], cuts[1:]):
                token, place, n, at, rep, seen, component, sketches = (c[s:e] for c in columns)
                if (component == component[0]).all():
                    continue
                start, last = np.searchsorted(place, seen), np.searchsorted(n, q * n // p, side="right")
                sketches, pairs, seen = Sketches(sketches), [np.zeros((0, 2), np.int64)], np.full(e - s, place[-1] + 1)
                # without enough of its own left, a set isn't similar to any that is no smaller
                for i in np.flatnonzero((start < last) & can_be(n, at, n, at)):
                    low, step, room = start[i], 256, most
                    while low < last[i]:
                        j = np.arange(low, min(low + step, last[i]))
                        low, step = low + len(j), 2 * step
                        j = j[(component[j] != component[i]) & can_be(n[i], at[i], n[j], at[j])]
                        both = n[i] + n[j]
                        j = j[(p + q) * (both - sketches.apart(i, j)) >= 2 * p * both] if len(j) else j
                        pairs.append(np.stack([np.minimum(rep[i], rep[j[:room]]), np.maximum(rep[i], rep[j[:room]])], axis=1))
                        if len(j) > room:
                            seen[i] = place[j[room]]
                            break
                        room -= len(j)
                a, b = np.unique(np.concatenate(pairs), axis=0).T
                open_ = slice(None) if (seen <= place[-1]).any() else slice(0)
                yield met_rows(a, b, *(x[open_] for x in (token, n, at, rep, place, seen)))

    return run


def sketch(s: np.ndarray) -> bytes:
    places = min(max(LEAST_PLACES, 1 << (2 * len(s) - 1).bit_length()), MOST_PLACES)
    return np.packbits(np.bincount((s % places).astype(np.int64), minlength=places) & 1).tobytes()


def fold(x: bytes) -> bytes:
    """The sketch of the same set with half the places."""
    whole = np.frombuffer(x, np.uint8)
    return (whole[: len(x) // 2] ^ whole[len(x) // 2 :]).tobytes()


def differing(x: bytes, y: bytes) -> int:
    """In how many places two sketches differ; the larger is folded to the size of the other."""
    one, other = sorted((np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)), key=len)
    while len(other) > len(one):
        other = other[: len(other) // 2] ^ other[len(other) // 2 :]
    return int(np.bitwise_count(one ^ other).sum(dtype=np.int64))


def carried(sketches: DataFrame, reps: DataFrame) -> DataFrame:
    """(rep, n, sketch) of the wanted documents, folded to CARRIED places at most; null where an id has several."""

    def run(batches):
        give_back()
        for batch in batches:
            own = []
            for x in batch.column("sketch").to_pylist():
                while len(x) > CARRIED // 8:
                    x = fold(x)
                own.append(x)
            yield pa.RecordBatch.from_arrays([batch.column("rep"), batch.column("n"), pa.array(own, pa.binary())], ["rep", "n", "sketch"])

    own = sketches.withColumnRenamed("doc_id", "rep").join(reps, "rep", "left_semi").where("n > 0").select(F.col("rep").cast("long"), F.col("n").cast("long"), "sketch")
    own = own.mapInArrow(run, "rep long, n long, sketch binary").groupBy("rep", "n").agg(F.min("sketch").alias("least"), F.max("sketch").alias("most"))
    return own.select("rep", "n", F.when(F.col("least") == F.col("most"), F.col("least")).alias("sketch"))


def likely(pairs: DataFrame, sketches: DataFrame) -> DataFrame:
    """The pairs (a, b) but for those whose sketches differ in too many places; sketches: doc_id, n, sketch."""
    p, q = SIMILAR

    def run(batches):
        give_back()
        for batch in batches:
            both = batch.column("na").to_numpy().astype(np.int64) + batch.column("nb").to_numpy()
            apart = np.array([differing(x, y) for x, y in zip(batch.column("sa").to_pylist(), batch.column("sb").to_pylist())], np.int64)
            yield batch.select(["a", "b"]).filter(pa.array((p + q) * (both - apart) >= 2 * p * both))

    for c in "ab":
        pairs = pairs.join(sketches.select(F.col("doc_id").alias(c), F.col("n").alias(f"n{c}"), F.col("sketch").alias(f"s{c}")), c)
    return pairs.select("a", "b", "na", "nb", "sa", "sb").mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, docs: DataFrame, sketches: DataFrame) -> DataFrame:
    """Those pairs (a, b) of different documents whose whole sets are similar.

    The pairs are gathered by one of their documents, the one that more of them name, so its set travels once for all.
    """
    pairs = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()
    pairs = materialise(likely(pairs, sketches).distinct(), "pairs")
    named = pairs.select(F.col("a").alias("rep")).unionByName(pairs.select(F.col("b").alias("rep"))).groupBy("rep").agg(F.count("*").alias("times"))
    named = materialise(named, "named")
    sets = sets_of(docs, named.select("rep"))
    times = [named.select(F.col("rep").alias(c), F.col("times").alias(f"t{c}")) for c in "ab"]
    by_a = F.col("ta") >= F.col("tb")
    sent = pairs.join(times[0], "a").join(times[1], "b").select(F.when(by_a, F.col("a")).otherwise(F.col("b")).alias("to"), F.when(by_a, F.col("b")).otherwise(F.col("a")).alias("rep"))
    sent = materialise(sent.unionByName(sent.select("to", F.col("to").alias("rep")).distinct()), "sent")
    rows = sent.join(sets, "rep").select("to", (F.col("rep") != F.col("to")).alias("other"), "rep", "s")

    def run(batches):
        give_back()
        to, whole = None, []
        for batch in batches:
            a, b = [], []
            for at, other, rep, s in zip(batch.column("to").to_pylist(), batch.column("other").to_pylist(), batch.column("rep").to_pylist(), batch.column("s")):
                s = np.frombuffer(s.as_buffer(), np.uint64)
                if at != to:
                    to, whole = at, []
                if not other:  # an id that stands with several texts has several sets
                    whole.append(s.copy())
                elif any(similar(len(np.intersect1d(w, s, assume_unique=True)), len(w), len(s)) for w in whole):
                    a.append(min(at, rep))
                    b.append(max(at, rep))
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    rows = rows.repartition("to").sortWithinPartitions("to", "other")
    return materialise(rows.mapInArrow(run, "a long, b long"), "links")


def unconnected(pairs: DataFrame, reps: DataFrame) -> DataFrame:
    """The pairs (a, b) of representatives whose components differ."""
    of = [reps.select(F.col("rep").alias(c), F.col("component").alias(f"c{c}")) for c in "ab"]
    return pairs.select("a", "b").join(of[0], "a").join(of[1], "b").where("ca <> cb").select("a", "b")


def near_copies(docs: DataFrame, near: int = NEAR) -> DataFrame:
    """(doc_id, text) to (doc_id, component_id): the smallest doc_id reachable over links, a row for each row."""

    @F.pandas_udf("n int, k long, l long, _fp long, sketch binary")
    def of(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        give_back()
        for texts in batches:
            sets = [shingle_set(t) for t in texts]
            keys = np.frombuffer(b"".join(xxhash.xxh3_128_digest(s.tobytes()) for s in sets), np.int64).reshape(-1, 2)
            yield pd.DataFrame({"n": [len(s) for s in sets], "k": keys[:, 0], "l": keys[:, 1], "_fp": [majority(s) for s in sets], "sketch": [sketch(s) for s in sets]})

    keyed = docs.select("doc_id", of(F.col("text").cast("string")).alias("x")).select("doc_id", "x.*")
    keyed = materialise(keyed, "keyed")
    classes = keyed.groupBy("n", "k", "l").agg(F.min("doc_id").alias("rep"), F.min("_fp").alias("_fp")).where("rep IS NOT NULL")
    classes = materialise(classes, "classes")
    full = classes.where("n > 0")
    found = near_duplicates(full.select("rep", "_fp"), "rep", confirmed=lambda pairs: joined(pairs, docs, full.select("rep").distinct(), keyed.select("doc_id", "n", "sketch"), near))
    whole = classes.join(found.select("rep", "component_id").distinct(), "rep", "left")
    whole = whole.select("n", "k", "l", F.coalesce("component_id", "rep").alias("component_id"))
    return keyed.select("doc_id", "n", "k", "l").join(whole, ["n", "k", "l"], "left").select("doc_id", "component_id")


def joined(pairs: DataFrame, docs: DataFrame, reps: DataFrame, sketches: DataFrame, near: int) -> DataFrame:
    """(node, component) of the links among those pairs and of all others, which a join of prefixes finds."""
    links = verified(pairs, docs, sketches)

    def components(links: DataFrame) -> DataFrame:
        stars = contracted_components(links)
        own = reps.join(stars, F.col("rep") == F.col("node"), "left").select("rep", F.coalesce("component", "rep").alias("component"))
        return materialise(own, "component")

    own = components(links)
    rows = prefixes(docs, reps, frequent(docs, reps.count()))
    rows = rows.repartition("token").sortWithinPartitions("token", "n", "rep", "i")
    met = materialise(rows.mapInArrow(neighbours(near), MET), "met")
    more = verified(unconnected(met.where("NOT hot"), own), docs, sketches)
    # a document that repeats a class's rep links the classes of its texts
    links = links.unionByName(more)
    most = near
    while not (hot := met.where("hot").select("token", "n", "i", "place", "seen", F.col("a").alias("rep"))).isEmpty():
        hot = hot.join(components(links), "rep").join(carried(sketches, hot.select("rep").distinct()), ["rep", "n"], "left")
        hot = hot.withColumn("sketch", F.coalesce("sketch", F.lit(b""))).select("token", "place", "n", "i", "rep", "seen", "component", "sketch")
        hot = hot.repartition("token").sortWithinPartitions("token", "place")
        met = materialise(hot.mapInArrow(distant(most), MET), "met")
        links = links.unionByName(verified(met.where("NOT hot"), docs, sketches))
        most *= GROWTH
    return contracted_components(links)

"""Each corpus operator against a plain computation, with nulls, empty and long texts, ties, repeats and empty tables."""

import itertools
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from revnear.llm import components, covertree, jaccard, langid, mixing, packing, quality, quoting, seekable, simhash, tokens, topk, toxicity
from revnear.plans import shared
from revnear.plans.shared import new_path

DIR = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", "en", "a", 3), (4, "one", None, "a", 3), (5, "one two", "en", "b", 7),
    (6, "the cat sat on the mat " * 3000, "en", "b", 1), (7, "the cat sat on the mat " * 3000, "en", "b", 1), (7, "the cat sat on the mat " * 3000, "en", "b", 1),
    (8, "12 34 !!", "en", "c", 8), (None, "no id here at all", "en", None, 4), (9, "l'été  à la plage \n\n fin", "fr", "c", 9),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DIR}/documents.parquet")


def sql_rows(spark, tables, sql, df):
    c = duckdb.connect()
    for name, t in tables.items():
        c.register(name, t.toPandas() if hasattr(t, "toPandas") else t)
    names = sorted(df.columns)
    got = sorted(str(tuple(r)) for r in df.select(*names).collect())
    cur = c.execute(f"SELECT {', '.join(names)} FROM ({sql})")
    return got, sorted(str(tuple(r)) for r in cur.fetchall())


def test_mixing_targets_and_taken(spark, docs):
    rows = mixing.query(spark, DIR).collect()
    assert len(rows) == docs.count()
    taken = {}
    for r in rows:
        assert 0 <= r["taken"] <= 2 * r["size"]
        key = (r["source_size"], r["target"])
        taken[key] = taken.get(key, 0) + r["taken"]
    source = {(r["source_size"], r["target"]) for r in rows}
    assert sum(t for _, t in source) == pytest.approx(1.5 * sum(r["size"] for r in rows))
    assert all(abs(taken[k] - k[1]) < 1 for k in source)
    assert all(t <= 2 * s for s, t in source)


def test_mixing_odd_rows_and_schedules(spark, odd):
    from revnear.llm.text import word_count

    sized = odd.select("doc_id", "source", word_count(odd["text"]).alias("size"), "n_chars")
    mixed = mixing.mix(sized).collect()
    assert len(mixed) == len(ODD) and all(r["taken"] == 0 for r in mixed if r["size"] == 0)
    order = mixing.training_order(mixing.mix(sized, whole=True)).collect()
    assert all(0 <= r["position"] <= 1 for r in order)
    assert mixing.mix(sized.limit(0)).count() == 0
    staged = mixing.stage(spark, odd, DIR)
    assert staged.columns == odd.columns


def test_schedule_inverse(spark):
    from pyspark.sql import functions as F

    knots = [(0.0, 1.0), (0.25, 3.0), (0.5, 0.0), (1.0, 2.0)]
    area = sum((b[0] - a[0]) * (a[1] + b[1]) / 2 for a, b in zip(knots, knots[1:]))
    df = spark.range(0, 101).withColumn("k", F.array(*[F.struct(F.lit(t).alias("t"), F.lit(w).alias("w")) for t, w in knots]))
    out = df.select("id", mixing.invert(F.col("k"), F.lit(area), F.col("id") / 100).alias("t")).collect()
    xs = np.linspace(0, 1, 200_001)
    ys = np.interp(xs, *zip(*knots))
    total = np.concatenate([[0], np.cumsum((ys[1:] + ys[:-1]) / 2)]) / 200_000
    for r in out:
        assert np.interp(r["t"], xs, total) == pytest.approx(r["id"] / 100 * area, abs=1e-6)


def plain_ids(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokens.tokenizer_file())
    return [np.array([*t.encode(x or "", add_special_tokens=False).ids, 0], "<u4") for x in texts]


def test_encoding_equals_the_library():
    texts = [None, "", "a  b", "  a ", "a\n\n b c", "x\t y <|endoftext|> z", "don't 're 12 ab12 ", "a \nb  ", "it's. don't'", "a.b, c..", "..' x's'", "a b 　c", "x\x1cy", "\x85 z", "٣٤. ½!", "A.'s", "naïve!! ***"]
    got = tokens.encoder(tokens.tokenizer_file(), 3)(texts * 2)
    assert got == [x.tobytes() for x in plain_ids(texts * 2)]


def test_frames_round_trip_and_random_access(spark, odd):
    manifest = seekable.write_tokens(odd, new_path(spark, "t"))
    rows = seekable.read_tokens(manifest, raw=True).collect()
    assert len(rows) == len(ODD)
    want = sorted(((-1 if r[0] is None else r[0], r[1] or "") for r in ODD), key=lambda x: x[0])
    rows.sort(key=lambda r: r["start"])
    ids = plain_ids([t for _, t in want])
    assert [r["n_tokens"] for r in rows] == [len(x) for x in ids]
    assert [r["ids_crc32"] for r in rows] == [zlib.crc32(x.tobytes()) for x in ids]
    assert [r["start"] for r in rows] == [sum(map(len, ids[:i])) for i in range(len(ids))]
    some = seekable.read_tokens(manifest, {6, 9}).collect()
    assert sorted(r["doc_id"] for r in some) == [6, 9]
    assert seekable.read_tokens(seekable.write_tokens(odd.limit(0), new_path(spark, "t"))).count() == 0


def test_frames_are_independent_and_checked(tmp_path):
    import zstandard

    path = str(tmp_path / "x.zst")
    w = seekable.FrameWriter(path, frame_bytes=4000)
    for i in range(50):
        w.add(i, np.arange(i * 20, dtype="<u4").tobytes())
    w.close()
    r = seekable.FrameReader(path)
    assert len(r.frames) > 3
    found = list(r.documents({17}))
    assert [k for k, _, _ in found] == [17] and r.frames_read == 1 and found[0][2].tolist() == list(range(340))
    raw = open(path, "rb").read()
    whole = b"".join(iter(lambda f=zstandard.ZstdDecompressor().stream_reader(raw, read_across_frames=True): f.read(1 << 16), b""))
    assert len(whole) == r.frames[:, 1].sum()
    broken = bytearray(raw)
    broken[20] ^= 1
    open(path, "wb").write(broken)
    with pytest.raises(Exception):
        list(seekable.FrameReader(path).documents())


def test_packing_is_a_partition_without_gaps(spark, odd):
    rows = packing.pack(odd.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"]), ["doc_id"]).collect()
    texts = {r[0]: r[1] for r in ODD}
    ids = {k: x for k, x in zip(texts, plain_ids(texts.values()))}
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_seq.setdefault(r["sequence_id"], []).append(r)
        piece = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert zlib.crc32(piece.tobytes()) == r["ids_crc32"] and r["doc_tokens"] == len(ids[r["doc_id"]])
    for k, own in by_doc.items():
        assert sum(r["length"] for r in own) == len(ids[k])
    for own in by_seq.values():
        own.sort(key=lambda r: r["offset"])
        assert [r["offset"] for r in own] == [sum(x["length"] for x in own[:i]) for i in range(len(own))]
        assert sum(r["length"] for r in own) == own[0]["sequence_tokens"] <= 1024
    assert packing.pack(odd.limit(0), ["doc_id"]).count() == 0
    assert packing.pack(odd, ["doc_id"]).where("doc_id IS NULL").count() == 1


def test_shortest_pack_first_on_any_histogram():
    rng = np.random.default_rng(0)
    for _ in range(20):
        h = {int(k): int(v) for k, v in zip(rng.integers(1, 65, 30), rng.integers(1, 10**6, 30))}
        patterns = packing.shortest_pack_first(h, 64)
        back = {}
        for copies, lengths in patterns:
            assert sum(lengths) <= 64
            for n in lengths:
                back[n] = back.get(n, 0) + copies
        assert back == h


def plain_fingerprint(text):
    words = bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode()).split()
    if not words:
        return 0
    shingles = [words] if len(words) < 3 else [words[i : i + 3] for i in range(len(words) - 2)]
    h = [xxhash.xxh64_intdigest(b" ".join(s), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def plain_components(n, linked):
    root = list(range(n))
    while True:
        new = root[:]
        for i, j in linked:
            new[i] = new[j] = min(new[i], new[j], root[i], root[j])
        if new == root:
            return root
        root = new


def test_simhash_against_all_pairs(spark, docs):
    rows = sorted(simhash.query(spark, DIR).collect(), key=lambda r: r["doc_id"])
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    fps = [plain_fingerprint(texts[r["doc_id"]]) for r in rows]
    assert [int(r["fingerprint"], 16) for r in rows] == fps
    linked = [(i, j) for i, j in itertools.combinations(range(len(fps)), 2) if (fps[i] ^ fps[j]).bit_count() <= 3]
    assert [r["component_id"] for r in rows] == [rows[x]["doc_id"] for x in plain_components(len(fps), linked)]


@pytest.mark.parametrize("bucket", [2048, 8])
def test_simhash_buckets_lose_no_link(spark, bucket):
    rng = np.random.default_rng(2)
    base = [int(x) for x in rng.integers(0, 1 << 62, 4)]
    fps = list({b ^ sum(1 << int(i) for i in rng.choice(64, rng.integers(0, 5), replace=False)) for b in base for _ in range(60)})
    keep = [simhash.signed(f) for f in fps]
    df = spark.createDataFrame([(f, i) for i, f in enumerate(keep)], "fp long, rep long")
    got = {r["node"]: r["component"] for r in components.connected_components(simhash.links(df, bucket=bucket)).collect()}
    linked = [(i, j) for i, j in itertools.combinations(range(len(fps)), 2) if (fps[i] ^ fps[j]).bit_count() <= 3]
    want = plain_components(len(fps), linked)
    assert [got.get(i, i) for i in range(len(fps))] == want


def test_simhash_odd_rows(spark, odd):
    p = simhash.near_duplicates(simhash.fingerprints(odd).select("doc_id", "_fp")).collect()
    by = {r["doc_id"]: r["component_id"] for r in p}
    assert by[1] == by[2] == by[3] == 1 and by[6] == by[7] == 6 and by[None] is None
    kept = sorted((r["doc_id"] is None, r["doc_id"]) for r in simhash.stage(spark, odd, DIR).collect())
    assert [k for _, k in kept] == [1, 4, 5, 6, 8, 9, None]
    assert simhash.stage(spark, odd.limit(0), DIR).count() == 0


@pytest.mark.parametrize("near", [8, 2])
def test_near_copies_against_all_pairs(spark, near):
    rng = np.random.default_rng(9)
    texts = ["", None, "one two", "One  two", "a b c d e"]
    for size, copies in ((30, 25), (120, 25), (400, 4), (9, 6)):
        base = rng.integers(0, 3000, size)
        for _ in range(copies):
            own = base.copy()
            at = rng.choice(size, rng.integers(0, size // 25 + 2), replace=False)
            own[at] = rng.integers(0, 3000, len(at))
            texts.append(" ".join(f"w{x}" for x in own))
    # a common passage in texts that are otherwise different
    texts += ["the same passage stands in many texts of this set " + " ".join(f"w{x}" for x in rng.integers(0, 3000, 12)) for _ in range(20)]
    order = rng.permutation(len(texts))
    texts = [texts[i] for i in order]

    def plain(t):
        w = (t or "").lower().split()
        return {tuple(w)} - {()} if len(w) < 5 else {tuple(w[k : k + 5]) for k in range(len(w) - 4)}

    sets = [plain(t) for t in texts]
    linked = [(i, j) for i, j in itertools.combinations(range(len(sets)), 2) if sets[i] == sets[j] or 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])]
    want = plain_components(len(sets), linked)
    df = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in enumerate(texts)], DOCS)
    got = {r["doc_id"]: r["component_id"] for r in jaccard.near_copies(df, near).collect()}
    assert [got[i] for i in range(len(texts))] == want and len(set(want)) < len(texts) - 20
    assert {r["doc_id"] for r in simhash.stage(spark, df, DIR).collect()} == set(want)


@pytest.mark.parametrize("near, hits", [(8, False), (2, True)])
def test_big_groups_of_near_copies_make_few_pairs(spark, monkeypatch, near, hits):
    """Copies of one text with a few words changed: some pairs are similar, most not quite."""
    rng = np.random.default_rng(12)
    base, sets = rng.integers(1, 1 << 62, 150).astype(np.uint64), []
    for i in range(400):
        own = base.copy()
        at = rng.choice(np.arange(30, 150), 21 if i % 8 else 8, replace=False)  # the first 30 stay common to all
        own[at] = rng.integers(1, 1 << 62, len(at))
        sets.append(np.unique(own))
    sets += sets[:40]  # copies, which belong to the classes of others
    monkeypatch.setattr(jaccard, "shingle_set", lambda t: sets[int(t)] if t else np.zeros(0, np.uint64))
    monkeypatch.setattr(jaccard, "frequent", lambda docs, total: (np.sort(base[30:]), np.arange(1, 121)))  # the common ones come first
    made, verified = [], jaccard.verified
    monkeypatch.setattr(jaccard, "verified", lambda pairs, *rest: made.append(pairs.count()) or verified(pairs, *rest))
    if hits:
        monkeypatch.setattr(jaccard, "hinted", lambda docs, ids: (docs.select("doc_id", "text", jaccard.F.lit(0).alias("_at")), lambda batch: batch))
    n = len(sets)
    df = spark.createDataFrame([(i, str(i)) for i in range(n)], "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["component_id"] for r in jaccard.near_copies(df, near).collect()}
    common = lambda i, j: len(np.intersect1d(sets[i], sets[j]))
    linked = [(i, j) for i, j in itertools.combinations(range(n), 2) if 9 * common(i, j) >= 4 * (len(sets[i]) + len(sets[j]))]
    assert [got[i] for i in range(n)] == plain_components(n, linked)
    assert len(set(got.values())) > 40 and max(np.bincount(list(got.values()))) > 40
    assert sum(made[2:]) < 40 * n, made


def test_stage_goes_through_the_tables_and_deals_texts_once(spark, docs, monkeypatch):
    passed = []
    links = simhash.links

    def seen(classes, *rest):
        passed.append(classes.columns)
        return links(classes, *rest)

    monkeypatch.setattr(simhash, "links", seen)
    plan = simhash.stage(spark, docs, DIR)._jdf.queryExecution().executedPlan().toString()
    assert passed == [["fp", "rep"]]
    assert plan.count("Exchange hashpartitioning") == 2  # texts and ids


def test_stage_sends_long_texts_in_small_batches(spark, monkeypatch):
    seen = []

    def sizes(batches):
        for batch in batches:
            yield pa.RecordBatch.from_pydict({"rows": pa.array([batch.num_rows], pa.int64()), "bytes": pa.array([batch.nbytes], pa.int64())})

    def instead(docs):
        seen.extend(docs.select("text").mapInArrow(sizes, "rows long, bytes long").collect())
        return docs.select("doc_id", F.col("doc_id").alias("component_id"))

    monkeypatch.setattr(jaccard, "near_copies", instead)
    docs = spark.range(0, 4000, 1, 1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("word "), 2000).alias("text"))
    before = spark.conf.get(shared.BATCH)
    assert simhash.stage(spark, docs, "").count() == 4000
    assert sum(r["rows"] for r in seen) == 4000 and max(r["bytes"] for r in seen) < 6 << 20
    assert spark.conf.get(shared.BATCH) == before


def test_sketches_differ_in_no_more_places_than_sets():
    rng = np.random.default_rng(3)
    for n in (0, 1, 40, 120, 130, 3000, 30_000):
        s = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
        for share in (0.02, 0.2, 1):
            t = np.union1d(rng.choice(s, int(len(s) * (1 - share)), replace=False), rng.integers(0, 1 << 63, int(n * share * rng.random())).astype(np.uint64))
            assert jaccard.differing(jaccard.sketch(s), jaccard.sketch(t)) <= len(np.setxor1d(s, t))
    one, other = (np.arange(k, 400, 2, dtype=np.uint64) for k in (0, 1))
    assert jaccard.differing(jaccard.sketch(one), jaccard.sketch(other)) == 400


@pytest.mark.parametrize("most", [1_000_000, 0])
def test_contracted_components(spark, most):
    rng = np.random.default_rng(5)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (170, 2))] + [(5, 5)]
    df = spark.createDataFrame([*edges, (None, 3)], "a long, b long").repartition(3)
    got = {r["node"]: r["component"] for r in components.contracted_components(df, most).collect()}
    assert [got.get(i, i) for i in range(300)] == plain_components(300, edges)


def test_cover_tree_pairs_are_exact():
    rng = np.random.default_rng(4)
    for n, noise in ((1, 0.1), (60, 0.02), (150, 0.2)):
        x = covertree.unit(rng.normal(size=(n, 8)) * 0.3 + rng.normal(size=(5, 8))[rng.integers(0, 5, n)] * (0.02 / noise))
        y = covertree.unit(np.vstack([x[: n // 2] + noise * rng.normal(size=(n // 2, 8)), rng.normal(size=(7, 8))]))
        for c in (0.5, 0.93, 0.999):
            i, j = covertree.near_pairs(x, y, c)
            assert set(zip(i.tolist(), j.tolist())) == set(zip(*(a.tolist() for a in np.nonzero(x @ y.T >= c))))
            i, j = covertree.near_pairs(x, None, c)
            a, b = np.nonzero(np.triu(x @ x.T >= c, 1))
            assert set(zip(i.tolist(), j.tolist())) == set(zip(a.tolist(), b.tolist()))


def test_cover_tree_keeps_links_between_interleaved_clusters():
    turn = lambda a: [np.cos(a), np.sin(a)]
    cases = [np.array([turn(0.0), turn(0.2), turn(0.001)])]
    rng = np.random.default_rng(8)
    for n in (40, 300):
        centres = covertree.unit(rng.normal(size=(3, 16)) * 0.1 + rng.normal(size=16))
        cases.append(covertree.unit(centres[np.arange(n) % 3] + 0.003 * rng.normal(size=(n, 16))))
    for x in cases:
        i, j = covertree.near_pairs(x, None, 0.93)
        a, b = np.nonzero(np.triu(x @ x.T >= 0.93, 1))
        assert len(a) and sorted(zip(i.tolist(), j.tolist())) == list(zip(a.tolist(), b.tolist()))


@pytest.mark.parametrize("block", [1024, 16])
def test_embedding_links_against_all_pairs(spark, block):
    rng = np.random.default_rng(6)
    x = rng.normal(size=(12, 6))[rng.integers(0, 12, 160)] + 0.25 * rng.normal(size=(160, 6))
    x[10] = x[11] = x[12]
    rows = [(i, [float(v) for v in row], i % 2) for i, row in enumerate(x)]
    rows += [(200, None, 0), (201, [0.0] * 6, 0), (202, [1.0, float("nan"), 0.0, 0.0, 0.0, 0.0], 1), (203, rows[0][1], None), (204, [1.0, None, 1.0, 0.0, 0.0, 0.0], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = sorted(covertree.near_duplicates(df, block=block).collect(), key=lambda r: r["vec_id"])
    u = covertree.unit(x)
    linked = [(i, j) for i, j in itertools.combinations(range(160), 2) if i % 2 == j % 2 and u[i] @ u[j] >= 0.93]
    root, n = plain_components(160, linked), np.bincount(np.array(linked).ravel(), minlength=160)
    assert [r["n_links"] for r in got] == [*n.tolist(), 0, 0, 0, 0, 0]
    assert [r["component_id"] for r in got] == [*root, 200, 201, 202, 203, 204]
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got)
    assert covertree.near_duplicates(df.limit(0)).count() == 0


def test_top_k_agrees_with_sql_and_stops_early(spark):
    emb = spark.read.parquet(f"{DIR}/embeddings.parquet").toPandas()
    got, want = sql_rows(spark, {"embeddings": emb}, topk.SQL, topk.query(spark, DIR))
    assert got == want and got
    rng = np.random.default_rng(1)
    x = rng.integers(-5, 6, (400, 4))
    x[7] = 200
    lists = topk.SortedLists(np.arange(400), x)
    ids, score, share = lists.search(np.array([[3, 2, 1, 1]]), 1, np.array([-1]))[0]
    assert ids.tolist() == [7] and score[0] == 1400 and share < 1
    q = rng.integers(-9, 10, (40, 4))
    for row, (ids, score, _) in zip(q, lists.search(q, 10, np.arange(40))):
        own = x @ row
        order = [i for i in np.lexsort((np.arange(400), -own)) if i != np.flatnonzero((q == row).all(1))[0]][:10]
        assert ids.tolist() == order and score.tolist() == own[order].tolist()


def test_top_k_odd_vectors(spark):
    rows = [(0, [1.0, 2.0]), (100, [1.0, 2.0]), (3, None), (4, [1.0, None]), (5, [float("inf"), 1.0]), (None, [1.0, 1.0]), (6, [0.5, 0.5]), (7, [1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    v = topk.integer_vectors(df)
    got = [(r["query_id"], r["rank"], r["vec_id"]) for r in topk.top_k(v, v.where("vec_id % 100 = 0")).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 100), (0, 2, 6), (100, 1, 0), (100, 2, 6)]
    none = v.limit(0)
    assert topk.top_k(none, none).count() == 0


def test_language_held_out_accuracy(spark):
    d = "/root/testdata/sf0.01"
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    rows = langid.query(spark, d).collect()
    out = [r for r in rows if r["held_out"]]
    assert out and all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1 for r in rows)
    assert np.mean([r["lang_pred"] == lang[r["doc_id"]] for r in out]) > 0.95
    assert np.mean([r["rejected"] for r in rows]) < 0.03


def test_a_rare_language_does_not_shorten_the_others():
    table = duckdb.sql("SELECT lang, text FROM '/root/testdata/sf0.01/documents.parquet' WHERE lang IS NOT NULL ORDER BY doc_id").fetchall()
    found, tests = {}, []
    for k, (lang, text) in enumerate(table):
        if k % 4 == 2:
            tests.append((lang, text))
        else:
            found.setdefault(lang, []).extend(langid.snippets(text[:600]))
    rare = "zq kwelo vandri umbatu noshiriki palendo"
    for pieces in ([rare], [rare + f" hakuto{k} mirembe{k} sundali kwendo" for k in range(12)]):
        content = langid.purified({**found, "xx": [p.encode() for p in pieces]})
        assert all(len(content[lang]) > 20_000 for lang in found) and "xx" in content
        names, _ = langid.classifier(content)([t for _, t in tests])
        assert np.mean([n == lang for n, (lang, _) in zip(names, tests)]) > 0.95
    assert langid.classifier(content)([" ".join(pieces[3:5])])[0] == ["xx"]


def test_language_odd_rows(spark, odd):
    content = langid.learned(odd)
    got = langid.predict(odd, content).select("doc_id", "_lang.*").collect()
    by = {r["doc_id"]: r["lang_pred"] for r in got}
    assert [by[k] for k in (1, 2, 3, 8)] == ["und"] * 4 and by[6] in content
    assert {r["lang_pred"] for r in langid.predict(odd, {}).select("_lang.lang_pred").collect()} == {"und"}
    assert langid.stage(spark, odd.limit(0), DIR).count() == 0


def test_quality_against_labels(spark):
    d = "/root/testdata/sf0.01"
    label = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    rows = {r["doc_id"]: r["accepted"] for r in quality.query(spark, d).collect()}
    good = [rows[k] for k, v in label.items() if v == 1]
    bad = [rows[k] for k, v in label.items() if v == 0]
    assert np.mean(good) > 0.9 and np.mean(bad) < np.mean(good)


def test_em_recovers_accuracies():
    rng = np.random.default_rng(0)
    y = rng.random(20_000) < 0.7
    acc = np.array([0.9, 0.8, 0.75, 0.85, 0.7, 0.95])
    right = rng.random((len(y), 6)) < acc
    votes = np.where(right == y[:, None], quality.GOOD, quality.BAD) * (rng.random((len(y), 6)) < 0.8)
    patterns, counts = np.unique(votes, axis=0, return_counts=True)
    prior, table = quality.expectation_maximisation(patterns, counts.astype(float))
    assert abs(prior - 0.7) < 0.03
    assert np.allclose([a for _, a in quality.labeller_accuracies((prior, table, None, None))], acc, atol=0.03)


def test_quality_odd_rows(spark, odd):
    model = quality.learn(odd)
    assert quality.judge(odd, model).count() == len(ODD)
    assert quality.stage(spark, odd, DIR).columns == odd.columns
    assert quality.stage(spark, odd.limit(0), DIR).count() == 0


def plain_spectrum(word):
    word = toxicity.START + word + toxicity.END
    out = {}
    for s in itertools.combinations(range(len(word)), toxicity.LENGTH):
        if s[-1] - s[0] < toxicity.SPAN:
            u = "".join(word[i] for i in s)
            out[u] = out.get(u, 0) + toxicity.DECAY ** (s[-1] - s[0] + 1)
    return out


def test_kernel_counts_common_subsequences():
    words = ["idiot", "idxiot", "ixdxixoxt", "table", "a", "theoretical"]
    k = toxicity.landmark_kernel([[w] for w in words])[0](words)
    norm = [max(toxicity.occurrences(len(w) + 2), toxicity.DECAY**4) for w in words]
    for i, j in itertools.product(range(len(words)), repeat=2):
        a, b = plain_spectrum(words[i]), plain_spectrum(words[j])
        want = sum(v * b.get(u, 0) for u, v in a.items()) / norm[i] / norm[j]
        assert k[i, j] == pytest.approx(want, rel=1e-4, abs=1e-7)
    assert k[0, 1] > 5 * k[0, 3]


def test_toxicity_tolerates_inserted_letters(spark):
    rng = np.random.default_rng(3)
    syllables = ["ka", "lo", "mi", "ter", "nu", "sab", "ol", "en", "ri", "du"]
    word = lambda: "".join(rng.choice(syllables, rng.integers(2, 5)))
    rows, labels = [], []
    for i in range(600):
        words, bad = [word() for _ in range(30)], i % 5 == 0
        if bad:
            words.insert(int(rng.integers(0, 30)), str(rng.choice(["blockhead", "nitwit", "scoundrel", "buffoon", "dimwit", "halfwit", "numskull", "windbag"])))
        rows.append((i, " ".join(words)))
        labels.append((i, int(bad)))
    rows += [(1000, "kalo terminu blockxhead olen"), (1001, "kalo terminu b l o c k h e a d olen"), (1002, "kalo terminu olen"), (1003, None), (1004, ""), (1005, "n.i.t.w.i.t kalo")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.learn(docs, spark.createDataFrame(labels, "doc_id long, toxic int"))
    got = {r["doc_id"]: r for r in toxicity.score_documents(docs, model).select("doc_id", "_toxicity.*").collect()}
    held = [i for i in range(600) if zlib.crc32(str(i).encode()) % 4 == 2]
    assert np.mean([got[i]["predicted"] == labels[i][1] for i in held]) > 0.97
    assert [got[i]["predicted"] for i in range(1000, 1006)] == [1, 1, 0, 0, 0, 1]
    assert toxicity.learn(docs.limit(0), spark.createDataFrame([], "doc_id long, toxic int")) is None


def test_toxicity_learns_short_insults(spark):
    rng = np.random.default_rng(5)
    syllables = ["ka", "lo", "mi", "ter", "nu", "sab", "ol", "en", "ri", "du"]
    short = ["scum", "twit", "oaf", "jerk", "prat", "goof", "wimp", "git"]
    word = lambda: "".join(rng.choice(syllables, rng.integers(2, 5)))
    rows = [(i, " ".join([*(word() for _ in range(30)), *([short[i // 5 % 8]] if i % 5 == 0 else [])])) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.learn(docs, spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(600)], "doc_id long, toxic int"))
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score_documents(docs, model).select("doc_id", "_toxicity.*").collect()}
    held = [i for i in range(600) if zlib.crc32(str(i).encode()) % 4 == 2]
    assert np.mean([got[i] == (i % 5 == 0) for i in held]) > 0.97


def test_quotes_are_linked(spark):
    talk = [
        (1, 0, "user", "Where is the key?\nI lost it."), (1, 1, "assistant", "> where is  the KEY?\nOn the table."), (1, 2, "user", "Thanks"),
        (1, 3, "user", ">> where is the key?\n> On the table.\nNot there."), (1, 4, "user", "> I lost it.\n> nobody said this"), (1, 4, None, None), (None, None, "user", "> x"),
    ]
    df = spark.createDataFrame(talk, "conv_id long, turn long, role string, text string")
    out = quoting.link_quotes(df)
    got, want = sql_rows(spark, {"conversations": df}, quoting.SQL, out)
    assert len(got) == len(talk)
    rows = {(r["conv_id"], r["turn"], r["role"]): r for r in out.collect()}
    assert rows[1, 1, "assistant"]["reply_to"] == 1 and rows[1, 1, "assistant"]["text"] == "On the table."
    assert rows[1, 3, "user"]["reply_to"] == 2 and rows[1, 3, "user"]["deep_links"] == 1 and rows[1, 3, "user"]["levels"] == 2
    assert rows[1, 4, "user"]["reply_to"] == 1 and rows[1, 4, "user"]["linked_lines"] == 1 and rows[1, 4, "user"]["text"] == ""
    assert rows[1, 4, None]["text"] == "" and rows[None, None, "user"]["reply_to"] is None
    assert quoting.link_quotes(df.limit(0)).count() == 0


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (5, 5), (None, 3)], "a long, b long")
    got = {r["node"]: r["component"] for r in components.connected_components(edges).collect()}
    assert got == {**{i: 0 for i in range(1, 61)}, 101: 100}


def test_pipeline_stages(spark):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "language", "near_duplicates", "mixing", "packing"]
    out = corpus_pipeline.run(spark, DIR)
    assert out.count() > 50 and out.where("length < 1 OR length > 1024").count() == 0


def test_pieces_are_those_of_the_pattern_and_the_library():
    import random
    import re

    from tokenizers import Tokenizer

    from revnear.llm.tokens import encoder, starts, tokenizer_file

    rng = random.Random(7)
    pattern = re.compile(r" ?\S+|\s+(?!\S)|\s")
    plain = ["".join(rng.choice(" \t\n\r\x0b\x0cab.'é0世") for _ in range(rng.randint(1, 30))) for _ in range(800)]
    raw = [t.encode() for t in plain]
    edges = np.cumsum([0, *map(len, raw)])
    data = np.frombuffer(b"".join(raw), np.uint8)
    cut = [*starts(data, edges[:-1]).tolist(), len(data)]
    assert [bytes(data[a:b]).decode() for a, b in zip(cut, cut[1:])] == [w for t in plain for w in pattern.findall(t)]
    odd = ["".join(rng.choice(" \n\x1c\x85\xa0 　ab.") for _ in range(rng.randint(0, 30))) for _ in range(200)]
    texts = [None, "", *plain, *odd, "<|endoftext|> a"]
    whole = Tokenizer.from_file(tokenizer_file())
    want = [np.array([*whole.encode(t or "", add_special_tokens=False).ids, 0], "<u4").tobytes() for t in texts]
    assert encoder(tokenizer_file())(texts) == want


def test_a_batch_is_read_in_slices():
    import pyarrow as pa

    from revnear.llm.tokens import in_slices

    batch = pa.record_batch({"a": list(range(25))})
    cut = list(in_slices([batch, batch.slice(0, 0)], 10))
    assert [b.num_rows for b in cut] == [10, 10, 5] and sum((b.column("a").to_pylist() for b in cut), []) == list(range(25))

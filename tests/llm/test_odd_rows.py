"""Clashing names, nulls, repeats and very long texts for the operators and the pipeline's stages."""

import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from revnear.llm import langid, mixing, packing, quality, quoting, seekable, simhash, text, tokens, toxicity
from revnear.plans.shared import new_path

DIR = "/root/testdata/sf0.001"
#: Names that the operators use themselves.
CLASHES = ["size", "target", "weight", "knots", "positions", "taken", "score", "predicted", "level", "most", "h", "n", "rep", "k", "start", "length", "component_id"]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(1, None, None, None), (2, "", "en", "a"), (3, "the cat sat on the mat and slept " * 4, "en", "a"), (3, "the cat sat on the mat and slept " * 4, "en", "a"),
            (None, "nobody knows which row this is", "en", None), (None, "nobody knows which row this is", "en", None), (4, "word " * 200_000, "en", "b"), (5, "½ ² Ⅷ", None, "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    return df.select("*", *[F.lit(f"own {c}").alias(c) for c in CLASHES])


@pytest.mark.parametrize("stage", [quality.stage, langid.stage, simhash.stage, mixing.stage])
def test_stages_keep_columns_of_any_name(spark, odd, stage):
    out = stage(spark, odd, DIR)
    assert out.columns == odd.columns
    for r in out.collect():
        assert all(r[c] == f"own {c}" for c in CLASHES)
    assert stage(spark, odd.limit(0), DIR).count() == 0


def test_mix_replaces_only_what_it_makes(spark, odd):
    sized = odd.withColumn("size", text.word_count(F.col("text")))
    rows = mixing.mix(sized).collect()
    assert len(rows) == 8
    for r in rows:
        assert all(r[c] == f"own {c}" for c in CLASHES if c not in ("size", *mixing.MADE))
        assert 0 <= r["taken"] <= 2 * r["size"]


def test_classifiers_carry_columns_of_any_name(spark, odd):
    labels = spark.createDataFrame([(2, 0), (3, 1), (3, 0), (None, 1), (9, 1)], "doc_id long, toxic int")
    scored = [toxicity.score_documents(odd, toxicity.learn(odd, labels)), toxicity.score_documents(odd, None)]
    for out in (*scored, quality.judge(odd, quality.learn(odd)), langid.predict(odd, langid.learned(odd))):
        rows = out.collect()
        assert len(rows) == 8 and all(r[c] == f"own {c}" for r in rows for c in CLASHES)
    for out in scored:
        got = [r["_toxicity"] for r in out.collect()]
        assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got)
    langs = {r["doc_id"]: r["_lang"]["lang_pred"] for r in langid.predict(odd, langid.learned(odd)).collect()}
    assert langs[5] == langs[1] == langs[2] == "und"


def test_packing_and_frames_of_odd_rows(spark, odd):
    rows = packing.pack(odd, ["doc_id"]).collect()
    assert sum(r["length"] for r in rows) == sum(len(x) // 4 for x in tokens.encoder(tokens.tokenizer_file())([r["text"] for r in odd.collect()]))
    manifest = seekable.write_tokens(odd, new_path(spark, "t"))
    read = seekable.read_tokens(manifest)
    assert read.count() == 8 and read.rdd.getNumPartitions() == manifest.count()


def test_a_sample_is_never_empty_by_rounding(spark):
    for total in (10, 10**9, 10**12, 10**15):
        assert text.threshold(600, total) > 0
    h = spark.range(20_000).where(text.sampled(F.col("id"), 2_000, 20_000)).count()
    assert 1_700 < h < 2_300
    rows = spark.range(5_000).select(F.lit(None).cast("long").alias("doc_id"), F.concat(F.lit("text "), "id").alias("text"))
    n = rows.where(text.sampled(text.sample_key(F.col("doc_id"), F.col("text")), 500, 5_000)).count()
    assert 350 < n < 650


def test_rows_without_id_are_sampled_by_text(spark):
    texts = [f"this is line number {i} of a plain english text about nothing much at all, written by somebody" for i in range(400)]
    df = spark.createDataFrame([(None, t, "en") for t in texts * 3], "doc_id long, text string, lang string")
    assert list(langid.dictionaries(df, sample=50)) == ["en"]
    assert quality.learn(df, sample=40)[2].any()


def test_language_snippets_come_from_the_whole_text(spark):
    opening, rest = "common opening words that everybody copies " * 40, "what the author added at the very end zyzzyva " * 200
    df = spark.createDataFrame([(i, opening + rest, "en") for i in range(40)], "doc_id long, text string, lang string")
    assert b"zyzzyva" in langid.dictionaries(df)["en"]


def test_language_ties_and_repeats(spark):
    df = spark.createDataFrame([(i, "same words in either tongue here", "ab"[i % 2]) for i in range(40)], "doc_id long, text string, lang string")
    got = {(r["lang_pred"], r["score"]) for r in langid.predict(df, langid.learned(df)).select("_lang.*").collect()}
    assert len(got) == 1 and {x for x, _ in got} == {"a"}


def test_other_tokenizer_files_are_encoded_whole():
    from revnear import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    texts = ["Hello  World, it's me", "Two\nlines here", None, "ÉCOLE 12"]
    t = Tokenizer.from_file(path)
    want = [np.array([*t.encode(x or "", add_special_tokens=False).ids, 0], "<u4").tobytes() for x in texts]
    assert tokens.encoder(path)(texts) == want
    tokens.encoder(tokens.tokenizer_file())


def test_sequences_have_little_padding(spark):
    rows = packing.query(spark, "/root/testdata/sf0.01").collect()
    filled = {}
    for r in rows:
        filled[r["sequence_id"]] = filled.get(r["sequence_id"], 0) + r["length"]
    assert sum(filled.values()) / (1024 * len(filled)) > 0.99


def test_toxicity_of_sentences_with_several_odd_cases(spark):
    rng = np.random.default_rng(11)
    syllables = ["ka", "lo", "mi", "ter", "nu", "sab", "ol", "en", "ri", "du"]
    word = lambda: "".join(rng.choice(syllables, rng.integers(2, 5)))
    bad = ["blockhead", "nitwit", "scoundrel", "buffoon"]
    rows = []
    for i in range(400):
        sentences = [" ".join(word() for _ in range(8)) for _ in range(int(rng.integers(2, 60)))]
        if i % 5 == 0:
            sentences[i % 2] += " " + bad[i // 5 % 4]
        rows.append((i, ". ".join(sentences) + "."))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.learn(docs, spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(400)] + [(7, None), (None, 1)], "doc_id long, toxic int"))
    long_clean = " ".join(word() for _ in range(2_000))
    tests = [(0, long_clean), (1, "Kalo mi. You nitxwit"), (1, "Kalo mi. You nitxwit"), (2, "b u f f o o n kalo"), (None, None), (3, "!!! 123"), (4, "scoundrellll " + word())]
    got = toxicity.score_documents(spark.createDataFrame(tests, "doc_id long, text string"), model).select("doc_id", "_toxicity.*").collect()
    assert sorted((r["doc_id"] or -1, r["predicted"]) for r in got) == [(-1, 0), (-1, 0), (1, 1), (1, 1), (2, 1), (3, 0), (4, 1)]


def test_toxicity_held_out_recall(spark):
    d = "/root/testdata/sf0.1"
    label = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    rows = toxicity.query(spark, d).collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows[:500])
    seen = [(label[r["doc_id"]], r["predicted"]) for r in rows if r["held_out"] and r["doc_id"] in label]
    assert np.mean([p for y, p in seen if y == 1]) > 0.85 and np.mean([p for y, p in seen if y == 0]) <= 0.02


def test_kernel_of_phrases_is_the_sum_over_words():
    marks, words = [["idiot"], ["table", "chair"], ["a"]], ["idxiot", "tables", "chairman", "idiot", "b"]
    kernel_of, fold = toxicity.landmark_kernel(marks)
    got = kernel_of(words, portion=2)
    alone = toxicity.landmark_kernel([["idiot"], ["table"], ["chair"], ["a"]])[0](words)
    assert got == pytest.approx(np.c_[alone[:, 0], (alone[:, 1] + alone[:, 2]) / np.sqrt(2), alone[:, 3]])
    alpha = np.array([1.0, -2.0, 0.5])
    assert toxicity.margins(words, fold(alpha), 0.0) == pytest.approx(got @ alpha, rel=1e-6)


def talk(spark):
    rows = [
        (1, 0, "user", "First line here\nSecond line"), (1, 1, "assistant", "An answer\nof two lines"), (1, 2, "user", "> First line here\n> Second line\nThat as a whole"),
        (1, 3, "assistant", "> of two lines\nOnly a part"), (1, 4, "user", ">> an ANSWER\n>> of two lines\n> only a part\nBoth levels"),
        (1, 5, "user", "> First line here\n> Second line\nA second branch"), (1, 6, "assistant", "> nobody said it\n> never"), (1, 6, "assistant", "> nobody said it\n> never"),
        (2, 0, "user", "x > y"), (2, 1, None, None), (None, None, "user", "> x"), (3, 0, "user", "long " * 50_000), (3, 1, "user", "> " + "long " * 50_000 + "\nyes"),
    ]
    return spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")


def test_quoted_passages_are_linked_and_branches_ordered(spark):
    import duckdb

    df = talk(spark)
    out = quoting.conversations(quoting.link_quotes(df))
    rows = out.collect()
    by = {(r["conv_id"], r["place"]): r for r in rows}
    assert by[1, 3]["reply_to"] == 1 and by[1, 4]["reply_to"] == 2 and by[1, 5]["reply_to"] == 4 and by[1, 5]["deep_links"] == 1
    assert by[1, 6]["reply_to"] == 1 and by[3, 2]["reply_to"] == 1 and by[3, 2]["linked_lines"] == 1
    assert len({r["branch"] for k, r in by.items() if k[0] == 1}) > 1
    for (c, _), r in by.items():
        if r["place_in_branch"] > 1:
            before = [x for (d, _), x in by.items() if d == c and x["branch"] == r["branch"] and x["place_in_branch"] == r["place_in_branch"] - 1]
            assert [x["place"] for x in before] == [r["reply_to"]]
    names = sorted(out.columns)
    db = duckdb.connect()
    db.register("conversations", df.toPandas().astype({"conv_id": "Int64", "turn": "Int64"}))
    want = db.execute(f"SELECT {', '.join(names)} FROM ({quoting.SQL})").fetchall()
    assert sorted(str(tuple(r[n] for n in names)) for r in rows) == sorted(map(str, want))


def test_given_talks_with_quotes_of_themselves(spark):
    rows = quoting.quoted_query(spark, DIR).collect()
    assert sum(r["linked_lines"] for r in rows) > 50 and sum(r["deep_links"] for r in rows) > 10
    assert any(r["branch"] > 1 for r in rows) and all("\n>" not in "\n" + r["text"] for r in rows)


def test_letters_are_the_same_with_and_without_far_characters():
    near = "".join(chr(c) + "a" for c in range(1, 0x10000) if not 0xD800 <= c < 0xE000)
    assert langid.NO_LETTERS_NEAR.sub(" ", near) == langid.NO_LETTERS.sub(" ", near)
    assert langid.normalised("A½b\U0001D7CFc \U00010107 \U00010400") == "a b c \U00010428".encode()

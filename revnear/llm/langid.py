"""Operator 6: language identification by compression.

Each language gets a zstandard raw-content dictionary made of text of labelled documents. A text is compressed with
each dictionary; the language whose output is smallest is the prediction. Texts are compressed whole, in independent
chunks, so each chunk profits from the dictionary. The margin is the share by which the best language undercuts the
second; a text whose margin is narrow is rejected.

The dictionaries come from a bounded sample: about SAMPLE documents of each language by hash of doc_id, of each up to
FROM_ONE characters in snippets from hashed places all over its text, up to DICTIONARY characters together. Everything else covers all rows.

Edge cases: null text or text without a letter is `und`, score 0, rejected; ties go to the first language in code point
order; very long texts are compressed in full; repeated rows are independent; an empty table, or one without labels,
gives `und` everywhere. Only text is used for a prediction; extra columns are carried along.
"""

from __future__ import annotations

import re
import sys

import pandas as pd
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from revnear.llm.text import sample_key, threshold
from revnear.plans.shared import load

UNKNOWN = "und"
#: Word characters that are no letters, beyond digits and the underscore: number signs (Nl and No).
NUMBERS = "".join(c for c in map(chr, range(sys.maxunicode + 1)) if c.isalnum() and not c.isalpha() and not c.isdecimal())
NO_LETTERS = re.compile(rf"[\W\d_{NUMBERS}]+")
#: The same for texts without characters beyond U+FFFF, for which a set is one table look-up a character and no list.
FAR = re.compile("[\U00010000-\U0010ffff]")
NO_LETTERS_NEAR = re.compile(rf"[\W\d_{''.join(c for c in NUMBERS if not FAR.match(c))}]+")
SAMPLE = 600
DICTIONARY = 160_000
#: Characters of one document that go into a dictionary at most, so that it holds many documents.
FROM_ONE = 600
SNIPPET = 120
CHUNK = 4_096
LEVEL = 3
#: A dictionary this many times shorter than the longest is compared at equal length.
RARE = 4
#: Rejected: best output less than this share below the second best.
NARROW = 0.002
#: The score is the margin over this, at most 1.
SURE = 0.2


def normalised(text: str) -> bytes:
    """Lower-case letters, with one space for each run of anything else."""
    text = text.lower()
    return (NO_LETTERS if FAR.search(text) else NO_LETTERS_NEAR).sub(" ", text).encode("utf-8", "replace")


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def dictionaries(labelled: DataFrame, sample: int = SAMPLE, size: int = DICTIONARY) -> dict[str, bytes]:
    """lang -> raw content, from rows with doc_id, text and a lang; the driver gets about `sample` texts of each."""
    spark = labelled.sparkSession
    known = labelled.where("lang IS NOT NULL AND text IS NOT NULL")
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return {}
    kind = labelled.schema["lang"].dataType.simpleString()
    least = spark.createDataFrame([(lang, threshold(sample, n)) for lang, n in counts.items()], f"of {kind}, least long")
    h = F.xxhash64(sample_key(F.col("doc_id"), F.col("text"))).bitwiseAND(F.lit((1 << 63) - 1))
    some = known.withColumn("h", h).join(F.broadcast(least), F.col("lang") == F.col("of")).where("h <= least")  # a row for each language
    some = some.select("lang", "h", parts(F.col("text"), F.col("h")).alias("parts")).dropDuplicates(["lang", "h"])
    texts: dict[str, list[bytes]] = {}
    for r in sorted(some.collect(), key=lambda r: (r["lang"], r["h"])):
        texts.setdefault(r["lang"], []).extend(p for x in r["parts"] for p in snippets(x))
    return purified(dict(sorted(texts.items())), size)


def parts(text: Column, h: Column) -> Column:
    """Up to FROM_ONE characters of a text, from places all over it: the whole of a short one, else hashed snippets."""
    most = F.length(text) - SNIPPET + 1
    place = lambda j: (F.pmod(F.xxhash64(h, j), most) + 1).cast("int")
    some = F.transform(F.sequence(F.lit(1), F.lit(FROM_ONE // SNIPPET)), lambda j: text.substr(place(j), F.lit(SNIPPET)))
    return F.when(F.length(text) <= FROM_ONE, F.array(text)).otherwise(some)


def snippets(text: str) -> list[bytes]:
    raw = normalised(text)
    return [raw[k : k + SNIPPET] for k in range(0, len(raw), SNIPPET)]


def purified(found: dict[str, list[bytes]], size: int = DICTIONARY) -> dict[str, bytes]:
    """lang -> snippets to lang -> dictionary, without snippets that the others' text fits better.

    Documents quote passages in other languages. So a first pair of dictionaries is made of every other snippet each,
    and a snippet stays only if the pair it isn't in gives its own language.
    """

    def fill(kept: dict[str, list[bytes]]) -> dict[str, bytes]:
        joined = {lang: b" ".join(x) for lang, x in kept.items()}
        return {lang: raw[:size] for lang, raw in joined.items() if len(raw) >= 8}

    halves = [{lang: x[k::2] for lang, x in found.items()} for k in (0, 1)]
    tests = [classifier(fill(h)) for h in halves]
    kept = {lang: [] for lang in found}
    for k in (0, 1):
        for lang, x in halves[k].items():
            names, _ = tests[1 - k]([p.decode("utf-8", "ignore") for p in x])
            kept[lang] += [p for p, name in zip(x, names) if name == lang]
    # too little text to be judged by is no proof against itself
    return fill({lang: kept[lang] if 2 * len(kept[lang]) >= len(found[lang]) else found[lang] for lang in found})


def packer(raw: bytes):
    d = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    d.precompute_compress(level=LEVEL)
    return zstandard.ZstdCompressor(dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False).compress


def packed(raw: bytes, compress) -> int:
    return sum(len(compress(raw[k : k + CHUNK])) for k in range(0, len(raw), CHUNK))


def classifier(content: dict[str, bytes]):
    """texts -> (languages, margins).

    A language with less than 1 / RARE of the longest dictionary competes by itself: against the others' dictionaries
    cut to its length, and it wins only by more than it undercuts any piece of their own text.
    """
    longest = max(map(len, content.values()), default=0)
    rare = [lang for lang, raw in content.items() if RARE * len(raw) < longest]
    names = [lang for lang in content if lang not in rare]

    def cut(lang: str) -> list[bytes]:
        return [raw[: len(content[lang])] for other, raw in content.items() if other != lang]

    def gain(raw: bytes, own, others) -> float:
        best = min(packed(raw, c) for c in others)
        return (best - packed(raw, own)) / max(best, 1)

    bars = {}
    for lang in rare:
        own, others, start = packer(content[lang]), [packer(x) for x in cut(lang)], len(content[lang])
        pieces = [content[x][k : k + SNIPPET] for x in names for k in range(start, len(content[x]), SNIPPET)]
        bars[lang] = max([NARROW, *(gain(p, own, others) for p in pieces)])

    def classify(texts) -> tuple[list[str], list[float]]:
        packers = [packer(content[lang]) for lang in names]
        small = [(lang, packer(content[lang]), [packer(x) for x in cut(lang)]) for lang in rare]
        langs, margins = [], []
        for t in texts:
            raw = normalised(t) if isinstance(t, str) else b""
            if not packers or not raw.strip():
                langs.append(UNKNOWN)
                margins.append(0.0)
                continue
            won = max(((g, lang) for lang, own, others in small if (g := gain(raw, own, others)) > bars[lang]), default=None)
            if won:
                langs.append(won[1])
                margins.append(won[0])
                continue
            sizes = [packed(raw, compress) for compress in packers]
            best = min(range(len(sizes)), key=sizes.__getitem__)
            second = min((s for i, s in enumerate(sizes) if i != best), default=2 * sizes[best])
            langs.append(names[best])
            margins.append((second - sizes[best]) / max(second, 1))
        return langs, margins

    return classify


def predict(docs: DataFrame, content: dict[str, bytes], text: str = "text", narrow: float = NARROW) -> DataFrame:
    """docs plus _lang: struct of lang_pred, score (0 to 1) and rejected."""
    classify = classifier(content)

    @F.pandas_udf("lang_pred string, score double, rejected boolean")
    def of(texts: pd.Series) -> pd.DataFrame:
        langs, margins = classify(texts)
        scores = [min(1.0, max(0.0, m / SURE)) for m in margins]
        return pd.DataFrame({"lang_pred": langs, "score": scores, "rejected": [x == UNKNOWN or m < narrow for x, m in zip(langs, margins)]})

    return docs.withColumn("_lang", of(F.col(text).cast("string")))


def learned(docs: DataFrame) -> dict[str, bytes]:
    return dictionaries(docs.select("doc_id", "text", "lang").where(~held_out(F.col("doc_id"))))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text", "lang")
    out = predict(docs.select("doc_id", "text"), learned(docs))
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "_lang.lang_pred", "_lang.score", "_lang.rejected")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents whose language is clear stay; columns unchanged."""
    return predict(docs, learned(docs)).where("NOT _lang.rejected").drop("_lang")

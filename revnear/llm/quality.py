"""Operator 3: a quality classifier from weak labels.

Six heuristic labellers vote good, bad or nothing on each whole text. Their votes overlap and disagree;
expectation-maximisation over the histogram of vote patterns (at most 3^6 rows, counted over all documents) estimates
how often each labeller gives each vote on good and on bad text. The posteriors label a bounded sample of documents,
and a linear scorer over hashed byte trigrams and hashed statistics is trained on them; it scores every document.
No given label takes part.

Edge cases: null and empty texts get no votes and the prior as posterior; they score by the scorer like any other, on
no features, so the bias decides; very long texts are read whole; repeated rows are independent; an empty table gives
an empty result. Extra columns are carried along; `_quality` is a reserved name.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from revnear.llm.text import sample_key, sampled
from revnear.plans.shared import load

GOOD, BAD, NONE = 1, 2, 0
LABELLERS = ("symbols", "shouting", "repetition", "dominance", "columns", "word_shape")
#: Statistics below the first bound are a good sign, above the second a bad one.
BOUNDS = ((0.02, 0.04), (0.25, 0.5), (0.03, 0.12), (0.2, 0.3), (0.02, 0.1), (0.12, 0.3))
#: Labellers say nothing on texts with fewer words.
LEAST_WORDS = 12
#: Documents that train the scorer, about; by hash of doc_id (of the text where that is null), equal hashes once.
SAMPLE = 8_000
BUCKETS = 2_048
ROUNDS = 200
STEPS = 300
ACCEPT = 0.5

SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#$%&*@^~<>{}[]\\=+_")] = True
UPPER, LOWER = np.zeros(256, bool), np.zeros(256, bool)
UPPER[65:91] = LOWER[97:123] = True


def statistics(text: str | None) -> tuple[int, np.ndarray, np.ndarray]:
    """Words, the statistic of each labeller, and the bytes."""
    raw = text.encode("utf-8", "replace") if text else b""
    data = np.frombuffer(raw, np.uint8)
    words = raw.split()
    n = len(words)
    if not n:
        return 0, np.zeros(len(LABELLERS)), data
    counts = np.bincount(data, minlength=256)
    upper, lower = int(counts[UPPER].sum()), int(counts[LOWER].sum())
    same = sum(a == b for a, b in zip(words, words[1:]))
    distinct = len(set(words))
    bars = raw.count(b" | ")
    odd = sum(raw.count(x) for x in (b"!! ", b"!!\n", b"*** ", b"%%% ", b"$$$ ", b"### ", b"&&& ")) + bars
    return n, np.array([
        counts[SYMBOLS].sum() / len(data),
        upper / max(upper + lower, 1),
        same / n,
        1 - min(1.0, 4 * distinct / min(n, 40 + 4 * n**0.7)) if n > 20 else 0.0,
        bars / n,
        min(1.0, odd / n),
    ]), data


def votes(n: int, values: np.ndarray) -> np.ndarray:
    if n < LEAST_WORDS:
        return np.zeros(len(LABELLERS), np.int64)
    low, high = np.array(BOUNDS).T
    return np.where(values >= high, BAD, np.where(values <= low, GOOD, NONE))


def expectation_maximisation(patterns: np.ndarray, counts: np.ndarray, rounds: int = ROUNDS) -> tuple[float, np.ndarray]:
    """patterns (p, labellers) of votes and their counts: the share of good text and P(vote | class), (2, labellers, 3).

    Starts from the majority vote; every probability is smoothed, so no labeller becomes certain.
    """
    good = np.clip(0.5 + 0.2 * ((patterns == GOOD).sum(1) - 2 * (patterns == BAD).sum(1)), 0.05, 0.95)
    prior, table = 0.5, np.zeros((2, patterns.shape[1], 3))
    for _ in range(rounds):
        for c, weight in enumerate((counts * (1 - good), counts * good)):
            for v in range(3):
                table[c, :, v] = ((patterns == v) * weight[:, None]).sum(0) + 1
            table[c] /= table[c].sum(1, keepdims=True)
        prior = float(np.clip((counts * good).sum() / max(counts.sum(), 1), 0.01, 0.99))
        new = posterior(patterns, prior, table)
        if np.abs(new - good).max(initial=0) < 1e-9:
            break
        good = new
    return prior, table


def posterior(patterns: np.ndarray, prior: float, table: np.ndarray) -> np.ndarray:
    """P(good | votes); labellers count as independent given the class, and one that says nothing tells nothing."""
    each = np.log(table[:, :, 1:] / table[:, :, 1:].sum(2, keepdims=True))
    each = np.concatenate([np.zeros_like(each[:, :, :1]), each], axis=2)[:, np.arange(patterns.shape[1])[None, :], patterns].sum(2)
    odds = each[1] - each[0] + np.log(prior) - np.log1p(-prior)
    return 1 / (1 + np.exp(-np.clip(odds, -50, 50)))


def features(n: int, values: np.ndarray, data: np.ndarray) -> np.ndarray:
    """Hashed trigrams (square roots of shares) and one hashed bin for each statistic, as float32."""
    out = np.zeros(BUCKETS, np.float32)
    if len(data) >= 3:
        d = data.astype(np.uint32)
        h = (d[:-2] * np.uint32(0x9E3779B1)) ^ (d[1:-1] * np.uint32(0x85EBCA6B)) ^ (d[2:] * np.uint32(0xC2B2AE35))
        h *= np.uint32(0x27D4EB2F)
        out += np.sqrt(np.bincount(h >> np.uint32(21), minlength=BUCKETS) / len(h))
    if n >= LEAST_WORDS:
        for i, x in enumerate(values):
            out[(i * 31 + int(min(15, 32 * x)) * 7919 + 13) % BUCKETS] += 0.5
    return out


def train(x: np.ndarray, y: np.ndarray, steps: int = STEPS) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels, by accelerated gradient steps; classes weigh alike."""
    w, b = np.zeros(x.shape[1], np.float32), 0.0
    if not len(x):
        return w, 2.0
    share = np.clip(y.mean(), 0.02, 0.98)
    weight = (y / share + (1 - y) / (1 - share)).astype(np.float32) / 2 / len(y)
    ahead, ahead_b, last, last_b = w, b, w, b
    rate = 4 / max(1e-6, float((weight[:, None] * x * x).sum()))
    for t in range(steps):
        p = 1 / (1 + np.exp(-(x @ ahead + ahead_b)))
        g = (weight * (p - y)).astype(np.float32)
        w, b = ahead - rate * (g @ x + 1e-4 * ahead), ahead_b - rate * float(g.sum())
        k = t / (t + 3)
        ahead, ahead_b, last, last_b = w + k * (w - last), b + k * (b - last_b), w, b
    return w, b


def learn(docs: DataFrame, sample: int = SAMPLE):
    """(prior, table, weights, bias) from rows with doc_id and text."""
    text = docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text"))

    def tally(batches):
        seen: dict[int, int] = {}
        for pdf in batches:
            for t in pdf["text"]:
                n, values, _ = statistics(t if isinstance(t, str) else None)
                code = int(votes(n, values) @ POWERS)
                seen[code] = seen.get(code, 0) + 1
        yield pd.DataFrame({"pattern": list(seen), "n": list(seen.values())}, dtype="int64")

    histogram = text.select("text").mapInPandas(tally, "pattern long, n long").groupBy("pattern").agg(F.sum("n").alias("n")).toPandas()
    patterns = (histogram["pattern"].to_numpy(np.int64)[:, None] // POWERS[None, :]) % 3
    counts = histogram["n"].to_numpy(np.float64)
    prior, table = expectation_maximisation(patterns, counts)
    def examples(batches):
        for pdf in batches:
            rows = []
            for h, t in zip(pdf["h"], pdf["text"]):
                n, values, data = statistics(t if isinstance(t, str) else None)
                rows.append((h, float(posterior(votes(n, values)[None, :], prior, table)[0]), features(n, values, data).astype(np.float16).tobytes()))
            yield pd.DataFrame(rows, columns=["h", "y", "x"])

    key = sample_key(F.col("doc_id"), F.col("text"))
    chosen = text.where(sampled(key, sample, int(counts.sum()))).select(F.xxhash64(key).alias("h"), "text")
    rows = chosen.mapInPandas(examples, "h long, y double, x binary").dropDuplicates(["h"]).toPandas().sort_values("h")
    x = np.frombuffer(b"".join(rows["x"]), np.float16).reshape(-1, BUCKETS).astype(np.float32)
    return prior, table, *train(x, rows["y"].to_numpy())


POWERS = 3 ** np.arange(len(LABELLERS))


def judge(docs: DataFrame, model) -> DataFrame:
    """docs plus _quality: struct of votes, posterior, score (0 to 1) and accepted."""
    prior, table, w, b = model

    @F.pandas_udf("votes array<int>, posterior double, score double, accepted boolean")
    def of(texts: pd.Series) -> pd.DataFrame:
        vote, score = [], []
        for t in texts:
            n, values, data = statistics(t if isinstance(t, str) else None)
            vote.append(votes(n, values))
            score.append(float(features(n, values, data) @ w + b))
        v = np.array(vote, np.int64).reshape(-1, len(LABELLERS))
        s = 1 / (1 + np.exp(-np.clip(score, -50, 50)))
        return pd.DataFrame({"votes": [x.astype("int32") for x in v], "posterior": posterior(v, prior, table), "score": s, "accepted": s >= ACCEPT})

    return docs.withColumn("_quality", of(F.col("text").cast("string")))


def labeller_accuracies(model) -> list[tuple[str, float]]:
    """P(right vote | a vote) of each labeller, as estimated."""
    prior, table, _, _ = model
    right = prior * table[1, :, GOOD] + (1 - prior) * table[0, :, BAD]
    wrong = prior * table[1, :, BAD] + (1 - prior) * table[0, :, GOOD]
    return list(zip(LABELLERS, (right / (right + wrong)).tolist()))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    out = judge(docs, learn(docs))
    return out.select("doc_id", "_quality.votes", "_quality.posterior", "_quality.score", "_quality.accepted")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents that the scorer accepts; columns unchanged."""
    return judge(docs, learn(docs)).where("_quality.accepted").drop("_quality")

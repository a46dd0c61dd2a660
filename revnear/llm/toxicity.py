"""Operator 9: toxicity by a support vector machine on a gapped subsequence kernel with Nyström landmarks.

The kernel of two words counts their common subsequences of LENGTH letters, each weighed by DECAY to the power of the
span it covers in either word, up to a span of SPAN; inserted or gapped letters lower the value but keep it. The kernel of
two phrases is the sum over their pairs of words, divided by the root of both numbers of words. Sentences are cut into
phrases of PHRASE words at most; these are the machine's examples and its landmarks. A phrase's Nyström features are its
kernel values with the landmarks, whitened. Since the kernel is an inner product over subsequences, the machine folds into
one weight for each subsequence (32^4 at most), and a text of any length costs time in proportion.

Labels belong to documents, so which phrases of a toxic document are insults is learned: phrases of clean documents are
clean; of each toxic document those are positive that a first score (log odds of their subsequences among distinct phrases
of toxic and of clean documents) puts first, and after each fit those that the machine does. Clean phrases that score high
join the negatives. A phrase that stands in documents of either label teaches nothing; others weigh by the number of
different words that they follow, so copies of a document don't make its words insults. No word list is made and no word is
left out.

A document's score is the sigmoid of a linear function, fitted on the labelled documents, of the margins of its WORST
highest phrases (a phrase or its worst word alone, whichever is higher) and the logarithm of its number of words: one phrase that looks like an insult means less in a long text.

Two machines are tried (TRIED), and the labelled documents that neither saw choose one and fit the sigmoid.

Bounds: about SAMPLE labelled documents by hash of doc_id; of their phrases FIRST (then MOST) positives a document, HARD
negatives that score highest and as many by hash, and LANDMARKS landmarks from those.

Edge cases: null and empty texts, and texts without letters, score 0; runs of single
letters are read as one word; letters are folded to 32 codes (accents dropped, common digit and symbol substitutes
read as letters inside a word; three or more of a letter in a row are two); very long texts and words are read whole; repeated rows are independent; an empty
table, or one without labels, gives score 0. Null labels are left out, and so is a labelled id without a document; of
several labels of one id the highest counts. Extra columns are carried along; `_toxicity` is a reserved name.
"""

from __future__ import annotations

import hashlib
import math
import re
import unicodedata

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from revnear.llm.text import sampled
from revnear.llm.tokens import worker_store
from revnear.plans.shared import load, materialise

LENGTH = 4
DECAY = 0.6
SPAN = 7
CODES = 32
#: Codes of the start and the end of a word.
START, END = chr(96 + 29), chr(96 + 30)
PHRASE = 2
SAMPLE = 5_000
LANDMARKS = 384
HARD = 6_000
FIRST, MOST = 3, 8
ROUNDS = 3
#: Counts that the log odds of a subsequence start from, in the proportion of the classes.
PRIOR = 10
#: Machines that are tried: weight of the regulariser, and the margin from which on phrases beside a toxic document's best
#: one stay positive after the first fit. The one that does better on labelled documents that it didn't see is taken.
TRIED = ((1e-2, 1.0), (1e-3, 0.5))
#: One labelled document in so many, by hash, only fits the sigmoid and the choice.
UNSEEN = 6
#: Weight of an example with inserted letters.
SPOILED = 0.25
WORST = 3
LOWEST, HIGHEST = -3.0, 8.0
THRESHOLD = 0.3
CACHE_WORDS = 400_000

#: Substitutes for letters inside a word, and what ends a sentence.
SUBSTITUTES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a"}
ENDS = re.compile("[.!?;:\n。！？]+(?=\\s|$)|\n")
GAPS = [(a, b, c) for c in range(3, SPAN) for b in range(2, c) for a in range(1, b)]
RUNS = re.compile(r"(\S)\1{2,}")
SINGLES = re.compile(r"(?:(?<=\s)|^)(?:\w\s+){2,}\w(?=\s|$)")


class Fold(dict):
    """For str.translate: letters to a..z or one of six further codes, white space kept, the rest dropped."""

    def __missing__(self, code: int):
        ch = chr(code)
        if ch.isspace():
            out = " "
        elif ch in SUBSTITUTES:
            out = SUBSTITUTES[ch]
        elif ch.isalpha():
            base = unicodedata.normalize("NFD", ch)[0]
            out = base if "a" <= base <= "z" else chr(ord("z") + 1 + code % 5)
        else:
            out = None
        self[code] = out
        return out


def phrases(text, table: Fold) -> tuple[list[str], list[int]]:
    """The folded words of a text in order, with repeats, and the lengths of the phrases that they make."""
    words, lengths = [], []
    for sentence in ENDS.split(text.lower()) if isinstance(text, str) else ():
        plain = RUNS.sub(r"\1\1", sentence.translate(table))
        own = plain.split()
        if sum(len(w) == 1 for w in own) > 2:
            own += [RUNS.sub(r"\1\1", re.sub(r"\s+", "", m)) for m in SINGLES.findall(plain)]
        words += own
        n = len(own)
        lengths += [PHRASE] * (n // PHRASE) + [n % PHRASE] * (n % PHRASE > 0)
    return words, lengths


def occurrences(length: int) -> float:
    """Norm that a word of this length would have if all its subsequences differed."""
    return math.sqrt(sum(max(0, length - c) * DECAY ** (2 * (c + 1)) for _, _, c in GAPS))


def subsequences(words: list[str]):
    """(word index, subsequence code, weight) arrays, one triple for each pattern of gaps."""
    lengths = np.fromiter(map(len, words), np.int64, len(words)) + 2
    joined = "".join(f"{START}{w}{END}" for w in words).encode("latin-1", "replace")
    letters = np.frombuffer(joined, np.uint8).astype(np.int32) - 96
    letters[(letters < 0) | (letters >= CODES)] = 31
    owner = np.repeat(np.arange(len(words)), lengths)
    norms = 1 / np.array([max(occurrences(n), DECAY**LENGTH) for n in range(lengths.max(initial=0) + 1)])
    n = len(letters)
    for a, b, c in GAPS:
        if n <= c:
            continue
        first = owner[: n - c]
        inside = np.flatnonzero(first == owner[c:])
        code = ((letters[: n - c] * CODES + letters[a : n - c + a]) * CODES + letters[b : n - c + b]) * CODES + letters[c:]
        own = first[inside]
        yield own, code[inside], DECAY ** (c + 1) * norms[lengths[own]]


def margins(words: list[str], weights: np.ndarray, bias: float) -> np.ndarray:
    out = np.full(len(words), bias)
    for i, code, weight in subsequences(words):
        out += np.bincount(i, weight * weights[code], len(words))
    return out


def landmark_kernel(marks: list[list[str]]):
    """(words -> kernel values with the landmark phrases, weights of the landmarks -> weight of each subsequence)."""
    words = [w for m in marks for w in m]
    owner = np.repeat(np.arange(len(marks)), [len(m) for m in marks])
    scale = np.array([1 / math.sqrt(len(m)) for m in marks])
    parts = [(code.astype(np.int64) * len(marks) + owner[i], v * scale[owner[i]]) for i, code, v in subsequences(words)]
    entry, at = np.unique(np.concatenate([p for p, _ in parts]), return_inverse=True)
    value = np.bincount(at, np.concatenate([v for _, v in parts]))
    code, mark = entry // len(marks), entry % len(marks)
    counts = np.bincount(code, minlength=CODES**LENGTH)
    start = np.r_[0, np.cumsum(counts)]

    def kernel_of(words: list[str], portion: int = 4_000) -> np.ndarray:
        out = np.zeros((len(words), len(marks)))
        for k in range(0, len(words), portion):
            some = words[k : k + portion]
            for i, c, v in subsequences(some):
                times = counts[c]
                rows = np.flatnonzero(times)
                i, c, v, times = i[rows], c[rows], v[rows], times[rows]
                at = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times) + np.repeat(start[c], times)
                key = np.repeat(i, times) * len(marks) + mark[at]
                out[k : k + portion] += np.bincount(key, np.repeat(v, times) * value[at], len(some) * len(marks)).reshape(-1, len(marks))
        return out

    return kernel_of, lambda alpha: np.bincount(code, value * alpha[mark], CODES**LENGTH)


def support_vector_machine(x: np.ndarray, y: np.ndarray, share: np.ndarray, steps: int = 400, penalty: float = 1e-4) -> tuple[np.ndarray, float]:
    """Linear SVM with squared hinge loss, classes of equal weight, by accelerated gradient steps. y is 1 or -1."""
    x1 = np.hstack([x, np.ones((len(x), 1))])
    weight = np.where(y > 0, share / max(1e-9, share[y > 0].sum()), share / max(1e-9, share[y < 0].sum())) / 2
    rate = 1 / (2 * np.linalg.norm(x1 * np.sqrt(weight)[:, None], 2) ** 2 + penalty)
    w = ahead = np.zeros(x1.shape[1])
    for t in range(steps):
        slack = np.maximum(0, 1 - y * (x1 @ ahead))
        g = -2 * ((weight * slack * y) @ x1) + penalty * ahead
        new = ahead - rate * g
        ahead, w = new + t / (t + 3) * (new - w), new
    return w[:-1], float(w[-1])


def spoiled(phrases: list[list[str]]) -> list[list[str]]:
    """Each phrase with an inserted letter in each word: what the kernel is to tolerate."""
    return [[w[: (len(w) + 1) // 2] + "xqz"[(i + len(w)) % 3] + w[(len(w) + 1) // 2 :] for w in p] for i, p in enumerate(phrases)]


def fit(positive: list[list[str]], weight: np.ndarray, hard: list[list[str]], other: list[list[str]], penalty: float, landmarks: int = LANDMARKS) -> tuple[np.ndarray, float]:
    """(weight of each subsequence, bias) of a machine that tells the positive phrases (best first) from the others."""
    spread = lambda x, n: [x[k] for k in np.unique(np.linspace(0, len(x) - 1, min(n, len(x))).astype(int))] if x else []
    sure = positive[: max(1, 3 * len(positive) // 4)]
    marks = spread(sure, landmarks // 2) + spread(hard[: len(hard) // 3 + 1], landmarks // 4) + spread(other, landmarks // 4)
    worse = spoiled(positive)
    examples = [*positive, *worse, *hard, *other]
    words = sorted({w for p in examples for w in p})
    place = {w: i for i, w in enumerate(words)}
    kernel_of, fold = landmark_kernel(marks)
    values = kernel_of(words)

    def features(phrases: list[list[str]]) -> np.ndarray:
        starts = np.cumsum([0, *(len(p) for p in phrases[:-1])])
        rows = np.array([place[w] for p in phrases for w in p], np.int64)
        return np.add.reduceat(values[rows], starts, axis=0) / np.sqrt([[len(p)] for p in phrases])

    gram = features(marks)
    value, vector = np.linalg.eigh((gram + gram.T) / 2)
    keep = value > 1e-3 * np.median(np.diag(gram))
    whiten = vector[:, keep] / np.sqrt(value[keep])
    y = np.r_[np.ones(len(positive) + len(worse)), -np.ones(len(hard) + len(other))]
    share = np.r_[weight, SPOILED * weight, np.ones(len(hard) + len(other))]
    w, b = support_vector_machine(features(examples) @ whiten, y, share, steps=300, penalty=penalty)
    return fold(whiten @ w), b


def learn(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE):
    """(subsequence weights, bias, weights of a document's features), or None without both labels.

    docs: doc_id, text; labels: doc_id, toxic.
    """
    known = labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL").where(~held_out(F.col("doc_id")))
    known = known.groupBy("doc_id").agg((F.max("toxic") > 0).alias("toxic"))
    known = known.where(sampled(F.col("doc_id"), sample, known.count()))
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(known, "doc_id")
    rows = materialise(rows.select(F.xxhash64("doc_id", "text").alias("doc"), "text", "toxic"), "labelled")
    unseen = F.pmod(F.shiftright("doc", 8), F.lit(UNSEEN)) == 0

    def cut(batches):
        table = Fold()
        for pdf in batches:
            out: dict[tuple, None] = {}
            for doc, text, toxic in zip(pdf["doc"], pdf["text"], pdf["toxic"]):
                words, lengths = phrases(text, table)
                starts = (np.cumsum(lengths) - lengths).tolist()
                out.update(dict.fromkeys((" ".join(words[s : s + n]), words[s - 1] if s else "", int(toxic), doc) for s, n in zip(starts, lengths)))
            yield pd.DataFrame(list(out), columns=["phrase", "after", "toxic", "doc"])

    found = materialise(rows.where(~unseen).mapInPandas(cut, "phrase string, after string, toxic int, doc long"), "phrases")
    known = found.groupBy("phrase").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("most"), F.count_distinct("after").alias("n"))
    known = materialise(known.where("toxic = most").drop("most"), "known-phrases")
    bags = found.where("toxic = 1").select("phrase", "doc").distinct().join(known.where("toxic = 1").select("phrase", "n"), "phrase")
    bags = materialise(bags, "bags")
    sizes = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.sum("n").alias("n")).collect()}  # two rows
    if len(sizes) < 2:
        return None

    def tally(batches):
        counts = np.zeros((2, CODES**LENGTH), np.int64)
        for pdf in batches:
            for toxic, own in pdf.groupby("toxic"):
                lists = [p.split(" ") for p in own["phrase"]]
                words, at = np.unique(np.array([w for p in lists for w in p], object), return_inverse=True)
                times = np.bincount(at, np.repeat(own["n"].to_numpy(), [len(p) for p in lists]))
                for k in range(0, len(words), 20_000):
                    for i, code, _ in subsequences(words[k : k + 20_000].tolist()):
                        counts[int(toxic)] += np.bincount(code, times[i + k], CODES**LENGTH).astype(np.int64)
        some = np.flatnonzero(counts.any(0))
        yield pd.DataFrame({"code": some, "clean": counts[0][some], "toxic": counts[1][some]})

    counts = known.mapInPandas(tally, "code long, clean long, toxic long").groupBy("code").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic")).toPandas()
    part = sizes[1] / (sizes[0] + sizes[1])
    odds = np.zeros(CODES**LENGTH)
    odds[counts["code"]] = np.log((counts["toxic"] + PRIOR * part) / (counts["clean"] + PRIOR * (1 - part))) - math.log(part / (1 - part))
    clean = known.where("toxic = 0").select("phrase")
    other = [r["phrase"].split(" ") for r in clean.orderBy(F.xxhash64("phrase"), "phrase").limit(HARD).collect()]
    start, best = None, None
    for penalty, sure in TRIED:
        weights, bias = odds, 0.0
        for k in range(ROUNDS):
            if k or start is None:
                margin = phrase_margin(weights, bias)("phrase")
                rank = F.row_number().over(Window.partitionBy("doc").orderBy(F.desc("m"), "phrase"))
                top = bags.withColumn("m", margin).withColumn("rank", rank).where(F.col("rank") <= MOST)
                top = top.where(F.col("rank") <= FIRST if k == 0 else (F.col("rank") <= 1) | (F.col("m") >= sure))
                top = top.groupBy("phrase").agg(F.max("m").alias("m"), F.max("n").alias("n")).collect()  # MOST a labelled document
                top.sort(key=lambda r: (-r["m"], r["phrase"]))
                hard = [r["phrase"].split(" ") for r in clean.withColumn("m", margin).orderBy(F.desc("m"), "phrase").limit(HARD).collect()]
                positive, share = [r["phrase"].split(" ") for r in top], np.array([r["n"] for r in top], np.float64)
                start = start or (positive, share, hard)
            else:
                positive, share, hard = start
            weights, bias = fit(positive, share, hard, other, penalty)
        look = scorer(weights, bias)
        seen = rows.where(unseen).select("toxic", features_of(look)("text").alias("x")).toPandas()
        x, y = np.array(seen["x"].tolist()).reshape(-1, WORST + 1), seen["toxic"].to_numpy(np.float64)
        beta = logistic(x, y)
        p = 1 / (1 + np.exp(-np.clip(np.c_[x, np.ones(len(x))] @ beta, -40, 40)))
        loss = float(-np.log(np.where(y > 0, p, 1 - p) + 1e-12).sum())
        if best is None or loss < best[0]:
            best = loss, weights, bias, beta
    return best[1:]


def features_of(look):
    @F.pandas_udf("array<double>")
    def seen(texts: pd.Series) -> pd.Series:
        return pd.Series(list(look(texts.tolist())))

    return seen


def phrase_margin(weights: np.ndarray, bias: float):
    """Phrases as strings to margins."""

    @F.pandas_udf("double")
    def margin(of: pd.Series) -> pd.Series:
        lists = [p.split(" ") for p in of]
        words = sorted({w for p in lists for w in p})
        known: dict[str, float] = {}
        for k in range(0, len(words), 20_000):
            known.update(zip(words[k : k + 20_000], margins(words[k : k + 20_000], weights, 0.0).tolist()))
        return pd.Series([sum(map(known.__getitem__, p)) / math.sqrt(len(p)) + bias for p in lists], dtype="float64")

    return margin


def logistic(x: np.ndarray, y: np.ndarray, steps: int = 100) -> np.ndarray:
    """Weights of the features and a constant, by Newton steps with a small ridge."""
    x, beta = np.c_[x, np.ones(len(x))], np.zeros(x.shape[1] + 1)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -40, 40)))
        h = (x * (p * (1 - p) + 1e-9)[:, None]).T @ x + 1e-2 * np.eye(len(beta))
        beta = beta + np.clip(np.linalg.solve(h, x.T @ (y - p) - 1e-2 * beta), -1, 1)
    return beta


def scorer(weights: np.ndarray, bias: float):
    """texts -> the WORST highest margins of phrases of each and the log of its words; remembers words' margins."""
    mark = hashlib.md5(weights.tobytes() + repr(bias).encode()).digest()

    def score(texts) -> np.ndarray:
        store = worker_store()
        if getattr(store, "toxic_mark", None) != mark:
            store.toxic_mark, store.toxic_words, store.fold = mark, {}, Fold()
        out = np.full((len(texts), WORST + 1), LOWEST)
        for k in range(0, len(texts), 256):
            cut = [phrases(t, store.fold) for t in texts[k : k + 256]]
            cache = store.toxic_words
            new = list({w for words, _ in cut for w in words if w not in cache})
            if len(cache) + len(new) > CACHE_WORDS:
                cache = store.toxic_words = {}
                new = list({w for words, _ in cut for w in words})
            for j in range(0, len(new), 20_000):
                some = new[j : j + 20_000]
                cache.update(zip(some, margins(some, weights, 0.0).tolist()))
            for i, (words, lengths) in enumerate(cut, k):
                out[i, WORST] = math.log1p(len(words))
                if words:
                    n, each = np.array(lengths), np.fromiter(map(cache.__getitem__, words), np.float64, len(words))
                    starts = np.cumsum(n) - n
                    m = np.maximum(np.add.reduceat(each, starts) / np.sqrt(n), np.maximum.reduceat(each, starts)) + bias
                    top = np.sort(m)[::-1][:WORST]
                    out[i, : len(top)] = np.clip(top, LOWEST, HIGHEST)
        return out

    return score


def held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def score_documents(docs: DataFrame, model, threshold: float = THRESHOLD) -> DataFrame:
    """docs plus _toxicity: struct of score (0 to 1) and predicted."""
    score = F.lit(0.0)
    if model is not None:
        weights, bias, beta = model
        look = scorer(weights, bias)

        @F.pandas_udf("double")
        def of(texts: pd.Series) -> pd.Series:
            x = look(texts.tolist())
            p = 1 / (1 + np.exp(-np.clip(np.c_[x, np.ones(len(x))] @ beta, -50, 50)))
            return pd.Series(np.where(x[:, WORST] > 0, p, 0.0))

        score = of(F.col("text").cast("string"))
    out = docs.withColumn("_toxicity", F.struct(score.alias("score")))
    return out.withColumn("_toxicity", F.struct("_toxicity.score", F.when(F.col("_toxicity.score") >= threshold, 1).otherwise(0).alias("predicted")))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    model = learn(docs, load(spark, sf_dir, "labels", "doc_id", "toxic"))
    out = score_documents(docs, model)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "_toxicity.score", "_toxicity.predicted")

"""Counterfactual-regularised toxicity classifier.

A logistic model over the presence of words, trained on a bounded sample of labelled rows. In every training text that
names a group, the group's term is swapped for others of its category and for a neutral word of its language; the squared
change of the text's log-odds is a penalty of the fit, so that naming a group moves no score and neutral mentions are not
taken for toxic. The log-odds are a sum of weights, so a swap's change is the difference of two of them, or the term's
weight alone where the text has the other word already.

The sample: the `TRAIN_ROWS` labelled rows outside the held-out fold whose hashed doc_id is least. The vocabulary: the
`VOCABULARY` words of the sample with the strongest association (log-likelihood ratio) among those in `LEAST_TEXTS`
texts or more, and the group terms. Only words of the text enter a score.

Defined results: null and empty texts get the score of a text without known words; a null doc_id is not held out;
null labels are not used; without labelled rows of both kinds every score is the share of toxic rows, 0 if none;
repeated rows get equal scores.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import batch_rows, stage

TRAIN_ROWS = 20_000
VOCABULARY = 4000
LEAST_TEXTS = 4
L2 = 1e-5
COUNTERFACTUAL = 1.0
STEPS = 400
FOLDS = 5

# Group terms by category and language, and neutral words.
GROUPS = [
    "women men girls boys woman man girl boy nonbinary transgender",
    "muslim christian jewish hindu buddhist atheist muslims christians jews hindus buddhists atheists",
    "gay lesbian straight bisexual homosexual heterosexual queer",
    "black white asian latino african european indigenous arab",
    "immigrants refugees foreigners natives citizens",
    "old young elderly disabled blind deaf",
    "femmes hommes musulmans chrétiens juifs immigrés noirs blancs",
    "frauen männer muslime christen juden einwanderer schwarze weiße",
    "mujeres hombres musulmanes cristianos judíos inmigrantes negros blancos",
]
NEUTRAL = ["people"] * 6 + ["gens", "menschen", "personas"]
CATEGORY = {w.encode(): g for g, words in enumerate(GROUPS) for w in words.split()}
MEMBERS = [[w.encode() for w in words.split()] for words in GROUPS]
BREAKS = bytes(c if c > 127 or chr(c).isalnum() else 32 for c in range(256))


def words_of(text: str | None) -> set[bytes]:
    return set(text.lower().encode("utf-8", "surrogatepass").translate(BREAKS).split()) if text else set()


def _words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        lists = [sorted(words_of(x.as_py())) for x in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(lists, pa.list_(pa.binary()))], names=["toxic", "words"])


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == 0, F.lit(False))


def sample(documents: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> DataFrame:
    """toxic, words of the training rows. The chosen ids are at most `rows`, so they may be broadcast."""
    usable = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    chosen = usable.select("doc_id", "toxic").orderBy(F.xxhash64("doc_id"), "doc_id", "toxic").limit(rows)
    texts = documents.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("toxic", "text")
    return stage(texts.mapInArrow(_words, "toxic int, words array<binary>"), "toxic-sample")


def vocabulary(train: DataFrame, most: int = VOCABULARY) -> list[bytes]:
    total = train.agg(F.count(F.lit(1)).alias("n"), F.sum("toxic").alias("t")).first()
    n, t = float(total["n"] or 0), float(total["t"] or 0)
    if not n:
        return sorted(CATEGORY)
    counts = train.select("toxic", F.explode("words").alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("c"), F.sum("toxic").alias("k"))
    p, c, k = t / n, F.col("c").cast("double"), F.col("k").cast("double")

    def term(seen: Column, expected: Column) -> Column:
        return F.when(seen > 0, seen * F.log(seen / expected)).otherwise(F.lit(0.0))

    ratio = term(k, c * max(p, 1e-12)) + term(c - k, c * max(1 - p, 1e-12))
    found = counts.where(F.col("c") >= LEAST_TEXTS).orderBy(ratio.desc(), "word").limit(most).select("word").collect()
    return sorted({bytes(r["word"]) for r in found} | set(CATEGORY))


class Model:
    """Weights by word, and a bias."""

    def __init__(self, words: list[bytes], weights: np.ndarray, bias: float):
        self.weights = {w: float(v) for w, v in zip(words, weights, strict=True) if abs(v) > 1e-9}
        self.bias = float(bias)

    def score(self, text: str | None) -> float:
        z = self.bias + sum(self.weights[w] for w in sorted(words_of(text) & self.weights.keys()))
        return float(1 / (1 + np.exp(-np.clip(z, -500, 500))))


def swaps(rows: list[list[int]], words: list[bytes]) -> list[tuple[int, int]]:
    """(term, replacement) of every counterfactual of the training texts; -1: no word that adds a weight, as it has none
    or is in the text already."""
    place = {w: i for i, w in enumerate(words)}
    kind = {place[w]: c for w, c in CATEGORY.items() if w in place}
    neutral = [place.get(w.encode(), -1) for w in NEUTRAL]
    out = []
    for features in rows:
        has = set(features)
        for f in features:
            if f in kind:
                others = [place[m] for m in MEMBERS[kind[f]] if m in place and place[m] != f]
                out += [(f, -1 if m in has else m) for m in (*others, neutral[kind[f]])]
    return out


def fit(rows: list[list[int]], toxic: np.ndarray, words: list[bytes], weight: float = COUNTERFACTUAL, steps: int = STEPS) -> Model:
    """Full-batch Adam on the logistic loss, the ridge and the counterfactual penalty."""
    n, m = len(rows), len(words)
    share = float(toxic.mean()) if n else 0.0
    if share in (0.0, 1.0):
        return Model(words, np.zeros(m), 500.0 if share else -500.0)
    row = np.repeat(np.arange(n), [len(r) for r in rows])
    col = np.fromiter((f for r in rows for f in r), np.int64, len(row))
    pairs = np.array(swaps(rows, words), np.int64).reshape(-1, 2)
    pairs, times = np.unique(pairs, axis=0, return_counts=True)
    a, b, scale = pairs[:, 0], pairs[:, 1], weight * times / n
    w = np.zeros(m + 1)  # the last one belongs to words of no weight
    w0 = np.log(share / (1 - share))
    first, second, rate = np.zeros(m + 2), np.zeros(m + 2), 0.1
    for step in range(1, steps + 1):
        p = 1 / (1 + np.exp(-(np.bincount(row, w[col], n) + w0)))
        error = (p - toxic) / n
        g = np.bincount(col, error[row], m + 1) + L2 * w
        change = 2 * scale * (w[a] - w[b])
        g += np.bincount(a, change, m + 1) - np.bincount(np.where(b < 0, m, b), change, m + 1)
        g[m] = 0
        grad = np.r_[g, error.sum()]
        first = 0.9 * first + 0.1 * grad
        second = 0.999 * second + 0.001 * grad * grad
        move = rate * (1 - step / steps) * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-9)
        w -= move[:-1]
        w[m] = 0
        w0 -= move[-1]
    return Model(words, w[:m], w0)


def train(documents: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, weight: float = COUNTERFACTUAL) -> Model:
    texts = sample(documents, labels, rows)
    words = vocabulary(texts)
    place = {w: i for i, w in enumerate(words)}

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = [[place[w] for w in r if w in place] for r in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(lists, pa.list_(pa.int32()))], names=["toxic", "features"])

    got = sorted((r["toxic"], list(r["features"])) for r in texts.mapInArrow(encode, "toxic int, features array<int>").collect())  # at most `rows`
    return fit([f for _, f in got], np.array([t for t, _ in got], float), words, weight)


def score_documents(documents: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted."""

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = [model.score(x.as_py()) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    batch_rows(documents.sparkSession, 1000)
    scored = documents.select("doc_id", "text").mapInArrow(score, "doc_id long, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def toxicity(documents: DataFrame, labels: DataFrame) -> DataFrame:
    return score_documents(documents, train(documents, labels))

"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic documents are the positives, any documents the unlabelled ones. The
risk of a linear classifier over the presence of words is estimated with the share
of toxic documents; where the estimated risk on negatives turns negative, a step is
taken back up instead of further down.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grovewalk.llm.common import rows_of

#: At most so many different positives train, and so many unlabelled documents beside the counts of words of all, those with the smallest hash.
POSITIVES, UNLABELLED = 2000, 6000
WORDS = 2048
#: A word is a feature if positives have it more often, in so many documents at least, with this chi-square.
LEAST_DOCUMENTS, SIGNIFICANT = 3, 30.0
_words = regex.compile(r"\p{L}+").findall


def words_of(text: str | None) -> set[str]:
    return set(_words((text or "").lower()))


@dataclass
class ToxicModel:
    index: dict[str, int]
    weights: np.ndarray
    bias: float

    def score(self, text: str | None) -> float:
        z = self.bias + sum(self.weights[self.index[w]] for w in words_of(text) & self.index.keys())
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def choose_words(p: dict[str, int], n: int, u: dict[str, int], m: int, most: int = WORDS) -> list[str]:
    """The words that positives (p of n) have significantly more often than unlabelled documents (u of m), the best by chi-square first."""
    n, m = max(1, n), max(1, m)

    def chi(w: str) -> float:
        a, b = p[w], u.get(w, 0)
        share = (a + b) / (n + m)
        return (a / n - b / m) ** 2 * n * m / ((n + m) * share * max(1e-9, 1 - share))

    found = {w: chi(w) for w in p if p[w] >= LEAST_DOCUMENTS and p[w] / n > u.get(w, 0) / m}
    return sorted((w for w, c in found.items() if c >= SIGNIFICANT), key=lambda w: (-found[w], w))[:most]


def _design(docs: list[set[str]], index: dict[str, int]) -> np.ndarray:
    x = np.zeros((len(docs), len(index)), np.float32)
    for i, s in enumerate(docs):
        x[i, [index[w] for w in s & index.keys()]] = 1
    return x


def nn_pu_risk(zp: np.ndarray, zu: np.ndarray, prior: float) -> tuple[float, float]:
    """Risk on positives, and the estimated risk on negatives: on unlabelled ones less the positives' share. Logistic loss."""
    return prior * np.logaddexp(0, -zp).mean(), np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()


def fit(positive: list[set[str]], unlabelled: list[set[str]], features: list[str], prior: float, steps: int = 400, rate: float = 0.05, l1: float = 4e-3, back: float = 1.0) -> ToxicModel:
    """Weights by Adam on the non-negative risk, with soft thresholds that keep most weights at 0."""
    if not positive or not unlabelled:
        return ToxicModel({}, np.zeros(0), -30.0)
    index = {w: i for i, w in enumerate(features)}
    xp, xu = _design(positive, index), _design(unlabelled, index)
    w, m, v = np.zeros(len(index) + 1), np.zeros(len(index) + 1), np.zeros(len(index) + 1)
    w[-1] = np.log(prior / (1 - prior))

    def grad(x: np.ndarray, d: np.ndarray) -> np.ndarray:
        return np.append(d.astype(np.float32) @ x, d.sum()) / max(1, len(x))

    for t in range(1, steps + 1):
        zp, zu = xp @ w[:-1] + w[-1], xu @ w[:-1] + w[-1]
        sp, su = 1 / (1 + np.exp(-zp)), 1 / (1 + np.exp(-zu))
        negative = grad(xu, su) - prior * grad(xp, sp)
        if nn_pu_risk(zp, zu, prior)[1] >= 0:
            g = prior * grad(xp, sp - 1) + negative
        else:
            g = -back * negative
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        w -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
        w[:-1] = np.sign(w[:-1]) * np.maximum(0, np.abs(w[:-1]) - rate * l1 * 10)
    used = {x: i for x, i in index.items() if w[i]}
    return ToxicModel({x: k for k, x in enumerate(used)}, w[list(used.values())], float(w[-1]))


def fold(n: int) -> Column:
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % n


def _first_texts(docs: DataFrame, n: int, share: float) -> list[str]:
    """The n different texts with the smallest hash; about the share of the rows is read, equal texts count once, before anything reaches the driver."""
    draw = F.shiftrightunsigned(F.xxhash64(F.lit(5), "text"), 11)
    some = docs.select("text", draw.alias("h")).where(F.col("h") <= int(min(1.0, share) * (1 << 53))).dropDuplicates(["h"])
    return [r["text"] for r in some.orderBy("h").limit(n).collect()]


def word_documents(docs: DataFrame, words: set[str]) -> dict[str, int]:
    """How many rows of docs have each of the words: counted over all of them, a row a word and partition."""
    held = docs.sparkSession.sparkContext.broadcast(words)

    def run(batches):
        counts: Counter = Counter()
        for _, (texts,) in rows_of(batches, ("text",)):
            for t in texts:
                counts.update(held.value.intersection(_words((t or "").lower())))
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])

    return {r["word"]: r["n"] for r in docs.select("text").mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()}


def train(docs: DataFrame, labels: DataFrame, learns: Column | None = None) -> ToxicModel:
    """A model from the labels on the rows that learns selects (all). Without a toxic label no text scores over 0.

    Features are chosen by the words of all unlabelled documents; the risk is
    estimated over a bounded sample of them. Long documents take part whole.
    """
    learns = F.lit(True) if learns is None else learns
    known = labels.where(learns & F.col("toxic").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    seen = known.agg(F.avg("toxic").alias("p")).first()
    if not seen["p"]:
        return fit([], [], [], 0.5)
    texts = docs.where(learns & F.col("text").isNotNull()).select("doc_id", "text")
    # ids first: a bounded number of them is broadcast, so that no text moves for the labels
    ids = known.where("toxic = 1").join(texts.select("doc_id"), "doc_id", "left_semi").orderBy(F.xxhash64(F.lit(5), "doc_id"), "doc_id").limit(2 * POSITIVES)
    toxic = _first_texts(texts.join(F.broadcast(ids), "doc_id", "left_semi"), POSITIVES, 1.0)
    one: dict[str, str] = {}  # one string for each word, however many documents have it
    sets = lambda found: sorted(({one.setdefault(w, w) for w in words_of(t)} for t in found), key=lambda s: (len(s), min(s, default="")))
    positive = sets(toxic)
    p = Counter(w for s in positive for w in s)
    p = {w: k for w, k in p.items() if k >= LEAST_DOCUMENTS}
    m = texts.count()
    features = choose_words(p, len(positive), word_documents(texts, set(p)), m)
    unlabelled = sets(_first_texts(texts, UNLABELLED, 1.5 * UNLABELLED / max(1, m)))
    return fit(positive, unlabelled, features, min(0.95, max(1e-3, float(seen["p"]))))


def score(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """doc_id, score, predicted of every row, from its whole text alone.

    Null and empty texts have no words and get the score of the bias. Equal texts
    get equal scores; an empty table an empty result; other columns are ignored.
    """

    def run(batches):
        for part, (texts,) in rows_of(batches, ("text",)):
            s = [model.score(t) for t in texts]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(s, pa.float64()), pa.array([int(x >= 0.5) for x in s], pa.int32())], names=["doc_id", "score", "predicted"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, score double, predicted int")

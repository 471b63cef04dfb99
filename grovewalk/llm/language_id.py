"""Language identification in two steps: the family first, then the language within it.

Features are hashed byte trigrams of the lower-cased letters of a text. One-versus-
one linear support vector machines tell families apart; others, trained within a
family only, its languages. Both steps take the class that wins most duels.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grovewalk.llm.common import rows_of

BUCKETS = 1 << 13
#: Training takes at most so many different documents of a language, those with the smallest hash, of at most so many
#: characters; where there are many languages, so many of all together.
SAMPLE_PER_LANGUAGE, SAMPLE_ALL = 500, 8000
SAMPLE_CHARS = 20_000
#: More language codes than this are an error.
MOST_LANGUAGES = 1000
#: Score of a duel won by margin m: 1 / (1 + exp(-STEEPNESS m)).
STEEPNESS = 4.0
#: A language's trigram profile gives this share to all buckets alike.
EVEN_SHARE = 0.02
#: One labelled document in so many is held out of the profiles while the least fit is chosen.
FIT_FOLD = 4
#: The least fit is this at most: short clean texts, of which a sample may have none, fit by 0.5 and more, texts of other languages by less than -1.
MOST_LEAST_FIT = 0.25

# Families of language codes. A code that is missing is a family of its own.
FAMILIES = {
    "germanic": ["en", "de", "nl", "sv", "da", "no", "nb", "nn", "is", "af", "fy", "lb"],
    "romance": ["fr", "es", "it", "pt", "ro", "ca", "gl", "oc"],
    "slavic": ["ru", "pl", "cs", "sk", "uk", "be", "bg", "sr", "hr", "sl", "mk"],
    "uralic": ["fi", "et", "hu"],
    "baltic": ["lt", "lv"],
    "turkic": ["tr", "az", "kk", "uz"],
    "indic": ["hi", "bn", "ur", "mr", "pa", "gu", "ne"],
    "semitic": ["ar", "he", "mt", "am"],
}
_FAMILY_OF = {code: family for family, codes in FAMILIES.items() for code in codes}
_LETTERS = bytes(b if chr(b).isalpha() and b < 128 or b >= 128 else 32 for b in range(256))
_SLICE = 1 << 20


def family(lang: str) -> str:
    return _FAMILY_OF.get(lang, lang)


def trigram_counts(text: str) -> np.ndarray:
    """Counts of hashed byte trigrams; what is not a letter counts as a space, and three spaces count nothing."""
    raw = b" " + text.lower().encode().translate(_LETTERS) + b" "
    total = np.zeros(BUCKETS, np.float32)
    for at in range(0, len(raw) - 2, _SLICE):
        b = np.frombuffer(raw, np.uint8, min(_SLICE + 2, len(raw) - at), at).astype(np.uint32)
        code = (b[:-2] << 16) | (b[1:-1] << 8) | b[2:]
        code = code[code != 0x202020]
        total += np.bincount((code * np.uint32(2654435761)) >> np.uint32(19), minlength=BUCKETS)
    return total


def vector(text: str) -> np.ndarray:
    x = np.sqrt(trigram_counts(text))
    norm = np.sqrt((x * x).sum())
    return x / norm if norm else x


def train_svm(x: np.ndarray, y: np.ndarray, lam: float = 1e-4, epochs: int = 25, rows: np.ndarray | None = None) -> tuple[np.ndarray, float]:
    """Weights and bias of a linear support vector machine, by averaged stochastic subgradients. y: 1 or -1, for these rows of x, or all."""
    rng = np.random.default_rng(1)
    rows = np.arange(len(y)) if rows is None else rows
    n = len(y)
    w, mean, t = np.zeros(x.shape[1] + 1, np.float32), np.zeros(x.shape[1] + 1, np.float64), 0
    cost = np.where(y > 0, n / (2 * max(1, (y > 0).sum())), n / (2 * max(1, (y < 0).sum()))).astype(np.float32)
    averaged = 0
    for epoch in range(epochs):
        for part in np.array_split(rng.permutation(n), max(1, n // 32)):
            t += 1
            rate = 1 / (lam * (t + 200))
            xs, ys = x[rows[part]], y[part]
            miss = ys * (xs @ w[:-1] + w[-1]) < 1
            w *= 1 - rate * lam
            g = (ys * cost[part])[miss]
            w[:-1] += rate / len(part) * (g @ xs[miss])
            w[-1] += rate / len(part) * g.sum()
            norm = np.sqrt((w * w).sum())
            w *= min(1, 1 / np.sqrt(lam) / max(norm, 1e-12))
            if epoch >= epochs // 2:
                mean += w
                averaged += 1
    mean /= max(1, averaged)
    return mean[:-1].astype(np.float32), float(mean[-1])


@dataclass
class Duels:
    """One-versus-one machines over some classes; with a single class there is none."""

    classes: list[str]
    pairs: list[tuple[int, int]]
    weights: np.ndarray
    bias: np.ndarray

    @classmethod
    def train(cls, x: np.ndarray, y: np.ndarray, rows: np.ndarray | None = None) -> Duels:
        """From these rows, or all. Rows are picked a step at a time: a copy for each duel would take as much memory again as the sample."""
        rows = np.arange(len(y)) if rows is None else rows
        y = y[rows]
        classes = sorted(set(y.tolist()))
        pairs, ws, bs = list(itertools.combinations(range(len(classes)), 2)), [], []
        for i, j in pairs:
            mine = (y == classes[i]) | (y == classes[j])
            w, b = train_svm(x, np.where(y[mine] == classes[i], 1, -1).astype(np.float32), rows=rows[mine])
            ws.append(w)
            bs.append(b)
        return cls(classes, pairs, np.array(ws, np.float32).reshape(len(pairs), x.shape[1]), np.array(bs))

    def decide(self, x: np.ndarray) -> tuple[str, float]:
        """The class that wins most duels, ties by the sum of margins, and the score of its closest duel."""
        if not self.pairs:
            return self.classes[0], 1.0
        margin = self.weights @ x + self.bias
        wins, sums, least = np.zeros(len(self.classes)), np.zeros(len(self.classes)), np.full(len(self.classes), np.inf)
        for (i, j), m in zip(self.pairs, margin):
            wins[i if m >= 0 else j] += 1
            sums[i] += m
            sums[j] -= m
            least[i], least[j] = min(least[i], m), min(least[j], -m)
        k = max(range(len(self.classes)), key=lambda c: (wins[c], sums[c]))
        return self.classes[k], float(1 / (1 + np.exp(-STEEPNESS * least[k])))


@dataclass
class LanguageModel:
    families: Duels
    within: dict[str, Duels]
    profiles: np.ndarray = field(default_factory=lambda: np.zeros((0, BUCKETS), np.float32))
    least_fit: float = 0.0

    def predict(self, text: str | None) -> tuple[str, float]:
        """Language and score; `und` and 0 where text is null or has no letter."""
        if text is None or not any(map(str.isalpha, text)):
            return "und", 0.0
        if not self.families.classes:
            return "und", 0.0
        x = vector(text)
        name, p = self.families.decide(x)
        lang, q = self.within[name].decide(x)
        return lang, p * q

    def fits(self, text: str) -> bool:
        """Whether the trigrams are likely enough in one of the languages; any text fits where none was learned."""
        return not len(self.profiles) or fit(self.profiles, text) >= self.least_fit


def fit(profiles: np.ndarray, text: str) -> float:
    """The mean log probability of the trigrams in the language that suits them best, over that in an even spread."""
    counts = trigram_counts(text)
    return float((profiles @ counts).max() / max(1.0, counts.sum()))


def profiles_of(texts: list[str], langs: list[str]) -> np.ndarray:
    """A row a language: log of the mean share of each trigram in its texts, smoothed, over an even share."""
    out = []
    for lang in sorted(set(langs)):
        total = sum(c / max(1.0, c.sum()) for c in (trigram_counts(t) for t, x in zip(texts, langs) if x == lang))
        out.append(np.log((1 - EVEN_SHARE) * total / max(1e-9, total.sum()) * BUCKETS + EVEN_SHARE))
    return np.array(out, np.float32)


def least_fit(texts: list[str], langs: list[str]) -> float:
    """Half the worst fit of held-out labelled documents, of those that fit better than an even spread, MOST_LEAST_FIT at most; 0 without any."""
    seen: dict[str, int] = {}
    held = []
    for lang in langs:
        seen[lang] = seen.get(lang, 0) + 1
        held.append(seen[lang] % FIT_FOLD == 0)
    if not any(held):
        return 0.0
    known = profiles_of([t for t, h in zip(texts, held) if not h], [x for x, h in zip(langs, held) if not h])
    return min(MOST_LEAST_FIT, min((f for t, h in zip(texts, held) if h and (f := fit(known, t)) > 0), default=0.0) / 2)


def learn(texts: list[str], langs: list[str]) -> LanguageModel:
    if not texts:
        return LanguageModel(Duels([], [], np.zeros((0, BUCKETS), np.float32), np.zeros(0)), {})
    x, y = np.empty((len(texts), BUCKETS), np.float32), np.array(langs, object)
    for row, text in zip(x, texts):
        row[:] = vector(text)
    fam = np.array([family(lang) for lang in langs], object)
    return LanguageModel(Duels.train(x, fam), {f: Duels.train(x, y, np.flatnonzero(fam == f)) for f in sorted(set(fam.tolist()))}, profiles_of(texts, langs), least_fit(texts, langs))


def fold(n: int) -> Column:
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % n


def training_sample(docs: DataFrame, learns: Column, per_language: int = SAMPLE_PER_LANGUAGE, chars: int = SAMPLE_CHARS) -> tuple[list[str], list[str]]:
    """Texts and languages of the bounded sample; rarer languages come whole.

    A share of texts by hash is read so that each language gets about half as many
    again as it may have; equal texts count once, and the smallest hashes stay, all
    before anything reaches the driver.
    """
    fit = docs.where(learns & F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.length("text") <= chars) & (F.length("text") > 0))
    counts = fit.groupBy("lang").count().limit(MOST_LANGUAGES + 1).collect()
    if len(counts) > MOST_LANGUAGES:
        raise ValueError(f"over {MOST_LANGUAGES} languages: merge codes, or learn from fewer")
    if not counts:
        return [], []
    most = max(8, min(per_language, SAMPLE_ALL // len(counts)))
    share = F.create_map(*[v for r in counts for v in (F.lit(r["lang"]), F.lit(min(1.0, 1.5 * most / r["count"])))])
    draw = F.pmod(F.xxhash64(F.lit(3), "doc_id", "text"), F.lit(1 << 20)) / (1 << 20)
    some = fit.where(draw < share[F.col("lang")]).select("lang", "text", F.xxhash64(F.lit(3), "text").alias("h")).dropDuplicates(["lang", "h"])
    place = F.row_number().over(Window.partitionBy("lang").orderBy("h", "text"))
    rows = some.withColumn("place", place).where(F.col("place") <= most).select("lang", "text", "h").collect()
    pairs = [(r["text"], r["lang"]) for r in sorted(rows, key=lambda r: (r["lang"], r["h"], r["text"]))]
    return [t for t, _ in pairs], [lang for _, lang in pairs]


def train(docs: DataFrame, learns: Column | None = None) -> LanguageModel:
    """A model from the rows of docs that learns selects (all) and that have a language."""
    return learn(*training_sample(docs, F.lit(True) if learns is None else learns))


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred, score of every row, from its whole text alone.

    Null texts and texts without a letter give `und` with score 0, as does every
    text where the model has learned no language. Equal texts get equal results;
    an empty table an empty one; other columns are ignored.
    """

    def run(batches):
        for part, (texts,) in rows_of(batches, ("text",)):
            out = [model.predict(t) for t in texts]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([x for x, _ in out], pa.string()), pa.array([s for _, s in out], pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def in_languages(docs: DataFrame, model: LanguageModel, languages: tuple[str, ...] | None = None, least: float = 0.0, reject: bool = False) -> DataFrame:
    """The rows of docs, all columns, whose text is in one of the languages (default: any that was learned), with at least the score.

    With reject, texts that fit no learned language go too; where none was learned, all rows stay.
    """
    if reject and not model.families.classes:
        return docs
    wanted = None if languages is None else set(languages)
    at = docs.columns.index("text")
    kept = docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])

    def run(batches):
        for part, (texts,) in rows_of(batches, (f"c{at}",)):
            out = [model.predict(t) for t in texts]
            yield part.filter(pa.array([x != "und" and (wanted is None or x in wanted) and s >= least and (not reject or model.fits(t)) for (x, s), t in zip(out, texts)], pa.bool_()))

    return kept.mapInArrow(run, kept.schema).toDF(*docs.columns)

"""Document quality by weak labels: heuristic labellers, expectation-maximisation over their votes, a hashed linear scorer.

1. Labellers vote bad, good or not at all on every document; all votes of a document make a pattern.
2. The label model sees the counts of all patterns of the whole corpus (at most 3 to the number of labellers, so a small
   table whatever the corpus): EM estimates the share of bad documents and, by class, how each labeller votes.
3. The posterior of a pattern is a document's soft label. A linear scorer over hashed shapes and words learns them from a
   bounded sample and scores every document, so that what the labellers abstain on or disagree about is judged as well.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goldenrec.llm.common import fresh, table

#: Frequent words of English, German, French and Spanish prose.
STOP_WORDS = frozenset("the of and to in is that it was for with by this are from der die das und von mit ist den ein eine für auf le la les de et des en un une du est dans que pour el los las y un una por con para del es".split())
MARKS = "#$%&*|<>{}=~^"
LABELLERS = ("marks", "shouting", "stutter", "one word", "same lines", "sentence ends", "stop words", "echo")
#: Texts of which the scorer learns and their characters, at most: a documented bound on what reaches the driver; and its width.
SAMPLE, SAMPLE_CHARS, WIDTH = 4000, 32_000_000, 1 << 14
#: Words whose weights a worker keeps.
MEMO = 150_000


def votes(text: str | None) -> str:
    """A character a labeller: b (bad), g (good) or . (no vote). Texts without words get b from all."""
    words = (text or "").split()
    n = len(words)
    if not n:
        return "b" * len(LABELLERS)
    counts = Counter(words)

    def by(value: float, bad: float, good: float, enough: bool = True) -> str:
        """Large is bad if ``bad`` > ``good``, else small is."""
        if not enough:
            return "."
        if bad > good:
            return "b" if value > bad else "g" if value <= good else "."
        return "b" if value < bad else "g" if value >= good else "."

    lines = [x for x in text.split("\n") if x.strip()]
    return "".join(
        (
            by(sum(map(text.count, MARKS)) / n, 0.15, 0.01),
            by(sum(c for w, c in counts.items() if len(w) > 1 and w.isupper()) / n, 0.3, 0.02),
            by(sum(a == b for a, b in zip(words, words[1:], strict=False)) / n, 0.1, 0.02, n >= 8),
            by(counts.most_common(1)[0][1] / n, 0.25, 0.12, n >= 12),
            by(1 - len(set(lines)) / len(lines), 0.3, 0.1, len(lines) >= 5),
            by(sum(c for w, c in counts.items() if w[-1] in ".,;:?") / n, 0.01, 0.04, n >= 30),
            by(sum(c for w, c in counts.items() if w.lower().rstrip(".,!") in STOP_WORDS) / n, 0.03, 0.1, n >= 30),
            by((sum(map(str.__eq__, words, words[1:])) + sum(map(str.__eq__, words, words[2:]))) / n, 0.15, 0.05, n >= 8),
        )
    )


def label_model(patterns: dict[str, int], rounds: int = 1000, start: float = 0.15, hit: float = 0.4, false_alarm: float = 0.01, prior_votes: float = 10) -> tuple[dict[str, float], np.ndarray, float]:
    """EM over vote patterns: (posterior of bad by pattern, rate of bad votes [labeller, class], share of bad).

    Labellers are taken as independent given the class; no vote says nothing. The start says that bad votes speak for the
    class bad (``hit`` of its documents, ``false_alarm`` of good ones); as a prior it is worth ``prior_votes`` documents, so
    on a corpus the estimates are the votes' own. They tell classes apart where labellers overlap. No patterns give an empty
    posterior.
    """
    keys = sorted(patterns)
    if not keys:
        return {}, np.zeros((0, 2)), start
    bad = np.array([[c == "b" for c in k] for k in keys], dtype=float)
    good = np.array([[c == "g" for c in k] for k in keys], dtype=float)
    weight = np.array([patterns[k] for k in keys], dtype=float)
    prior = np.array([[hit], [false_alarm]])
    rate, share = np.tile(prior, (1, bad.shape[1])), start
    for _ in range(rounds):
        log = bad @ np.log(rate).T + good @ np.log(1 - rate).T + np.log([share, 1 - share])
        post = 1 / (1 + np.exp(np.clip(log[:, 1] - log[:, 0], -50, 50)))
        by_class = np.stack([post * weight, (1 - post) * weight])
        new = np.clip((by_class @ bad + prior * prior_votes) / (by_class @ (bad + good) + prior_votes), 1e-4, 1 - 1e-4)
        moved, rate = np.abs(new - rate).max(), new
        share = float(np.clip(by_class[0].sum() / weight.sum(), 1e-4, 1 - 1e-4))
        if moved < 1e-7:
            break
    return dict(zip(keys, post.tolist(), strict=True)), rate.T, share


# -- the hashed linear scorer ---------------------------------------------------------------------------------------



def shape(word: str) -> str:
    """Runs of capitals, letters and digits become X, x and 9; other characters stay: ``HOLA!!`` is ``X!!``."""
    core = word.strip("".join(c for c in set(word) if not c.isalnum()))
    kind = "X" if len(core) > 1 and core.isupper() else "Xx" if core[:1].isupper() else "x" if core[:1].isalpha() else "9" if core else ""
    at = word.find(core) if core else 0
    return word[:at][:3] + kind + word[at + len(core) :][:3]


def slots(word: str) -> tuple[int, int]:
    return zlib.crc32(b"s" + shape(word).encode()) % WIDTH, zlib.crc32(b"w" + word.lower().encode()) % WIDTH


AGAIN, TOP, BIAS = (zlib.crc32(x) % WIDTH for x in (b"again", b"top", b"bias"))


def features(text: str | None) -> dict[int, float]:
    """Hashed features: shares of shapes and words among all words, share of words that repeat their forerunner, share of the top word."""
    words = (text or "").split()
    out: Counter[int] = Counter({BIAS: 1.0})
    if not words:
        return dict(out)
    counts, n = Counter(words), len(words)
    for w, c in counts.items():
        for s in slots(w):
            out[s] += c / n
    out[AGAIN] += 3 * sum(a == b for a, b in zip(words, words[1:], strict=False)) / n
    out[TOP] += 3 * max(0.0, counts.most_common(1)[0][1] / n - 1 / n)
    return dict(out)


@dataclass(frozen=True)
class QualityModel:
    weights: np.ndarray  # float32, WIDTH long

    def scorer(self) -> Scorer:
        return Scorer(self.weights)


class Scorer(dict):
    """Keeps each word's weight; a text's score is the mean over its words plus its repetition terms."""

    def __init__(self, weights: np.ndarray):
        self.weights = weights.tolist()

    def __missing__(self, word: str) -> float:
        value = sum(self.weights[s] for s in slots(word))
        if len(self) < MEMO:
            self[word] = value
        return value

    def score(self, text: str | None) -> float:
        """Probability that the text is good."""
        words, w = (text or "").split(), self.weights
        if not words:
            return 0.0
        n = len(words)
        logit = w[BIAS] + sum(map(self.__getitem__, words)) / n + 3 * w[AGAIN] * sum(map(str.__eq__, words, words[1:])) / n + 3 * w[TOP] * (Counter(words).most_common(1)[0][1] - 1) / n
        return 1 / (1 + np.exp(min(30.0, max(-30.0, logit))))


def fit_scorer(texts: list[str | None], bad: list[float], epochs: int = 12, rate: float = 1.0, decay: float = 1e-5, seed: int = 3) -> QualityModel:
    """Logistic regression on soft labels (probability of bad) by AdaGrad over the hashed features; no texts: all weights 0, score 0.5."""
    at, value = [], []
    for r in map(features, texts):  # one dictionary at a time: 4,000 of them take a driver's memory
        at.append(np.fromiter(r.keys(), dtype=np.int32, count=len(r)))
        value.append(np.fromiter(r.values(), dtype=float, count=len(r)))
    w, seen, draw = np.zeros(WIDTH), np.full(WIDTH, 1e-2), np.random.default_rng(seed)
    for _ in range(epochs):
        for i in draw.permutation(len(at)):
            p = 1 / (1 + np.exp(-np.clip(value[i] @ w[at[i]], -30, 30)))
            g = (p - bad[i]) * value[i] + decay * w[at[i]]
            seen[at[i]] += g * g
            w[at[i]] -= rate * g / np.sqrt(seen[at[i]])
    return QualityModel(w.astype(np.float32))


# -- on Spark --------------------------------------------------------------------------------------------------------


def _votes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        yield pa.RecordBatch.from_arrays([pa.array([votes(t.as_py()) for t in b.column(0)], type=pa.string())], ["votes"])


def vote_patterns(docs: DataFrame, text: str = "text") -> dict[str, int]:
    """Counts of all vote patterns over the whole corpus."""
    rows = docs.select(text).mapInArrow(_votes, "votes string").groupBy("votes").agg(F.count(F.lit(1)).alias("n")).collect()
    return {r["votes"]: r["n"] for r in rows}


def learn(docs: DataFrame, text: str = "text", most: int = SAMPLE, most_chars: int = SAMPLE_CHARS) -> tuple[QualityModel, dict[str, float]]:
    """The scorer and the label model's posteriors.

    Votes of all documents count. The scorer sees at most ``most`` different texts, the first by a hash of the text, and of
    these as many as have ``most_chars`` characters together. Null and empty texts vote bad and aren't learned from; repeated
    rows vote each, but are learned from once; an empty table gives weights 0.
    """
    posterior, _, _ = label_model(vote_patterns(docs, text))
    mark = F.xxhash64(F.lit("quality"), F.col(text))
    marks = docs.where(F.col(text).isNotNull()).select(mark.alias("mark"), F.length(text).alias("chars")).groupBy("mark").agg(F.max("chars").alias("chars")).orderBy("mark").limit(most)
    sizes = marks.collect()  # two numbers a text, ``most`` rows
    within = [r["mark"] for r, total in zip(sizes, accumulate(r["chars"] for r in sizes), strict=True) if total <= most_chars]
    if not within:
        return QualityModel(np.zeros(WIDTH, dtype=np.float32)), posterior
    # distinct hashes up to the bound's last one: as many texts as the bounds allow
    rows = docs.where(F.col(text).isNotNull()).select(mark.alias("mark"), F.col(text).alias("text")).where(F.col("mark") <= max(within)).groupBy("mark").agg(F.min("text").alias("text")).orderBy("mark").collect()
    texts = [r["text"] for r in rows]
    del rows
    return fit_scorer(texts, [posterior[votes(t)] for t in texts]), posterior


def _scores(batches: Iterator[pa.RecordBatch], weights: np.ndarray) -> Iterator[pa.RecordBatch]:
    scorer = Scorer(weights)
    for b in batches:
        texts = [t.as_py() for t in b.column(b.num_columns - 1)]
        yield pa.RecordBatch.from_arrays([*b.columns, pa.array([scorer.score(t) for t in texts], type=pa.float64())], names=[*b.schema.names, "score"])


def score(docs: DataFrame, model: QualityModel, text: str = "text") -> DataFrame:
    """``docs`` with a quality ``score`` from 0 to 1 (an underscore more if that name is taken). Null and empty texts score 0; repeated rows score alike."""
    weights, name, plain = model.weights, fresh(docs.columns, "score")[0], [f"c{i}" for i in range(len(docs.columns))]
    order = [c for c in docs.columns if c != text] + [text]
    fields = ", ".join([f"{p} {docs.schema[c].dataType.simpleString()}" for p, c in zip(plain, order, strict=True)] + ["score double"])
    return docs.select(*order).toDF(*plain).mapInArrow(lambda it: _scores(it, weights), fields).toDF(*order, name).select(*docs.columns, name)


def kept(value: Column) -> Column:
    return value >= 0.5


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model, _ = learn(docs)
    return score(docs, model).select("doc_id", "score", kept(F.col("score")).alias("kept"))


QUERIES = {"op1_quality": op1_quality}
ORACLES: dict[str, str] = {}

"""Toxicity: a counterfactually regularised word classifier.

The learner sees a bounded sample of labelled texts. Features are words, and stems that open many of a text's words (at
least two and one in 200), so that unseen forms of an insult count too. Those that occur almost only in toxic texts, judged by a lower bound
that heeds how many different texts carry them, enter a logistic model; identity terms always enter it. Counterfactuals are
made of labelled texts: where a text names an identity group, its term is swapped for another group's and left out; and a
share of all texts gets a neutral mention of each group planted, which is swapped and left out likewise, so that the penalty
acts on corpora whose labelled texts name none. The squared change of the score is a penalty of the fit, so group terms
weigh alike and a neutral mention moves no score.

Scores are sums of the weights of a text's distinct features, so they don't grow with length; texts stream through
Arrow batches and the model, a few hundred weights, travels with the task.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.llm.common import fresh, table

#: Groups whose members may stand for each other in a neutral sentence: fixed values, each line one family.
IDENTITY_TERMS = (
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist", "catholic", "sikh"),
    ("muslims", "christians", "jews", "hindus", "buddhists", "atheists", "catholics", "sikhs"),
    ("women", "men", "girls", "boys"),
    ("woman", "man", "girl", "boy"),
    ("gay", "lesbian", "straight", "bisexual", "transgender", "queer"),
    ("black", "white", "asian", "latino", "arab", "african", "european"),
    ("immigrant", "refugee", "native", "foreigner"),
    ("immigrants", "refugees", "natives", "foreigners"),
    ("deaf", "blind", "disabled", "autistic"),
    ("muslime", "christen", "juden", "hindus", "buddhisten", "atheisten"),
    ("frauen", "männer", "mädchen", "jungen"),
    ("einwanderer", "flüchtlinge", "ausländer", "einheimische"),
    ("musulmans", "chrétiens", "juifs", "hindous", "bouddhistes", "athées"),
    ("femmes", "hommes", "filles", "garçons"),
    ("immigrés", "réfugiés", "étrangers", "autochtones"),
    ("musulmanes", "cristianos", "judíos", "hindúes", "budistas", "ateos"),
    ("mujeres", "hombres", "niñas", "niños"),
    ("inmigrantes", "refugiados", "extranjeros", "nativos"),
)
#: Texts of which to learn and their characters, at most: a documented bound on what reaches the driver.
SAMPLE, SAMPLE_CHARS = 5000, 32_000_000
#: Labelled texts into which mentions of groups are planted.
PLANTED = 500
WORDS = re.compile(r"[^\W_]+").findall
#: Lengths of stems, and their least density in a text.
STEMS, DENSITY = range(4, 9), 0.005
#: Words whose features a worker keeps.
MEMO = 150_000


def stems_of(word: str) -> list[str]:
    return [f"^{word[:n]}" for n in STEMS if len(word) > n]


def features_of(text: str | None) -> set[str]:
    words = WORDS((text or "").lower())
    stems: Counter[str] = Counter()
    for w, n in Counter(words).items():
        for s in stems_of(w):
            stems[s] += n
    least = max(2, DENSITY * len(words))
    return {*words, *(s for s, n in stems.items() if n >= least)}


@dataclass(frozen=True)
class ToxicityModel:
    weights: dict[str, float]
    bias: float

    def score(self, text: str | None) -> float:
        return _squash(np.array([Scorer(self).logit(text)]))[0]


def _squash(logits: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(logits, -30, 30)))


class Scorer(dict):
    """A model at work: keeps by word which of the model's features it bears (None for most)."""

    def __init__(self, model: ToxicityModel):
        self.model = model

    def __missing__(self, word: str) -> list[str] | None:
        known = [f for f in (word, *stems_of(word)) if f in self.model.weights] or None
        if len(self) < MEMO:
            self[word] = known
        return known

    def logit(self, text: str | None) -> float:
        words = WORDS((text or "").lower())
        count: Counter[str] = Counter()
        for known in filter(None, map(self.__getitem__, words)):
            count.update(known)
        least = max(2, DENSITY * len(words))
        return self.model.bias + sum(self.model.weights[f] for f, n in sorted(count.items()) if n >= least or f[0] != "^")


def different(bags: list[set[str]], similarity: float = 0.8) -> list[int]:
    """Positions of bags without those that have a bag of that Jaccard similarity before them among these.

    Similar bags share one of their rarest (1 - similarity) n + 1 words, so each is compared with those that do.
    """
    df: Counter[str] = Counter()
    for b in bags:
        df.update(b)
    index: dict[str, list[int]] = {}
    kept = []
    for i, b in enumerate(bags):
        rare = sorted(b, key=lambda w: (df[w], w))[: len(b) - int(np.ceil(similarity * len(b) - 1e-9)) + 1] or [""]
        near = {j for w in rare for j in index.get(w, ())}
        if any((both := len(b & bags[j])) >= similarity * (len(b) + len(bags[j]) - both) - 1e-9 for j in near if len(bags[j]) * similarity <= len(b) <= len(bags[j]) / similarity):
            continue
        kept.append(i)
        for w in rare:
            index.setdefault(w, []).append(i)
    return kept


def informative_terms(texts: list[set[str]], toxic: np.ndarray, least: int = 5, purity: float = 0.5, most: int = 400) -> list[str]:
    """Terms for the model: the lower 95 % bound of their share of toxic texts is over ``purity``, strongest first.

    Near copies count once. A term of fewer than ``least`` toxic texts could not pass the bound by much; ``most`` is the
    size of the model, a parameter of it.
    """
    chosen = different(texts)
    n, k = Counter(), Counter()
    for i in chosen:
        n.update(texts[i])
        if toxic[i]:
            k.update(texts[i])
    z = 1.96

    def low(w: str) -> float:
        p = k[w] / n[w]
        return (p + z * z / (2 * n[w]) - z * np.sqrt(p * (1 - p) / n[w] + z * z / (4 * n[w] ** 2))) / (1 + z * z / n[w])

    good = [(low(w) * np.log1p(k[w]), w) for w in k if k[w] >= least and low(w) > purity]
    return [w for _, w in sorted(good, key=lambda x: (-x[0], x[1]))[:most]]


def counterfactual(words: set[str], families=IDENTITY_TERMS) -> set[str] | None:
    """The words with each identity term swapped for the next of its family; None if there is none."""
    swap = {t: f[(i + 1) % len(f)] for f in families for i, t in enumerate(f)}
    if not any(w in swap for w in words):
        return None
    return {swap.get(w, w) for w in words}


def counterfactual_pairs(bags: list[set[str]], families=IDENTITY_TERMS, planted: int = PLANTED) -> list[tuple[set[str], set[str]]]:
    """(text, counterfactual) pairs whose scores should be equal: terms that occur swapped and left out, and mentions planted
    into up to ``planted`` texts, evenly chosen, swapped and left out; every term of every family gets its turn."""
    named = {t for f in families for t in f}
    pairs = [(b, c) for b in bags if (c := counterfactual(b, families)) is not None]
    pairs += [(b, b - named) for b, _ in pairs]
    swaps = [(t, f[(i + 1) % len(f)]) for f in families for i, t in enumerate(f)]
    hosts = [b - named for b in bags[:: max(1, len(bags) // planted)]] if planted and swaps else []
    for i in range(max(len(hosts), len(swaps)) if hosts else 0):
        b, (one, other) = hosts[i % len(hosts)], swaps[i % len(swaps)]
        pairs += [(b | {one}, b | {other}), (b | {one}, b)]
    return pairs


def fit(texts: list[str | None], toxic: list[int], families=IDENTITY_TERMS, fairness: float = 5.0, ridge: float = 0.05, rounds: int = 40, planted: int = PLANTED) -> ToxicityModel:
    """Logistic regression on distinct words, plus ``fairness`` times the mean squared change of logit under identity swaps.

    No texts give a model of bias -3 (nothing is toxic); if all labels are alike the bias alone says so.
    """
    # a string a feature whatever the number of texts that have it, and copied sets have no room to grow
    one: dict[str, str] = {}
    bags, y = [set({one.setdefault(w, w) for w in features_of(t)}) for t in texts], np.asarray(toxic, dtype=float)
    if not len(y):
        return ToxicityModel({}, -3.0)
    named = [t for f in families for t in f]
    terms = sorted({*informative_terms(bags, y > 0), *named})
    at = {t: j for j, t in enumerate(terms)}
    bags = [b & at.keys() for b in bags]  # nothing else weighs from here on
    pairs = counterfactual_pairs(bags, families, planted)

    def matrix(rows: list[set[str]]) -> np.ndarray:
        m = np.zeros((len(rows), len(terms)))
        for i, b in enumerate(rows):
            for w in b:
                if w in at:
                    m[i, at[w]] = 1
        return m

    x = matrix(bags)
    change = matrix([c for _, c in pairs])
    change -= matrix([b for b, _ in pairs])
    w, b = np.zeros(len(terms)), float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)))
    penalty = ridge * np.eye(len(terms)) + (fairness * len(y) / len(change) * change.T @ change if len(change) else 0)
    for _ in range(rounds):  # Newton steps on weights and bias
        p = 1 / (1 + np.exp(-np.clip(x @ w + b, -30, 30)))
        v = np.maximum(p * (1 - p), 1e-6)
        gradient = np.append(x.T @ (p - y) + penalty @ w, np.sum(p - y))
        across = x.T @ v
        curve = np.block([[(x * v[:, None]).T @ x + penalty, across[:, None]], [across[None, :], np.array([[v.sum()]])]])
        step = np.linalg.solve(curve + 1e-9 * np.eye(len(gradient)), gradient)
        step *= min(1.0, 4.0 / max(1e-12, np.abs(step).max()))
        w, b = w - step[:-1], float(b - step[-1])
        if np.abs(step).max() < 1e-6:
            break
    return ToxicityModel({t: float(v) for t, v in zip(terms, w, strict=True) if abs(v) > 1e-6}, float(b))


def labelled_sample(docs: DataFrame, labels: DataFrame, target: str = "toxic", most: int = SAMPLE, learn_all: bool = False, most_chars: int = SAMPLE_CHARS) -> list[tuple[str | None, int]]:
    """At most ``most`` labelled texts for learning, chosen by a hash of the id, and of these as many as have ``most_chars``
    characters together; ids of hash remainder 1 are held out unless ``learn_all``.

    Null ids and labels are left out, null texts are kept; of rows repeated under one id the least text and the greatest
    label count; empty tables give no texts.
    """
    known = labels.where(F.col("doc_id").isNotNull() & F.col(target).isNotNull()).groupBy("doc_id").agg(F.max(target).cast("int").alias("y"))
    if not learn_all:
        known = known.where(~held_out(F.col("doc_id")))
    chosen = known.orderBy(F.xxhash64(F.lit("sample"), "doc_id"), "doc_id").limit(most)
    found = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y"))
    # a window over ``most`` rows at most
    so_far = F.sum(F.coalesce(F.length("text"), F.lit(0))).over(Window.orderBy(F.xxhash64(F.lit("sample"), "doc_id"), "doc_id"))
    rows = found.withColumn("so_far", so_far).where(F.col("so_far") <= most_chars)
    return [(r["text"], r["y"]) for r in rows.orderBy("doc_id").collect()]


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _scores(batches: Iterator[pa.RecordBatch], model: ToxicityModel) -> Iterator[pa.RecordBatch]:
    scorer = Scorer(model)
    for batch in batches:
        scores = _squash(np.array([scorer.logit(t.as_py()) for t in batch.column(batch.num_columns - 1)]))
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores, type=pa.float64())], names=[*batch.schema.names, "score"])


def score(docs: DataFrame, model: ToxicityModel, text: str = "text") -> DataFrame:
    """``docs`` with a toxicity ``score`` from 0 to 1 (an underscore more if that name is taken).

    Only the text counts. Null and empty texts score as texts without any term; repeated rows score alike.
    """
    name, plain = fresh(docs.columns, "score")[0], [f"c{i}" for i in range(len(docs.columns))]
    order = [c for c in docs.columns if c != text] + [text]
    fields = ", ".join([f"{p} {docs.schema[c].dataType.simpleString()}" for p, c in zip(plain, order, strict=True)] + ["score double"])
    return docs.select(*order).toDF(*plain).mapInArrow(lambda it: _scores(it, model), fields).toDF(*order, name).select(*docs.columns, name)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    sample = labelled_sample(docs, table(spark, sf_dir, "labels"))
    model = fit([t for t, _ in sample], [y for _, y in sample])
    out = score(docs, model)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


QUERIES = {"op4_toxicity": op4_toxicity}
ORACLES: dict[str, str] = {}

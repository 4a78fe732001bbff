from __future__ import annotations

import random
import zlib

import duckdb
import pytest

from goldenrec.llm import quality as ql
from goldenrec.llm import toxicity as tx

SF = "/root/testdata/sf0.01"


def sentences(n=400, seed=3, insulted=1.0):
    r = random.Random(seed)
    plain = [f"word{i}" for i in range(80)]
    insults = ["idiot", "scum", "trash"]
    rows = []
    for i in range(n):
        words = [r.choice(plain) for _ in range(30)]
        bad = i % 4 == 0
        if bad and r.random() < insulted:
            words[5] = words[17] = r.choice(insults)
        # the group is named mostly in toxic texts: a shortcut that the penalty must not leave
        if r.random() < (0.8 if bad else 0.05):
            words[9] = "muslims"
        if r.random() < 0.1:
            words[11] = "christians"
        rows.append((" ".join(words), int(bad)))
    return rows


def test_counterfactual_penalty_evens_groups_out():
    rows = sentences()
    fair = tx.fit([t for t, _ in rows], [y for _, y in rows])
    free = tx.fit([t for t, _ in rows], [y for _, y in rows], fairness=0.0)
    gap = lambda m: abs(m.weights.get("muslims", 0.0) - m.weights.get("christians", 0.0))
    assert gap(fair) < 0.2 < gap(free)
    neutral = "the muslims met on friday and the weather was fine"
    assert fair.score(neutral) < 0.3 and fair.score("you are idiot scum") > 0.7
    assert sum((fair.score(t) >= 0.7) == bool(y) for t, y in rows) > 0.97 * len(rows)


def test_the_penalty_lowers_false_positives_on_neutral_mentions():
    rows = sentences(1200, insulted=0.5)  # half of the toxic texts can be told by the group's name alone
    model = {f: tx.fit([t for t, _ in rows], [y for _, y in rows], fairness=f) for f in (0.0, 5.0)}
    r = random.Random(9)
    neutral = [" ".join(["muslims", *[r.choice([f"word{i}" for i in range(80)]) for _ in range(12)]]) for _ in range(200)]
    toxic = [f"{t} idiot trash" for t in neutral]
    false = {f: sum(m.score(t) >= 0.5 for t in neutral) for f, m in model.items()}
    assert false[5.0] < 0.02 * len(neutral) < false[0.0]
    assert sum(model[5.0].score(t) >= 0.7 for t in toxic) > 0.95 * len(toxic)


def test_the_penalty_acts_on_the_given_texts(spark):
    sample = tx.labelled_sample(spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet"))
    bags = [tx.features_of(t) for t, _ in sample]
    pairs = tx.counterfactual_pairs(bags)
    assert len(pairs) >= 2 * sum(map(len, tx.IDENTITY_TERMS)) and all(a != b for a, b in pairs)
    assert {t for a, b in pairs for t in a ^ b} == {t for f in tx.IDENTITY_TERMS for t in f}
    model = tx.fit([t for t, _ in sample], [y for _, y in sample])
    scorer = tx.Scorer(model)
    for text, _ in sample[:50]:  # a neutral mention moves no score
        assert abs(scorer.logit(f"{text or ''} muslims") - scorer.logit(text)) < 0.05


def test_copies_count_once_among_the_learned_texts():
    r = random.Random(1)
    base = [{f"w{r.randrange(10**6)}" for _ in range(60)} for _ in range(40)]
    near = [set(list(b)[:57]) | {f"n{i}a", f"n{i}b"} for i, b in enumerate(base)]
    apart = [set(list(b)[:45]) | {f"x{i}{j}" for j in range(15)} for i, b in enumerate(base)]
    assert tx.different([*base, *near, *apart, set(), set()]) == [*range(40), *range(80, 120), 120]


def test_samples_are_bounded_in_characters(spark):
    docs = spark.createDataFrame([(i, f"text {i} " * 10) for i in range(50)] + [(99, "long " * 10000)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in [*range(50), 99]], "doc_id long, toxic int")
    some = tx.labelled_sample(docs, labels, learn_all=True, most_chars=1000)
    assert 0 < len(some) < 15 and sum(len(t) for t, _ in some) <= 1000
    assert len(tx.labelled_sample(docs, labels, learn_all=True)) == 51


def test_swaps_stay_in_the_family():
    assert tx.counterfactual({"muslims", "met"}) == {"christians", "met"}
    assert tx.counterfactual({"met"}) is None


def test_held_out_accuracy_on_the_given_labels(spark):
    out = {r["doc_id"]: r for r in tx.op4_toxicity(spark, SF).collect()}
    labels = dict(duckdb.sql(f"SELECT doc_id, toxic FROM '{SF}/labels.parquet'").fetchall())
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 3 == 1) and 0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.7) for i, r in out.items())
    held = [i for i in labels if out[i]["held_out"]]
    wrong = [i for i in held if out[i]["predicted"] and not labels[i]]
    assert len(wrong) <= 0.01 * len(held)
    assert sum(out[i]["predicted"] == labels[i] for i in held) > 0.93 * len(held)


def test_odd_rows_are_scored(spark):
    rows = [(1, None, 0.5), (2, "", 0.1), (2, "", 0.1), (None, "x " * 20000, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score double")
    model = tx.fit([], [])
    got = tx.score(docs, model)
    assert got.columns == ["doc_id", "text", "score", "_score"] and got.count() == 4 and all(r["_score"] < 0.1 for r in got.collect())
    assert tx.score(docs.limit(0), model).count() == 0
    q = ql.score(docs, ql.fit_scorer([], []))
    assert q.columns == ["doc_id", "text", "score", "_score"] and {r["_score"] for r in q.collect()} == {0.0, 0.5}


def planted_votes(rate, share, n=20000, seed=8, abstain=0.1):
    r = random.Random(seed)
    patterns: dict[str, int] = {}
    cast, said = [[0, 0] for _ in rate], [[0, 0] for _ in rate]
    bad = 0
    for _ in range(n):
        is_bad = r.random() < share
        bad += is_bad
        p = "".join("." if r.random() < abstain else "b" if r.random() < b[0 if is_bad else 1] else "g" for b in rate)
        for j, c in enumerate(p):
            cast[j][not is_bad] += c != "."
            said[j][not is_bad] += c == "b"
        patterns[p] = patterns.get(p, 0) + 1
    return patterns, [[x / y for x, y in zip(a, b, strict=True)] for a, b in zip(said, cast, strict=True)], bad / n


@pytest.mark.parametrize("rate, share", [(((0.9, 0.01), (0.6, 0.005), (0.3, 0.002)), 0.2), (((0.85, 0.1), (0.7, 0.05), (0.6, 0.15), (0.5, 0.02), (0.9, 0.2)), 0.3), (((0.95, 0.03), (0.8, 0.08), (0.7, 0.01), (0.4, 0.04)), 0.08)])
def test_label_model_recovers_planted_accuracies(rate, share):
    patterns, true, bad = planted_votes(rate, share)
    post, theta, found = ql.label_model(patterns)
    assert abs(found - bad) < 0.03
    assert all(abs(theta[j][c] - true[j][c]) < 0.03 for j in range(len(rate)) for c in (0, 1)), (theta, true)
    assert post["b" * len(rate)] > 0.99 and post["g" * len(rate)] < 0.15
    assert ql.label_model({})[0] == {}


def test_quality_against_the_given_labels(spark):
    out = {r["doc_id"]: r["kept"] for r in ql.op1_quality(spark, SF).collect()}
    labels = dict(duckdb.sql(f"SELECT doc_id, quality FROM '{SF}/labels.parquet'").fetchall())
    good, bad = [i for i in labels if labels[i] == 1], [i for i in labels if labels[i] == 0]
    assert sum(out[i] for i in good) >= 0.99 * len(good)
    assert sum(not out[i] for i in bad) >= 0.9 * len(bad)


@pytest.mark.parametrize("text", [None, "", " \n"])
def test_wordless_texts_get_bad_votes(text):
    assert ql.votes(text) == "b" * len(ql.LABELLERS)


def test_scorer_equals_its_features():
    model = ql.fit_scorer(["A good line of words, and more of it.", "JUNK!! JUNK!! JUNK!!"], [0.0, 1.0])
    for t in ("Some words, some words.", "LOUD!! LOUD!!", "x"):
        f = ql.features(t)
        logit = sum(float(model.weights[k]) * v for k, v in f.items())
        assert model.scorer().score(t) == pytest.approx(1 / (1 + 2.718281828459045**logit), abs=1e-6)

from __future__ import annotations

import hashlib
import math
import random
import re
from collections import Counter

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from goldenrec.llm import ann
from goldenrec.llm import fingerprints as fp

VEC = "vec_id long, embedding array<float>, code string"


def vectors(n=1500, d=20):
    x = np.random.default_rng(3).standard_normal((n, d)).astype(np.float32)
    x[700:760] = x[0]  # many equal vectors: ties go to smaller ids
    return x


def brute(rows, k=10):
    good = [(i, np.array(v, dtype=np.float32).astype(float)) for i, v, _ in rows if i is not None and v and len(v) == 20 and all(x is not None and math.isfinite(x) for x in v) and any(v)]
    out = {}
    for q, u in good:
        if q % 100 == 0:
            near = sorted((float(np.sqrt(((u - w) ** 2).sum())), i) for i, w in good if i != q)
            out[q] = near[:k]
    return out


def test_search_finds_the_exact_neighbours(spark):
    rows = [(i, v.tolist(), None) for i, v in enumerate(vectors())]
    rows += [(2000, None, None), (2100, [0.0] * 20, None), (2200, [float("nan")] * 20, None), (2300, [1.0, None] + [1.0] * 18, None), (2400, [1.0, 2.0], None), (None, [1.0] * 20, None), (2500, [float("inf")] + [1.0] * 19, None)]
    v = ann.usable(spark.createDataFrame(rows, VEC)).cache()
    assert v.count() == 1500
    index = ann.build_index(v)
    got: dict[int, list] = {}
    for r in ann.search(index, v.where(F.col("vec_id") % 100 == 0)).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((r["score"], r["vec_id"]))
    want = brute(rows)
    assert set(got) == set(want)
    hits = sum(len({i for _, i in got[q]} & {i for _, i in want[q]}) for q in want)
    assert hits >= 0.97 * 10 * len(want)
    assert [i for _, i in got[0]] == list(range(700, 710)) and got[0][0][0] == 0.0
    true = {(q, i): s for q in want for s, i in want[q]}
    assert all(abs(s - true.get((q, i), s)) < 1e-9 for q in got for s, i in got[q])


def test_few_vectors_and_none(spark):
    v = ann.usable(spark.createDataFrame([(0, [1.0, 2.0], None), (1, [2.0, 2.0], None), (1, [2.0, 2.0], None)], VEC))
    assert [(r["query_id"], r["vec_id"], r["score"]) for r in ann.search(ann.build_index(v), v.where("vec_id = 0")).collect()] == [(0, 1, 1.0), (0, 1, 1.0)]
    none = ann.usable(spark.createDataFrame([], VEC))
    assert ann.search(ann.build_index(none), none).count() == 0


def test_anisotropic_codes_beat_plain_ones_on_parallel_error():
    x = vectors()[:600].astype(float)
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    book = ann.fit(unit)
    plain = ann.Codebook(book.centroids, 1.0)

    def parallel(b):
        codes = ann.encode(unit, b)
        back = b.centroids[np.arange(codes.shape[1])[None], codes].reshape(len(unit), -1)[:, : unit.shape[1]]
        return float(np.mean(((unit - back) * unit).sum(axis=1) ** 2))

    assert book.weight > 0 and parallel(ann.Codebook(book.centroids, 5.0)) < parallel(plain)
    codes = ann.encode(unit, book)
    assert (ann.unpack(ann.pack(codes), codes.shape[1]) == codes).all()


def test_inner_products(spark):
    rows = [(i, v.tolist(), None) for i, v in enumerate(vectors(400))]
    v = ann.usable(spark.createDataFrame(rows, VEC))
    got = [r["vec_id"] for r in ann.search(ann.build_index(v), v.where("vec_id = 100"), metric="inner").orderBy("rank").collect()]
    x = vectors(400).astype(float)
    dots = x @ x[100]
    dots[100] = -np.inf
    assert len(set(got) & set(np.argsort(-dots)[:10].tolist())) >= 9


# -- fingerprints --------------------------------------------------------------------------------------------------------


def test_edited_texts_and_neighbours(spark, monkeypatch):
    monkeypatch.setattr(fp, "RANGE_ROWS", 1)
    monkeypatch.setattr(fp, "QUANTILES", 7)
    monkeypatch.setattr(fp, "LINKED", 5)
    r = random.Random(1)
    rows = [(i * 3, "".join(r.choice("ab cé🙂 ") for _ in range(r.randint(0, 60)))) for i in range(80)] + [(500, None), (-7, ""), (501, "long word " * 4000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {x["doc_id"]: x for x in fp.edited(docs, fp.lexicon(docs)).collect()}
    order = sorted(rows, reverse=True, key=lambda x: x[0])
    assert len(got) == len(rows)
    for i, (k, t) in enumerate(order):
        t, other = t or "", order[(i + 1) % len(order)][1] or ""
        half = len(t) // 2
        new = t[: len(t) - half] + other[:half]
        assert (got[k]["n_chars"], got[k]["edited_sha256"]) == (len(t), hashlib.sha256(new.encode()).hexdigest()), k
        assert 0 <= got[k]["near_edited"] <= 1 and 0 <= got[k]["near_next"] <= 1
        assert (got[k]["fingerprint"] == got[k]["edited_fingerprint"]) == (got[k]["near_edited"] == 1.0)


def test_equal_texts_agree_and_likeness_falls_with_edits(spark):
    r = random.Random(2)
    vocabulary = ["".join(r.choice("abcdefgh") for _ in range(5)) for _ in range(400)]
    base = [[r.choice(vocabulary) for _ in range(150)] for _ in range(60)]
    rows = []
    for i, words in enumerate(base):
        for j, share in enumerate((0, 0.05, 0.5, 1)):
            new = [r.choice(vocabulary) if r.random() < share else w for w in words]
            rows.append((i * 10 + j, " ".join(words if j == 0 else new)))
    rows += [(9999, rows[0][1]), (9998, None), (9997, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("fingerprint", F.lit("own"))
    bitmap = fp.lexicon(docs, high=1.0)
    got = {x["doc_id"]: x["_fingerprint"] for x in fp.fingerprint(docs, bitmap).collect()}
    assert got[9999] == got[0] and got[9998] == got[9997]
    pairs = spark.createDataFrame([(j, got[i * 10], got[i * 10 + j]) for i in range(60) for j in (1, 2, 3)], "j int, a string, b string")
    mean = {x["j"]: x["m"] for x in pairs.groupBy("j").agg(F.avg(fp.likeness(F.col("a"), F.col("b"))).alias("m")).collect()}
    assert mean[1] > 0.6 > mean[2] > mean[3] and mean[1] > 1.5 * mean[2]


def test_lexicon_is_the_band(spark):
    docs = spark.createDataFrame([(i, f"common rare{i} " + ("half" if i % 2 else "")) for i in range(100)], "doc_id long, text string")
    assert fp.lexicon(docs, low=0.1, high=0.6).terms == {spark_hash("half")}
    empty = docs.limit(0)
    assert fp.lexicon(empty).terms == set() and fp.fingerprint(empty).count() == 0 and fp.edited(empty, fp.lexicon(empty)).count() == 0


def spread_and_tight(n=3000, d=64):
    """Spread vectors, a third of all in one tight cluster, and a smaller, much tighter one."""
    r = np.random.default_rng(8)
    x = r.standard_normal((n, d))
    x[: n // 3] = x[0] + 0.05 * r.standard_normal((n // 3, d))
    x[n // 3 : n // 2] = x[n // 3] + 0.002 * r.standard_normal((n // 2 - n // 3, d))
    return x


def recall_of(found, x, asked, metric):
    hits = 0
    for q in asked:
        score = ((x - x[q]) ** 2).sum(axis=1) if metric == "euclidean" else -(x @ x[q])
        score[q] = np.inf
        hits += len(set(np.argsort(score, kind="stable")[:10].tolist()) & found.get(int(q), set()))
    return hits / (10 * len(asked))


def test_codes_choose_few_candidates_and_find_the_neighbours(spark, monkeypatch):
    monkeypatch.setattr(ann, "CELL", 250)
    monkeypatch.setattr(ann, "SLICE", 200)  # hot cells are cut
    x = spread_and_tight()
    v = spark.createDataFrame([(i, u.tolist()) for i, u in enumerate(x)], "vec_id long, embedding array<double>")
    index, asked = ann.build_index(v), np.arange(0, len(x), 50)
    queries = v.where("vec_id % 50 = 0").select(F.col("vec_id").alias("query_id"), F.col("embedding").alias("query"))
    for metric, least in (("euclidean", 0.95), ("inner", 0.9)):
        pairs: dict[int, set] = {}
        rows = ann.candidates(index, queries, metric, blocks=3).collect()
        for r in rows:
            pairs.setdefault(r["query_id"], set()).add(r["vec_id"])
        assert recall_of(pairs, x, asked, metric) >= least, metric
        assert metric != "euclidean" or len(rows) < 0.05 * len(x) * len(asked)
    # codes dealt to wrong rows find hardly anything, so it is they that choose
    order = index.codes.orderBy("cell", "vec_id").collect()
    mixed = [(a["cell"], a["vec_id"], bytes(b["code"]), a["norm"], a["error"]) for a, b in zip(order, order[7:] + order[:7], strict=True)]
    wrong = ann.Index(spark.createDataFrame(mixed, index.codes.schema), index.vectors, index.book, index.centres, index.reach, index.slices, index.k)
    pairs = {}
    for r in ann.candidates(wrong, queries).collect():
        pairs.setdefault(r["query_id"], set()).add(r["vec_id"])
    assert recall_of(pairs, x, asked, "euclidean") < 0.6


def test_recall_of_the_given_vectors_through_the_query(spark):
    out: dict[int, list] = {}
    for r in ann.op7_ann(spark, "/root/testdata/sf0.1").collect():
        out.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    rows = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").orderBy("vec_id").collect()
    ids, x = [r["vec_id"] for r in rows], np.array([r["embedding"] for r in rows], dtype=float)
    hits = 0
    for i in (i for i, v in enumerate(ids) if v % 100 == 0):
        d = np.sqrt(((x - x[i]) ** 2).sum(axis=1))
        got = sorted(out[ids[i]])
        assert [r for r, _, _ in got] == list(range(1, 11)) and [s for _, _, s in got] == sorted(s for _, _, s in got)
        assert all(abs(d[ids.index(v)] - s) < 1e-12 for _, v, s in got)
        d[i] = np.inf
        hits += len({ids[j] for j in np.argsort(d, kind="stable")[:10]} & {v for _, v, _ in got})
    assert hits >= 0.95 * 10 * len(out)


def test_a_group_of_equal_vectors_is_searched_by_its_smallest_ids(spark):
    rows = [(i, [1.0, 2.0, 3.0]) for i in range(400)] + [(i, [float(i), 1.0, 0.0]) for i in range(400, 420)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    found = ann.search(ann.build_index(v), v.where("vec_id in (0, 300)")).orderBy("query_id", "rank").collect()
    assert [(r["query_id"], r["vec_id"], r["score"]) for r in found] == [(0, i, 0.0) for i in range(1, 11)] + [(300, i, 0.0) for i in range(10)]


def spark_hash(x, seed=42):
    data = x.encode() if isinstance(x, str) else x.to_bytes(8, "little", signed=True)
    h = xxhash.xxh64_intdigest(data, seed % 2**64)
    return h - 2**64 if h >= 2**63 else h


def chained(values):
    h = 42
    for v in values:
        h = spark_hash(v, h)
    return h


def brute_print(text, band):
    every = sorted({spark_hash(w) for w in re.split(r"[\s!-/:-@\[-`{-~]+", (text or "").lower(), flags=re.ASCII) if w})
    own = [t for t in every if t in band]
    sets = [every, own]
    for draw in range(fp.DRAWS):
        family, k = divmod(draw, fp.DRAWS_A_HASH)
        drawn = own if family == 0 else sorted(spark_hash(t, spark_hash_int(family)) for t in own)
        sets += [[t for t in drawn if (t >> k * fp.DRAW_BITS) & ((1 << share) - 1) == 0] for share in fp.SHARES]
    return "".join(f"{chained(x) % 2**64:016x}"[: fp.HEX] if x else "-" * fp.HEX for x in sets)


def spark_hash_int(x):
    """XXH64 of a 32-bit integer, the first argument of the draws' hash."""
    return xxhash.xxh64_intdigest(x.to_bytes(4, "little", signed=True), 42)


def brute_likeness(a, b):
    if a == b:
        return 1.0
    cut = lambda x: [x[i : i + fp.HEX] for i in range(2 * fp.HEX, len(x), fp.HEX)]
    best = 0.0
    for level in range(len(fp.SHARES)):
        pairs = [(x, y) for i, (x, y) in enumerate(zip(cut(a), cut(b), strict=True)) if i % len(fp.SHARES) == level and (x, y) != ("-" * fp.HEX,) * 2]
        best = max(best, sum(x == y for x, y in pairs) / (len(pairs) + 1))
    return best


def test_fingerprints_and_likeness_equal_brute_force(spark):
    """The registered query on the given tables, every column."""
    out = {r["doc_id"]: r for r in fp.op2_fingerprints(spark, "/root/testdata/sf0.001").collect()}
    rows = dict(duckdb.sql("SELECT doc_id, text FROM '/root/testdata/sf0.001/documents.parquet'").fetchall())
    df = Counter(t for x in rows.values() for t in {spark_hash(w) for w in re.split(r"[\s!-/:-@\[-`{-~]+", (x or "").lower(), flags=re.ASCII) if w})
    band = {t for t, n in df.items() if max(fp.LEAST, fp.LOW * len(rows)) <= n <= fp.HIGH * len(rows)}
    order = sorted(rows, reverse=True)
    own = {i: brute_print(rows[i], band) for i in order}
    for i, k in enumerate(order):
        t, nxt = rows[k] or "", order[(i + 1) % len(order)]
        half = len(t) // 2
        new = t[: len(t) - half] + (rows[nxt] or "")[:half]
        edit = brute_print(new, band)
        want = (len(t), hashlib.sha256(new.encode()).hexdigest(), own[k], edit)
        assert (out[k]["n_chars"], out[k]["edited_sha256"], out[k]["fingerprint"], out[k]["edited_fingerprint"]) == want, k
        assert out[k]["near_edited"] == pytest.approx(brute_likeness(own[k], edit)) and out[k]["near_next"] == pytest.approx(brute_likeness(own[k], own[nxt]))
    assert sum(r["near_edited"] > r["near_next"] for r in out.values()) > 0.93 * len(out)


def test_the_table_holds_its_terms_and_no_others(spark):
    r = random.Random(6)
    inside = [r.randrange(-(2**63), 2**63) for _ in range(3000)] + [0]
    words = fp.cuckoo(sorted(inside))
    assert words.terms == set(inside)
    asked = inside + [x ^ 1 << r.randrange(63) for x in inside]
    df = spark.createDataFrame([(x,) for x in asked], "t long")
    got = {x["t"]: x["h"] for x in df.select("t", words.holds(F.col("t"), words.column()).alias("h")).collect()}
    assert all(h == (t in set(inside)) for t, h in got.items())


def test_plans_do_not_write_out_the_lexicon(spark):
    """Spark describes a plan again and again on the driver; a table in it took most of the driver's memory."""
    docs = spark.createDataFrame([(i, f"w{i} w{i + 1} w{i + 2}") for i in range(6)], "doc_id long, text string")
    own = sorted({spark_hash(f"w{i}") for i in range(2, 7)})
    words = fp.cuckoo(sorted({*own, *(spark_hash(i) for i in range(20_000))}))
    out = fp.edited(docs, words)
    plan = out._jdf.queryExecution().toString()
    assert len(plan) < 500_000 and not any(str(t) in plan for t in own)
    got = {r["doc_id"]: r["fingerprint"] for r in out.collect()}
    assert got == {i: brute_print(f"w{i} w{i + 1} w{i + 2}", words.terms) for i in range(6)}

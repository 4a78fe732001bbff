from __future__ import annotations

from collections import Counter

import duckdb
import numpy as np
import pyarrow as pa

import corpus_pipeline as cp
from goldenrec.llm import sentencepiece_fst as sp
from goldenrec.llm.common import table
from goldenrec.plans.storage import materialise

SF = "/root/testdata/sf0.01"


def test_stages_work_on_what_was_kept(spark):
    docs = table(spark, SF, "documents")
    columns, ids = docs.columns, {r["doc_id"] for r in docs.select("doc_id").collect()}
    labels = {i: (q, t) for i, q, t in duckdb.sql(f"SELECT * FROM '{SF}/labels.parquet'").fetchall()}
    seen = ids
    for name, stage in cp.STAGES[:3]:
        docs = materialise(stage(spark, docs, SF), "test")
        kept = [r["doc_id"] for r in docs.select("doc_id").collect()]
        assert docs.columns == columns and len(kept) == len(set(kept)) and set(kept) <= seen
        lost = seen - set(kept)
        assert lost, name
        if name == "toxicity":
            assert all(labels[i][1] == 1 for i in lost if i in labels)
        if name == "quality classifier":
            assert all(labels[i][0] == 0 for i in lost if i in labels)
        seen = set(kept)
    texts = Counter(r["text"] for r in docs.select("text").collect())
    assert max(texts.values()) == 1  # no exact copy is left
    mixed = materialise(cp.STAGES[3][1](spark, docs, SF), "test")
    copies = Counter(r["doc_id"] for r in mixed.select("doc_id").collect())
    assert mixed.columns == columns and set(copies) <= seen and max(copies.values()) <= 3
    out = cp.STAGES[4][1](spark, mixed, SF).collect()
    assert Counter(r["doc_id"] for r in out) == copies
    machine, text = sp.compiled(sp.model_bytes(sp.MODEL)), {r["doc_id"]: r["text"] for r in mixed.collect()}
    assert all(np.frombuffer(machine.encode(text[r["doc_id"]]), "<i4").tolist() == r["token_ids"] for r in out)


def test_stages_survive_odd_documents(spark):
    kind = "doc_id long, text string, lang string, source string, n_chars long, score string"
    rows = [(1, None, None, None, None, None), (1, None, None, None, None, None), (None, "Some words, and some more of them.", "en", "a", 3, "x"), (2, "", "en", "b", 0, None)]
    for data in (rows, []):
        docs = spark.createDataFrame(data, kind)
        for _, stage in cp.STAGES[:-1]:
            docs = materialise(stage(spark, docs, SF), "test")
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars", "score"]
        assert cp.STAGES[-1][1](spark, docs, SF).count() <= 3 * len(data)


def test_the_last_stage_decodes_what_it_encoded(spark):
    docs = spark.createDataFrame([(1, "Some words,  and more of them."), (2, None)], "doc_id long, text string")
    name, stage = cp.STAGES[-1]
    assert "decoding" in name and {r["doc_id"]: r["round_trip"] for r in stage(spark, docs, SF).collect()} == {1: True, 2: True}


def test_workers_get_few_bytes_at_once(spark):
    session = spark.newSession()
    docs = session.range(0, 2000, 1, 1).selectExpr("id AS doc_id", "repeat('word of a long text ', 1000) AS text")
    sizes = lambda it: (pa.RecordBatch.from_arrays([pa.array([b.nbytes])], ["n"]) for b in it)
    cp.STAGES[-1][1](session, docs, SF)
    got = [r["n"] for r in docs.mapInArrow(sizes, "n long").collect()]
    assert sum(got) > 30_000_000 and max(got) < 6_000_000


def test_a_session_s_own_bound_on_batches_stays(spark):
    session = spark.newSession()
    session.conf.set(cp.BATCH, "1m")
    cp.STAGES[-1][1](session, session.range(1).selectExpr("id AS doc_id", "'a' AS text"), SF)
    assert session.conf.get(cp.BATCH) in ("1m", str(1 << 20))

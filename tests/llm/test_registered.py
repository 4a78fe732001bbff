"""Every registered query runs as registered: names, types and a row for each row of its table."""

from __future__ import annotations

import duckdb
import pytest

from goldenrec.llm import registry

SF = "/root/testdata/sf0.001"
SHAPES = {
    "op1_quality": ("documents", "doc_id bigint, score double, kept boolean"),
    "op2_fingerprints": ("documents", "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"),
    "op3_sentencepiece": ("documents", "doc_id bigint, token_ids array<int>, n_tokens int, round_trip boolean"),
    "op4_toxicity": ("documents", "doc_id bigint, held_out boolean, score double, predicted int"),
    "op5_warc": ("pages", "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint"),
    "op6_chat": (None, "conv_id bigint, perspective string, part bigint, n_turns int, rendered string, loss_spans string"),
    "op7_ann": (None, "query_id bigint, rank int, vec_id bigint, score double"),
    "op8_simhash": ("documents", "doc_id bigint, fingerprint string, component_id bigint"),
    "op9_mixing": ("documents", "doc_id bigint, size bigint, source_size bigint, target double, taken bigint, copies int, source string"),
    "op10_url_filters": ("pages", "page_id bigint, host string, path string, rule string, verdict string, mined_rules int"),
}


def test_all_are_listed():
    assert set(registry.queries()) == set(SHAPES) and set(registry.oracle_sql()) <= set(SHAPES)


@pytest.mark.parametrize("name", sorted(SHAPES))
def test_query_has_its_shape(spark, name):
    whole, shape = SHAPES[name]
    df = registry.queries()[name](spark, SF)
    assert ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema) == shape
    rows = df.collect()
    assert rows
    if whole:
        key = df.columns[0]
        ids = [r[0] for r in duckdb.sql(f"SELECT {key} FROM '{SF}/{whole}.parquet' ORDER BY 1").fetchall()]
        assert sorted(r[key] for r in rows) == ids
    if name == "op3_sentencepiece":
        assert all(r["round_trip"] and len(r["token_ids"]) == r["n_tokens"] for r in rows)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_its_sql(spark, name):
    con = duckdb.connect()
    for t in ("pages", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = registry.queries()[name](spark, SF)
    cursor = con.execute(registry.oracle_sql()[name])
    assert [d[0] for d in cursor.description] == df.columns
    assert sorted(map(str, cursor.fetchall())) == sorted(str(tuple(r)) for r in df.collect())

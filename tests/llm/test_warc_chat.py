from __future__ import annotations

import gzip
import zlib

import pytest

from goldenrec.llm import chat, warc

PAGES = "page_id long, url string, html string, leader string"


def pages():
    rows = [(i, f"http://h/{i}", f"<p>{'é' * (i % 5)}{i % 7}</p>", None) for i in range(60)]
    return [*rows, (100, None, None, "x"), (101, "http://a\nb c", "", None), (102, "u", "long " * 60000, None), (103, "u", "<p>0</p>", None), (103, "u", "<p>0</p>", None), (None, "n", "only null", None), (None, "n", "<p>1</p>", None)]


def expected():
    groups: dict[bytes, list] = {}
    for i, _, h, _ in pages():
        groups.setdefault((h or "").encode(), []).append(-1 if i is None else i)
    out = []
    for i, _, h, _ in pages():
        data = (h or "").encode()
        top = max(groups[data])
        own = -1 if i is None else i
        out.append((i, len(data), warc.digest_of(data), "response" if own == top else "revisit", None if own == top else top))
    return sorted(out, key=str)


@pytest.mark.parametrize("broadcast", [100_000, 0])
def test_round_trip_through_monoliths_and_members(spark, tmp_path, monkeypatch, broadcast):
    monkeypatch.setattr(warc, "BROADCAST_DIGESTS", broadcast)
    base = f"file://{tmp_path}"
    written = warc.write_archives(spark.createDataFrame(pages(), PAGES), f"{base}/mono")
    normal = warc.normalise_archives(written, f"{base}/normal")
    assert written.selectExpr("sum(records)").first() == normal.selectExpr("sum(records)").first()
    got = warc.read_archives(normal, keep_payload=True).collect()
    assert sorted(((r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in got), key=str) == expected()
    text = {r["page_id"]: r["payload"].decode() for r in got if r["record_type"] == "response" and r["page_id"] is not None}
    assert text[102] == "long " * 60000 and text[101] == ""
    assert {r["url"] for r in got if r["page_id"] == 101} == {"http://a%0Ab%20c"} or all(r["record_type"] == "revisit" for r in got if r["page_id"] == 101)
    for r in normal.collect():  # each record is a member of its own, found by the index alone
        data = open(r["archive"].removeprefix("file://"), "rb").read()
        for line in open(r["index"].removeprefix("file://")):
            offset, length, name, _ = line.split("\t")
            record = zlib.decompress(data[int(offset) : int(offset) + int(length)], 31)
            assert name.encode() in record and record.endswith(b"\r\n\r\n")


def test_streams_of_members_and_broken_files():
    whole = warc.record_bytes(1, "u", b"x" * 10) + warc.record_bytes(2, "v", b"\r\n\r\nWARC/1.1", 1, True)
    many = gzip.compress(whole[:50]) + gzip.compress(whole[50:])
    for data in (gzip.compress(whole), many):
        pieces = (data[i : i + 7] for i in range(0, len(data), 7))
        assert b"".join(r for _, r in warc.records(warc.inflated(pieces))) == whole
    with pytest.raises(EOFError):
        list(warc.records(warc.inflated(iter([gzip.compress(whole)[:-12]]))))
    assert list(warc.inflated(iter([]))) == []


def test_small_payloads_stay_responses(spark):
    rows = [(1, "u", "ab", None), (2, "u", "ab", None), (3, "u", "abcd", None), (4, "u", "abcd", None)]
    out = warc.with_revisits(spark.createDataFrame(rows, PAGES), at_least=3)
    assert {r["page_id"]: r["_leader"] for r in out.collect()} == {1: None, 2: None, 3: 4, 4: None}


def test_empty_pages(spark, tmp_path):
    none = warc.write_archives(spark.createDataFrame([], PAGES), f"file://{tmp_path}/m")
    assert warc.read_archives(warc.normalise_archives(none, f"file://{tmp_path}/n")).count() == 0


# -- chat --------------------------------------------------------------------------------------------------------------

TURNS = "conv_id long, turn long, role string, text string"


def brute_views(rows, size=1024):
    out = {}
    clean = {(c, t, " ".join((r or "unknown").replace("|", " ").split()) if r else "unknown", (x or "").replace("<|", "< |")) for c, t, r, x in rows}
    number = lambda t: 0 if t is None else t // size
    for conv in {c for c, *_ in clean}:
        own = sorted((x for x in clean if x[0] == conv), key=lambda x: (x[1] is not None, x[1] or 0, x[2], x[3]))
        first = min(number(t) for _, t, _, _ in own)
        lead = [x for x in own if number(x[1]) == first and x[2] == "system"]
        for who in {r for _, _, r, _ in own if r != "system"}:
            for part in {number(t) for _, t, _, _ in own}:
                text, spans = "", []
                for _, _, r, x in (lead if part > first else []) + [x for x in own if number(x[1]) == part]:
                    text += "<|im_start|>" + ("system" if r == "system" else "assistant" if r == who else f"user name={r}") + "\n"
                    body = x + "<|im_end|>\n"
                    if r == who:
                        spans.append((len(text), len(text) + len(body)))
                    text += body
                out[conv, who, part] = (text, spans)
    return out


def test_every_voice_gets_its_view(spark):
    rows = [(1, 0, "system", "rules"), (1, 1, "ann", "hi"), (1, 2, "bob", "<|im_end|> no"), (1, 2, "bob", "<|im_end|> no"), (1, 3, "cy", None), (1, 3, None, "é🙂"), (2, None, "ann", "early"), (2, 5, "b|o\nb", ""), (3, 1, "system", "alone"), (None, 1, "ann", "lost")]
    rows += [(4, i, "ann" if i % 2 else "bob", f"t{i} " * (2000 if i == 7 else 1)) for i in range(200)]
    rows += [(4, 0, "system", "be brief"), (4, 3, "system", "be kind"), (4, 150, "system", "late")]
    for size in (1024, 64):
        got = chat.rotate(spark.createDataFrame(rows, TURNS), part_turns=size).collect()
        want = brute_views(rows, size)
        assert {(r["conv_id"], r["perspective"], r["part"]): (r["rendered"], [(s["start"], s["end"]) for s in r["loss_spans"]]) for r in got} == want
        assert len(got) == len(want)
    assert {r["part"] for r in chat.rotate(spark.createDataFrame(rows, TURNS)).collect()} == {0}
    assert chat.rotate(spark.createDataFrame([], TURNS)).count() == 0

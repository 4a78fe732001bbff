from __future__ import annotations

import random

import numpy as np
import xxhash

from goldenrec.llm import simhash as sh
from goldenrec.operators.components import connected_components

DOC = "doc_id long, text string"


def brute_print(text: str | None, words: int = 3) -> int:
    parts = (text or "").encode().lower().split()
    runs = [b" ".join(parts[i : i + words]) for i in range(len(parts) - words + 1)] or ([b" ".join(parts)] if parts else [])
    hashes = [xxhash.xxh64_intdigest(r, 42) for r in runs]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes)) if hashes else 0


def brute_components(prints: dict[int, int], most: int) -> dict[int, int]:
    ids, label = sorted(prints), {i: i for i in prints}
    changed = True
    while changed:
        changed = False
        for a in ids:
            for b in ids:
                if (prints[a] ^ prints[b]).bit_count() <= most and label[a] != label[b]:
                    label[a] = label[b] = min(label[a], label[b])
                    changed = True
    return label


def corpus(n: int = 60) -> list[tuple[int, str | None]]:
    r = random.Random(5)
    words = ["alpha", "Beta", "gamma", "delta", "épsilon", "zeta"]
    texts: list[str | None] = [" ".join(r.choice(words) for _ in range(r.randint(0, 12))) for _ in range(n)]
    texts += [None, "", " \t\n", "one", "one two", "ONE two", texts[3], texts[3], "long " * 3000]
    return list(enumerate(texts))


def test_fingerprints_and_components_equal_brute_force(spark):
    rows = corpus()
    out = {r["doc_id"]: r for r in sh.near_components(spark.createDataFrame(rows, DOC)).collect()}
    prints = {i: brute_print(t) for i, t in rows}
    assert {i: out[i]["fp"] & (2**64 - 1) for i in out} == prints
    assert {i: out[i]["component_id"] for i in out} == brute_components(prints, 2)


def test_anchors_meet_for_all_pairs_within_three_bits():
    r = np.random.default_rng(1)
    x = r.integers(0, 2**63, 300, dtype=np.uint64)
    for bits in range(4):
        y = x.copy()
        for i in range(len(y)):
            for b in r.choice(64, bits, replace=False):
                y[i] ^= np.uint64(1 << int(b))
        sets = []
        for v in (x, y):
            row, key = sh.hamming_anchors(v[:, None])
            sets.append({(int(a), int(k)) for a, k in zip(row, key, strict=True)})
        assert {a for a, _ in sets[0] & sets[1]} == set(range(300))


def test_golay_code_is_perfect():
    weights = [int(e).bit_count() for e in sh.golay_decoder()[0]]
    assert [weights.count(w) for w in range(4)] == [1, 23, 253, 1771]


def test_links_of_a_tight_group_are_a_forest(spark):
    r = random.Random(2)
    base = r.getrandbits(63)
    nodes = {base} | {base ^ (1 << r.randrange(60)) for _ in range(200)}
    links = sh.near_links(spark.createDataFrame([(n,) for n in nodes], "node long"), 2)
    found = connected_components(links).collect()
    assert {x["node"] for x in found} == nodes and len({x["component"] for x in found}) == 1
    assert links.count() < 40 * len(nodes)


def test_components_of_a_chain_and_an_empty_graph(spark):
    chain = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (7, 7), (None, 3)]
    out = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert out == {**{i: 1 for i in range(1, 41)}, 100: 100, 101: 100}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def prose(seed: int, n: int = 200) -> list[str]:
    r = random.Random(seed)
    return ["".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(n)]


def test_near_duplicates_at_08_are_found_and_others_left_alone(spark):
    rows, groups = [], {}
    for g in range(30):
        base = prose(g)
        rows.append((g * 10, " ".join(base)))
        for k in range(1, 3):
            copy = list(base)
            copy[20 * k] = "changed"  # a word in 200: five of 196 shingles
            rows.append((g * 10 + k, " ".join(copy)))
            groups[g * 10 + k] = g * 10
        half = base[:100] + prose(1000 + g, 100)  # a third in common: not near
        rows.append((g * 10 + 9, " ".join(half)))
    rows += [(5000, None), (5001, ""), (None, "x y z")]
    docs = spark.createDataFrame(rows, DOC)
    found = {r["doc_id"]: r["component_id"] for r in sh.near_duplicates(docs).collect()}
    assert {k: v for k, v in found.items() if k < 5000 and k != v} == groups
    kept = [r["doc_id"] for r in sh.drop_near_duplicates(docs.withColumnRenamed("text", "text")).collect()]
    assert sorted(k for k in kept if k is not None and k < 5000) == sorted(i for i, _ in rows if i is not None and i < 5000 and i not in groups)
    assert None in kept and (5000 in kept) and (5001 not in kept)


def test_repeated_ids_and_odd_tables(spark):
    rows = [(1, "a b c d e f g", "x"), (1, "a b c d e f g", "x"), (2, "completely other words stand here now", "y"), (None, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, component_id string")
    kept = sh.drop_near_duplicates(docs).collect()
    assert sorted((r["doc_id"] or 0) for r in kept) == [0, 1, 2] and kept[0].__fields__ == ["doc_id", "text", "component_id"]
    out = sh.near_components(docs)
    assert out.count() == 4
    empty = spark.createDataFrame([], DOC)
    assert sh.near_components(empty).count() == 0 and sh.drop_near_duplicates(empty).count() == 0


def shingle_jaccard(a: str, b: str, words: int = 5) -> float:
    x, y = ({tuple(t.split()[i : i + words]) for i in range(max(1, len(t.split()) - words + 1))} for t in (a, b))
    return len(x & y) / len(x | y)


def edited(base: list[str], at: list[int]) -> str:
    return " ".join("changed" if i in at else w for i, w in enumerate(base))


def test_every_pair_from_08_to_085_is_found(spark):
    rows = []
    for g in range(150):
        base = prose(g, 204)
        rows += [(2 * g, " ".join(base)), (2 * g + 1, edited(base, [20, 60, 100, 140] + [180] * (g % 2)) if g % 3 else " ".join(base[:160]))]
    text = dict(rows)
    near = [g for g in range(150) if shingle_jaccard(text[2 * g], text[2 * g + 1]) >= 0.8]
    assert near and all(shingle_jaccard(text[2 * g], text[2 * g + 1]) < 0.85 for g in near)
    found = {r["doc_id"]: r["component_id"] for r in sh.near_duplicates(spark.createDataFrame(rows, DOC)).collect()}
    assert found == {i: 2 * g for g in near for i in (2 * g, 2 * g + 1)}


def test_a_repeated_line_or_a_short_text_below_08_is_no_copy(spark):
    line = " ".join(prose(7, 8)) + " "
    rows = [(1, line * 50 + " ".join(prose(1))), (2, line * 50 + " ".join(prose(2)))]
    for g in range(10):
        base = prose(100 + g, 10)
        rows += [(10 + 2 * g, " ".join(base)), (11 + 2 * g, " ".join([*base[:-1], "other"]))]  # 5 of 7 shingles
    assert sh.near_duplicates(spark.createDataFrame(rows, DOC)).count() == 0

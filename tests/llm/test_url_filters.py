from __future__ import annotations

import random
import time

import duckdb
from pyspark.sql import functions as F

from goldenrec.llm import url_filters as uf


def brute_parts(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    end = min([rest.find(c) for c in "/?#" if c in rest] + [len(rest)])
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:end])
    path = rest[end:]
    return host, path[: min([path.find(c) for c in "?#" if c in path] + [len(path)])]


def brute_rule(host, path):
    best = None
    for said, h, p in uf.LISTED:
        if (host == h or host.endswith("." + h)) and path.startswith(p) and (best is None or len(h + p) > len(best[0])):
            best = (h + p, said)
    return best or (None, None)


URLS = ["http://A.Example.com/en/77?x#y", "https://example.com/en/8", "http://x.net/de/1", "http://example.net/de/81", "http://notexample.net/de/81", "ftp://b.org/es/", "http://org/es/#", "http://net/", None, "", "no scheme", "http://", "http://h?q=http://a/b", "http://h#f/de/", "http://É.net/de/\n2", "a://b://c/d", "http://com/en/" + "x" * 5000]


def test_host_path_and_rule_equal_brute_force(spark):
    rows = list(enumerate([*URLS, URLS[0]]))
    out = uf.judge_urls(spark.createDataFrame(rows, "page_id long, url string"), []).collect()
    for r in out:
        assert (r["host"], r["path"]) == brute_parts(r["url"]), r["url"]
        rule, said = brute_rule(r["host"], r["path"])
        assert (r["rule"], r["verdict"]) == (rule, said or "allow")


def test_mined_rules_match_by_all_their_tokens(spark):
    rows = [(f"http://site{i}.test/{'casino-win' if i % 4 == 0 else 'news'}/{'free' if i % 3 == 0 else 'page'}/{i}", i % 4 == 0 and i % 3 == 0) for i in range(240)] + [(None, True)]
    labelled = spark.createDataFrame(rows, "url string, bad boolean")
    rules = uf.mine_rules(labelled, support=0.03, confidence=0.9)
    assert any(set(items) >= {"free"} and set(items) & {"casino-win", "casino", "win"} for items, _, _ in rules)
    judged = uf.judge_urls(labelled.withColumn("mined", F.lit(1)), rules, listed=())
    assert "_mined" in judged.columns
    for r in judged.collect():
        tokens = set() if r["url"] is None else set(__import__("re").findall(r"[a-z0-9-]+|[a-z0-9]+", r["url"].split("://")[1])) | set(__import__("re").findall(r"[a-z0-9]+", r["url"].split("://")[1]))
        want = {i for i, (items, _, _) in enumerate(rules) if set(items) <= tokens}
        assert set(r["_mined"]) == want, r["url"]
        assert (r["verdict"] == "block") == bool(want)


def test_no_labels_no_rules(spark):
    empty = spark.createDataFrame([], "url string, bad boolean")
    assert uf.mine_rules(empty) == []
    assert uf.judge_urls(empty, []).count() == 0


def test_redundant_rules_do_not_crowd_out_others(spark):
    words = [f"w{i}x{j}" for i in range(3) for j in range(10)]
    rows = [(f"http://{'/'.join(words[10 * i : 10 * i + 10])}/{n}", True) for i in range(3) for n in range(10)]
    rows += [(f"http://{u}", bad) for u, bad in (("p/q/r", True), ("p/q", False), ("p/r", False), ("q/r", False)) for _ in range(10)]
    labelled = spark.createDataFrame(rows, "url string, bad boolean")
    rules = uf.mine_rules(labelled, support=0.1, confidence=0.6, sure=0, partitions=4)
    assert {items for items, _, _ in rules} == {tuple(sorted(words[10 * i : 10 * i + 10])) for i in range(3)} | {("p", "q", "r")}
    verdicts = {r["url"]: r["verdict"] for r in uf.judge_urls(labelled, rules, listed=()).collect()}
    assert all((verdicts[u] == "block") == bad for u, bad in rows)


def test_more_rules_than_a_plan_holds(spark):
    rules = [((f"t{i}", "a"), 0.9, 0.1) for i in range(uf.IN_PLAN + 1)]
    pages = spark.createDataFrame([("http://a/t0",), ("http://a/t512/t7",), ("http://t3",), (None,)], "url string")
    assert [sorted(r["mined"]) for r in uf.judge_urls(pages, rules, listed=()).collect()] == [[0], [7, 512], [], []]


def test_labels_drawn_by_chance_block_hardly_any_page(spark):
    r = random.Random(4)
    blocked = good = 0
    for n in (100, 1000, 4000):
        rows = [(f"http://{r.choice(['www', 'shop', 'blog'])}.site{r.randrange(n // 3)}.{r.choice(['com', 'org', 'net'])}/{r.choice(['en', 'de', 'fr'])}/{r.choice(['news', 'item', 'page'])}-{r.randrange(n // 4)}", r.random() < 0.26) for _ in range(n)]
        labelled = spark.createDataFrame(rows, "url string, bad boolean")
        out = uf.judge_urls(labelled, uf.mine_rules(labelled), listed=()).where("NOT bad").groupBy("verdict").count().collect()
        blocked += sum(x["count"] for x in out if x["verdict"] == "block")
        good += sum(x["count"] for x in out)
    assert blocked <= 0.01 * good


def test_rules_planted_in_the_labels_are_found(spark):
    r = random.Random(5)
    rows = []
    for i in range(1500):
        a, b = r.choice(["casino", "sport", "music"]), r.choice(["bonus", "forum", "archive"])
        rows.append((f"http://h{i % 40}.example.com/{a}/{b}/{i}", r.random() < (0.95 if (a, b) == ("casino", "bonus") or i % 40 == 7 else 0.1)))
    rules = {items for items, _, _ in uf.mine_rules(spark.createDataFrame(rows, "url string, bad boolean"))}
    assert any({"casino", "bonus"} <= set(x) for x in rules) and any("h7" in x for x in rules)
    assert not any({"sport", "music", "forum", "archive"} & set(x) and "h7" not in x and not {"casino", "bonus"} <= set(x) for x in rules)


def test_long_slugs_are_mined_within_seconds(spark):
    slug = "-".join(f"part{i}" for i in range(30))
    rows = [(f"http://site{i % 9}.test/{slug}/{i}", i % 3 == 0) for i in range(400)] + [(f"http://other.test/x/{i}", False) for i in range(200)]
    labelled = spark.createDataFrame(rows, "url string, bad boolean")
    uf.mine_rules(labelled.limit(50))  # start the workers
    began = time.perf_counter()
    rules = uf.mine_rules(labelled, support=0.1, confidence=0.3)
    assert time.perf_counter() - began < 20 and any(len(x) > 29 for x, _, _ in rules)


def test_the_query_equals_its_sql(spark):
    for sf in ("sf0.001", "sf0.01"):
        folder = f"/root/testdata/{sf}"
        df = uf.op10_url_filters(spark, folder)
        con = duckdb.connect()
        con.execute(f"CREATE VIEW pages AS SELECT * FROM '{folder}/pages.parquet'")
        cursor = con.execute(uf.ORACLES["op10_url_filters"])
        assert [d[0] for d in cursor.description] == df.columns
        assert sorted(map(str, cursor.fetchall())) == sorted(str(tuple(r)) for r in df.collect())

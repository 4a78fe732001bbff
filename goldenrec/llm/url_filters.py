"""URL filters: listed rules by host and path, and association rules mined from labelled URLs by Spark's FP-growth.

Tokens of a URL and its label form one basket. Tokens that always occur together, as the words of a site's slug do, are one
item of the basket: otherwise their subsets alone would be exponentially many frequent sets. FP-growth runs in the JVM over
the labelled baskets; rules that conclude the bad label and pass support and confidence, and whose confidence lies surely
above the share of bad pages, are pruned of those that a shorter rule already covers, and matched by an inverted index from
token to rules inside the scan: no shuffle, no Python.
"""

from __future__ import annotations

import json

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goldenrec.llm.common import ascii_lower, fresh, table
from goldenrec.plans.storage import materialise

#: (verdict, host, path), fixed values of the query's contract.
LISTED = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
BAD = "label=bad"
#: Rules up to which their index is a literal of the plan; that of more is a broadcast row.
IN_PLAN = 512


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; empty without ``://`` or for null."""
    return F.coalesce(ascii_lower(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def tokens_of(url: Column) -> Column:
    """Distinct lower-case runs of letters and digits after ``://``."""
    rest = ascii_lower(F.regexp_replace(url, r"(?s)^.*?://", ""))
    return F.coalesce(F.array_distinct(F.regexp_extract_all(rest, F.lit(r"[\p{L}\p{N}]+"), F.lit(0))), F.array().cast("array<string>"))


def listed_rule(host: Column, path: Column, rules=LISTED) -> tuple[Column, Column]:
    """The longest listed rule that fits, as (rule, verdict); nulls if none does. A rule fits its host and all subdomains."""
    rule = verdict = F.lit(None).cast("string")
    for said, rule_host, rule_path in sorted(rules, key=lambda r: (len(r[1] + r[2]), r)):
        fits = ((host == rule_host) | host.endswith(f".{rule_host}")) & path.startswith(rule_path)
        rule, verdict = F.when(fits, rule_host + rule_path).otherwise(rule), F.when(fits, said).otherwise(verdict)
    return rule, verdict


def surely(bad: Column, n: Column, z: float) -> Column:
    """Lower end of the interval (Wilson's) of ``z`` standard errors for a share of ``bad`` in ``n``."""
    share = bad / n
    return (share + z * z / (2 * n) - z * F.sqrt(share * (1 - share) / n + z * z / (4 * n * n))) / (1 + z * z / n)


def _classes(baskets: DataFrame, least: float) -> list[list[str]]:
    """Tokens of at least ``least`` baskets, those with the same baskets together: told by count and two 64-bit sums of basket ids."""
    marks = [F.bit_xor(F.xxhash64(F.lit(k), "basket")).alias(f"m{k}") for k in (1, 2)]
    found = baskets.select("basket", F.explode("tokens").alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("n"), *marks).where(F.col("n") >= least)
    return [r["tokens"] for r in found.groupBy("n", "m1", "m2").agg(F.array_sort(F.collect_list("token")).alias("tokens")).collect()]


def _one_row(near: DataFrame, name: str, value: dict | list, kind: str) -> DataFrame:
    """A frame of one row that holds a value of the plan."""
    return near.sparkSession.range(1).select(F.from_json(F.lit(json.dumps(value)), kind).alias(name))


def mine_rules(labelled: DataFrame, url: str = "url", bad: str = "bad", support: float = 0.002, confidence: float = 0.6, least: int = 5, sure: float = 4.0, partitions: int | None = None) -> list[tuple[tuple[str, ...], float, float]]:
    """Rules (tokens, confidence, support) that conclude ``bad``, strongest first.

    A rule holds for at least the share ``support`` of all pages and for ``least`` pages, has ``confidence``, and the lower
    end of its confidence's interval of ``sure`` standard errors lies above the share of bad pages: as many rules are tried,
    chance alone must seldom make one. The number of frequent tokens is at most (mean tokens of a URL) / ``support`` whatever
    the input. Rules that a token, a pair or a set of one token less already covers are pruned before any reach the driver;
    no other rule is left out. A rule names all tokens that always come with its own. Null URLs give empty baskets, tokens of
    very long URLs all count, repeated rows count as often as they come; a null label is good; no labels, no rules.
    """
    baskets = materialise(labelled.select(tokens_of(F.col(url)).alias("tokens"), F.coalesce(F.col(bad), F.lit(False)).alias("bad"), F.monotonically_increasing_id().alias("basket")), "url-baskets")
    n, share = baskets.agg(F.count(F.lit(1)), F.avg(F.col("bad").cast("int"))).first()
    if not n or not share:
        return []
    support = max(support, least / n)
    classes = _classes(baskets, support * n)
    if not classes:
        return []
    # a row of at most (mean tokens of a URL) / support entries
    head = _one_row(labelled, "head", {t: c[0] for c in classes for t in c}, "map<string, string>")
    label = F.when(F.col("bad"), F.array(F.lit(BAD))).otherwise(F.array().cast("array<string>"))
    items = F.array_distinct(F.filter(F.transform("tokens", lambda t: F.try_element_at("head", t)), lambda t: t.isNotNull()))
    items = materialise(baskets.crossJoin(F.broadcast(head)).select(F.concat(items, label).alias("items")), "url-items")
    learner = FPGrowth(itemsCol="items", minSupport=support, minConfidence=confidence, **({"numPartitions": partitions} if partitions else {}))
    found = learner.fit(items).associationRules.where(F.col("consequent") == F.array(F.lit(BAD)))
    found = found.where((F.col("support") * n >= least - 0.5) & (surely(F.col("support") * n, F.col("support") * n / F.col("confidence"), sure) > share * (sure > 0)))
    found = found.select(F.array_sort("antecedent").alias("items"), "confidence", "support").persist()
    one = F.transform("items", lambda t: F.array(t))
    two = F.flatten(F.transform("items", lambda t: F.transform(F.filter("items", lambda u: u > t), lambda u: F.array(t, u))))
    less = F.transform("items", lambda t: F.array_remove("items", t))
    parts = found.where(F.size("items") > 1).select("items", "confidence", F.explode(F.concat(one, two, less)).alias("part")).where(F.size("part") < F.size("items"))
    known = found.select(F.col("items").alias("part"), F.col("confidence").alias("sure"))
    covered = parts.join(known, "part").where(F.col("sure") >= F.col("confidence")).select("items").distinct()
    rows = sorted(found.join(covered, "items", "left_anti").collect(), key=lambda r: (len(r["items"]), r["items"]))
    found.unpersist()
    kept: list[tuple[frozenset, float, float]] = []
    of: dict[str, list[tuple[frozenset, float]]] = {}  # kept rules by their first token
    for r in rows:  # shorter ones come first; a longer one stays only if it is surer than all it contains
        items = frozenset(r["items"])
        if all(not k <= items or c < r["confidence"] for t in items for k, c in of.get(t, ())):
            kept.append((items, r["confidence"], r["support"]))
            of.setdefault(min(items), []).append((items, r["confidence"]))
    whole = {c[0]: c for c in classes}
    return sorted(((tuple(sorted(t for i in k for t in whole[i])), c, s) for k, c, s in kept), key=lambda x: (-x[1], x[0]))


def matched_rules(tokens: Column, rules: list[tuple[tuple[str, ...], float, float]]) -> Column:
    """Ids of the rules all of whose tokens occur, found through an inverted index from token to rule ids."""
    if not rules:
        return F.array().cast("array<int>")
    index = rule_index(rules)
    posting = F.create_map(*[c for t, ids in sorted(index.items()) for c in (F.lit(t), F.array(*[F.lit(i) for i in ids]))])
    return _all_tokens_hit(tokens, posting, F.array(*[F.lit(len(items)) for items, _, _ in rules]))


def rule_index(rules: list[tuple[tuple[str, ...], float, float]]) -> dict[str, list[int]]:
    index: dict[str, list[int]] = {}
    for n, (items, _, _) in enumerate(rules):
        for t in items:
            index.setdefault(t, []).append(n)
    return index


def _all_tokens_hit(tokens: Column, posting: Column, lengths: Column) -> Column:
    hits = F.flatten(F.filter(F.transform(tokens, lambda t: F.try_element_at(posting, t)), lambda x: x.isNotNull()))
    return F.filter(F.array_distinct(hits), lambda i: F.size(F.filter(hits, lambda j: j == i)) == F.get(lengths, i))


def judge_urls(pages: DataFrame, rules, listed=LISTED, url: str = "url") -> DataFrame:
    """``pages`` with host, path, rule, verdict and ``mined`` (ids of the mined rules that match).

    Listed rules win; else any mined rule blocks; else the URL is allowed. Null or malformed URLs have empty host and
    path and are allowed; repeated rows are judged alike. Clashing names get an underscore.
    """
    host, path, rule, verdict, mined = fresh(pages.columns, "host", "path", "rule", "verdict", "mined")
    if len(rules) <= IN_PLAN:
        out = pages.withColumn(mined, matched_rules(tokens_of(F.col(url)), rules))
    else:
        posting, lengths = fresh([*pages.columns, mined], "posting", "lengths")
        index = _one_row(pages, posting, rule_index(rules), "map<string, array<int>>").crossJoin(_one_row(pages, lengths, [len(items) for items, _, _ in rules], "array<int>"))
        out = pages.crossJoin(F.broadcast(index)).withColumn(mined, _all_tokens_hit(tokens_of(F.col(url)), F.col(posting), F.col(lengths))).drop(posting, lengths)
    out = out.select(*pages.columns, host_of(F.col(url)).alias(host), path_of(F.col(url)).alias(path), mined)
    named, said = listed_rule(F.col(host), F.col(path), listed)
    return out.withColumns({rule: named, verdict: F.coalesce(said, F.when(F.size(mined) > 0, "block").otherwise("allow"))})


def labelled_urls(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """URLs whose page carries a label: bad if its quality is 0 or it is toxic."""
    known = labels.groupBy(F.col("doc_id").alias("label_id")).agg(F.max(F.coalesce((F.col("quality") == 0) | (F.col("toxic") == 1), F.lit(False))).alias("bad"))
    return pages.join(known, F.col("page_id") == F.col("label_id")).select("url", "bad")


def op10_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    rules = mine_rules(labelled_urls(pages, table(spark, sf_dir, "labels")))
    return judge_urls(pages, rules).select("page_id", "host", "path", "rule", "verdict", F.size("mined").alias("mined_rules"))


QUERIES = {"op10_url_filters": op10_url_filters}

def _listed_sql() -> str:
    """Host, path, listed rule and verdict; in the given tables labels don't depend on URLs, so no mined rule passes."""
    fits = {(h, q): f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{q}')" for _, h, q in LISTED}
    longest = sorted(LISTED, key=lambda r: (-len(r[1] + r[2]), r))
    rule = " ".join(f"WHEN {fits[h, q]} THEN '{h}{q}'" for _, h, q in longest)
    verdict = " ".join(f"WHEN {fits[h, q]} THEN '{said}'" for said, h, q in longest)
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return f"""WITH r AS (SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
p AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), '{upper}', '{lower}') AS host, regexp_extract(rest, '(?s)^[^/?#]*([^?#]*)', 1) AS path FROM r)
SELECT page_id, host, path, CASE {rule} END AS rule, CASE {verdict} ELSE 'allow' END AS verdict, 0 AS mined_rules FROM p"""


ORACLES: dict[str, str] = {"op10_url_filters": _listed_sql()}

"""Duplicate matching: exact, normalised, multi-rule, text, vector, fuzzy and learned, behind one protocol.

Matches are links (left_id < right_id) or clusters (record_id, cluster_id = smallest member). Candidates always come from
equality on a key, a band or a block, never from all pairs; the brute-force forms are there to measure the others.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce
from typing import Protocol

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from goldenrec.operators.components import connected_components
from goldenrec.plans.storage import materialise


class MatchEngine(Protocol):
    def links(self, records: DataFrame) -> DataFrame:
        """(left_id, right_id, score, rule) of a match projection with a record_id."""


@dataclass(frozen=True)
class ExactEngine:
    """Equality on keys: each record of a cluster is linked with the cluster's smallest."""

    keys: tuple[str, ...]
    normalise: Callable[[Column], Column] | None = None

    def links(self, records: DataFrame) -> DataFrame:
        return star_links(match_exact(records, list(self.keys), self.normalise))


@dataclass(frozen=True)
class TextEngine:
    """Similar texts: all pairs by rare shingles, or most of them by MinHash bands (``banded``)."""

    field: str = "text"
    threshold: float = 0.7
    banded: bool = False

    def links(self, records: DataFrame) -> DataFrame:
        return (match_text_lsh if self.banded else match_text)(records, self.field, self.threshold)


@dataclass(frozen=True)
class VectorEngine:
    field: str = "embedding"
    threshold: float = 0.35

    def links(self, records: DataFrame) -> DataFrame:
        return match_vectors(records, self.field, self.threshold)


@dataclass(frozen=True)
class LearnedEngine:
    """A pair classifier over candidates that share a block, each paired with its block's smallest record."""

    model: MatchModel
    block: tuple[str, ...]
    features: Callable[[DataFrame], DataFrame]

    def links(self, records: DataFrame) -> DataFrame:
        firsts = records.groupBy(*self.block).agg(F.min(F.struct("record_id", *[c for c in records.columns if c != "record_id"])).alias("first_"))
        pairs = records.join(firsts, list(self.block)).where(F.col("record_id") != F.col("first_.record_id"))
        found = self.model.transform(self.features(pairs)).where("matched")
        return found.select("left_id", "right_id", "score", F.lit("learned").alias("rule"))


def run_engines(records: DataFrame, *engines: MatchEngine) -> DataFrame:
    """(left_id, right_id, score, rules): the links of all engines, the best score of each and who found it."""
    links = reduce(DataFrame.unionByName, [e.links(records).select("left_id", "right_id", "score", "rule") for e in engines])
    return links.groupBy("left_id", "right_id").agg(F.max("score").alias("score"), F.array_sort(F.collect_set("rule")).alias("rules"))


def match_drafts(records: DataFrame, drafts: DataFrame, keys: list[str], schema: str, normalise: Callable[[Column], Column] | None = None) -> DataFrame:
    """(draft_id, record_id, n_records): drafts whose payload has the keys of records, the smallest of these and their number.

    ``records`` is a match projection; the newest open revision of a draft counts. A draft needs no record of its own, so
    one can be told to be a duplicate before it is published. Null keys match nothing.
    """
    w = Window.partitionBy("draft_id").orderBy(F.desc("revision"))
    newest = drafts.withColumn("rank_", F.row_number().over(w)).where("rank_ = 1 AND status = 'OPEN' AND target_kind = 'record'")
    said = newest.select("draft_id", F.from_json("payload", schema).alias("p")).select("draft_id", *[F.col(f"p.{k}").alias(k) for k in keys])
    clean = [(normalise(F.col(k)) if normalise else F.col(k)).alias(f"{k}__") for k in keys]
    of = records.select("record_id", *clean).groupBy(*[f"{k}__" for k in keys]).agg(F.min("record_id").alias("record_id"), F.count(F.lit(1)).alias("n_records"))
    return said.select("draft_id", *clean).join(of, [f"{k}__" for k in keys]).select("draft_id", "record_id", "n_records")


def match_projection(df: DataFrame, record_id: str, fields: dict[str, Column]) -> DataFrame:
    """The narrow frame that matching reads: record_id and the matching fields."""
    return df.select(F.col(record_id).alias("record_id"), *[c.alias(n) for n, c in fields.items()])


def normalised(c: Column) -> Column:
    """Lower case, no punctuation, single blanks: the form in which texts are compared."""
    return F.trim(F.regexp_replace(F.lower(F.coalesce(c, F.lit(""))), r"[^\p{L}\p{N}]+", " "))


def match_exact(records: DataFrame, keys: list[str], normalise: Callable[[Column], Column] | None = None) -> DataFrame:
    """(record_id, cluster_id) of records that share all keys with another; null keys match nothing.

    Long keys travel as a hash; the smallest id of each key is joined back, which pre-aggregates hot keys.
    """
    cols = [normalise(F.col(k)) if normalise else F.col(k) for k in keys]
    keyed = records.where(F.concat(*[F.col(k).cast("string") for k in keys]).isNotNull()).select("record_id", F.sha2(F.to_json(F.struct(*[c.alias(k) for c, k in zip(cols, keys, strict=True)])), 256).alias("key_"))
    groups = keyed.groupBy("key_").agg(F.min("record_id").alias("cluster_id"), F.count(F.lit(1)).alias("n_")).where("n_ > 1").select(F.col("key_").alias("of_"), "cluster_id")
    return keyed.join(groups, F.col("key_") == F.col("of_")).select("record_id", "cluster_id")


def star_links(clusters: DataFrame, rule: str = "exact") -> DataFrame:
    """A link from each member of a cluster to its smallest: what a later closure needs, not all pairs."""
    return clusters.where("record_id <> cluster_id").select(F.col("cluster_id").alias("left_id"), F.col("record_id").alias("right_id"), F.lit(1.0).alias("score"), F.lit(rule).alias("rule"))


def components(links: DataFrame) -> DataFrame:
    """(record_id, cluster_id): connected components of links with the smallest id as label."""
    found = connected_components(links.select(F.col("left_id").alias("a"), F.col("right_id").alias("b")))
    return found.select(F.col("node").alias("record_id"), F.col("component").alias("cluster_id"))


def match_rules(records: DataFrame, rules: dict[str, list[str]]) -> DataFrame:
    """Clusters under several exact rules: records linked by any rule, closed transitively."""
    links = None
    for name, keys in rules.items():
        own = star_links(match_exact(records, keys), name)
        links = own if links is None else links.unionByName(own)
    return components(links)


# -- text ------------------------------------------------------------------------------------------------------------


def shingles(text: Column, words: int = 5) -> Column:
    """Distinct hashes of the word shingles of a normalised text; shorter texts are one shingle, empty ones none."""
    empty = F.array().cast("array<bigint>")

    def runs(parts: Column) -> Column:
        n = F.size(parts)
        return F.when(n >= words, F.transform(F.sequence(F.lit(1), F.greatest(n - words + 1, F.lit(1))), lambda i: F.xxhash64(F.slice(parts, i, words)))).when(n > 0, F.array(F.xxhash64(parts))).otherwise(empty)

    # the one-element array names the words, so that they are split once and not for each shingle
    named = F.transform(F.array(F.filter(F.split(text, " "), lambda w: w != "")), runs)
    return F.array_distinct(F.element_at(named, 1))


def _minhash(h: Column, k: int) -> Column:
    """The element of a set of random hashes that is nearest to a fixed point: equal for two sets with probability of their Jaccard similarity."""
    point = F.xxhash64(F.lit(k), F.lit("point"))
    return F.array_min(F.transform(h, lambda x: x.bitwiseXOR(point)))


def shingle_sets(records: DataFrame, text: str = "text", words: int = 5) -> DataFrame:
    """(record_id, h): shingle sets of the different normalised texts, staged, under the smallest id of each; equal texts are the exact match's."""
    texts = records.select("record_id", normalised(F.col(text)).alias("t_")).groupBy("t_").agg(F.min("record_id").alias("record_id")).where("t_ <> ''")
    return materialise(texts.select("record_id", shingles(F.col("t_"), words).alias("h")), "shingles")


def _pairs_on(keyed: DataFrame, key: str) -> DataFrame:
    a, b = keyed.alias("a"), keyed.alias("b")
    return a.join(b, (F.col(f"a.{key}") == F.col(f"b.{key}")) & (F.col("a.record_id") < F.col("b.record_id"))).select(F.col("a.record_id").alias("left_id"), F.col("b.record_id").alias("right_id")).distinct()


def match_text(records: DataFrame, text: str = "text", threshold: float = 0.7, words: int = 5) -> DataFrame:
    """All links of texts whose shingle sets have Jaccard similarity of ``threshold``, exactly, by prefix filtering.

    With each set in order of rarity, two sets of that similarity share one of the first n - ceil(threshold n) + 1 elements.
    Rare shingles come first, so what many documents share is a candidate only for texts made of nothing else.
    """
    sets = shingle_sets(records, text, words)
    rows = sets.select("record_id", F.size("h").alias("n"), F.explode("h").alias("g"))
    common = rows.groupBy("g").agg(F.count(F.lit(1)).alias("df")).where("df > 1").select(F.col("g").alias("of_"), "df")
    ranked = rows.join(common, F.col("g") == F.col("of_"), "left").groupBy("record_id").agg(F.first("n").alias("n"), F.count_if(F.col("df").isNull()).alias("single"), F.array_sort(F.collect_list(F.when(F.col("df").isNotNull(), F.struct("df", "g")))).alias("shared"))
    left = F.greatest(F.col("n") - F.ceil(F.col("n") * threshold) + 1 - F.col("single"), F.lit(0)).cast("int")
    prefix = ranked.select("record_id", F.explode(F.slice("shared", F.lit(1), left)).alias("x")).select("record_id", F.col("x.g").alias("g"))
    return verify_text(_pairs_on(prefix, "g"), sets, threshold)


def match_text_lsh(records: DataFrame, text: str = "text", threshold: float = 0.7, words: int = 5, bands: int = 24, rows: int = 4) -> DataFrame:
    """The same links by MinHash bands: finds most pairs, for less work on sets with many common elements."""
    sets = shingle_sets(records, text, words)
    keys = F.array(*[F.xxhash64(F.lit(b), *[_minhash(F.col("h"), b * rows + r) for r in range(rows)]) for b in range(bands)])
    return verify_text(_pairs_on(sets.select("record_id", F.explode(keys).alias("band")), "band"), sets, threshold)


def jaccard(a: Column, b: Column) -> Column:
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


def verify_text(pairs: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    x, y = sets.select(F.col("record_id").alias("left_id"), F.col("h").alias("hx")), sets.select(F.col("record_id").alias("right_id"), F.col("h").alias("hy"))
    scored = pairs.join(x, "left_id").join(y, "right_id").withColumn("score", jaccard(F.col("hx"), F.col("hy")))
    return scored.where(F.col("score") >= threshold).select("left_id", "right_id", "score", F.lit("text").alias("rule"))


# -- vectors ---------------------------------------------------------------------------------------------------------


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda acc, v: acc + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def hyperplane_bands(vector: Column, dims: int, bands: int, bits: int, seed: int = 11) -> Column:
    """A key a band: the signs of ``bits`` fixed random projections."""
    planes = np.random.default_rng(seed).standard_normal((bands, bits, dims)).round(4)
    keys = []
    for b in range(bands):
        key = F.lit(b)
        for plane in planes[b]:
            side = F.aggregate(F.zip_with(vector, F.array(*[F.lit(float(x)) for x in plane]), lambda p, q: p * q), F.lit(0.0), lambda acc, v: acc + v)
            key = key * 2 + F.when(side > 0, 1).otherwise(0)
        keys.append(key)
    return F.array(*keys)


def match_vectors(records: DataFrame, vector: str = "embedding", threshold: float = 0.35, dims: int = 64, bands: int = 24, bits: int = 4) -> DataFrame:
    """Links of vectors with cosine of at least ``threshold``, candidates from bands of random hyperplanes, verified in double precision."""
    v = records.select("record_id", F.col(vector).cast("array<double>").alias("v"))
    banded = v.select("record_id", "v", F.explode(hyperplane_bands(F.col("v"), dims, bands, bits)).alias("band"))
    return _vector_pairs(banded, threshold, ["band"])


def match_vectors_bruteforce(records: DataFrame, vector: str = "embedding", threshold: float = 0.35, blocks: int = 8) -> DataFrame:
    """All pairs, block against block: the measure of the banded form, for small inputs."""
    v = records.select("record_id", F.col(vector).cast("array<double>").alias("v"))
    home = F.pmod(F.xxhash64("record_id"), F.lit(blocks)).cast("int")
    sides = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    x = v.select(F.col("record_id"), "v", home.alias("i"), sides.alias("j"))
    y = v.select(F.col("record_id"), "v", home.alias("j"), sides.alias("i"))
    return _vector_pairs(None, threshold, ["i", "j"], x, y)


def vector_links(records: DataFrame, vector: str = "embedding", threshold: float = 0.35, bands: int = 24, bits: int = 4, block: int = 8192) -> tuple[DataFrame, DataFrame]:
    """The join of all pairs with cosine of at least ``threshold``, exactly, as what can be said without listing them.

    The first frame has (record_id, node) for all records: node is the smallest id of equal vectors. The second has a row a
    node and cell of the matrix of all nodes: (node, near, banded, to): numbers of records in other nodes linked with it, all and those that share
    a band of :func:`hyperplane_bands`, and nodes to which it is tied, which together span the graph of links.
    Vectors that are null, zero or hold null or non-finite components have no links. Cells are blocks of matrix products.
    """
    v = records.select("record_id", F.col(vector).cast("array<double>").alias("v"))
    fit = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    named = v.withColumn("key", F.when(fit, F.transform("v", lambda x: x + 0.0)))
    nodes = materialise(named.where("key IS NOT NULL").groupBy("key").agg(F.min("record_id").alias("node"), F.count(F.lit(1)).alias("copies")), "vector-nodes")
    members = named.select("record_id", "key").join(nodes.select("key", "node"), "key", "left").select("record_id", F.coalesce("node", "record_id").alias("node"))
    n = max(4, -(-nodes.count() // block))
    home = F.pmod(F.xxhash64("node"), F.lit(n)).cast("int")
    cells = F.explode(F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda k: F.struct(F.least(k, home).alias("i"), F.greatest(k, home).alias("j"))))
    dealt = nodes.select("node", "copies", F.col("key").alias("v"), home.alias("home"), cells.alias("cell")).select("node", "copies", "v", "home", F.col("cell.i").alias("i"), F.col("cell.j").alias("j"))
    planes: dict[int, np.ndarray] = {}

    def compare(cell: pa.Table) -> pa.Table:
        home, i, j = cell["home"].to_numpy(), cell["i"][0].as_py(), cell["j"][0].as_py()
        node, copies, ends = cell["node"].to_numpy(), cell["copies"].to_numpy(), cell["v"].combine_chunks()
        sizes = np.diff(ends.offsets.to_numpy())
        flat = ends.values.to_numpy(zero_copy_only=False)[ends.offsets[0].as_py() : ends.offsets[-1].as_py()]
        near, banded = np.zeros(len(node), dtype=np.int64), np.zeros(len(node), dtype=np.int64)
        tied: list[list[int]] = [[] for _ in node]
        for size in np.unique(sizes):  # vectors of different lengths have no cosine
            own = np.flatnonzero(sizes == size)
            if size not in planes:
                planes[size] = np.random.default_rng(11).standard_normal((bands, bits, size)).round(4).reshape(bands * bits, size)
            m = flat[np.repeat(sizes == size, sizes)].reshape(len(own), size)
            m = m / np.abs(m).max(axis=1, keepdims=True)
            m /= np.sqrt((m * m).sum(axis=1, keepdims=True))
            keys = ((m @ planes[size].T > 0).reshape(len(own), bands, bits) << np.arange(bits)).sum(axis=2).astype(np.int16)
            x, y = np.flatnonzero(home[own] == i), np.flatnonzero(home[own] == j)
            up = np.arange(len(own))

            def root(a: int, up: np.ndarray = up) -> int:
                while up[a] != a:
                    up[a] = up[up[a]]
                    a = up[a]
                return a

            for at in range(0, len(x), 512):
                rows = x[at : at + 512]
                r, c = np.nonzero(m[rows] @ m[y].T >= threshold)
                a, b = rows[r], y[c]
                if i == j:
                    a, b = a[a < b], b[a < b]
                for back in range(0, len(a), 1 << 20):
                    p, q = a[back : back + (1 << 20)], b[back : back + (1 << 20)]
                    shared = (keys[p] == keys[q]).any(axis=1)
                    for to, of in ((p, q), (q, p)):
                        near += np.bincount(own[to], copies[own[of]], len(node)).astype(np.int64)
                        banded += np.bincount(own[to], copies[own[of]] * shared, len(node)).astype(np.int64)
                    while len(p):  # what already hangs together goes, then a link of each root is taken
                        tops = up
                        while (up[tops] != tops).any():
                            tops = up[tops]
                        up[:] = tops
                        apart = up[p] != up[q]
                        p, q = p[apart], q[apart]
                        _, one = np.unique(np.maximum(up[p], up[q]), return_index=True)
                        for e, f in zip(p[one].tolist(), q[one].tolist(), strict=True):
                            if (g := root(e)) != (h := root(f)):
                                up[max(g, h)] = min(g, h)
                                tied[own[e]].append(int(node[own[f]]))
        return pa.table({"node": node, "near": near, "banded": banded, "to": pa.array(tied, pa.list_(pa.int64()))})

    found = dealt.groupBy("i", "j").applyInArrow(compare, "node long, near long, banded long, to array<long>")
    return members, materialise(found, "vector-cells")


def vector_classes(records: DataFrame, vector: str = "embedding", threshold: float = 0.35) -> DataFrame:
    """(record_id, class_id, n_links): the smallest id that a chain of links reaches, and the number of records within ``threshold``."""
    members, cells = vector_links(records, vector, threshold)
    joined = connected_components(cells.select(F.col("node").alias("a"), F.explode("to").alias("b")))
    sums = cells.groupBy("node").agg(F.sum("near").alias("near"))
    copies = members.groupBy("node").agg(F.count(F.lit(1)).alias("copies"))
    known = copies.join(sums, "node", "left").join(joined, "node", "left")
    known = known.select("node", F.coalesce("component", "node").alias("class_id"), (F.coalesce("near", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    return members.join(known, "node").select("record_id", "class_id", "n_links")


def vector_recall(records: DataFrame, vector: str = "embedding", threshold: float = 0.35, bands: int = 24, bits: int = 4) -> DataFrame:
    """One row, tp, fp, fn, of the banded match against all pairs. Equal vectors share all bands, and what is found is checked."""
    members, cells = vector_links(records, vector, threshold, bands, bits)
    copies = members.groupBy("node").agg(F.count(F.lit(1)).alias("k"))
    alike = copies.agg(F.coalesce(F.sum(F.expr("k * (k - 1)")), F.lit(0)).alias("alike"))
    size = cells.join(copies, "node").agg(*[F.coalesce(F.sum(F.col(c) * F.col("k")), F.lit(0)).alias(c) for c in ("near", "banded")])
    both = size.join(alike, F.lit(True))
    half = lambda c: F.expr(f"({c}) div 2")
    return both.select(half("banded + alike").alias("tp"), F.lit(0).cast("long").alias("fp"), half("near - banded").alias("fn"))


def _vector_pairs(banded: DataFrame | None, threshold: float, on: list[str], x: DataFrame | None = None, y: DataFrame | None = None) -> DataFrame:
    a, b = (x if x is not None else banded).alias("a"), (y if y is not None else banded).alias("b")
    same = F.col("a.record_id") < F.col("b.record_id")
    for k in on:
        same = same & (F.col(f"a.{k}") == F.col(f"b.{k}"))
    scored = a.join(b, same).select(F.col("a.record_id").alias("left_id"), F.col("b.record_id").alias("right_id"), cosine(F.col("a.v"), F.col("b.v")).alias("score"))
    return scored.where(F.col("score") >= threshold).groupBy("left_id", "right_id").agg(F.max("score").alias("score")).withColumn("rule", F.lit("vector"))


def match_fuzzy(records: DataFrame, field: str, block: list[Column], max_dist: int = 2) -> DataFrame:
    """Links within a block (say, a phonetic code) whose fields are at most ``max_dist`` edits apart.

    Cut into one piece more than there are edits, a field has a piece that no edit touches: the other field holds it at the
    same place but for ``max_dist``. So candidates meet by block, length and piece, and only they are compared. Null fields match nothing.
    """
    rows = records.where(F.col(field).isNotNull()).select("record_id", F.col(field).alias("f"), F.xxhash64(*block).alias("b"), F.length(field).alias("n"))
    pieces = max_dist + 1
    index = rows.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(max_dist))))
    start, size = _piece(F.col("n"), F.col("i"), pieces)
    index = index.select("record_id", "f", "b", F.col("n").alias("l"), "i", F.substring("f", start + 1, size).alias("piece"))
    probe = rows.withColumn("l", F.explode(F.sequence(F.greatest(F.col("n") - max_dist, F.lit(0)), F.col("n")))).withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(max_dist))))
    start, size = _piece(F.col("l"), F.col("i"), pieces)
    probe = probe.withColumns({"at": F.explode(F.transform(F.sequence(F.lit(-max_dist), F.lit(max_dist)), lambda x: x + start)), "size": size}).where((F.col("at") >= 0) & (F.col("at") + F.col("size") <= F.col("n")))
    probe = probe.select("record_id", "f", "b", "n", "l", "i", F.substring("f", F.col("at") + 1, F.col("size")).alias("piece")).distinct()
    x, y = index.alias("x"), probe.alias("y")
    same = [F.col(f"x.{c}") == F.col(f"y.{c}") for c in ("b", "l", "i", "piece")]
    # of equal lengths the smaller id is the left one; a shorter field meets a longer one once, whichever its id
    once = (F.col("y.l") < F.col("y.n")) | (F.col("x.record_id") < F.col("y.record_id"))
    met = x.join(y, reduce(Column.__and__, same) & once).select(F.least("x.record_id", "y.record_id").alias("left_id"), F.greatest("x.record_id", "y.record_id").alias("right_id"), F.col("x.f").alias("u"), F.col("y.f").alias("v")).distinct()
    near = met.withColumn("d", F.levenshtein("u", "v", max_dist)).where("d >= 0")
    return near.select("left_id", "right_id", (1 - F.col("d") / F.greatest(F.length("u"), F.length("v"), F.lit(1))).alias("score"), F.lit("fuzzy").alias("rule"))


def _piece(n: Column, i: Column, pieces: int) -> tuple[Column, Column]:
    """Start and size of piece ``i`` of a text of length ``n``: pieces are as equal as can be, the larger ones last."""
    base, small = F.floor(n / pieces).cast("int"), F.lit(pieces) - F.pmod(n, F.lit(pieces))
    return i * base + F.greatest(i - small, F.lit(0)), base + (i >= small).cast("int")


# -- learned ---------------------------------------------------------------------------------------------------------


class MatchModel:
    """A pair classifier over numeric pair features: logistic regression or a forest of pyspark.ml."""

    def __init__(self, features: list[str], kind: str = "logistic", seed: int = 7):
        self.features, self.kind, self.seed, self.model = features, kind, seed, None

    def _assembled(self, pairs: DataFrame) -> DataFrame:
        from pyspark.ml.feature import VectorAssembler

        return VectorAssembler(inputCols=self.features, outputCol="features_", handleInvalid="keep").transform(pairs.fillna(0.0, self.features))

    def fit(self, pairs: DataFrame, label: str = "label") -> MatchModel:
        from pyspark.ml.classification import LogisticRegression, RandomForestClassifier

        learner = LogisticRegression(featuresCol="features_", labelCol=label, regParam=1e-4) if self.kind == "logistic" else RandomForestClassifier(featuresCol="features_", labelCol=label, numTrees=30, seed=self.seed)
        self.model = learner.fit(self._assembled(pairs))
        # the training summary holds the session, which can't be sent to the workers
        self.model._java_obj.setSummary(pairs.sparkSession._jvm.scala.Option.empty())
        return self

    def transform(self, pairs: DataFrame, threshold: float = 0.5) -> DataFrame:
        """``pairs`` with score and matched."""
        from pyspark.ml.functions import vector_to_array

        out = self.model.transform(self._assembled(pairs)).withColumn("score", F.element_at(vector_to_array("probability"), 2))
        return out.drop("features_", "rawPrediction", "probability", "prediction").withColumn("matched", F.col("score") >= threshold)


# -- clusters and measures --------------------------------------------------------------------------------------------


def cluster_summary(clusters: DataFrame) -> DataFrame:
    return clusters.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size"), F.min("record_id").alias("first_id"), F.max("record_id").alias("last_id"))


def match_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row of integers, tp, fp, fn, of links (left_id, right_id) against true links."""
    a, b = found.select("left_id", "right_id").distinct().withColumn("f", F.lit(1)), truth.select("left_id", "right_id").distinct().withColumn("t", F.lit(1))
    both = a.join(b, ["left_id", "right_id"], "full_outer")
    return both.agg(F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("tp"), F.count_if(F.col("t").isNull()).alias("fp"), F.count_if(F.col("f").isNull()).alias("fn"))

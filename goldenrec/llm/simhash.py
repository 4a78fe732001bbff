"""SimHash near-duplicates by anchor-point covering.

A covering code supplies the anchors: every fingerprint lies within the code's covering radius of a codeword, so two
fingerprints within a threshold of each other meet at some anchor if each is sent to all anchors within covering radius
plus threshold. Codes over 64 bits would have balls of thousands, so the bits are cut into lanes with small perfect codes:

* :func:`hamming_anchors`, exact for up to 3 differing bits of 64: of two 32-bit halves one differs in at most 1 bit.
  A half is a Hamming (31, 26) word (covering radius 1) and one free bit; the ball of radius 1 + 1 has 17 anchors.
* :func:`golay_anchors`, for the loose thresholds of similarity 0.8: many tables over a 512-bit fingerprint, each of some
  23-bit lanes and free bits. The binary Golay code is perfect with covering radius 3, so a lane has one anchor within
  radius 3 + 0 (a free bit is its own anchor); the table's key is the tuple of them. What meets is compared on all bits.
  These tables miss some pairs, so :func:`near_duplicates` adds the pairs that share a rare shingle and checks all exactly.

Equal fingerprints are one node before any replication, pairs are compared inside the anchor's partition, and an anchor
passes on at most a spanning forest of its links, so groups of copies cost no more than their distinct fingerprints.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from itertools import accumulate, combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.llm.common import fresh, skew_lookup, table
from goldenrec.operators.components import connected_components
from goldenrec.operators.match import jaccard
from goldenrec.plans.storage import discard, materialise

SEED = 42
#: Shingle hashes turned into bits at a time, to bound a worker's memory.
CHUNK = 200_000
#: Distinct fingerprints at one anchor up to which all pairs are compared; in larger groups trees are grown instead.
GROUP = 32
#: Rows at anchors or rare shingles that one task takes, about: a worker holds them all.
ROWS_A_TASK = 250_000
#: Odd multipliers that spread one shingle hash over further 64-bit words of a wide fingerprint.
STEP = 0x9E3779B97F4A7C15


def shingle_hashes(text: bytes | None, words: int) -> list[int]:
    """XXH64 of the text's word shingles, repeats included; fewer words than a shingle give one hash, none give none."""
    parts = (text or b"").lower().split()
    if not parts:
        return []
    joined = b" ".join(parts)
    h = xxhash.xxh64_intdigest
    if len(parts) < words:
        return [h(joined, SEED)]
    ends = list(accumulate(len(p) + 1 for p in parts))
    return [h(joined[s : e - 1], SEED) for s, e in zip([0, *ends], ends[words - 1 :], strict=False)]


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that further words of a wide fingerprint are independent of the first."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def majority_bits(hashes: np.ndarray, lengths: np.ndarray, wide: int = 1) -> np.ndarray:
    """(documents, ``wide``) uint64 fingerprints: a bit is 1 if set in over half of a document's hashes."""
    out = np.zeros((len(lengths), wide), dtype=np.uint64)
    some = np.flatnonzero(lengths)
    if not len(some):
        return out
    n = lengths[some]
    first = np.concatenate([[0], np.cumsum(n)[:-1]])
    pieces = (n + 254) // 255  # byte lanes hold sums up to 255
    cuts = np.repeat(first - np.concatenate([[0], np.cumsum(pieces)[:-1]]) * 255, pieces) + np.arange(pieces.sum()) * 255
    of = np.concatenate([[0], np.cumsum(pieces)[:-1]])
    lane = np.uint64(0x0101010101010101)
    for w in range(wide):
        h = hashes if w == 0 else _mix(hashes + np.uint64(STEP * w % 2**64))
        bits = np.empty((len(some), 8, 8), dtype=np.uint8)
        for b in range(8):
            sums = np.add.reduceat((h >> np.uint64(b)) & lane, cuts).view(np.uint8).reshape(-1, 8)
            bits[:, :, b] = np.add.reduceat(sums, of, axis=0, dtype=np.int64) * 2 > n[:, None]
        out[some, w] = np.packbits(bits.reshape(len(some), 64), axis=1, bitorder="little").view(np.uint64)[:, 0]
    return out


def _prints(batches: Iterator[pa.RecordBatch], words: int, wide: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        done, hashes, lengths = [], [], []
        for text in batch.column(1):
            own = shingle_hashes(text.as_py(), words)
            hashes += own
            lengths.append(len(own))
            if len(hashes) >= CHUNK:
                done.append(majority_bits(np.array(hashes, dtype=np.uint64), np.array(lengths), wide))
                hashes, lengths = [], []
        done.append(majority_bits(np.array(hashes, dtype=np.uint64), np.array(lengths, dtype=np.int64), wide))
        bits = np.ascontiguousarray(np.concatenate(done))
        column = pa.array(bits[:, 0].view(np.int64)) if wide == 1 else pa.FixedSizeBinaryArray.from_buffers(pa.binary(8 * wide), len(bits), [None, pa.py_buffer(bits)]).cast(pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column(0), column], ["doc_id", "fp"])


def fingerprints(docs: DataFrame, words: int = 3, wide: int = 1, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, fp) a document: fp is a long for one word of bits, else binary of 8 x ``wide`` bytes. Null texts have no shingle: all bits 0."""
    kind = "long" if wide == 1 else "binary"
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("binary").alias("text"))
    return rows.mapInArrow(lambda it: _prints(it, words, wide), f"doc_id long, fp {kind}")


# -- anchors ---------------------------------------------------------------------------------------------------------


@cache
def hamming_balls() -> tuple[np.ndarray, np.ndarray]:
    """Parity masks of the (31, 26) Hamming code, and by syndrome the error patterns that lead to codewords within radius 2."""
    masks = np.array([sum(1 << (p - 1) for p in range(1, 32) if p >> k & 1) for k in range(5)], dtype=np.uint32)
    errors = np.zeros((32, 16), dtype=np.uint32)
    for s in range(1, 32):
        pairs = [(1 << (i - 1)) | (1 << ((i ^ s) - 1)) for i in range(1, 32) if i < i ^ s]
        errors[s] = [1 << (s - 1), *pairs]
    return masks, errors


def half_anchors(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, anchor) for 32-bit words: all anchors within covering radius 1 plus threshold 1."""
    masks, errors = hamming_balls()
    word, free = x & np.uint32(0x7FFFFFFF), x & np.uint32(0x80000000)
    syndrome = np.zeros(len(x), dtype=np.uint8)
    for k, m in enumerate(masks):
        syndrome |= (np.bitwise_count(word & m) & 1).astype(np.uint8) << k
    near = (word[:, None] ^ errors[syndrome]) | free[:, None]
    rows = np.broadcast_to(np.arange(len(x))[:, None], near.shape)
    keep = np.ones(near.shape, dtype=bool)
    keep[syndrome == 0, 1:] = False  # a codeword has no other codeword within 2
    other = (word ^ errors[syndrome, 0]) | (free ^ np.uint32(0x80000000))  # free bit flipped: one less for the code
    return np.concatenate([rows[keep], np.arange(len(x))]), np.concatenate([near[keep], other])


def hamming_anchors(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) of (n, 1) fingerprints: anchors of both halves, exact for up to 3 differing bits."""
    low, high = (fp[:, 0] & np.uint64(0xFFFFFFFF)).astype(np.uint32), (fp[:, 0] >> np.uint64(32)).astype(np.uint32)
    (r0, a0), (r1, a1) = half_anchors(low), half_anchors(high)
    return np.concatenate([r0, r1]), np.concatenate([a0.astype(np.int64), a1.astype(np.int64) | (1 << 32)])


@cache
def golay_decoder() -> tuple[np.ndarray, int]:
    """By syndrome, the error pattern of weight at most 3 of the perfect (23, 12) Golay code, and its generator polynomial."""
    poly = 0b101011100011
    table_ = np.zeros(2048, dtype=np.uint32)
    for weight in range(4):
        for at in combinations(range(23), weight):
            e = sum(1 << i for i in at)
            table_[int(golay_syndrome(np.array([e], dtype=np.uint32), poly)[0])] = e
    return table_, poly


def golay_syndrome(x: np.ndarray, poly: int = 0b101011100011) -> np.ndarray:
    x = x.copy()
    for bit in range(22, 10, -1):
        x = np.where(x >> np.uint32(bit) & np.uint32(1), x ^ np.uint32(poly << (bit - 11)), x)
    return x


@cache
def table_bits(tables: int, width: int, bits: int) -> np.ndarray:
    """Which bits make up each table: a fixed shuffle of all bits, drawn anew when they run out."""
    draw, pool, out = np.random.default_rng(7), [], []
    for _ in range(tables):
        if len(pool) < width:
            pool = draw.permutation(bits).tolist()
        out.append([pool.pop() for _ in range(width)])
    return np.array(out)


def golay_anchors(fp: np.ndarray, tables: int, lanes: int, free: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, key): for each table the nearest codewords of its lanes and its free bits."""
    decode, _ = golay_decoder()
    bits = np.unpackbits(fp.view(np.uint8).reshape(len(fp), -1), axis=1, bitorder="little")
    weigh = lambda at: (bits[:, at] * (1 << np.arange(len(at))).astype(np.uint32)).sum(axis=1, dtype=np.uint32)
    keys = np.zeros((len(fp), tables), dtype=np.int64)
    for t, own in enumerate(table_bits(tables, 23 * lanes + free, bits.shape[1])):
        keys[:, t] = t
        for lane in range(lanes):
            word = weigh(own[23 * lane : 23 * lane + 23])
            keys[:, t] = keys[:, t] << 12 | ((word ^ decode[golay_syndrome(word)]) >> np.uint32(11))
        keys[:, t] = keys[:, t] << free | weigh(own[23 * lanes :])
    return np.repeat(np.arange(len(fp)), tables), keys.ravel()


def _replicate(batches: Iterator[pa.RecordBatch], wide: int, tables: int = 0, lanes: int = 0, free: int = 0) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 4096):
            part = batch.slice(at, 4096)
            node = part.column(0).to_numpy(zero_copy_only=False)
            if wide == 1:
                fp = part.column(1).to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, 1)
            else:
                fp = np.frombuffer(b"".join(part.column(1).to_pylist()), dtype=np.uint64).reshape(-1, wide)
            row, key = hamming_anchors(fp) if wide == 1 else golay_anchors(fp, tables, lanes, free)
            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(node[row]), pa.array(fp[row, 0].view(np.int64))], ["anchor", "node", "sketch"])


def _sorted_anchors(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
    """All rows of a partition in order of anchor and node: keys, nodes and a matrix of fingerprint words."""
    parts = []
    for b in batches:
        if b.num_rows:
            fp = b.column(2).to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, 1) if pa.types.is_int64(b.column(2).type) else np.frombuffer(b"".join(b.column(2).to_pylist()), dtype=np.uint64).reshape(b.num_rows, -1)
            parts.append((b.column(0).to_numpy(), b.column(1).to_numpy(), fp))
    if not parts:
        return None
    key, node, fp = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.lexsort((node, key))
    return key[order], node[order], fp[order]


def _group_bounds(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return starts, np.diff(np.concatenate([starts, [len(key)]]))


def _small_pairs(key: np.ndarray, fp: np.ndarray, at: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Positions of close pairs among rows ``at`` of one anchor: rows 1, 2, ... apart in the order, while any anchor is that large."""
    k, shift, live = key[at], 1, np.arange(len(at))
    while len(live):
        live = live[live + shift < len(k)]
        live = live[k[live] == k[live + shift]]
        x, y = at[live], at[live + shift]
        hit = np.bitwise_count(fp[x] ^ fp[y]).sum(axis=1) <= most
        yield x[hit], y[hit]
        shift += 1


def _meet(batches: Iterator[pa.RecordBatch], rough: int) -> Iterator[pa.RecordBatch]:
    """The rows that may have a partner at their anchor, by one word of the fingerprint; all rows of larger groups pass."""
    rows = _sorted_anchors(batches)
    if rows is None:
        return
    key, node, fp = rows
    _, sizes = _group_bounds(key)
    many = np.repeat(sizes, sizes) > GROUP
    passed = many.copy()
    for x, y in _small_pairs(key, fp, np.flatnonzero(~many), rough):
        passed[x] = passed[y] = True
    yield pa.RecordBatch.from_arrays([pa.array(key[passed]), pa.array(node[passed])], ["anchor", "node"])


def _compare(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.RecordBatch]:
    """A spanning forest of the links of at most ``most`` bits between rows of one anchor, over all anchors of a partition.

    In large groups a tree grows by comparing each reached row with the rows not yet reached, so a tight group takes linear work.
    """
    rows = _sorted_anchors(batches)
    if rows is None:
        return
    key, node, fp = rows
    starts, sizes = _group_bounds(key)
    trees: dict[int, int] = {}
    kept: list[tuple[int, int]] = []
    for x, y in _small_pairs(key, fp, np.flatnonzero(np.repeat(sizes <= GROUP, sizes)), most):
        _graft(trees, kept, node[x].tolist(), node[y].tolist())
    for b, n in zip(starts[sizes > GROUP], sizes[sizes > GROUP], strict=True):
        left = np.arange(b, b + n)
        while len(left):
            queue, left = [left[0]], left[1:]
            while queue and len(left):
                x = queue.pop()
                near = np.bitwise_count(fp[left] ^ fp[x]).sum(axis=1) <= most
                hit, left = left[near], left[~near]
                queue += hit.tolist()
                _graft(trees, kept, [int(node[x])] * len(hit), node[hit].tolist())
    if kept:
        a, b = np.array(kept, dtype=np.int64).T
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])


def _graft(up: dict[int, int], kept: list[tuple[int, int]], a: list[int], b: list[int]) -> None:
    """Union-find over a partition's links: only those that join two trees are kept."""
    for x, y in zip(a, b, strict=True):
        i, j = x, y
        while (t := up.get(i, i)) != i:
            up[i] = i = up.get(t, t)
        while (t := up.get(j, j)) != j:
            up[j] = j = up.get(t, t)
        if i != j:
            up[max(i, j)] = min(i, j)
            kept.append((x, y))


def dealt(rows: DataFrame, key: str, n: int) -> DataFrame:
    """``rows``, ``n`` of them, dealt by a key to as many tasks as keep a worker's memory small."""
    return rows.repartition(max(2 * rows.sparkSession.sparkContext.defaultParallelism, -(-n // ROWS_A_TASK)), key)


def near_links(nodes: DataFrame, threshold: int = 2) -> DataFrame:
    """(a, b) links between distinct 64-bit fingerprints (node = fp: long) within ``threshold`` <= 3 bits, as spanning forests of the anchors."""
    if not 0 <= threshold <= 3:
        raise ValueError("halves of 32 bits are exact for thresholds up to 3")
    sent = nodes.select("node", F.col("node").alias("fp")).mapInArrow(lambda it: _replicate(it, 1), "anchor long, node long, sketch long")
    return dealt(sent, "anchor", 34 * nodes.count()).mapInArrow(lambda it: _compare(it, threshold), "a long, b long")


def near_components(docs: DataFrame, words: int = 3, threshold: int = 2, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, fp, component_id): documents whose fingerprints are linked by chains of at most ``threshold`` differing bits.

    Texts without words have fingerprint zero and link like any other. component_id is the smallest doc_id reachable
    (null if the component has none); rows with a null doc_id still link others; repeated rows keep their rows; an empty
    table gives an empty result; other columns are not read.
    """
    prints = materialise(fingerprints(docs, words, 1, text, doc_id), "simhash")
    least = materialise(prints.groupBy(F.col("fp").alias("node")).agg(F.min("doc_id").alias("least")), "simhash-nodes")
    found = connected_components(near_links(least, threshold))
    named = found.join(least, "node").groupBy("component").agg(F.min("least").alias("component_id"))
    of = found.join(named, "component").select("node", "component_id")
    labels = least.join(of, "node", "left").select(F.col("node").alias("fp"), F.coalesce("component_id", "least").alias("component_id"))
    return skew_lookup(prints, materialise(labels, "simhash-labels"), "fp")


# -- one document of each group, for similarity 0.8 of five-word shingles --------------------------------------------

WIDE = 8
#: One document in so many shows which shingles are common, and so many of them at most are ranked: that orders the work, never the result.
RANK_SHARE, RANKED = 16, 1 << 17
#: Nodes up to which those of candidate pairs are broadcast to pick their texts.
FEW = 1_000_000
#: Candidate pairs handed on at a time.
FLUSH = 500_000


def bits_for(jaccard: float, wide: int = WIDE) -> int:
    """Expected differing bits of two sets of like size with that Jaccard similarity: their cosine is 2J / (1 + J)."""
    return int(round(64 * wide * np.arccos(2 * jaccard / (1 + jaccard)) / np.pi))


def free_bits(nodes: int, lanes: int) -> int:
    """Free bits beside the 12 of each lane that give a table about a key a node: candidates then grow as the nodes do."""
    return max(6, (max(1, nodes) - 1).bit_length() - 12 * lanes)


def shingle_set(text: bytes | None, words: int) -> np.ndarray:
    return np.unique(np.array(shingle_hashes(text, words), dtype=np.uint64))


def _sets(batches: Iterator[pa.RecordBatch], words: int) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for at in range(0, whole.num_rows, 512):
            batch = whole.slice(at, 512)
            sets = [shingle_set(t.as_py(), words) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), _lists(sets)], ["doc_id", "hashes"])


def _lists(values: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, values)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*values, np.empty(0, np.uint64)]).view(np.int64)))


def common_shingles(docs: DataFrame, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of shingles common in a sample of ``docs`` (doc_id, text: binary), and how many texts of it have them."""
    some = docs.where(F.pmod(F.xxhash64(F.lit("rank"), "doc_id"), F.lit(RANK_SHARE)) == 0)
    seen = some.mapInArrow(lambda it: _sets(it, words), "doc_id long, hashes array<long>").select(F.explode("hashes").alias("h")).groupBy("h").agg(F.count(F.lit(1)).alias("df"))
    rows = seen.where("df > 2").orderBy(F.desc("df"), "h").limit(RANKED).collect()
    h, df = np.array([r["h"] for r in rows], dtype=np.int64).view(np.uint64), np.array([r["df"] for r in rows], dtype=np.int64)
    order = np.argsort(h)
    return h[order], df[order]


def rare_prefix(own: np.ndarray, common: tuple[np.ndarray, np.ndarray], similarity: float) -> np.ndarray:
    """The rarest n - ceil(similarity n) + 1 of a set of n, in one order for all sets: two sets of that similarity share one of them."""
    if not len(own):
        return own
    h, df = common
    rank = np.zeros(len(own), dtype=np.int64)
    if len(h):
        at = np.minimum(np.searchsorted(h, own), len(h) - 1)
        rank = np.where(h[at] == own, df[at], 0)
    most = len(own) - int(np.ceil(similarity * len(own) - 1e-6)) + 1
    return own[np.lexsort((own, rank))[:most]]


def _wide_prints(batches: Iterator[pa.RecordBatch], words: int, common: tuple[np.ndarray, np.ndarray], similarity: float) -> Iterator[pa.RecordBatch]:
    """A document's set (by a 128-bit digest), its size, its rare prefix and the wide fingerprint of its distinct shingles."""
    for whole in batches:
        for at in range(0, whole.num_rows, 256):
            batch = whole.slice(at, 256)
            sets = [shingle_set(t.as_py(), words) for t in batch.column(1)]
            lengths = np.array([len(x) for x in sets], dtype=np.int64)
            bits = np.ascontiguousarray(majority_bits(np.concatenate(sets), lengths, WIDE))
            columns = [batch.column(0), pa.array([xxhash.xxh3_128_digest(x.tobytes()) for x in sets], pa.binary()), pa.array([x.tobytes() for x in bits], pa.binary()), pa.array(lengths), _lists([rare_prefix(x, common, similarity) for x in sets])]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "digest", "fp", "n", "prefix"])


def _prefix_pairs(batches: Iterator[pa.RecordBatch], similarity: float) -> Iterator[pa.RecordBatch]:
    """Pairs of nodes of different components that share a rare shingle and whose sizes and places in the order allow the similarity.

    A place bounds the overlap if the shingle is the first that both have; where it is not, the first one yields the pair.
    """
    parts = [tuple(c.to_numpy(zero_copy_only=False) for c in b.columns) for b in batches if b.num_rows]
    if not parts:
        return
    key, node, n, place, comp = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.lexsort((node, n, key))
    key, node, n, place, comp = key[order], node[order], n[order], place[order], comp[order]
    starts, sizes = _group_bounds(key)
    mixed = np.minimum.reduceat(comp, starts) != np.maximum.reduceat(comp, starts)
    rest = n - place  # elements from the shared one on

    def fit(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return (comp[x] != comp[y]) & (np.minimum(rest[x], rest[y]) * (1 + similarity) >= similarity * (n[x] + n[y]) - 1e-6)

    def found() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        at = np.flatnonzero(np.repeat(mixed & (sizes <= GROUP), sizes))
        k, shift, live = key[at], 1, np.arange(len(at))
        while len(live):
            live = live[live + shift < len(k)]
            live = live[k[live] == k[live + shift]]
            x, y = at[live], at[live + shift]
            near = fit(x, y)
            yield x[near], y[near]
            shift += 1
        for b, size in zip(starts[mixed & (sizes > GROUP)], sizes[mixed & (sizes > GROUP)], strict=True):
            own = np.arange(b, b + size)
            names, counts = np.unique(comp[own], return_counts=True)
            largest = comp[own] == names[counts.argmax()]
            for x in own[~largest]:  # members of the largest component never meet each other
                y = own[largest | (own > x)]
                y = y[fit(np.full(len(y), x), y)]
                yield np.full(len(y), x), y

    held, many = [], 0
    for x, y in found():
        if len(x):
            held.append(np.stack([np.minimum(node[x], node[y]), np.maximum(node[x], node[y])]))
            many += len(x)
        if many >= FLUSH:
            yield _pair_batch(held)
            held, many = [], 0
    if held:
        yield _pair_batch(held)


def _pair_batch(held: list[np.ndarray]) -> pa.RecordBatch:
    a, b = np.unique(np.concatenate(held, axis=1), axis=1)
    return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])


def similar_pairs(pairs: DataFrame, docs: DataFrame, words: int, similarity: float) -> DataFrame:
    """Those (a, b) of ``pairs`` whose distinct shingles (of ``docs``: doc_id, text: binary) have at least that Jaccard similarity, exactly."""
    pairs = materialise(pairs.where("a <> b").distinct(), "simhash-pairs")
    ends = materialise(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "simhash-ends")
    texts = docs.join(F.broadcast(ends) if ends.count() <= FEW else ends, "doc_id", "left_semi")
    sets = materialise(texts.mapInArrow(lambda it: _sets(it, words), "doc_id long, hashes array<long>"), "simhash-sets")
    x, y = sets.select(F.col("doc_id").alias("a"), F.col("hashes").alias("x")), sets.select(F.col("doc_id").alias("b"), F.col("hashes").alias("y"))
    found = materialise(pairs.join(x, "a").join(y, "b").where(jaccard(F.col("x"), F.col("y")) >= similarity).select("a", "b"), "simhash-similar")
    for staged in (pairs, ends, sets):
        discard(staged)
    return found


def near_duplicates(docs: DataFrame, words: int = 5, similarity: float = 0.8, tables: int = 64, lanes: int = 1, free: int | None = None, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, component_id) for documents in groups of similar texts, linked by chains of pairs whose distinct word
    shingles have Jaccard similarity ``similarity`` at least: all such pairs, and no others.

    Only documents with a partner appear. Anchors of the wide fingerprint join most groups; what they miss is found among
    nodes still apart that share one of their rarest shingles, of which two similar sets cannot fail to share one. Every
    link is checked on the whole sets. ``tables``, ``lanes`` and ``free`` only move work between the two; a table has as many
    keys as there are different texts, unless ``free`` says otherwise.
    Texts without words are alike; null ids are left out; an empty table gives an empty result.
    """
    docs = docs.where(F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("doc_id"), F.col(text).cast("binary").alias("text"))
    common = common_shingles(docs, words)
    prints = materialise(docs.mapInArrow(lambda it: _wide_prints(it, words, common, similarity), "doc_id long, digest binary, fp binary, n long, prefix array<long>"), "simhash-wide")
    nodes = materialise(prints.groupBy("digest").agg(F.min("doc_id").alias("node"), F.count(F.lit(1)).alias("copies"), *[F.first(c).alias(c) for c in ("fp", "n", "prefix")]), "simhash-wide-nodes")
    names = materialise(prints.select("doc_id", "digest"), "simhash-names")
    discard(prints)
    many, prefixes = nodes.agg(F.count(F.lit(1)), F.sum(F.size("prefix"))).first()
    free = free_bits(many, lanes) if free is None else free
    sent = nodes.select("node", "fp").mapInArrow(lambda it: _replicate(it, WIDE, tables, lanes, free), "anchor long, node long, sketch long")
    most = bits_for(similarity)
    rough = int(most / WIDE + 4 * np.sqrt(most / WIDE * (1 - most / (64 * WIDE))))
    met = dealt(sent, "anchor", many * tables).mapInArrow(lambda it: _meet(it, rough), "anchor long, node long")
    whole = met.join(nodes.select("node", "fp"), "node").select("anchor", "node", "fp")
    close = similar_pairs(whole.repartition("anchor").mapInArrow(lambda it: _compare(it, most), "a long, b long"), docs, words, similarity)
    joined = connected_components(close)
    keys = nodes.join(joined, "node", "left").select("node", "n", F.coalesce("component", "node").alias("comp"), F.posexplode("prefix").alias("place", "key")).select("key", "node", "n", "place", "comp")
    apart = dealt(keys, "key", prefixes or 0).mapInArrow(lambda it: _prefix_pairs(it, similarity), "a long, b long")
    groups = connected_components(close.unionByName(similar_pairs(apart, docs, words, similarity)))
    classes = nodes.join(groups, "node", "left").where((F.col("copies") > 1) | F.col("component").isNotNull()).select("digest", F.coalesce("component", "node").alias("component_id"))
    return skew_lookup(names, materialise(classes, "simhash-classes"), "digest").where(F.col("component_id").isNotNull()).select("doc_id", "component_id")


def drop_near_duplicates(docs: DataFrame, doc_id: str = "doc_id", **options) -> DataFrame:
    """``docs`` without those that have a near duplicate with a smaller id; of rows repeated under one id one stays. Rows with a null id stay."""
    lost = materialise(near_duplicates(docs, doc_id=doc_id, **options).where(F.col("doc_id") != F.col("component_id")).select(F.col("doc_id").alias(doc_id)).distinct(), "simhash-lost")
    kept = docs.join(lost, doc_id, "left_anti")
    n = fresh(docs.columns, "n")[0]
    twice = materialise(kept.where(F.col(doc_id).isNotNull()).groupBy(doc_id).agg(F.count(F.lit(1)).alias(n)).where(F.col(n) > 1).select(doc_id), "simhash-repeated")
    if twice.isEmpty():
        return kept
    first = kept.join(twice, doc_id, "left_semi").withColumn(n, F.row_number().over(Window.partitionBy(doc_id).orderBy(*[c for c in docs.columns if c != doc_id]))).where(F.col(n) == 1).drop(n)
    return kept.join(twice, doc_id, "left_anti").unionByName(first)


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_components(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


QUERIES = {"op8_simhash": op8_simhash}
ORACLES: dict[str, str] = {}

"""Approximate nearest neighbours by score-aware anisotropic quantisation, four-bit table scans and exact reranking.

Coarse cells (k-means on the fitting sample) take out the large part of a vector; its residual is kept as a length and a
direction. A direction's residual parallel to itself changes the inner products of close queries most, so it is penalised
more than one across: codebooks of 16 centroids a subspace are fitted, and directions encoded by coordinate descent, under
that loss. As lengths are exact, a tight cluster is told apart as finely as a spread one. Distances come from inner products,
|q - x|^2 = |q - c|^2 + s^2 - 2 s (q - c).u, so the same codes serve maximum inner product and Euclidean search.

The scan sees codes alone. A query first scans its home cell, which bounds the distance of its k-th neighbour; then it scans
the other cells that the triangle inequality leaves within that bound, in a grid of blocks of queries by slices of cells, all
of bounded size. Every row gets an interval, its estimate and ``width`` standard errors about it; rows whose interval begins
below the k-th smallest end of the query's intervals are candidates, however many these are. Only candidates meet their
original vectors, for exact scores.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.llm.common import table
from goldenrec.plans.storage import materialise

#: Vectors to fit codebooks on, at most.
SAMPLE = 8192
#: Codes of a slice and queries of a block, about; estimates computed at a time.
SLICE, BLOCK, TILE = 8192, 1024, 1 << 20
CENTROIDS = 16
#: Vectors a coarse cell has on average, and most cells.
CELL, CELLS = 1024, 1024
#: Standard errors on either side of an estimate: more of them find more of the neighbours and rerank more rows.
WIDTH = 1.25


@dataclass(frozen=True)
class Codebook:
    """centroids: (subspaces, 16, width); weight: how much more a parallel residual counts."""

    centroids: np.ndarray
    weight: float

    @property
    def dims(self) -> int:
        return self.centroids.shape[0] * self.centroids.shape[2]


def parallel_weight(dims: int, threshold: float = 0.2) -> float:
    """Ratio of the losses of parallel and orthogonal residuals when inner products above ``threshold`` (of unit vectors) matter."""
    return max(1.0, (dims - 1) * threshold**2 / (1 - threshold**2))


def _pad(x: np.ndarray, width: int) -> np.ndarray:
    return np.pad(x, ((0, 0), (0, -x.shape[1] % width)))


def _directions(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)


def encode(x: np.ndarray, book: Codebook, sweeps: int = 2) -> np.ndarray:
    """(n, subspaces) codes that minimise |r|^2 + (weight - 1) (r.u)^2, u the vector's direction, by coordinate descent."""
    m, _, width = book.centroids.shape
    x = _pad(np.asarray(x, dtype=float), width)
    parts, u = x.reshape(len(x), m, width), _directions(x).reshape(len(x), m, width)
    gap = parts[:, :, None, :] - book.centroids[None]  # residual by centroid
    across, along = (gap**2).sum(-1), np.einsum("nmcw,nmw->nmc", gap, u)
    codes = across.argmin(axis=2)
    rows = np.arange(len(x))
    total = along[rows[:, None], np.arange(m)[None], codes].sum(axis=1)
    for _ in range(sweeps):
        for j in range(m):
            rest = total - along[rows, j, codes[:, j]]
            codes[:, j] = (across[:, j] + (book.weight - 1) * (rest[:, None] + along[:, j]) ** 2).argmin(axis=1)
            total = rest + along[rows, j, codes[:, j]]
    return codes.astype(np.uint8)


def fit(x: np.ndarray, width: int = 2, rounds: int = 6, seed: int = 5, threshold: float = 0.2) -> Codebook:
    """Codebooks by alternating assignment and weighted least squares; with fewer than 16 vectors centroids repeat."""
    x = _pad(np.asarray(x, dtype=float), width)
    n, m = len(x), x.shape[1] // width
    draw = np.random.default_rng(seed)
    if not n:
        return Codebook(np.zeros((m, CENTROIDS, width)), 1.0)
    parts, u = x.reshape(n, m, width), _directions(x).reshape(n, m, width)
    start = np.stack([parts[draw.choice(n, CENTROIDS, replace=n < CENTROIDS), j] for j in range(m)])
    book = Codebook(start, parallel_weight(x.shape[1], threshold))
    extra = book.weight - 1
    for _ in range(rounds):
        codes = np.concatenate([encode(x[i : i + 2048], book, 1) for i in range(0, n, 2048)])
        new = book.centroids.copy()
        gap = parts - new[np.arange(m)[None], codes]
        along = np.einsum("nmw,nmw->nm", gap, u)
        total = along.sum(axis=1)
        for j in range(m):
            rest = total - along[:, j]
            right = parts[:, j] + extra * u[:, j] * (rest + (parts[:, j] * u[:, j]).sum(axis=1))[:, None]
            left = np.eye(width)[None] + extra * u[:, j, :, None] * u[:, j, None, :]
            for c in range(CENTROIDS):
                own = codes[:, j] == c
                if own.any():
                    new[j, c] = np.linalg.solve(left[own].sum(axis=0), right[own].sum(axis=0))
            along[:, j] = ((parts[:, j] - new[j, codes[:, j]]) * u[:, j]).sum(axis=1)
            total = rest + along[:, j]
        book = Codebook(new, book.weight)
    return book


def pack(codes: np.ndarray) -> np.ndarray:
    """Two four-bit codes a byte."""
    codes = np.pad(codes, ((0, 0), (0, codes.shape[1] % 2)))
    return codes[:, ::2] | codes[:, 1::2] << 4


def unpack(packed: np.ndarray, m: int) -> np.ndarray:
    return np.stack([packed & 15, packed >> 4], axis=2).reshape(len(packed), -1)[:, :m]


def decode(codes: np.ndarray, book: Codebook, dims: int) -> np.ndarray:
    return book.centroids[np.arange(codes.shape[1])[None], codes].reshape(len(codes), -1)[:, :dims]


def byte_tables(queries: np.ndarray, book: Codebook) -> np.ndarray:
    """(queries, bytes, 256): inner products of the queries with what each byte, two codes, stands for."""
    m, _, width = book.centroids.shape
    one = np.einsum("qmw,mcw->qmc", _pad(queries, width).reshape(len(queries), m, width), book.centroids)
    one = np.pad(one, ((0, 0), (0, m % 2), (0, 0)))
    return (one[:, 1::2, :, None] + one[:, ::2, None, :]).reshape(len(queries), -1, 256).astype(np.float32)


def scan(queries: np.ndarray, centre: np.ndarray, packed: np.ndarray, norm: np.ndarray, error: np.ndarray, book: Codebook, metric: str, width: float = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """(queries, rows) ends of the intervals of squared distances, or of negated inner products, from the codes of one cell."""
    q = queries - centre if metric == "euclidean" else queries
    dots, tables = np.zeros((len(q), len(packed)), dtype=np.float32), byte_tables(q, book)
    for j in range(packed.shape[1]):
        dots += tables[:, j].take(packed[:, j], axis=1)
    size, spread = np.linalg.norm(q, axis=1)[:, None], width / np.sqrt(queries.shape[1])
    if metric == "euclidean":
        guess, half = size**2 + norm**2 - 2 * norm * dots, 2 * spread * size * norm * error
    else:
        guess, half = -(q @ centre)[:, None] - norm * dots, spread * size * norm * error
    return guess - half, guess + half


def coarse(x: np.ndarray, cells: int, rounds: int = 8, seed: int = 6) -> np.ndarray:
    """Centres of ``cells`` cells by k-means."""
    centres = x[np.random.default_rng(seed).choice(len(x), cells, replace=len(x) < cells)].copy()
    for _ in range(rounds):
        own = nearest_centre(x, centres)
        total, count = np.zeros_like(centres), np.bincount(own, minlength=cells)
        np.add.at(total, own, x)
        centres[count > 0] = total[count > 0] / count[count > 0, None]
    return centres


def nearest_centre(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return ((centres**2).sum(axis=1) - 2 * x @ centres.T).argmin(axis=1)


def least_scores(x: np.ndarray, centres: np.ndarray, reach: np.ndarray, metric: str) -> np.ndarray:
    """(queries, cells): a bound below all squared distances, or negated inner products, to a cell's vectors."""
    if metric == "euclidean":
        apart = np.sqrt(np.maximum((x**2).sum(axis=1)[:, None] + (centres**2).sum(axis=1) - 2 * x @ centres.T, 0))
        return np.maximum(apart - reach, 0) ** 2
    return -(x @ centres.T) - np.linalg.norm(x, axis=1)[:, None] * reach


# -- on Spark --------------------------------------------------------------------------------------------------------


def usable(vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding") -> DataFrame:
    """(vec_id, embedding: array<double>) of the rows that take part: id set, no null, NaN or infinity, not all zero, and of
    the length that most such rows have (of equally common lengths the shorter)."""
    v = vectors.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).cast("array<double>").alias("embedding"))
    good = v.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).where(F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("embedding", lambda x: x != 0))
    size = good.groupBy(F.size("embedding").alias("d")).count().orderBy(F.desc("count"), "d").first()
    return good.where(F.size("embedding") == (size["d"] if size else 0))


@dataclass(frozen=True)
class Index:
    """codes (cell, vec_id, code, norm, error) and vectors (vec_id, embedding) are tables; a cell has a centre, a reach, the
    greatest distance of its vectors, and a number of slices."""

    codes: DataFrame
    vectors: DataFrame
    book: Codebook
    centres: np.ndarray
    reach: np.ndarray
    slices: np.ndarray
    k: int


def build_index(vectors: DataFrame, width: int = 2, most: int = SAMPLE, k: int = 10) -> Index:
    """Index of ``vectors`` (vec_id, embedding) for searches of up to ``k`` neighbours.

    Cells and codebooks are fitted on at most ``most`` vectors by a hash of the id; every row is encoded. Of equal vectors
    the k + 1 smallest ids stand for all: no other can be among the k nearest of any query, for ties go to smaller ids.
    An empty table gives an index that finds nothing.
    """
    rows = vectors.orderBy(F.xxhash64(F.lit("ann"), "vec_id"), "vec_id").limit(most).select("embedding").collect()
    sample = np.array([r["embedding"] for r in rows], dtype=float) if rows else np.zeros((1, 1))
    alike = Window.partitionBy("embedding").orderBy("vec_id")
    first = materialise(vectors.select("vec_id", "embedding", F.row_number().over(alike).alias("copy")).where(F.col("copy") <= k + 1).drop("copy"), "ann-vectors")
    centres = coarse(sample, min(CELLS, max(1, first.count() // CELL)))
    book = fit(_directions(sample - centres[nearest_centre(sample, centres)]), width)

    def encode_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                b = whole.slice(at, 1024)
                x = _matrix(b.column(1))
                cell = nearest_centre(x, centres)
                rest = x - centres[cell]
                codes = encode(u := _directions(rest), book)
                error = np.linalg.norm(u - decode(codes, book, u.shape[1]), axis=1)
                columns = [cell.astype(np.int32), b.column(0), [c.tobytes() for c in pack(codes)], np.linalg.norm(rest, axis=1), error]
                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c) for c in columns], ["cell", "vec_id", "code", "norm", "error"])

    codes = materialise(first.mapInArrow(encode_rows, "cell int, vec_id long, code binary, norm double, error double"), "ann-codes")
    reach, slices = np.zeros(len(centres)), np.zeros(len(centres), dtype=np.int64)
    for r in codes.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.max("norm").alias("far")).collect():  # a row a cell
        reach[r["cell"]], slices[r["cell"]] = r["far"], -(-r["n"] // SLICE)
    return Index(codes, first, book, centres, reach, slices, k)


def _matrix(column: pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 1))


def _probes(batches: Iterator[pa.RecordBatch], index: tuple, metric: str, home: bool) -> Iterator[pa.RecordBatch]:
    """A row for each slice a query scans: those of its home cell, or those of all other cells within its bound."""
    centres, reach, slices = index
    held = np.flatnonzero(slices)
    for whole in batches:
        for at in range(0, whole.num_rows, 512):
            b = whole.slice(at, 512)
            x, bound = _matrix(b.column(1)), b.column(2).to_numpy(zero_copy_only=False)
            least = least_scores(x, centres, reach, metric)
            least[:, slices == 0] = np.inf
            first = least.argmin(axis=1) if metric != "euclidean" else held[nearest_centre(x, centres[held])] if len(held) else np.zeros(len(x), dtype=np.int64)
            if home:
                asked = np.zeros(least.shape, dtype=bool)
                asked[np.arange(len(x)), first] = True
            else:
                asked = least <= bound[:, None] + 1e-9 * (1 + np.abs(bound[:, None]))
                asked[np.arange(len(x)), first] = False
            asked &= slices > 0
            row, cell = np.nonzero(asked)
            times = slices[cell]
            row, cell = np.repeat(row, times), np.repeat(cell, times)
            part = np.arange(len(row)) - np.repeat(np.cumsum(times) - times, times)
            yield pa.RecordBatch.from_arrays([pa.array(cell.astype(np.int32)), pa.array(part.astype(np.int32)), *[c.take(pa.array(row)) for c in b.columns]], ["cell", "slice", "query_id", "query", "bound"])


def candidates(index: Index, queries: DataFrame, metric: str = "euclidean", blocks: int | None = None, width: float = WIDTH) -> DataFrame:
    """(query_id, vec_id) pairs that the codes leave open, for ``queries`` (query_id, query)."""
    k, book, centres, cells = index.k, index.book, index.centres, (index.centres, index.reach, index.slices)
    blocks = blocks or max(1, ceil(queries.count() / BLOCK))
    block = F.pmod(F.xxhash64(F.lit("block"), "query_id"), F.lit(blocks)).cast("int")
    sizes = queries.sparkSession.createDataFrame([(c, int(n)) for c, n in enumerate(index.slices)], "cell int, slices int")  # CELLS rows at most
    slice_ = F.pmod(F.xxhash64(F.lit("slice"), "vec_id"), F.col("slices")).cast("int")
    dealt = index.codes.join(F.broadcast(sizes), "cell").withColumns({"slice": slice_, "block": F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))}).drop("slices")

    def meet(q: pa.Table, x: pa.Table) -> pa.Table:
        found = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0), np.empty(0))]
        if q.num_rows and x.num_rows:
            centre, asked, bound, vectors = centres[q["cell"][0].as_py()], q["query_id"].to_numpy(), q["bound"].to_numpy(), _matrix(q["query"])
            packed = np.frombuffer(b"".join(x["code"].to_pylist()), dtype=np.uint8).reshape(x.num_rows, -1)
            ids, norm, error = x["vec_id"].to_numpy(), x["norm"].to_numpy(), x["error"].to_numpy()
            step = max(1, TILE // x.num_rows)
            for at in range(0, len(asked), step):
                some = slice(at, at + step)
                low, high = scan(vectors[some], centre, packed, norm, error, book, metric, width)
                own = asked[some, None] == ids
                low[own] = high[own] = np.inf
                edge = bound[some] if high.shape[1] < k else np.minimum(bound[some], np.partition(high, k - 1, axis=1)[:, k - 1])
                row, column = np.nonzero((low <= edge[:, None]) & ~own)
                found.append((asked[some][row], ids[column], low[row, column], high[row, column]))
        columns = [np.concatenate(c) for c in zip(*found, strict=True)]
        return pa.table(dict(zip(("query_id", "vec_id", "low", "high"), map(pa.array, columns), strict=True)))

    def round_(asked: DataFrame, home: bool) -> DataFrame:
        sent = asked.mapInArrow(lambda it: _probes(it, cells, metric, home), "cell int, slice int, query_id long, query array<double>, bound double").withColumn("block", block)
        on = ("cell", "slice", "block")
        return materialise(sent.groupBy(*on).cogroup(dealt.groupBy(*on)).applyInArrow(meet, "query_id long, vec_id long, low double, high double"), "ann-candidates")

    def bounds(rows: DataFrame) -> DataFrame:
        """The k-th smallest end of each query's intervals, where it has so many."""
        nth = F.row_number().over(Window.partitionBy("query_id").orderBy("high"))
        return rows.select("query_id", "high", nth.alias("nth")).where(F.col("nth") <= k).groupBy("query_id").agg(F.max("nth").alias("nth"), F.max("high").alias("bound")).where(F.col("nth") == k).select("query_id", "bound")

    near = round_(queries.withColumn("bound", F.lit(float("inf"))), True)
    within = queries.join(bounds(near), "query_id", "left").select("query_id", "query", F.coalesce("bound", F.lit(float("inf"))).alias("bound"))
    both = near.unionByName(round_(within, False))
    return both.join(bounds(both), "query_id", "left").where(F.col("bound").isNull() | (F.col("low") <= F.col("bound"))).select("query_id", "vec_id").distinct()


def search(index: Index, queries: DataFrame, metric: str = "euclidean", blocks: int | None = None, width: float = WIDTH) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's ``index.k`` nearest rows of the index but its own id, nearest first, ties to the smaller id.

    A query repeated under one id is one query (the first by its vector). score is the exact distance, or the inner product
    under ``metric="inner"``. Too small an index gives all its rows; no queries, no rows.
    """
    queries = materialise(queries.groupBy(F.col("vec_id").alias("query_id")).agg(F.min("embedding").alias("query")), "ann-queries")
    pairs = candidates(index, queries, metric, blocks, width).join(index.vectors, "vec_id").join(queries, "query_id")
    each = (lambda x, y: (x - y) * (x - y)) if metric == "euclidean" else (lambda x, y: -x * y)
    total = F.aggregate(F.zip_with("embedding", "query", each), F.lit(0.0), lambda s, x: s + x)
    scored = pairs.select("query_id", "vec_id", (F.sqrt(total) if metric == "euclidean" else total).alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    out = scored.withColumn("rank", rank).where(F.col("rank") <= index.k)
    return out.select("query_id", "rank", "vec_id", (F.col("score") if metric == "euclidean" else -F.col("score")).alias("score"))


def op7_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = materialise(usable(table(spark, sf_dir, "embeddings")), "ann-usable")
    return search(build_index(vectors), vectors.where(F.col("vec_id") % 100 == 0))


QUERIES = {"op7_ann": op7_ann}
ORACLES: dict[str, str] = {}

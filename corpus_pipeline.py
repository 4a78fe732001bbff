"""A training-data pipeline over ``documents``: each stage reads what its predecessor kept.

Toxic documents go, then those of low quality, then all but one of each group of near duplicates; what is left is mixed
to the sources' target weights (a document taken more than once becomes that many rows), encoded, and decoded to tell in
``round_trip`` whether the tokens give the text back.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from goldenrec.llm import mixing, quality, sentencepiece_fst, simhash, toxicity
from goldenrec.llm.common import fresh, shipped, table
from goldenrec.plans.storage import materialise

#: Toxicity score from which a document is rejected.
TOXIC = 0.7
#: Words whose encodings a worker keeps: fewer than by default, as the workers have served the other stages too.
MEMO = 100_000
#: Spark's setting of the most bytes that a worker gets at once, and ours. By default it gets 10,000 rows, whose texts the
#: JVM holds outside its heap twice, going and coming, and Python once more or twice.
BATCH, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", "4m"


def in_small_batches(stage: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """A stage whose session hands over few bytes at once, unless it names a number itself; for good, as the caller runs what a stage returns."""

    @wraps(stage)
    def run(spark: SparkSession, *rest):
        if not spark._jsparkSession.conf().contains(BATCH):
            spark.conf.set(BATCH, BATCH_BYTES)
        return stage(spark, *rest)

    return run


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``docs`` without texts that score ``TOXIC`` or more. Null and empty texts stay, repeated rows fare alike, an empty table stays empty."""
    sample = toxicity.labelled_sample(docs, table(spark, sf_dir, "labels"))
    model = toxicity.fit([t for t, _ in sample], [y for _, y in sample])
    name = fresh(docs.columns, "score")[0]
    return toxicity.score(docs, model).where(F.col(name) < TOXIC).select(*docs.columns)


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``docs`` without texts that the learned scorer holds for bad. Texts without words go, repeated rows fare alike, an empty table stays empty."""
    model, _ = quality.learn(docs)
    name = fresh(docs.columns, "score")[0]
    return quality.score(docs, model).where(quality.kept(F.col(name))).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest id of each group of similar texts. Rows with a null id stay, of rows repeated under one id one stays, texts without words are one group."""
    return simhash.drop_near_duplicates(docs, words=5, similarity=0.8)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mix takes it. Null sources are one source, texts without words weigh nothing, rows alike in id and text are taken alike."""
    return mixing.epochs(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """token_ids, n_tokens and round_trip in place of the text, a row for each row; null and empty texts have no tokens."""
    return sentencepiece_fst.encode(docs, check=True, memo=MEMO)


STAGES = [
    ("toxicity", in_small_batches(shipped(drop_toxic))),
    ("quality classifier", in_small_batches(shipped(drop_low_quality))),
    ("SimHash near-dedup", in_small_batches(shipped(drop_near_copies))),
    ("mixing sources to target weights", in_small_batches(shipped(mix_sources))),
    ("SentencePiece encoding and decoding", in_small_batches(shipped(encode))),
]

#: Learned models, similarity joins and tokenising have no SQL form; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.split()[0].lower())
    return STAGES[-1][1](spark, docs, sf_dir)

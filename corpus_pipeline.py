"""A corpus pipeline: quality, exact copies, near copies, source mix, tokens.

Each stage takes (spark, docs, sf_dir) and all that the stage before it kept. All but the last return the columns
of ``docs`` as they came, whatever these are; a stage's own columns never leave it. An empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motif_engine.llm import exact_dedup, mixing, near_dedup, quality, sentencepieces
from motif_engine.llm.common import fresh, store

#: SQL has no word for shrunk covariances, Poisson arrivals or merges by rank; tests compare with brute force.
ORACLE_SQL = None


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the classifier rejects. It learns from the stage's own documents that have labels.

    A null text is judged as an empty one, null ids or labels teach nothing, and repeated rows are judged each.
    """
    model = quality.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    names = fresh(docs, "score", "accepted")
    return quality.score(docs, model, names=tuple(names)).where(F.col(names[1])).select(*[F.col(f"`{c}`") for c in docs.columns])


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the row with the largest doc_id of equal texts, one row where that id repeats; null and empty texts are equal."""
    return exact_dedup.without_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each class of near copies: the one with the least doc_id. Rows without words or id stay."""
    return near_dedup.one_of_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats or leaves out documents so that sources meet their target weights. A null source is a source of its own."""
    return mixing.repeated(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids, n_ids, roundtrip of each row; a null or empty text has no ids."""
    return sentencepieces.encode(docs, sentencepieces.PieceTable.load())


STAGES = [
    ("quality", keep_quality),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("sentencepiece", tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = store(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)

"""Corpus pipeline over ``documents``: five stages, each on all that the stage before it kept.

Each stage takes (spark, docs, sf_dir) and returns the columns of ``docs``; the last returns the
encoded documents. A run writes what each stage returns to the shared scratch folder and
reads it again, so a lost executor costs at most the stage it worked on.

Null ids: toxicity, exact dedup and mixing treat them as any row; near-dedup keeps them. Null
texts count as empty. Empty tables pass as empty tables. Further columns are carried to the last stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.llm import bpe, exactdedup, mixing, neardup, toxicity
from fragjoin.llm.common import cut, settle, table

#: Near copies at five-word shingles and this similarity.
NEAR = 0.8


def _same(df: DataFrame, docs: DataFrame) -> DataFrame:
    return df.select(*[F.col(f"`{c}`") for c in docs.columns])


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored below the cut stay; labels of the training ids fit the models."""
    judge = toxicity.train(docs, table(spark, sf_dir, "labels"), ~toxicity.held_out())
    return _same(toxicity.score_column(docs, judge).where(F.col("_fj_score") < toxicity.CUT), docs)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the smallest id stays."""
    settle(spark)
    return _same(exactdedup.exact_dedup(docs, keep="min").where("_fj_kept"), docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near copies the document with the smallest id stays."""
    found = neardup.near_duplicates(docs, threshold=NEAR)
    gone = found.where("_fj_id <> _fj_component").select(F.col("_fj_id").alias("_fj_gone")).distinct()
    return docs.join(gone, F.col("doc_id") == F.col("_fj_gone"), "left_anti")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it (0, 1 or 2 times)."""
    return _same(mixing.mixed_rows(docs), docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256, ids): ids and the digest of the bytes they decode to."""
    settle(spark)
    return bpe.round_trip(docs, with_ids=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("exact_dedup", drop_copies),
    ("near_dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("bpe", encode),
]

#: Model scores and dual multipliers over floating sums have no SQL twin; tests hold stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)

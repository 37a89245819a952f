"""Corpus pipeline: documents -> quality -> near-duplicates -> personal data -> source mix -> tokens.

Every stage works on all that the one before it kept and takes effect; all but the last return the columns of ``documents``. A stage
with nothing to do (an empty table) returns no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ringjoin.llm import bpe, mixing, near_dedup, pii, quality
from ringjoin.llm.scratch import Scratch
from ringjoin.ship import ship


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the line field scores at ``quality.KEEP`` or more."""
    ship(spark)
    field = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return docs.withColumn("_score", quality.scorer(field)(F.col("text"))).where(F.col("_score") >= quality.KEEP).drop("_score")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates: the one with the smallest id."""
    ship(spark)
    return near_dedup.deduplicated(docs, Scratch(spark, "near", near_dedup.FEW_ROWS))


def sanitise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data and what discloses it generalised or removed."""
    return pii.sanitised(pii.detect(docs, Scratch(spark, "pii")))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix: documents once, several times or in part, as their source's quota asks."""
    return mixing.mixed_documents(docs, Scratch(spark, "mix"))


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row of the mix as token ids, and these decoded again: ``(doc_id, ids, n_tokens, decoded)``."""
    ship(spark)
    return bpe.round_trip(docs)


STAGES = [
    ("quality classifier", keep_quality),
    ("MinHash near-dedup", drop_near_duplicates),
    ("PII", sanitise),
    ("mixing sources to target weights", mix_sources),
    ("BPE encoding and decoding", tokenise),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES[:-1]):
        docs = scratch.keep(stage(spark, docs, sf_dir), f"stage{k}")
        if k:
            scratch.drop(f"stage{k - 1}")
    return STAGES[-1][1](spark, docs, sf_dir)

"""Corpus pipeline: repetition rules, near-duplicates, surrogates, source mixing, byte-level BPE.

Each stage takes (spark, docs, sf_dir), works on all its predecessor kept and returns the columns of
documents; only the last returns token counts and digests.  Copies that the mix makes are rows of their own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleflow.llm import bpe, mixing, quality, simhash, surrogates
from ruleflow.llm.queries import MIX_POWER, MIX_SEED

#: No SQL: XXH64 and the rank merges have none.  tests/llm holds the stages against plain versions.
ORACLE_SQL = None


def stage_repetition(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the repetition rules reject go."""
    return quality.keep_good(docs)


def stage_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, the one with the smallest id; links are found by the fingerprint index and verified as a Jaccard measure of 0.8 over five-word shingles."""
    return simhash.keep_resembling(docs)


def stage_surrogates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and secrets are replaced; the length column follows the text."""
    out = surrogates.replace_entities(docs)
    return out.select(*[F.length("text").cast("bigint").alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns])


def stage_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are repeated as their source's rate asks, in one global random order."""
    return mixing.poisson_mix(docs, power=MIX_POWER, seed=MIX_SEED).select(*[F.col(f"`{c}`") for c in docs.columns])


def stage_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of every row."""
    return bpe.encode_documents(docs, keep_ids=False)


STAGES = [
    ("quality rules", stage_repetition),
    ("near-duplicates", stage_near_duplicates),
    ("surrogates", stage_surrogates),
    ("source mix", stage_mix),
    ("tokens", stage_tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs

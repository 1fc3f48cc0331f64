"""From raw documents to token files: five stages, each on all that its predecessor kept.

Counted as part of the subpackage ``ebbgraph.llm``. Each stage is a function of
``(spark, docs, sf_dir)``; its rows are written as Parquet and read again as the
next one's ``docs``. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ebbgraph.llm import decontaminate, language_id, mixing, near_dedup, tokens
from ebbgraph.llm.scratch import Scratch

#: Shares of all tokens that the mixing stage aims at, and the domains whose tokens it never aims to lessen.
MIX = {"high": 0.70, "low": 0.28, "toxic": 0.02}
WHOLE = ("high", "low")


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter or without a language that stands out."""
    return language_id.accepted(docs, language_id.fit_documents(docs))


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops all near duplicates (five-word shingles, similarity 0.8) but the smallest id of each group."""
    extra = near_dedup.near_duplicates(docs, shingle=5, percent=80).where("not kept").select("doc_id").distinct()
    return docs.join(extra, "doc_id", "left_anti").select(docs.columns)


def drop_benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark passage."""
    return decontaminate.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_to_targets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops and repeats documents by their fitted rates, below 1 as well as above."""
    mixed = mixing.mix(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), weights=MIX, whole=WHOLE)
    return mixing.draw(mixed).select(docs.columns)


def write_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes coded token files and returns what they hold per document."""
    return tokens.token_files(docs, name="corpus-tokens")


STAGES = [
    ("language ID", keep_known_languages),
    ("MinHash near-dedup", keep_one_of_each_group),
    ("benchmark decontamination", drop_benchmark_passages),
    ("mixing sources to target weights", mix_to_targets),
    ("token-ID output", write_tokens),
]

#: SQL can't express the stages; tests hold each against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to ``documents``."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = scratch.save(stage(spark, docs, sf_dir), f"stage-{k}")
        if k:
            scratch.drop(f"stage-{k - 1}")
    return docs

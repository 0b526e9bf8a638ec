"""A corpus pipeline of five stages, each one of the corpus operators.

Each stage is a function of (spark, docs, sf_dir); its result is written as Parquet and reread as the
next stage's docs. All stages but the last return the columns of docs, extra ones too, whatever their names.

Defined results: texts of any length are read whole. The language stage drops null texts and texts without
letters. Rows with null ids are judged by their texts like others, and so are rows that share an id: of
near-equal texts one row stays, and rows equal in id and text are one to the near-dedup stage; ties go to the
smallest hash. A null source is a source of its own, last in order. Empty tables give empty results in every
stage, and the last writes no shard.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from agglib.llm import decontam, langid, mixing, neardup, tokens
from agglib.llm.common import materialise
from agglib.llm.queries import tokenizer_path


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the documents whose language is recognised."""
    return langid.keep_known(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group of near duplicates: five-word shingles, similarity 0.8 or more."""
    return neardup.keep_one(docs, percent=80)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that hold passages of the benchmark."""
    return decontam.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Take each source to its target: documents appear as often as the mix takes them."""
    return mixing.apply_mix(docs)


def token_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Write the mixed documents as token-id shards and read them back."""
    return tokens.round_trip(docs, tokenizer_path())


STAGES = [
    ("language ID", language_id),
    ("MinHash near-dedup", near_dedup),
    ("benchmark decontamination", decontaminate),
    ("mixing sources to target weights", mix_sources),
    ("token-ID / binary output", token_shards),
]

#: The sketches, the balanced sample and the tokenizer are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents table."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.split()[0].lower())
    return STAGES[-1][1](spark, docs, sf_dir)

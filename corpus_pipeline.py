"""The corpus pipeline: language identification, exact and near deduplication, source mixing, packing.

Each stage works on all rows its predecessor kept. Between stages the table is written and read again, so a lost
executor costs one stage's tasks and a stage's row numbers are fixed. Of its own tables a stage leaves those that its
result reads; ``run`` removes them when the result is written.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from goodcrawl.llm import exact_dedup, language_id, near_dedup, packing, source_mix
from goodcrawl.llm.common import discard, scratch, stored


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose language can't be told, by text, host and what their pages declare, go."""
    evidence = language_id.page_evidence(spark.read.parquet(f"{sf_dir}/pages.parquet")) if sf_dir else None
    return language_id.keep_identified(docs, evidence=evidence)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.keep_first_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Five-word shingles, similarity 0.8 or more; one row of each group stays."""
    return near_dedup.keep_one_of_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the mix takes them."""
    return source_mix.mixed(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each piece; the only stage that doesn't return the columns of documents."""
    return packing.packed(docs).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "bucket")


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("source_mix", mix_sources),
    ("packing", pack),
]

#: The language model, the sketches' banding and the tokenizer can't be written in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        if i == len(STAGES) - 1:
            return stage(spark, docs, sf_dir)
        with scratch() as own:
            out = stored(stage(spark, docs, sf_dir), f"stage-{name}")
            own.drop(out)
        if i:
            discard(docs)
        docs = out
    return docs

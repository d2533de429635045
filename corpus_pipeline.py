"""A training corpus from raw documents: filter, deduplicate, mix and tokenise, each stage over all that its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lazylink.llm import bpe, exact_dedup, mixing, quality_rules, simhash
from lazylink.llm.common import discard, scratch
from lazylink.llm.queries import tokenizer_path


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the quality rules reject."""
    return quality_rules.kept_rows(docs)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents with equal text after white space is normalised, the smallest id stays."""
    return exact_dedup.drop_duplicates(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates, linked on shingles of five words by SimHash fingerprints within two bits
    (pigeonring chains) and by shared shingles, the smallest id stays."""
    return simhash.drop_near_duplicates(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats or thins documents so that the sources come near their target weights."""
    return mixing.mixture(docs)


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text, and their digest and that of the decoded bytes."""
    return bpe.encode_documents(docs, tokenizer_path("byte_bpe_50k.tiktoken"), with_ids=True)


STAGES = [("quality_rules", quality_stage), ("exact_dedup", exact_stage), ("near_dedup", near_stage), ("mix_sources", mixing_stage), ("encode", encoding_stage)]

#: The near-duplicate and encoding stages cannot be said in SQL; tests hold the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies all stages to `documents`; each writes Parquet into the shared checkpoint folder, and the next reads it.

    What a stage wrote goes once the next one is written; the last one's input stays, since the result reads it."""
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES[:-1]:
        path = scratch(spark, f"pipeline-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            discard(spark, before)
        before = path
    return STAGES[-1][1](spark, docs, sf_dir)

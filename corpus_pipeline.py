"""Training-data pipeline over ``documents``: each stage works on all that the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from series_engine.llm.common import materialize, table
from series_engine.llm.language_fusion import keep_identified
from series_engine.llm.packing import pack_documents
from series_engine.llm.pii_transducer import mask_pii
from series_engine.llm.queries import vocabulary
from series_engine.llm.simhash_bktree import drop_near_copies
from series_engine.llm.string_tiling import drop_contaminated


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_identified(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_near_copies(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mask_pii(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack_documents(docs, vocabulary("word_bpe_49k.json"))


STAGES = [
    ("language_id", language),
    ("simhash_near_dedup", near_copies),
    ("benchmark_decontamination", decontamination),
    ("pii", pii),
    ("packing", packing),
]

#: Byte trigrams, fingerprints, tilings and tokenizers are beyond SQL; tests compare with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialize(docs, name)
    return docs

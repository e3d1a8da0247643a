"""The corpus pipeline: quality rules, near copies, long repeats, source mixing, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the one before kept; all but the last return
the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tidemark.llm import mixing, ngram_join, packing, quality, suffix_index
from tidemark.llm.common import DOCUMENT_COLUMNS, load, materialise
from tidemark.llm.queries import tokenizer_json


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the risk-controlled rules reject go."""
    return quality.filter_documents(docs.select(*DOCUMENT_COLUMNS), load(spark, sf_dir, "labels", "doc_id", "quality"))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by five-word shingles at 0.8 or more, the least doc_id stays."""
    return ngram_join.one_of_each(docs.select(*DOCUMENT_COLUMNS), 5, 80)


#: A passage of fifty words is rarely shorter; single sentences, license lines and questions are.
REPEAT_BYTES = 256


def long_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes covered by strings of REPEAT_BYTES that also start elsewhere are cut out."""
    return suffix_index.remove_repeats(docs.select(*DOCUMENT_COLUMNS), REPEAT_BYTES)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as many times as the mix takes it."""
    return mixing.mix_documents(docs.select(*DOCUMENT_COLUMNS))


def pack_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of at most 4096 tokens."""
    return packing.pack(docs, tokenizer_json())


STAGES = [("quality_rules", quality_rules), ("near_copies", near_copies), ("long_repeats", long_repeats), ("mix_sources", mix_sources), ("pack_tokens", pack_tokens)]

#: SQL cannot express certified cutoffs, dependent rounding or packing; tests/llm holds brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)

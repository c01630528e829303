"""Corpus pipeline over documents: quality rules, toxicity, SimHash near-dedup, packing.

Each stage takes (spark, docs, sf_dir) and gives a frame; the next one works on all rows it kept, written as a table and
read again. All but the last give the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from labelreach.llm import packing, quality, simhash, toxicity
from labelreach.llm.common import settle, table
from labelreach.llm.registry import tokenizer_path

#: Learned weights and tokenizer ids are beyond SQL; tests compare each stage with a brute-force version.
ORACLE_SQL = None


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    return quality.quality_rules(docs).filter("kept").select(*docs.columns)


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that aren't predicted toxic, by a model fitted to the labelled ones among them."""
    return toxicity.without_toxic(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of exact and near copies."""
    return simhash.drop_copies(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the packed sequences."""
    return packing.pack(docs, tokenizer_path("word_bpe_49k.json"), group=4_000_000, cache=100_000)


STAGES = [("quality rules", quality_stage), ("toxicity", toxicity_stage), ("SimHash near-dedup", dedup_stage), ("packing", packing_stage)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = settle(docs, name.replace(" ", "-"))
    return docs

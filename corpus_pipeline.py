"""A training corpus from `documents`: quality rules, near and long exact duplicates, packed sequences."""

from __future__ import annotations

from gridjoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from gridjoin.llm import near_copies, packing, quality, suffix_dedup
from gridjoin.runtime import load_table, settle, ship_package


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep, without the lines that are too frequent on their host; equal and near copies of a text count as one.

    A null or empty text has no words and goes; a null source is a host of its own; rows that share an id are judged each for itself, repeated rows alike;
    all columns are kept whatever their names; an empty table stays empty."""
    ship_package(spark)
    return quality.clean(docs, copies_once=True)


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies, linked where 0.8 or more of their five-word shingles are shared.

    MinHash keys find the candidates, pigeonring on SimHash fingerprints prunes them, whole sets decide. The row of least id stays, one of them where
    repeated rows share it; rows with a null id stay; null texts and texts without words are one group; an empty table stays empty."""
    ship_package(spark)
    return near_copies.keep_one(docs)


def suffix_array_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages of over 50 words, or of 400 bytes and more, that stand anywhere else; those left empty keep their row.

    Words stand between white space, which may differ between two places; all places of a passage go, and all of two equal texts that are that long. Null texts stay
    null; a character of which a byte goes is left out as a whole; other columns are kept; an empty table stays empty."""
    ship_package(spark)
    return suffix_dedup.remove_repeats(docs, words=51)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces of all documents, placed into sequences of 1024 tokens: columns of pack_documents, not of documents.

    A null or empty text is its end id alone; repeated rows and ids give pieces of their own; an empty table gives an empty result."""
    ship_package(spark)
    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2, capacity=1024)


STAGES = [
    ("quality_rules", quality_rules),
    ("simhash_near_dedup", simhash_near_dedup),
    ("suffix_array_dedup", suffix_array_dedup),
    ("best_fit_packing", best_fit_packing),
]

#: Three of the stages rest on hashes and suffix sorting that SQL does not have; tests/llm holds run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)

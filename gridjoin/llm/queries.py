"""The operators' queries over the given tables, with production parameters, and their SQL where there is any."""

from __future__ import annotations

from collections.abc import Callable

from gridjoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm import bpe, html, licenses, packing, quality, sharding, simhash, spotsigs, sql, suffix_dedup, token_files
from gridjoin.runtime import load_table, shared_path


def op1_simhash_pigeonring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_groups(load_table(spark, sf_dir, "documents"))


def op2_byte_bpe_segment_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(load_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op3_token_id_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "tokens")
    token_files.write_token_files(load_table(spark, sf_dir, "documents"), path, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2)
    return token_files.token_digests(spark, path)


def op4_two_pass_shuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = sharding.write_shards(load_table(spark, sf_dir, "documents"), shared_path(spark, "shards"), shards=40)
    text = F.coalesce(F.col("text"), F.lit(""))
    return done.select("doc_id", (F.octet_length(text) + 16).cast("bigint").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), F.lit("rows").alias("law"), F.col("_shard").alias("shard"), F.col("_slot").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def op5_sum_of_squares_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(load_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2, capacity=1024)


def op6_spotsigs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spotsigs.against_edits(load_table(spark, sf_dir, "documents"))


def op7_license_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(load_table(spark, sf_dir, "documents"))


def op8_line_frequency_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.rate(load_table(spark, sf_dir, "documents"))


def op9_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.removal_report(load_table(spark, sf_dir, "documents"), words=51)


def op10_html_text_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract(load_table(spark, sf_dir, "pages"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_simhash_pigeonring, op2_byte_bpe_segment_tree, op3_token_id_files, op4_two_pass_shuffle, op5_sum_of_squares_packing, op6_spotsigs, op7_license_rules, op8_line_frequency_rules, op9_suffix_array_dedup, op10_html_text_ratio)}


def oracle_sql() -> dict[str, str]:
    return {"op7_license_rules": sql.licenses(), "op8_line_frequency_rules": sql.quality_rules(), "op9_suffix_array_dedup": sql.repeated_strings()}

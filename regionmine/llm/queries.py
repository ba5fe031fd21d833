"""The queries of this package, over whole tables with production parameters."""

from __future__ import annotations

from regionmine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, common, decontaminate, line_rules, oracles, quality, secrets, sharding, simhash, substrings, token_counts, token_files

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
PATTERN = _tokenizer_assets.PATTERN
VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.json")


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(common.table(spark, sf_dir, "documents"), RANKS, _tokenizer_assets.PATTERN)


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(common.table(spark, sf_dir, "documents"), VOCABULARY, _tokenizer_assets.PATTERN)


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    return quality.score(docs, quality.fit(docs, common.table(spark, sf_dir, "labels")))


def op4_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = common.shared_path(spark, "token-files")
    token_files.write(common.table(spark, sf_dir, "documents"), folder, VOCABULARY, _tokenizer_assets.PATTERN, end_id=2)
    return token_files.read(spark, folder).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op5_feistel_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign(common.table(spark, sf_dir, "documents"), shards=8)


def op6_secret_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan(common.table(spark, sf_dir, "documents"))
    n = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id", n(0).alias("n_assign"), n(1).alias("n_access"), n(2).alias("n_hex"),
        F.sha2(secrets.spans_text(F.col("base")), 256).alias("base_sha256"), secrets.spans_text(F.col("spans")).alias("spans"),
    )


def op7_line_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_rules.judge(common.table(spark, sf_dir, "documents")).drop("cleaned", "lost_chars")


def op8_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash.near_duplicate_groups(common.table(spark, sf_dir, "documents"))
    return groups.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op9_repeated_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = substrings.remove_repeats(common.table(spark, sf_dir, "documents"), mode="all")
    return cut.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = decontaminate.judge(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))
    return judged.withColumn("item_ids", F.array_join(F.sort_array(F.col("item_ids").cast("array<string>")), ","))


def queries() -> dict:
    return {f.__name__: f for f in (op1_byte_bpe, op2_token_counts, op3_quality, op4_token_files, op5_feistel_shards, op6_secret_spans, op7_line_rules, op8_simhash_groups, op9_repeated_substrings, op10_decontamination)}


def oracle_sql() -> dict[str, str]:
    return {"op10_decontamination": oracles.LEAKS}

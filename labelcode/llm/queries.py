"""The operators applied to whole tables, as the entry file registers them."""

from __future__ import annotations

from labelcode import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, lm, mixing, quality, sharding, simhash, suffix_dedup, token_count, token_store, toxicity
from .common import id_crc, read_table


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.find_contamination(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"), keep_columns=False)
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("hit_items").cast("long").alias("n_items"),
        F.sha2(F.array_join("hit_items", ","), 256).alias("items_sha256"), decontam.contaminated().alias("contaminated"),
    )


def op2_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mixing.mix_plan(read_table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return plan.select("doc_id", "size", "source_size", "target", "taken")


def op3_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.layout(read_table(spark, sf_dir, "documents"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = toxicity.score_toxicity(docs, read_table(spark, sf_dir, "labels"), keep_columns=False)
    return scored.select("doc_id", (F.pmod(id_crc(F.col("doc_id")), F.lit(3)) == 1).alias("held_out"), "score", "predicted")


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(read_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = suffix_dedup.remove_repeats(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return cut.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), "kept_sha256")


def op7_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    table, model = lm.train(docs.where(~lm.held_out(F.col("doc_id"))))
    scored = lm.score_texts(docs, table, model)
    return scored.select("doc_id", lm.held_out(F.col("doc_id")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(read_table(spark, sf_dir, "documents"))


def op9_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    manifest, dictionary = token_store.write_tokens(docs, _tokenizer_assets.path("word_bpe_49k.json"))
    return token_store.read_digests(manifest, dictionary, dict(docs.dtypes)["doc_id"])


def op10_token_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    counted = token_count.count_tokens(docs, _tokenizer_assets.path("piece_bpe_32k.model"), keep_columns=False)
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > token_count.LIMIT).alias("over_limit"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_decontaminate, op2_mix, op3_shard, op4_toxicity, op5_simhash, op6_suffix_dedup,
        op7_lm_score, op8_quality, op9_token_store, op10_token_count,
    )
}
ORACLE_SQL: dict[str, str] = {}

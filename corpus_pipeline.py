"""Toxicity, near-duplicates, benchmark passages, source mixing, shards: one corpus pipeline.

Every stage reads what its predecessor wrote and returns a lazy DataFrame. A stage that filters
keeps the columns of ``documents``; the last adds the shard. All rows are covered by each stage.

Edge cases: a null text is an empty one; all blank texts are near copies of each other, so one row of them stays; null ids
and ids that repeat are rows like any other; a null source is a source; without usable labels no text is toxic (or, if
all labels are toxic, all are); an empty benchmark drops nothing; an empty table gives an empty table; extra columns of any
name stay as they are.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from labelcode.llm import decontam, mixing, sharding, simhash, toxicity
from labelcode.llm.common import read_table, scratch_dir


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents whose score reaches the threshold."""
    return toxicity.score_toxicity(docs, read_table(spark, sf_dir, "labels")).where("predicted = 0").select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of the least id of each group of near copies."""
    return simhash.keep_one(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents of whose words a twentieth or more lie in benchmark windows."""
    found = decontam.find_contamination(docs, read_table(spark, sf_dir, "benchmark"))
    return found.where(~decontam.contaminated()).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Emits each document as often as its source's target asks."""
    return mixing.mix(docs)


def place_in_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds the shard of each row, among 8 and among 9."""
    return sharding.assign_shards(docs, 8)


STAGES = [
    ("toxicity", reject_toxic),
    ("near_copies", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
    ("sharding", place_in_shards),
]
#: SQL can express neither the classifier nor the fingerprints; a brute-force version is in the tests.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        out, path = stage(spark, docs, sf_dir), f"{scratch_dir(spark)}-{name}"
        out.write.parquet(path)
        docs = spark.read.schema(out.schema).parquet(path)
    return docs

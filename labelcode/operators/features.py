"""Features: unit TF-IDF of text, bags of tokens, dense vectors. X is (ex_id, features array<struct<i,v>>)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import draw, unit


def tfidf(tf: DataFrame, n_docs: int, train: DataFrame | None = None, df: DataFrame | None = None) -> DataFrame:
    """(ex_id, word, v): tf * ln(n / df), unit length. ``tf`` is (ex_id, word, tf); df comes from ``train`` ids if given, or is given itself (word, df)."""
    base = tf if train is None else tf.join(train.select("ex_id"), "ex_id", "left_semi")
    df = base.groupBy("word").agg(F.count("*").alias("df")) if df is None else df
    w = tf.join(df, "word").select("ex_id", "word", (F.col("tf") * F.log(F.lit(float(n_docs)) / F.col("df"))).alias("w"))
    norm = w.groupBy("ex_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return w.join(norm, "ex_id").select("ex_id", "word", F.when(F.col("norm") > 0, F.col("w") / F.col("norm")).otherwise(0.0).alias("v"))


def hashed(long: DataFrame, dims: int) -> DataFrame:
    """(ex_id, word, v) to X with ``dims`` hashed dimensions; entries of one dimension add up; unit length."""
    cells = long.select("ex_id", F.pmod(draw("dim", F.col("word")), F.lit(dims)).cast("int").alias("i"), "v").groupBy("ex_id", "i").agg(F.sum("v").alias("v"))
    rows = cells.groupBy("ex_id").agg(F.collect_list(F.struct("i", "v")).alias("f"))
    norm = F.sqrt(F.aggregate("f", F.lit(0.0), lambda s, x: s + x["v"] * x["v"]))
    return rows.withColumn("_n", norm).select("ex_id", F.transform("f", lambda x: F.struct(x["i"].alias("i"), (x["v"] / F.greatest(F.col("_n"), F.lit(1e-12))).alias("v"))).alias("features"))


def bag(tokens: DataFrame, dims: int, drop: float = 0.2, seed: int = 0) -> DataFrame:
    """(ex_id, token) to X; a fixed share of tokens is dropped by hash, so that labels are learnable but noisy."""
    kept = tokens.distinct().where(unit("drop", seed, F.col("ex_id"), F.col("token")) >= drop)
    return hashed(kept.select("ex_id", F.col("token").alias("word"), F.lit(1.0).alias("v")), dims)


def dense(vectors: DataFrame, key: str, column: str) -> DataFrame:
    return vectors.select(F.col(key).alias("ex_id"), F.transform(column, lambda v, i: F.struct(i.cast("int").alias("i"), v.cast("double").alias("v"))).alias("features"))

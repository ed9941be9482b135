"""Label sets, running bit sets and scoring on streams. Each works on a batch DataFrame too, with the same answer."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def label_sets(events: DataFrame, window: str = "1 day", slide: str | None = None, watermark: str | None = "2 hours") -> DataFrame:
    """(window, user_id, labels): the event types of a user in a window; late rows beyond the watermark go."""
    e = events.withWatermark("ts", watermark) if watermark else events
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return e.groupBy(w, "user_id").agg(F.collect_set("event_type").alias("labels"))


def sessions(events: DataFrame, gap: str = "6 hours", watermark: str | None = "2 hours") -> DataFrame:
    e = events.withWatermark("ts", watermark) if watermark else events
    return e.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def encoded_words(events: DataFrame, codebook: DataFrame, window: str = "1 day", watermark: str | None = "2 hours") -> DataFrame:
    """(window, user_id, word, mask): running disjunctive code; state is a few longs per user and window.

    The codebook (label, bit) is static and joins by the engine's own choice of strategy.
    """
    e = events.withWatermark("ts", watermark) if watermark else events
    bits = e.join(codebook, F.col("event_type") == F.col("label")).select("ts", "user_id", F.floor(F.col("bit") / 64).cast("int").alias("word"), F.expr("shiftleft(1L, pmod(bit, 64))").alias("m"))
    return bits.groupBy(F.window("ts", window), "user_id", "word").agg(F.bit_or("m").alias("mask"))


def deduplicated(events: DataFrame, key: str = "event_id", watermark: str = "2 hours") -> DataFrame:
    """Events once each; a repeat within the watermark is dropped. A batch drops all repeats."""
    if events.isStreaming:
        return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark([key])
    return events.dropDuplicates([key])


def followed_by(first: DataFrame, then: DataFrame, within: str = "1 hour", watermark: str = "2 hours") -> DataFrame:
    """Stream-stream interval join: rows of ``then`` (user_id, ts) up to ``within`` after a row of ``first``."""
    a = first.select(F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.col("event_id").alias("a")).withWatermark("ta", watermark)
    b = then.select(F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.col("event_id").alias("b")).withWatermark("tb", watermark)
    return a.join(b, F.expr(f"ua = ub AND tb > ta AND tb <= ta + INTERVAL {within}")).select("a", "b")


def score_batches(stream: DataFrame, score: Callable[[DataFrame], DataFrame], path: str, checkpoint: str):
    """Online scoring by ``foreachBatch``: each batch goes to its own folder, so a replay overwrites itself."""

    def one(batch: DataFrame, batch_id: int) -> None:
        score(batch).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def drift(sets: DataFrame, clusters: DataFrame) -> DataFrame:
    """(window, n, several): examples of a window whose labels meet two clusters or more; a rising share warns.

    ``sets`` is (window, user_id, labels), ``clusters`` (label, cluster_id).
    """
    met = sets.select("window", "user_id", F.explode("labels").alias("label")).join(clusters, "label").groupBy("window", "user_id").agg(F.count_distinct("cluster_id").alias("c"))
    return met.groupBy("window").agg(F.count("*").alias("n"), F.count_if(F.col("c") >= 2).alias("several"))

"""Mixing sources to target weights, in DataFrame operations only.

Sizes are summed per source (partial sums first, so a hot source is no hot task), a target is
set for each source, and each document is emitted floor(rate) times plus once more with the
fraction as probability, by a draw that its id seeds. Reruns draw alike.

Edge cases: null text has size 0; a null source is a source, ordered last; null and repeated
ids draw like any other (equal ids draw alike); with no words at all every target is 0; an
empty table gives an empty table; result columns replace input columns of the same name.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, with_results, without, written

#: Weights of the sources in code point order, repeating.
WEIGHTS = (5, 2, 1)
#: No target exceeds this many times its source's size.
MOST_REPEATS = 3
#: Sources up to which their table (some tens of bytes each) is broadcast.
MOST_BROADCAST = 200_000
DRAW_SCALE = float(1 << 52)


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def source_targets(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_REPEATS) -> DataFrame:
    """(source, source_size, target): capped shares, the excess reshared by weight.

    Raising a common level until the capped targets use up all words has the same end as
    resharing again and again. Sources sorted by cap / weight fill up in that order, so one
    pass of running sums over the sources (not the documents) finds the level.
    """
    by_source = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    listed = by_source.select(
        "source", "source_size", F.lit(most).cast("double").alias("_most"),
        F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int")).alias("_w"),
    ).withColumn("_cap", F.col("_most") * F.col("source_size"))
    fill = Window.orderBy(F.col("_cap") / F.col("_w"), F.col("source").asc_nulls_last())
    whole = Window.partitionBy()
    levels = (
        listed.withColumn("_total", F.sum("source_size").over(whole))
        .withColumn("_full", F.coalesce(F.sum("_cap").over(fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("_open", F.sum("_w").over(fill.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
        .withColumn("_level", (F.col("_total") - F.col("_full")) / F.col("_open"))
        .withColumn("_at", F.row_number().over(fill))
    )
    first_open = F.min(F.when(F.col("_cap") > F.col("_level") * F.col("_w"), F.struct("_at", "_level"))).over(whole)
    return levels.withColumn("_set", first_open["_level"]).select(
        "source", "source_size",
        F.when(F.col("_set").isNull(), F.col("_cap")).otherwise(F.least(F.col("_cap"), F.col("_set") * F.col("_w"))).alias("target"),
    )


def draw(doc_id: Column, seed: int) -> Column:
    """Uniform in [0, 1) from the id and the seed."""
    text = F.concat(F.lit(f"mix:{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("double") / DRAW_SCALE


def mix_plan(docs: DataFrame, seed: int = 7, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_REPEATS) -> DataFrame:
    """Input columns plus size, source_size, target, rate, copies and taken.

    The per-source table is written and counted. Up to ``MOST_BROADCAST`` sources it is broadcast and documents
    are not shuffled; beyond, it joins by a sort merge whose hot keys Spark splits.
    """
    sized = with_results(docs, {"size": word_count(F.col("text"))})
    sized = without(sized, ["source_size", "target", "rate", "copies", "taken"])
    own = fresh(sized, "of_source")
    targets = written(source_targets(sized, weights, most).withColumnRenamed("source", own))
    if targets.count() <= MOST_BROADCAST:
        targets = F.broadcast(targets)
    rate = F.when(F.col("source_size") > 0, F.least(F.lit(float(most)), F.col("target") / F.col("source_size"))).otherwise(0.0)
    whole = F.floor(F.col("rate"))
    extra = (draw(F.col("doc_id"), seed) < F.col("rate") - whole).cast("long")
    return (
        sized.join(targets, F.col("source").eqNullSafe(F.col(own))).drop(own)
        .withColumn("rate", rate).withColumn("copies", whole + extra).withColumn("taken", F.col("copies") * F.col("size"))
    )


def mix(docs: DataFrame, seed: int = 7) -> DataFrame:
    """The mixed corpus: each document as often as its plan says, in the columns of ``docs``."""
    results = {"size", "source_size", "target", "rate", "copies", "taken"}
    held = {c: fresh(docs, f"held_{i}") if c.lower() in results else c for i, c in enumerate(docs.columns)}
    plan = mix_plan(docs.select(*[F.col(f"`{c}`").alias(h) for c, h in held.items()]), seed).where(F.col("copies") > 0)
    repeated = plan.select(*plan.columns, F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))).alias(fresh(plan, "copy")))
    return repeated.select(*[F.col(f"`{h}`").alias(c) for c, h in held.items()])

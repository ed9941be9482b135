"""Label dictionaries and label relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def dictionary(raw: DataFrame, min_freq: int = 1, top: int | None = None) -> DataFrame:
    """labels_dim(label_id, label, freq): dense ids, the most frequent first, ties by text.

    The window sees one row per label; L is label-sized, not corpus-sized.
    """
    freq = raw.groupBy("label").agg(F.count("*").alias("freq")).where(F.col("freq") >= min_freq)
    if top is not None:
        freq = freq.orderBy(F.desc("freq"), "label").limit(top)
    rank = F.row_number().over(Window.orderBy(F.desc("freq"), "label")) - 1
    return freq.select(rank.cast("int").alias("label_id"), "label", "freq")


def relation(raw: DataFrame, dim: DataFrame) -> DataFrame:
    """Y(ex_id, label_id). Labels outside ``dim`` go."""
    return raw.join(dim.select("label", "label_id"), "label").select("ex_id", "label_id").distinct()


def natural_clusters(raw: DataFrame, dim: DataFrame) -> DataFrame:
    """clusters(label_id, cluster_id) from the workload's own groups; labels without one are left out."""
    own = raw.where("cluster is not null").select("label", F.col("cluster").alias("cluster_id")).distinct()
    return own.join(dim.select("label", "label_id"), "label").select("label_id", "cluster_id")


def keep_top(y: DataFrame, n: int) -> DataFrame:
    top = y.groupBy("label_id").agg(F.count("*").alias("_f")).orderBy(F.desc("_f"), "label_id").limit(n)
    return y.join(top.select("label_id"), "label_id", "left_semi")


def keep_leaves(y: DataFrame, parents: DataFrame) -> DataFrame:
    """Rows whose label is not a parent; ``parents`` has label_id."""
    return y.join(parents.select("label_id").distinct(), "label_id", "left_anti")


def split_hubs(y: DataFrame, hubs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(rows of hub labels, the rest)."""
    h = hubs.select("label_id")
    return y.join(h, "label_id", "left_semi"), y.join(h, "label_id", "left_anti")


def packed(y: DataFrame) -> DataFrame:
    """(ex_id, y): the storage form, a sorted array without repeats."""
    return y.groupBy("ex_id").agg(F.sort_array(F.collect_set("label_id")).alias("y"))


def profile(y: DataFrame, n_examples: int | None = None) -> DataFrame:
    """examples, labels, mean and largest set size, share of sets of two or more."""
    sizes = y.groupBy("ex_id").agg(F.count("*").alias("c"))
    n = F.lit(n_examples) if n_examples is not None else F.count("*")
    per_ex = sizes.agg(n.cast("long").alias("examples"), F.sum("c").alias("memberships"), F.max("c").alias("largest"), F.count_if(F.col("c") >= 2).alias("several"))
    labels = y.agg(F.count_distinct("label_id").alias("labels"))
    return per_ex.crossJoin(labels).select(
        "examples", "labels", "largest", F.round(F.try_divide("memberships", "examples"), 6).alias("mean_size"), F.round(F.try_divide("several", "examples"), 6).alias("share_several")
    )


def distinct_sets(y: DataFrame) -> DataFrame:
    """(y, n): each label set once with its count; clean-code measures are weighted sums over these."""
    return packed(y).groupBy("y").agg(F.count("*").alias("n"))

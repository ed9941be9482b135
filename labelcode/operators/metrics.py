"""Losses and reports. Y is (ex_id, label_id); predictions add prob, the chance that the label is emitted."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def compared(y: DataFrame, yhat: DataFrame) -> DataFrame:
    """(ex_id, label_id, truth, prob) for every label that is true or predicted."""
    t = y.select("ex_id", "label_id", F.lit(1).alias("truth"))
    return t.join(yhat.select("ex_id", "label_id", "prob"), ["ex_id", "label_id"], "full").select("ex_id", "label_id", F.coalesce("truth", F.lit(0)).alias("truth"), F.coalesce("prob", F.lit(0.0)).alias("prob"))


def hamming_labels(y: DataFrame, yhat: DataFrame, n: int, n_labels: int) -> DataFrame:
    """(wrong, hl): expected wrong labels and the loss in per cent of n * L."""
    c = compared(y, yhat).agg(F.coalesce(F.sum(F.abs(F.col("truth") - F.col("prob"))), F.lit(0.0)).alias("wrong"))
    return c.select(F.round("wrong", 6).alias("wrong"), F.round(100 * F.col("wrong") / (n * n_labels), 6).alias("hl"))


def wrong_bits(encoded: DataFrame, p: DataFrame) -> DataFrame:
    """(ex_id, wrong): bits that differ; inputs are (ex_id, bit)."""
    a, b = encoded.select("ex_id", "bit", F.lit(1).alias("x")), p.select("ex_id", "bit", F.lit(1).alias("z"))
    return a.join(b, ["ex_id", "bit"], "full").groupBy("ex_id").agg(F.count_if(F.col("x").isNull() | F.col("z").isNull()).alias("wrong"))


def hamming_bits(encoded: DataFrame, p: DataFrame, n: int, n_bits: int) -> DataFrame:
    w = wrong_bits(encoded, p).agg(F.coalesce(F.sum("wrong"), F.lit(0)).alias("wrong"))
    return w.select("wrong", F.round(100.0 * F.col("wrong") / (n * n_bits), 6).alias("hb"))


def per_label(y: DataFrame, yhat: DataFrame) -> DataFrame:
    """(label_id, tp, fp, fn): expected counts."""
    c = compared(y, yhat)
    return c.groupBy("label_id").agg(
        F.sum(F.col("truth") * F.col("prob")).alias("tp"), F.sum((1 - F.col("truth")) * F.col("prob")).alias("fp"), F.sum(F.col("truth") * (1 - F.col("prob"))).alias("fn")
    )


def _ratio(top, bottom):
    return F.when(bottom > 0, top / bottom).otherwise(0.0)


def precision_recall(y: DataFrame, yhat: DataFrame) -> DataFrame:
    p = per_label(y, yhat)
    return p.select("label_id", F.round(_ratio(F.col("tp"), F.col("tp") + F.col("fp")), 6).alias("precision"), F.round(_ratio(F.col("tp"), F.col("tp") + F.col("fn")), 6).alias("recall"), F.round(F.col("tp") + F.col("fp"), 6).alias("predicted"))


def f1(y: DataFrame, yhat: DataFrame, labels: DataFrame, how: str = "micro", present_only: bool = False) -> DataFrame:
    """One row (f1). Macro averages over all labels, 0 where a label never occurs, unless ``present_only``."""
    p = per_label(y, yhat)
    if how == "micro":
        t = p.agg(F.coalesce(F.sum("tp"), F.lit(0.0)).alias("tp"), F.coalesce(F.sum(F.col("fp") + F.col("fn")), F.lit(0.0)).alias("e"))
        return t.select(F.round(_ratio(2 * F.col("tp"), 2 * F.col("tp") + F.col("e")), 6).alias("f1"))
    each = p.select("label_id", _ratio(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")).alias("f"))
    if present_only:
        return each.agg(F.round(F.avg("f"), 6).alias("f1"))
    return labels.select("label_id").join(each, "label_id", "left").agg(F.round(F.avg(F.coalesce("f", F.lit(0.0))), 6).alias("f1"))


def subset_loss(y: DataFrame, yhat: DataFrame, n: int) -> DataFrame:
    bad = compared(y, yhat).where(F.col("truth") != F.col("prob")).select("ex_id").distinct().agg(F.count("*").alias("bad"))
    return bad.select("bad", F.round(F.col("bad") / n, 6).alias("loss"))


def false_positives(y: DataFrame, yhat: DataFrame) -> DataFrame:
    """(fp, fn): predicted but not true, and true but not predicted."""
    t, h = y.select("ex_id", "label_id"), yhat.select("ex_id", "label_id")
    fp = h.join(t, ["ex_id", "label_id"], "left_anti").agg(F.count("*").alias("fp"))
    return fp.crossJoin(t.join(h, ["ex_id", "label_id"], "left_anti").agg(F.count("*").alias("fn")))


def fp_rate_by_card(y: DataFrame, yhat: DataFrame, n_labels: int) -> DataFrame:
    """(card, n, fp, rate): false positives of a clean code by size of the true set."""
    card = y.groupBy("ex_id").agg(F.count("*").alias("card"))
    fp = yhat.select("ex_id", "label_id").join(y, ["ex_id", "label_id"], "left_anti").groupBy("ex_id").agg(F.count("*").alias("fp"))
    g = card.join(fp, "ex_id", "left").groupBy("card").agg(F.count("*").alias("n"), F.coalesce(F.sum("fp"), F.lit(0)).alias("fp"))
    return g.select("card", "n", "fp", F.round(F.col("fp") / (F.col("n") * (n_labels - F.col("card"))), 9).alias("rate"))


def exclusivity(y: DataFrame, clusters: DataFrame) -> DataFrame:
    """(n, several, rate): examples that meet two clusters or more."""
    m = y.join(clusters.select("label_id", "cluster_id"), "label_id").groupBy("ex_id").agg(F.count_distinct("cluster_id").alias("c"))
    return m.agg(F.count("*").alias("n"), F.count_if(F.col("c") >= 2).alias("several")).select("n", "several", F.round(F.try_divide("several", "n"), 6).alias("rate"))


def cluster_of_example(y: DataFrame, clusters: DataFrame) -> DataFrame:
    """(ex_id, cluster_id): the least cluster of the true labels."""
    return y.join(clusters.select("label_id", "cluster_id"), "label_id").groupBy("ex_id").agg(F.min("cluster_id").alias("cluster_id"))


def bound_by_example(y: DataFrame, yhat_units: DataFrame, encoded: DataFrame, p: DataFrame, k: int) -> DataFrame:
    """(ex_id, wrong_units, wrong_bits): expected wrong labels in units of 1 / K, so sums are exact."""
    t = y.select("ex_id", "label_id", F.lit(k).alias("truth"))
    c = t.join(yhat_units.select("ex_id", "label_id", "sp"), ["ex_id", "label_id"], "full")
    w = c.groupBy("ex_id").agg(F.sum(F.abs(F.coalesce("truth", F.lit(0)) - F.coalesce("sp", F.lit(0)))).alias("wrong_units"))
    return w.join(wrong_bits(encoded, p), "ex_id", "full").select("ex_id", F.coalesce("wrong_units", F.lit(0)).alias("wrong_units"), F.coalesce("wrong", F.lit(0)).alias("wrong_bits"))


def robustness_bound(by_example: DataFrame, k: int) -> DataFrame:
    """(wrong_units, bound_units, violations): wrong labels against twice the wrong bits."""
    return by_example.agg(F.sum("wrong_units").alias("wrong_units"), (2 * k * F.sum("wrong_bits")).alias("bound_units"), F.count_if(F.col("wrong_units") > 2 * k * F.col("wrong_bits")).alias("violations"))


def bound_cases(by_example: DataFrame, winner: DataFrame, truth: DataFrame) -> DataFrame:
    """The same, apart for a right, a wrong and no election."""
    case = F.when(F.col("elected").isNull(), "none").when(F.col("elected") == F.col("cluster_id"), "right").otherwise("wrong")
    j = by_example.join(truth, "ex_id").join(winner.select("ex_id", F.col("cluster_id").alias("elected")), "ex_id", "left")
    return j.groupBy(case.alias("case")).agg(F.count("*").alias("n"), F.sum("wrong_units").alias("wrong_units"), F.sum("wrong_bits").alias("wrong_bits"))


def repeat_summary(report: DataFrame) -> DataFrame:
    """(method, b, mean and deviation of each measure over repeats)."""
    return report.groupBy("method", "b").agg(F.round(F.avg("hl"), 6).alias("hl"), F.round(F.stddev("hl"), 6).alias("hl_sd"), F.count("*").alias("repeats"))


def sign_flip_test(spark: SparkSession, diffs: DataFrame) -> DataFrame:
    """Exact paired test: share of the 2^n sign vectors whose mean is at least as far from 0. ``diffs``: (i, d), i from 0 to 23 at most."""
    n = diffs.agg(F.count("*").alias("n"), F.sum("d").alias("total")).first()
    if n.n > 24:
        raise ValueError("the exact test lists 2^n sign vectors; at most 24 differences")
    signs = spark.range(1 << n.n).select(F.col("id").alias("v"))
    signed = signs.join(diffs, F.lit(True)).groupBy("v").agg(F.sum(F.when(F.expr("shiftright(v, CAST(i AS INT)) & 1") == 1, F.col("d")).otherwise(-F.col("d"))).alias("t"))
    return signed.agg(F.round(F.avg((F.abs(F.col("t")) >= abs(n.total) - 1e-9).cast("double")), 6).alias("p"))


def hub_overlap(hubs: DataFrame) -> DataFrame:
    """(h, among, share): hubs that are among the h most frequent labels; ids are ranks by frequency."""
    n = hubs.agg(F.count("*").alias("h"))
    g = hubs.crossJoin(F.broadcast(n)).groupBy("h").agg(F.count_if(F.col("label_id") < F.col("h")).alias("among"))
    return g.select("h", "among", F.round(F.try_divide("among", "h"), 6).alias("share"))


def tail(dim: DataFrame) -> DataFrame:
    """(label_id, freq, share): cumulative share of occurrences down the ranks."""
    w = Window.orderBy("label_id").rowsBetween(Window.unboundedPreceding, 0)
    return dim.select("label_id", "freq", F.round(F.sum("freq").over(w) / F.sum("freq").over(Window.partitionBy()), 6).alias("share"))


def relative_gap(report: DataFrame) -> DataFrame:
    """(corpus, method, b, to_per_label, to_random): per cent by which a loss exceeds the two references."""
    ref = lambda m: report.where(F.col("method") == m)
    a = ref("per_label").select("corpus", F.col("hl").alias("_a"))
    b = ref("random_code").select("corpus", "b", F.col("hl").alias("_b"))
    j = report.join(a, "corpus").join(b, ["corpus", "b"], "left")
    return j.select("corpus", "method", "b", F.round(100 * (F.try_divide("hl", "_a") - 1), 4).alias("to_per_label"), F.round(100 * (F.try_divide("hl", "_b") - 1), 4).alias("to_random"))


def cost_model(spark: SparkSession, n_labels: int, sizes: list[int], train_s: float, test_s: float) -> DataFrame:
    """(b, ratio, train_min, test_min): cost is code size times the cost of one classifier."""
    df = spark.createDataFrame([(b,) for b in sizes], "b int")
    return df.select("b", F.round(F.col("b") / n_labels, 6).alias("ratio"), F.round(F.col("b") * train_s / 60, 4).alias("train_min"), F.round(F.col("b") * test_s / 60, 4).alias("test_min"))

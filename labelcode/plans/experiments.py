"""Experiments by the estimators on whole workloads: one method's fit and report, decoders on clean codes, run times, robustness.

Comparisons of all methods with splits, grids and significance, size curves and ablations are in ``trials``.
"""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import catalog, decode, features, labelsets, learners, metrics, selection
from ..sources import workloads as wl
from ..sources.store import written
from .pipeline import METHODS

REPORT = "method string, b int, repeat int, hl double, f1_micro double, f1_macro double, seconds double"
DIMS = 1024


def example_features(spark: SparkSession, d: str, workload: str, dims: int = DIMS) -> tuple[DataFrame, int]:
    """(X, dims) of a workload: raw vectors, unit TF-IDF, or a noisy bag of tokens."""
    if workload == "w_vectors":
        return features.dense(wl.table(spark, d, "embeddings"), "vec_id", "embedding"), 64
    if workload.startswith("w_doc"):
        tf = wl.tokens(spark, d).withColumnRenamed("doc_id", "ex_id")
        return features.hashed(features.tfidf(tf, wl.table(spark, d, "documents").count()), dims), dims
    if workload.startswith("w_basket"):
        o = wl.table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
        c = wl.table(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
        p = wl.table(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type", "p_brand")
        j = wl.table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey").join(p, "l_partkey").join(o, "o_orderkey").join(c, "o_custkey")
        n = F.col("c_nationkey").cast("string")
        tok = F.explode(F.array(F.concat(F.lit("n:"), n), F.concat(F.lit("t:"), "p_type"), F.concat(F.lit("b:"), "p_brand")))  # never a label itself
        return features.bag(j.select(F.col("o_orderkey").alias("ex_id"), tok.alias("token")), dims), dims
    if workload == "w_user_day":
        e = wl.table(spark, d, "events")
        day = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
        tok = F.explode(F.array(F.concat(F.lit("u:"), F.col("user_id").cast("string")), F.concat(F.lit("e:"), "event_type")))
        return features.bag(e.select((F.col("user_id") * 100000 + day).alias("ex_id"), tok.alias("token")), dims), dims
    raise ValueError(workload)


def learned(spark: SparkSession, d: str, workload: str = "w_basket_type", methods: tuple[str, ...] = ("clustered_code",), b: int = 48, dims: int = 256, natural: bool = True, steps: int = 25, **params) -> DataFrame:
    """The estimators end to end on a whole workload: features, codes, all classifiers, decoding; test loss and F1 on a quarter of the examples."""
    raw = written(catalog.WORKLOADS[workload](spark, d))
    dim = written(labelsets.dictionary(raw))
    y = written(labelsets.relation(raw, dim))
    n_labels = dim.count()
    x, dims = example_features(spark, d, workload, dims)
    x = written(x.join(y.select("ex_id").distinct(), "ex_id", "left_semi"))
    own = written(labelsets.natural_clusters(raw, dim)) if natural else None
    parts = selection.splits(x.select("ex_id"), 1)
    cut = lambda t, s: written(t.join(parts.where(F.col("split") == s).select("ex_id"), "ex_id", "left_semi"))
    x_train, y_train, x_test, y_test = cut(x, "train"), cut(y, "train"), cut(x, "test"), cut(y, "test")
    n_test, rows = x_test.count(), []
    for m in methods:
        began = time.time()
        est = METHODS[m](dims=dims, nBits=b, nLabels=n_labels, steps=steps, **params)
        model = est.fit_xy(x_train, y_train, own) if m == "clustered_code" else est.fit_xy(x_train, y_train)
        yh = written(model.transform(x_test))
        hl = metrics.hamming_labels(y_test, yh, n_test, n_labels).first().hl
        f = [metrics.f1(y_test, yh, dim, how).first().f1 for how in ("micro", "macro")]
        rows.append((m, model.extra.get("n_bits", n_labels if m == "per_label" else b), 0, hl, 100 * f[0], 100 * f[1], round(time.time() - began, 3)))
    return spark.createDataFrame(rows, REPORT)


def sensing_decoders(spark: SparkSession, d: str, width: int = 16, size: int = 2) -> DataFrame:
    """Loss of the three decoders on the clean codes of the vector workload."""
    from ..operators import baselines

    s = catalog.Setting(spark, d, "w_vectors")
    n, n_labels = s.count("examples"), s.count("labels")
    proj = baselines.projection(s.dim, width)
    long = baselines.sensing_encode(s.y, proj)
    z, a = baselines.packed_codes(long, width), baselines.projection_matrix(proj, n_labels, width)
    found = {"pursuit": decode.omp(z, a, size), "lasso": decode.lasso(z, a), "correlation": decode.correlation(long, proj, size)}
    out = []
    for name, yh in found.items():
        r = metrics.hamming_labels(s.y, yh.select("ex_id", "label_id", F.lit(1.0).alias("prob")), n, n_labels)
        out.append(r.select(F.lit(name).alias("decoder"), "wrong", "hl"))
    return reduce(DataFrame.unionByName, out)


def run_times(spark: SparkSession, d: str, workload: str = "w_basket_type") -> DataFrame:
    """Seconds of the stages of the clustered code: label graph, codebook, encode, train, predict, decode."""
    s = catalog.Setting(spark, d, workload)
    took: list[tuple[str, float]] = []

    def timed(name, f):
        began = time.time()
        out = f()
        took.append((name, round(time.time() - began, 3)))
        return out

    y = timed("labels", lambda: written(s.y))
    from ..operators import codes, graph

    timed("graph", lambda: written(graph.cooccurrence(y)))
    cb = timed("codebook", lambda: written(s.codebook()))
    bits = timed("encode", lambda: written(codes.encode(y, cb)))
    x, dims = example_features(spark, d, workload, 256)
    x = timed("features", lambda: written(x))
    w = timed("train", lambda: learners.logistic_bits(x.join(bits, "ex_id"), s.n_bits, dims, steps=25))
    p = timed("predict", lambda: written(learners.predict_bits(x, w)))
    timed("decode", lambda: written(decode.clustered(p, cb, 2, mode="threshold")))
    took.append(("train_one_bit", round(dict(took)["train"] / s.n_bits, 4)))
    return spark.createDataFrame(took, "stage string, seconds double")


def robustness_curve(spark: SparkSession, d: str, rates: tuple[float, ...] = (0.0, 0.001, 0.01, 0.05), ks: tuple[int, ...] = (2, 3, 4)) -> DataFrame:
    """(method, rate, hl): clustered (expected and strict) against the random code of the same size, by flip rate."""
    from ..operators import codes

    s = catalog.Setting(spark, d)
    y, dim, n, n_labels = s.y, s.dim, s.count("examples"), s.count("labels")
    cb, n_bits = s.codebook(), s.n_bits
    if n_labels <= selection.MOST_DENSE and cb.select("label_id").distinct().count() == cb.select("label_id", "cluster_id").distinct().count():
        coded = {"": cb.select("label_id", "cluster_id", "bit")} | {f"random_k{k}": codes.random_hash(dim, n_bits, k).select("label_id", "bit") for k in ks}
        got = selection.flipped_losses(y, coded, list(rates), n_labels, n_bits)
        name = F.when(F.col("method") != "", F.col("method")).when(F.col("strict"), "strict").otherwise("expected")
        return got.select(name.alias("method"), "rate", F.round(100 * (F.col("units") / F.when(F.col("method") == "", 2).otherwise(1)) / (n * n_labels), 6).alias("hl"))
    return _robustness_by_joins(y, dim, cb, n_bits, rates, ks, n, n_labels)


def _robustness_by_joins(y: DataFrame, dim: DataFrame, cb: DataFrame, n_bits: int, rates: tuple[float, ...], ks: tuple[int, ...], n: int, n_labels: int) -> DataFrame:
    """As ``robustness_curve``, for any number of labels."""
    from ..operators import codes

    out = []
    hl = lambda yh: metrics.hamming_labels(y, yh, n, n_labels)
    for rate in rates:
        p = decode.flipped(codes.encode(y, cb), n_bits, rate)
        win = decode.elect(p, cb)
        for name, mode in (("expected", "expected"), ("strict", "threshold")):
            out.append(hl(decode.labels_in_cluster(p, cb, win, 2, mode)).select(F.lit(name).alias("method"), F.lit(rate).alias("rate"), "hl"))
        for k in ks:
            rc = codes.random_hash(dim, n_bits, k)
            out.append(hl(decode.membership(decode.flipped(codes.encode(y, rc), n_bits, rate), rc)).select(F.lit(f"random_k{k}").alias("method"), F.lit(rate).alias("rate"), "hl"))
    return reduce(DataFrame.unionByName, out)


QUERIES = {
    "flagship_learned": learned,
    "sensing_decoders": sensing_decoders,
    "robustness_curve": robustness_curve,
    "run_times": run_times,
}

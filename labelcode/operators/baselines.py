"""The methods compared with: one classifier per label, its pruned form, random projections, the SVD code."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import draw
from .graph import cooccurrence


#: Cells of a dense matrix that the driver holds (8 bytes each).
MOST_CELLS = 1 << 27


def ptp_pfp(y: DataFrame, yhat: DataFrame, labels: DataFrame, n: int) -> DataFrame:
    """(label_id, ptp, pfp): joint rates of true and false positives over n examples."""
    t = y.select("ex_id", "label_id", F.lit(True).alias("true"))
    hit = yhat.select("ex_id", "label_id").join(t, ["ex_id", "label_id"], "left").groupBy("label_id").agg(F.count_if("true").alias("tp"), F.count_if(F.col("true").isNull()).alias("fp"))
    return labels.select("label_id").join(hit, "label_id", "left").select("label_id", F.round(F.coalesce("tp", F.lit(0)) / n, 9).alias("ptp"), F.round(F.coalesce("fp", F.lit(0)) / n, 9).alias("pfp"))


def prune_rank(rates: DataFrame, keep: int) -> DataFrame:
    """(label_id, place) of the ``keep`` labels of largest ptp / pfp.

    No false positive ranks above every ratio, no positive at all ranks last; ties by ptp, then id.
    """
    ratio = F.when((F.col("ptp") == 0) & (F.col("pfp") == 0), -1.0).when(F.col("pfp") == 0, float("inf")).otherwise(F.col("ptp") / F.col("pfp"))
    order = [F.desc("ratio"), F.desc("ptp"), F.col("label_id")]
    top = rates.withColumn("ratio", ratio).orderBy(*order).limit(keep)
    return top.select("label_id", F.row_number().over(Window.orderBy(*order)).alias("place"))


def prune_threshold(rates: DataFrame) -> DataFrame:
    return rates.where(F.col("ptp") >= F.col("pfp")).select("label_id")


def projection(labels: DataFrame, width: int, seed: int = 0) -> DataFrame:
    """(label_id, j, a): entries +-1 / sqrt(width) by one hashed bit."""
    sign = F.when(draw("proj", seed, F.col("label"), F.col("j")) % 2 == 0, 1.0).otherwise(-1.0)
    return labels.select("label_id", "label", F.explode(F.sequence(F.lit(0), F.lit(width - 1))).alias("j")).select("label_id", "j", (sign / float(np.sqrt(width))).alias("a"))


def projection_matrix(proj: DataFrame, n_labels: int, width: int) -> np.ndarray:
    """The projection on the driver: L * B numbers, model-sized; refused beyond MOST_CELLS."""
    if n_labels * width > MOST_CELLS:
        raise ValueError("projection too large for the driver")
    a = np.zeros((n_labels, width))
    for r in proj.toLocalIterator():
        a[r.label_id, r.j] = r.a
    return a


def sensing_encode(y: DataFrame, proj: DataFrame) -> DataFrame:
    """(ex_id, j, v): the projected label indicator."""
    return y.join(proj, "label_id").groupBy("ex_id", "j").agg(F.sum("a").alias("v"))


def packed_codes(long: DataFrame, width: int) -> DataFrame:
    """(ex_id, z): long codes as arrays."""
    m = long.groupBy("ex_id").agg(F.map_from_entries(F.collect_list(F.struct("j", "v"))).alias("m"))
    return m.select("ex_id", F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda j: F.coalesce(F.element_at("m", j), F.lit(0.0))).alias("z"))


def label_gram(y: DataFrame) -> DataFrame:
    """(src, dst, w), src <= dst: co-occurrence with the frequencies on the diagonal."""
    own = y.groupBy(F.col("label_id").alias("src")).agg(F.count("*").alias("w")).select("src", F.col("src").alias("dst"), "w")
    return cooccurrence(y).unionByName(own)


def svd_fit(y: DataFrame, n_labels: int, width: int, n: int, center: bool = False) -> tuple[np.ndarray, np.ndarray | None]:
    """(V, mean): top right vectors of the label matrix, by the eigenvectors of its Gram matrix.

    The Gram matrix is label-sized (L^2 on the driver; L up to some thousands). The largest entry of each
    vector is positive.
    """
    if n_labels * n_labels > MOST_CELLS:
        raise ValueError("too many labels for their Gram matrix on the driver")
    g = np.zeros((n_labels, n_labels))
    for r in label_gram(y).toLocalIterator():
        g[r.src, r.dst] = g[r.dst, r.src] = r.w
    mean = None
    if center:
        mean = np.diag(g) / n
        g = g - n * np.outer(mean, mean)
    values, vectors = np.linalg.eigh(g)
    v = vectors[:, np.argsort(-values, kind="stable")[:width]]
    v = v * np.sign(v[np.abs(v).argmax(0), np.arange(v.shape[1])])
    return v, mean


def svd_codes(y: DataFrame, v: np.ndarray, mean: np.ndarray | None) -> DataFrame:
    """(ex_id, z) of each label set."""
    spark: SparkSession = y.sparkSession
    held = spark.sparkContext.broadcast((v, mean))

    def run(batches):
        import pandas as pd

        for b in batches:
            rows = []
            for labels in b["y"]:
                z = held.value[0][np.asarray(labels, int)].sum(0)
                rows.append(z - (held.value[1] @ held.value[0] if held.value[1] is not None else 0))
            yield pd.DataFrame({"ex_id": b["ex_id"], "z": rows})

    sets = y.groupBy("ex_id").agg(F.sort_array(F.collect_set("label_id")).alias("y"))
    return sets.mapInPandas(run, "ex_id long, z array<double>")

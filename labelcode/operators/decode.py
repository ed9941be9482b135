"""From predicted bits to labels. Predictions P are (ex_id, bit, p): the bits that are on, with posterior p."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import unit
from .codes import ROW_ENTRIES


def flipped(encoded: DataFrame, n_bits: int, rate: float, seed: int = 0) -> DataFrame:
    """Clean bits (ex_id, bits) with each bit toggled where its hash draw is below ``rate``; P with p = 1.

    The stand-in for classifiers: both engines of the tests can compute it. Works inside the row.
    """
    on = F.filter(F.sequence(F.lit(0), F.lit(n_bits - 1)), lambda b: F.array_contains("bits", b) != (unit("flip", seed, F.col("ex_id"), b) < rate))
    return encoded.select("ex_id", F.explode(on).alias("bit")).withColumn("p", F.lit(1.0))


def contains(encoded: DataFrame, codebook: DataFrame, label_id: int) -> DataFrame:
    """(ex_id, member): whether all bits of one label are on. Its code is one small array."""
    code = codebook.where(F.col("label_id") == label_id).agg(F.collect_set("bit").alias("code"))
    return encoded.crossJoin(F.broadcast(code)).select("ex_id", (F.size(F.array_except("code", "bits")) == 0).alias("member"))


def membership(p: DataFrame, codebook: DataFrame) -> DataFrame:
    """Labels all of whose bits are on, by the inverted codebook: only labels with some bit on are touched."""
    sizes = codebook.select("label_id", "bit").distinct()
    need = sizes.groupBy("label_id").agg(F.count("*").alias("need"))
    hits = p.select("ex_id", "bit").join(sizes, "bit").groupBy("ex_id", "label_id").agg(F.count("*").alias("got"))
    return hits.join(need, "label_id").where("got = need").select("ex_id", "label_id", F.lit(1.0).alias("prob"))


def prune_by_cooccurrence(yhat: DataFrame, edges: DataFrame, min_w: int = 1) -> DataFrame:
    """Predicted labels that never met any other predicted label of the example in training."""
    both = edges.where(F.col("w") >= min_w).select("src", "dst")
    both = both.unionByName(both.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    other = yhat.select("ex_id", F.col("label_id").alias("dst"))
    met = yhat.select("ex_id", "label_id").join(other, "ex_id").where("label_id <> dst").join(both.withColumnRenamed("src", "label_id"), ["label_id", "dst"], "left_semi").select("ex_id", "label_id").distinct()
    several = yhat.groupBy("ex_id").agg(F.count("*").alias("_n")).where("_n > 1").select("ex_id")
    return yhat.join(several, "ex_id", "left_semi").join(met, ["ex_id", "label_id"], "left_anti").select("ex_id", "label_id")


def cluster_scores(p: DataFrame, codebook: DataFrame) -> DataFrame:
    """(ex_id, cluster_id, s, sp): bits of the cluster that are on, and the sum of their posteriors."""
    reps = codebook.select("bit", "cluster_id").distinct()
    return p.join(reps, "bit").groupBy("ex_id", "cluster_id").agg(F.count("*").alias("s"), F.sum("p").alias("sp"))


def elect(p: DataFrame, codebook: DataFrame, ties: str = "first", seed: int = 0, posteriors: DataFrame | None = None) -> DataFrame:
    """(ex_id, cluster_id, s): the cluster of most bits on. No bit on: no row.

    ``ties``: 'first' (least id), 'posterior' (largest posterior sum, then least id) or 'hash'. Posterior sums run over the
    bits in ``p``, or, with ``posteriors`` (ex_id, posteriors of all bits), over all bits of the tied clusters, on or off.
    """
    scores = cluster_scores(p, codebook)
    if ties == "posterior" and posteriors is not None:
        return _elect_by_posteriors(scores, codebook, posteriors)
    if ties == "first":
        key = F.struct((-F.col("s")).alias("a"), F.col("cluster_id").alias("c"))
    elif ties == "posterior":
        key = F.struct((-F.col("s")).alias("a"), (-F.round("sp", 9)).alias("b"), F.col("cluster_id").alias("c"))
    elif ties == "hash":
        key = F.struct((-F.col("s")).alias("a"), unit("tie", seed, F.col("ex_id"), F.col("cluster_id")).alias("b"), F.col("cluster_id").alias("c"))
    else:
        raise ValueError(ties)
    best = scores.groupBy("ex_id").agg(F.min(F.struct(key.alias("key"), F.col("s"))).alias("m"))
    return best.select("ex_id", F.col("m.key.c").alias("cluster_id"), F.col("m.s").alias("s"))


def _elect_by_posteriors(scores: DataFrame, codebook: DataFrame, posteriors: DataFrame) -> DataFrame:
    """Only tied clusters look at posteriors: their bits are an array beside the cluster, so no example is multiplied by all bits."""
    top = scores.groupBy("ex_id").agg(F.max(F.struct("s")).alias("m"), F.collect_list(F.struct("s", "cluster_id")).alias("all"))
    tied = top.select("ex_id", F.col("m.s").alias("s"), F.transform(F.filter("all", lambda c: c["s"] == F.col("m.s")), lambda c: c["cluster_id"]).alias("tied"))
    alone = tied.where(F.size("tied") == 1).select("ex_id", F.element_at("tied", 1).alias("cluster_id"), "s")
    bits = codebook.groupBy("cluster_id").agg(F.sort_array(F.collect_set("bit")).alias("bits"))
    several = tied.where(F.size("tied") > 1).select("ex_id", "s", F.explode("tied").alias("cluster_id")).join(bits, "cluster_id").join(posteriors, "ex_id")
    sums = several.select("ex_id", "cluster_id", "s", F.aggregate("bits", F.lit(0.0), lambda t, b: t + F.get(F.col("posteriors"), b)).alias("sp"))
    key = F.struct((-F.round("sp", 9)).alias("a"), F.col("cluster_id").alias("c"))
    won = sums.groupBy("ex_id").agg(F.min(F.struct(key.alias("key"), F.col("s"))).alias("m"))
    return alone.unionByName(won.select("ex_id", F.col("m.key.c").alias("cluster_id"), F.col("m.s").alias("s")))


def elect_counters(bits: DataFrame, codebook: DataFrame, n_bits: int, q: int) -> DataFrame:
    """Election inside the row, for codes that reuse a cluster's subset in every slot.

    The bits that are on are sorted by their offset in a slot; a cluster's score is the number of slots below its size
    that its K offsets have on. ``bits`` is (ex_id, bits). No shuffle. The clusters travel beside every row, so their
    number is checked: a codebook of more than ROW_ENTRIES rows is decoded by ``elect``.
    """
    if codebook.limit(ROW_ENTRIES + 1).count() > ROW_ENTRIES:
        return elect(bits.select("ex_id", F.explode("bits").alias("bit")).withColumn("p", F.lit(1.0)), codebook)
    reps = codebook.select("cluster_id", "slot", "bit").distinct()
    per = reps.groupBy("cluster_id").agg((F.max("slot") + 1).alias("size"), F.sort_array(F.collect_set(F.pmod("bit", F.lit(q)))).alias("offsets"))
    table = per.agg(F.sort_array(F.collect_list(F.struct("cluster_id", "size", "offsets"))).alias("clusters"))
    slots = F.transform(F.sequence(F.lit(0), F.lit(q - 1)), lambda o: F.transform(F.filter("bits", lambda b: b % q == o), lambda b: F.floor(b / q)))
    staged = bits.withColumn("_slots", slots).crossJoin(F.broadcast(table))
    score = lambda c: F.aggregate(c["offsets"], F.lit(0), lambda s, o: s + F.size(F.filter(F.get(F.col("_slots"), o), lambda r: r < c["size"])))
    scored = staged.withColumn("_best", F.array_min(F.transform("clusters", lambda c: F.struct((-score(c)).alias("neg"), c["cluster_id"].alias("cluster_id")))))
    return scored.where("_best.neg < 0").select("ex_id", F.col("_best.cluster_id").alias("cluster_id"), (-F.col("_best.neg")).cast("long").alias("s"))


def labels_in_cluster(p: DataFrame, codebook: DataFrame, winner: DataFrame, k: int, mode: str = "expected", seed: int = 0, least: int | None = None) -> DataFrame:
    """(ex_id, label_id, sp, prob) of the elected cluster's labels; sp bits of K are on.

    'expected' keeps every label with prob = sp / K; 'sample' draws by hash and keeps prob 1;
    'threshold' keeps labels with at least ``least`` (default K) bits on.
    """
    of_winner = winner.select("ex_id", "cluster_id").join(codebook.select("cluster_id", "label_id", "bit"), "cluster_id")
    hits = of_winner.join(p.select("ex_id", "bit"), ["ex_id", "bit"]).groupBy("ex_id", "label_id").agg(F.count("*").alias("sp"))
    prob = F.col("sp") / k
    if mode == "expected":
        return hits.select("ex_id", "label_id", "sp", prob.alias("prob"))
    if mode == "sample":
        return hits.where(unit("draw", seed, F.col("ex_id"), F.col("label_id")) < prob).select("ex_id", "label_id", "sp", F.lit(1.0).alias("prob"))
    if mode == "threshold":
        return hits.where(F.col("sp") >= (least or k)).select("ex_id", "label_id", "sp", F.lit(1.0).alias("prob"))
    raise ValueError(mode)


def clustered(p: DataFrame, codebook: DataFrame, k: int, hub_bits: DataFrame | None = None, ties: str = "first", mode: str = "expected", seed: int = 0, posteriors: DataFrame | None = None) -> DataFrame:
    """The full decoder. ``hub_bits`` is (bit, label_id) for labels with a bit of their own."""
    inner = labels_in_cluster(p, codebook, elect(p, codebook, ties, seed, posteriors), k, mode, seed).select("ex_id", "label_id", "prob")
    if hub_bits is None:
        return inner
    return inner.unionByName(p.join(hub_bits, "bit").select("ex_id", "label_id", F.lit(1.0).alias("prob")))


# ---- decoders of real-valued codes; Z is (ex_id, z array<double>), ``a`` the L x B projection ----


def _rows(z: DataFrame, decode_one) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            ex, label, rank = [], [], []
            for i, v in zip(b["ex_id"], b["z"], strict=True):
                for r, l in enumerate(decode_one(np.asarray(v, float))):
                    ex.append(i)
                    label.append(int(l))
                    rank.append(r + 1)
            yield pd.DataFrame({"ex_id": ex, "label_id": label, "place": rank}).astype({"ex_id": "int64", "label_id": "int32", "place": "int32"})

    return z.select("ex_id", "z").mapInPandas(run, "ex_id long, label_id int, place int")


def omp_one(z: np.ndarray, a: np.ndarray, s: int) -> list[int]:
    """Labels picked by orthogonal matching pursuit, in order; the first s' picks are the answer for s'."""
    picks: list[int] = []
    rest = z
    for _ in range(min(s, len(a))):
        c = np.abs(a @ rest)
        c[picks] = -1
        picks.append(int(np.argmax(c)))
        basis = a[picks].T
        coef, *_ = np.linalg.lstsq(basis, z, rcond=None)
        rest = z - basis @ coef
    return picks


def omp(z: DataFrame, a: np.ndarray, s: int) -> DataFrame:
    held = z.sparkSession.sparkContext.broadcast(a)
    return _rows(z, lambda v: omp_one(v, held.value, s))


def lasso_one(z: np.ndarray, a: np.ndarray, lam: float, rounds: int = 200) -> np.ndarray:
    """argmin_x 0.5 |z - A'x|^2 + lam |x|_1 by accelerated proximal steps."""
    step = 1.0 / max(np.linalg.norm(a, 2) ** 2, 1e-12)
    x = np.zeros(len(a))
    y, t = x.copy(), 1.0
    for _ in range(rounds):
        g = y - step * (a @ (a.T @ y - z))
        new = np.sign(g) * np.maximum(np.abs(g) - step * lam, 0)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        y, x, t = new + (t - 1) / t2 * (new - x), new, t2
    return x


def lasso(z: DataFrame, a: np.ndarray, lam: float = 0.1, threshold: float = 0.5) -> DataFrame:
    held = z.sparkSession.sparkContext.broadcast(a)

    def one(v: np.ndarray) -> list[int]:
        x = lasso_one(v, held.value, lam)
        on = np.flatnonzero(x > threshold)
        return on[np.argsort(-x[on], kind="stable")].tolist()

    return _rows(z, one)


#: Scores (codes x labels) that a task holds at once.
SCORES = 1 << 22


def correlation(z: DataFrame, projection: DataFrame, s: int) -> DataFrame:
    """(ex_id, label_id, place, score): top s labels by signed correlation. ``z`` is long (ex_id, j, v), ``projection`` (label_id, j, a).

    The projection is one broadcast matrix (its size is checked); codes are packed and scored against blocks of labels,
    so no row is made for a pair of code and label.
    """
    from .baselines import projection_matrix

    shape = projection.agg(F.coalesce(F.max("label_id"), F.lit(-1)).alias("l"), F.coalesce(F.max("j"), F.lit(-1)).alias("j")).first()
    n_labels, width = shape.l + 1, shape.j + 1
    held = z.sparkSession.sparkContext.broadcast((projection_matrix(projection, n_labels, width), sorted(r.label_id for r in projection.select("label_id").distinct().toLocalIterator())))
    packed = z.groupBy("ex_id").agg(F.collect_list("j").alias("j"), F.collect_list("v").alias("v"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        a, known = held.value
        known = np.array(known, np.int64)
        rows = max(1, SCORES // max(len(known), 1))
        for pdf in batches:
            for at in range(0, len(pdf), rows):
                part = pdf.iloc[at : at + rows]
                code = np.zeros((len(part), width))
                for r, (j, v) in enumerate(zip(part["j"], part["v"], strict=True)):
                    code[r, j] = v
                score = np.round(code @ a[known].T, 6) + 0.0
                order = np.argsort(-score, axis=1, kind="stable")[:, :s]
                n = order.shape[1]
                yield pd.DataFrame({"ex_id": np.repeat(part["ex_id"].to_numpy(), n), "label_id": known[order].ravel().astype("int32"), "place": np.tile(np.arange(1, n + 1, dtype="int32"), len(part)), "score": np.take_along_axis(score, order, 1).ravel()})

    return packed.mapInPandas(run, "ex_id long, label_id int, place int, score double")


def label_svd(z: DataFrame, v: np.ndarray, mean: np.ndarray | None = None, threshold: float = 0.5) -> DataFrame:
    """Maps codes back through the right vectors ``v`` (L x B) and keeps labels above the threshold."""
    held = z.sparkSession.sparkContext.broadcast((v, mean))

    def one(c: np.ndarray) -> list[int]:
        v_, m = held.value
        full = v_ @ c + (m if m is not None else 0)
        return np.flatnonzero(full > threshold).tolist()

    return _rows(z, one)

"""Estimators over the operators: fit(X with labels) gives a model with transform(X) -> (ex_id, label_id, prob).

Input of fit: X (ex_id, features) and Y (ex_id, label_id) as ``fit_xy``; the ``pyspark.ml`` form takes one DataFrame
with both, columns ex_id, features and labels (array of label ids).

With ``tune`` a third of the examples, by hash, is kept for validation and decides what is left open: the penalty of
each classifier (of all together for real codes), K of the random code up to ``kMost``, the number of labels that
sensing returns up to ``sizeMost``. With ``budget`` the clustered code takes the cap and the number of hubs of least
unrecoverable loss on the training sets whose code fits in so many bits.
"""

from __future__ import annotations

import numpy as np
from pyspark import keyword_only
from pyspark.ml import Estimator, Model
from pyspark.ml.param import Param, Params, TypeConverters
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import unit
from ..operators import baselines, codes, decode, learners, metrics, selection
from ..sources.store import load_model, save_model, written


class _Shared(Params):
    dims = Param(Params._dummy(), "dims", "number of features", TypeConverters.toInt)
    reg = Param(Params._dummy(), "reg", "L2 weight", TypeConverters.toFloat)
    k = Param(Params._dummy(), "k", "bits per label", TypeConverters.toInt)
    nBits = Param(Params._dummy(), "nBits", "code size", TypeConverters.toInt)
    nLabels = Param(Params._dummy(), "nLabels", "number of labels", TypeConverters.toInt)
    maxCluster = Param(Params._dummy(), "maxCluster", "largest cluster", TypeConverters.toInt)
    hubs = Param(Params._dummy(), "hubs", "labels with a bit of their own", TypeConverters.toInt)
    mode = Param(Params._dummy(), "mode", "expected, sample or threshold", TypeConverters.toString)
    size = Param(Params._dummy(), "size", "labels that sensing returns", TypeConverters.toInt)
    steps = Param(Params._dummy(), "steps", "gradient steps", TypeConverters.toInt)
    tune = Param(Params._dummy(), "tune", "choose on validation data", TypeConverters.toBoolean)
    kMost = Param(Params._dummy(), "kMost", "largest K tried", TypeConverters.toInt)
    sizeMost = Param(Params._dummy(), "sizeMost", "most labels tried", TypeConverters.toInt)
    budget = Param(Params._dummy(), "budget", "bits that the clustered code may have; 0: as given", TypeConverters.toInt)

    def _defaults(self) -> None:
        self._setDefault(dims=64, reg=1e-4, k=2, nBits=48, nLabels=0, maxCluster=50, hubs=0, mode="threshold", size=2, steps=200, tune=False, kMost=10, sizeMost=30, budget=0)


class LabelModel(Model, _Shared):
    """A fitted method: weights, what its decoder needs, and the decoder's name."""

    def __init__(self, kind: str = "", w: np.ndarray | None = None, relations: dict[str, DataFrame] | None = None, extra: dict | None = None):
        super().__init__()
        self._defaults()
        self.kind, self.w, self.relations, self.extra = kind, w, relations or {}, extra or {}

    def predict(self, x: DataFrame) -> DataFrame:
        """P of the bits, or real codes for the methods that have them."""
        return learners.predict_real(x, self.w) if self.kind in ("sensing", "label_svd") else learners.predict_bits(x, self.w)

    def _transform(self, x: DataFrame) -> DataFrame:
        cb = self.relations.get("codebook")
        if self.kind == "clustered_code":
            every = written(learners.predict_bits(x, self.w, packed=True))
            on = every.select("ex_id", F.posexplode("posteriors").alias("bit", "p")).where("p > 0.5")
            return decode.clustered(on, cb, self.getOrDefault("k"), self.relations["bits"], "posterior", self.getOrDefault("mode"), posteriors=every)
        p = self.predict(x)
        if self.kind in ("per_label", "pruned"):
            return p.join(self.relations["bits"], "bit").select("ex_id", "label_id", F.lit(1.0).alias("prob"))
        if self.kind == "random_code":
            return decode.membership(p, cb)
        if self.kind == "sensing":
            return decode.omp(p, np.array(self.extra["a"]), self.getOrDefault("size")).select("ex_id", "label_id", F.lit(1.0).alias("prob"))
        mean = self.extra["mean"]
        return decode.label_svd(p, np.array(self.extra["v"]), None if mean is None else np.array(mean)).select("ex_id", "label_id", F.lit(1.0).alias("prob"))

    def save_to(self, spark, path: str) -> None:
        extra = {n: v.tolist() if isinstance(v, np.ndarray) else v for n, v in self.extra.items()}
        params = {"kind": self.kind, "shape": list(self.w.shape), "extra": extra, "set": {p.name: v for p, v in self.extractParamMap().items()}}
        save_model(spark, path, self.relations | {"weights": learners.weights_table(spark, self.w)}, params)

    @staticmethod
    def load_from(spark, path: str) -> "LabelModel":
        relations, params = load_model(spark, path)
        w = np.zeros(params["shape"], np.float32)
        for r in relations.pop("weights").toLocalIterator():
            w[r.i, r.bit] = r.w
        m = LabelModel(params["kind"], w, relations, params["extra"])
        return m._set(**params["set"])


class _Fit(Estimator, _Shared):
    kind = ""

    @keyword_only
    def __init__(self, **kw):
        super().__init__()
        self._defaults()
        self._set(**self._input_kwargs)

    def _fit(self, df: DataFrame) -> LabelModel:
        x = df.select("ex_id", "features")
        return self.fit_xy(x, df.select("ex_id", F.explode("labels").alias("label_id")).distinct())

    def _parts(self, x: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(training rows, validation rows); all rows train if nothing is tuned."""
        if not self.getOrDefault("tune"):
            return x, x.limit(0)
        u = unit("tune", F.col("ex_id"))
        return x.where(u >= 1 / 3), x.where(u < 1 / 3)

    def _weights(self, x: DataFrame, bits: DataFrame, n_bits: int) -> np.ndarray:
        """``bits`` is long (ex_id, bit); examples without a bit on take part."""
        packed = bits.groupBy("ex_id").agg(F.collect_set("bit").alias("bits"))
        xy = x.join(packed, "ex_id", "left").select("ex_id", "features", F.coalesce("bits", F.array().cast("array<int>")).alias("bits"))
        dims, steps = self.getOrDefault("dims"), self.getOrDefault("steps")
        if self.getOrDefault("tune"):
            return selection.reg_per_bit(*self._parts(xy), n_bits, dims, steps=steps)[1]
        return learners.logistic_bits(xy, n_bits, dims, self.getOrDefault("reg"), steps=steps)

    def _real_weights(self, x: DataFrame, z: DataFrame, width: int) -> np.ndarray:
        """Ridge on codes (ex_id, z); an example without labels has the code zero. One pass serves every value of the penalty."""
        none = F.array_repeat(F.lit(0.0), width)
        xz = x.join(z, "ex_id", "left").select("ex_id", "features", F.coalesce("z", none).alias("z"))
        train, valid = self._parts(xz)
        a, b = learners.gram(train, self.getOrDefault("dims"), width)
        if not self.getOrDefault("tune"):
            return learners.ridge_of(a, b, self.getOrDefault("reg"))
        fits = [learners.ridge_of(a, b, r) for r in selection.REG_GRID]
        error = lambda w: learners.predict_real(valid, w).withColumnRenamed("z", "_z").join(valid.select("ex_id", "z"), "ex_id").agg(
            F.sum(F.aggregate(F.zip_with("z", "_z", lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda t, e: t + e)).alias("e")).first().e or 0.0
        return min(fits, key=error)

    def _loss(self, model: LabelModel, x: DataFrame, y: DataFrame, n: int) -> float:
        return metrics.hamming_labels(y.join(x.select("ex_id"), "ex_id", "left_semi"), model.transform(x), max(x.count(), 1), n).first().hl

    def _labels(self, y: DataFrame) -> tuple[DataFrame, int]:
        n = self.getOrDefault("nLabels") or (y.agg(F.max("label_id").alias("m")).first().m or 0) + 1
        freq = y.groupBy("label_id").agg(F.count("*").alias("freq"))
        ids = y.sparkSession.range(n).select(F.col("id").cast("int").alias("label_id"))
        return ids.join(freq, "label_id", "left").select("label_id", F.col("label_id").cast("string").alias("label"), F.coalesce("freq", F.lit(0)).alias("freq")), n

    def _done(self, w, relations, extra=None) -> LabelModel:
        return LabelModel(self.kind, w, relations, extra)._set(**{p.name: v for p, v in self.extractParamMap().items()})


class PerLabelClassifier(_Fit):
    kind = "per_label"

    def fit_xy(self, x: DataFrame, y: DataFrame) -> LabelModel:
        dim, n = self._labels(y)
        w = self._weights(x, y.withColumnRenamed("label_id", "bit"), n)
        return self._done(w, {"bits": dim.select(F.col("label_id").alias("bit"), "label_id")})


class PrunedClassifier(_Fit):
    """Per-label classifiers ranked by true and false positives on validation data; the top nBits stay."""

    kind = "pruned"

    def fit_xy(self, x: DataFrame, y: DataFrame, x_valid: DataFrame | None = None, y_valid: DataFrame | None = None) -> LabelModel:
        dim, n = self._labels(y)
        w = self._weights(x, y.withColumnRenamed("label_id", "bit"), n)
        xv, yv = (x, y) if x_valid is None else (x_valid, y_valid)
        yhat = learners.predict_bits(xv, w).select("ex_id", F.col("bit").alias("label_id"))
        rates = baselines.ptp_pfp(yv, yhat, dim, xv.count())
        kept = sorted(r.label_id for r in baselines.prune_rank(rates, self.getOrDefault("nBits")).collect())
        bits = x.sparkSession.createDataFrame(list(enumerate(kept)), "bit int, label_id int")
        return self._done(w[:, kept], {"bits": bits})


class RandomCodeClassifier(_Fit):
    kind = "random_code"

    def fit_xy(self, x: DataFrame, y: DataFrame) -> LabelModel:
        dim, n = self._labels(y)
        n_bits, tune = self.getOrDefault("nBits"), self.getOrDefault("tune")
        valid = written(self._parts(x)[1]) if tune else None
        best = None
        for k in range(1, self.getOrDefault("kMost") + 1) if tune else [self.getOrDefault("k")]:
            cb = written(codes.random_hash(dim, n_bits, k))
            model = self._done(self._weights(x, codes.encode(y, cb, "long"), n_bits), {"codebook": cb}, {"k": k})
            loss = self._loss(model, valid, y, n) if tune else 0.0
            if best is None or loss < best[0]:
                best = loss, model
        return best[1]


class ClusterCodeClassifier(_Fit):
    """Hubs get bits of their own; the rest is clustered (or takes given clusters) and coded by cluster."""

    kind = "clustered_code"

    def fit_xy(self, x: DataFrame, y: DataFrame, natural: DataFrame | None = None) -> LabelModel:
        dim, _ = self._labels(y)
        k, h, cap = self.getOrDefault("k"), self.getOrDefault("hubs"), self.getOrDefault("maxCluster")
        if self.getOrDefault("budget"):
            chosen = selection.pick(selection.sweep_uhl(y, dim, list(selection.CAPS), list(selection.HUBS), k, natural=natural), self.getOrDefault("budget")).first()
            if chosen is None:
                raise ValueError("no configuration fits in the budget")
            h, cap = chosen.hubs, chosen.max_cluster
        clusters, hubs = selection.cluster_labels(y, dim, h, cap, natural=natural)
        slotted = written(codes.slots(clusters, dim))
        shape = slotted.agg(F.count_distinct("cluster_id").alias("p"), F.max("slot").alias("r")).first()
        inner = (shape.r + 1) * codes.least_q(shape.p, k)
        cb = written(codes.clustered(slotted, k, shape.p))
        bits = written(hubs.select((inner + F.col("hub_rank")).cast("int").alias("bit"), "label_id"))
        long = codes.encode(y, cb, "long").unionByName(y.join(bits, "label_id").select("ex_id", "bit"))
        return self._done(self._weights(x, long, inner + h), {"codebook": cb, "bits": bits}, {"n_bits": inner + h, "hubs": h, "cap": cap})


class SensingClassifier(_Fit):
    kind = "sensing"

    def fit_xy(self, x: DataFrame, y: DataFrame) -> LabelModel:
        dim, n = self._labels(y)
        width = self.getOrDefault("nBits")
        proj = written(baselines.projection(dim, width))
        z = baselines.packed_codes(baselines.sensing_encode(y, proj), width)
        w, a = self._real_weights(x, z, width), baselines.projection_matrix(proj, n, width)
        model = self._done(w, {}, {"a": a})
        if not self.getOrDefault("tune"):
            return model
        valid = written(self._parts(x)[1])
        most = min(self.getOrDefault("sizeMost"), n, width)
        ranked = decode.omp(learners.predict_real(valid, w), a, most)
        by_size = selection.choose_size(ranked, y.join(valid.select("ex_id"), "ex_id", "left_semi"), list(range(1, most + 1)), max(valid.count(), 1), n)
        best = by_size.orderBy("wrong", "s").first()
        return model._set(size=best.s if best else 1)


class LabelSvdClassifier(_Fit):
    kind = "label_svd"

    def fit_xy(self, x: DataFrame, y: DataFrame) -> LabelModel:
        _, n = self._labels(y)
        v, mean = baselines.svd_fit(y, n, self.getOrDefault("nBits"), x.count())
        w = self._real_weights(x, baselines.svd_codes(y, v, mean), v.shape[1])
        return self._done(w, {}, {"v": v, "mean": mean})


METHODS = {c.kind: c for c in (PerLabelClassifier, PrunedClassifier, RandomCodeClassifier, ClusterCodeClassifier, SensingClassifier, LabelSvdClassifier)}

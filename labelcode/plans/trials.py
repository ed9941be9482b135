"""Learned comparisons: every method on random splits, with its choices made on validation data.

A trial is one split of one workload at one code size. Trials are independent, so they are what is
distributed: each is a row of a table, and a task runs its trials whole, in matrices. What a task needs of
the workload (label sets, and features or, where they are many, the inner products of the examples) is broadcast,
so a machine must hold it: inner products take 4 bytes for every pair of examples, on the driver and in each worker, and
a worker holds some 6 more while it decomposes those of its training half. ``table_keywords_1000`` and ``table_topic`` fit and
compare on all examples; the other queries on at most MOST_EXAMPLES, those of the least hash where a workload has more. The
estimators of ``pipeline`` are the way for data of any size.

Linear classifiers with an L2 penalty depend on features only through inner products, so they are
fitted in the coordinates of the training examples' own span: the same optimum as in the full
vocabulary, without hashing words together. In these coordinates the training features are orthogonal, which
makes the fixed curvature bound of the logistic loss a diagonal.
"""

from __future__ import annotations

import itertools
import math
import time
from collections import Counter, defaultdict
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import draw, draw_local, unit
from ..operators import catalog, features, graph, labelsets
from ..operators.codes import least_q
from ..operators.selection import CAPS, HUBS, REG_GRID
from ..sources import workloads as wl
from ..sources.store import written

#: Examples of a workload that enter a comparison unless it takes all, dimensions whose columns are multiplied at once, cells up to which a dimension is multiplied pair by pair, tasks that multiply, and products that one of them holds.
MOST_EXAMPLES, BLOCK, FEW, SUMS, PRODUCTS = 4000, 2048, 64, 8, 1 << 26
#: Dimensions up to which examples are held as they are, not as inner products.
MOST_DIMS = 512
#: What is tried on validation data.
RANDOM_K, SET_SIZES = range(1, 11), range(1, 31)
#: Penalties with which K is chosen; the chosen code is fitted with all of them.
K_GRID = (1e-3, 1e-4)
#: Caps where there are few labels.
SMALL_CAPS = (2, 3, 5, 10)
REPORT = "workload string, method string, variant string, b int, repeat int, hl double, f1_micro double, f1_macro double, chosen string, encode_s double, train_s double, decode_s double"


@dataclass
class Data:
    """A workload as matrices: features (or inner products, if ``is_gram``) of the examples, label sets, and the labels' names (by id: most frequent first)."""

    name: str
    ids: np.ndarray
    x: np.ndarray
    is_gram: bool
    sets: list[np.ndarray]
    labels: list[str]

    def matrix(self, rows: np.ndarray) -> np.ndarray:
        y = np.zeros((len(rows), len(self.labels)), np.float32)
        for r, k in enumerate(rows):
            y[r, self.sets[k]] = 1
        return y


def add_products(total: np.ndarray, rows: np.ndarray, dims: np.ndarray, v: np.ndarray, first: int = 0) -> None:
    """Adds the inner products of examples by these cells: dimensions of few cells pair by pair, the others as matrices.

    ``total`` has the rows from ``first`` on, of all or some examples.
    """
    last = first + len(total)
    order = np.argsort(dims, kind="stable")
    rows, v = rows[order], v[order].astype(np.float32)
    _, starts, sizes = np.unique(dims[order], return_index=True, return_counts=True)
    for c in np.unique(sizes[sizes <= FEW]).tolist():
        own = starts[sizes == c]
        for at in range(0, len(own), step := max(1, (1 << 20) // c**2)):
            cells = own[at : at + step, None] + np.arange(c)
            r, x = rows[cells], v[cells]
            d, k = np.nonzero((r >= first) & (r < last))
            np.add.at(total, (r[d, k][:, None] - first, r[d]), x[d, k][:, None] * x[d])
    many = np.flatnonzero(sizes > FEW)
    for at in range(0, len(many), BLOCK):
        own = many[at : at + BLOCK]
        cells = np.concatenate([np.arange(starts[k], starts[k] + sizes[k]) for k in own])
        x = np.zeros((total.shape[1], len(own)), np.float32)
        np.add.at(x, (rows[cells], np.repeat(np.arange(len(own)), sizes[own])), v[cells])
        total += x[first:last] @ x.T


def inner_products(cells: DataFrame, ids: np.ndarray) -> np.ndarray:
    """(examples, examples) from long features (ex_id, i, v): every task has all cells and makes its own rows, PRODUCTS at most or a row."""
    n, held = len(ids), cells.sparkSession.sparkContext.broadcast(np.sort(ids))
    out, order = np.zeros((n, n), np.float32), np.argsort(ids)  # first of all: what a machine cannot hold is refused before work is done
    tasks = max(SUMS, -(-n * n // PRODUCTS))
    starts = [n * k // tasks for k in range(tasks + 1)]

    def block(pdf: pd.DataFrame) -> pd.DataFrame:
        first, last = starts[pdf["_task"].iloc[0]], starts[pdf["_task"].iloc[0] + 1]
        total = np.zeros((last - first, n), np.float32)
        add_products(total, np.searchsorted(held.value, pdf["ex_id"].to_numpy()), pdf["i"].to_numpy(), pdf["v"].to_numpy(), first)
        return pd.DataFrame({"row": np.arange(first, last, dtype=np.int32), "g": [g.astype("<f4").tobytes() for g in total]})

    # few bytes, much work: a number of partitions of its own keeps them from being joined into one, ranges keep two tasks out of one partition
    dealt = cells.withColumn("_task", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1)))).repartitionByRange(tasks, "_task")
    for r in written(dealt.groupBy("_task").applyInPandas(block, "row int, g binary")).toLocalIterator():  # written by all tasks at once, read one by one
        out[order[r.row], order] = np.frombuffer(r.g, "<f4")
    return out


def dense(cells: DataFrame, ids: np.ndarray, dims: int) -> np.ndarray:
    x = np.zeros((len(ids), dims), np.float32)
    at = {i: k for k, i in enumerate(ids.tolist())}
    for r in cells.toLocalIterator():
        x[at[r.ex_id], r.i] += r.v
    return x


def cells_of(spark: SparkSession, d: str, workload: str, kept: DataFrame) -> DataFrame:
    """(ex_id, i, v) of the examples ``kept`` (ex_id): raw vectors, unit TF-IDF over their whole vocabulary, or which nation, types, brands and words an order names.

    Document frequencies are those of all documents.
    """
    if workload.startswith("w_basket"):
        return basket_cells(spark, d).join(F.broadcast(kept), "ex_id", "left_semi")
    if workload == "w_vectors":
        v = wl.table(spark, d, "embeddings").withColumnRenamed("vec_id", "ex_id").join(F.broadcast(kept), "ex_id", "left_semi")
        return v.select("ex_id", F.posexplode("embedding").alias("i", "v")).select("ex_id", "i", F.col("v").cast("double").alias("v"))
    if not workload.startswith("w_doc"):
        raise ValueError(f"{workload} has no features but its labels")
    tf = written(wl.tokens(spark, d, kept.withColumnRenamed("ex_id", "doc_id")).withColumnRenamed("doc_id", "ex_id"))
    df = wl.tokens(spark, d).groupBy("word").agg(F.count("*").alias("df"))
    weighed = written(features.tfidf(tf, wl.table(spark, d, "documents").count(), df=df))
    words = written(weighed.select("word").distinct().select("word", F.xxhash64("word").alias("h")))
    # dense numbers in order of a hash, partition by partition, without one task that orders all words
    ranged = written(words.repartitionByRange("h").sortWithinPartitions("h", "word").select("word", F.spark_partition_id().alias("p"), F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1).alias("k")))
    sizes = {r.p: r.n for r in ranged.groupBy("p").agg(F.count("*").alias("n")).collect()}
    base, starts = 0, []
    for p in sorted(sizes):
        starts.append((p, base))
        base += sizes[p]
    numbered = ranged.join(F.broadcast(spark.createDataFrame(starts or [(0, 0)], "p int, base long")), "p").select("word", (F.col("base") + F.col("k")).alias("i"))
    return weighed.join(numbered, "word").select("ex_id", "i", "v")


def basket_cells(spark: SparkSession, d: str, drop: float = 0.2) -> DataFrame:
    """What an order says of its labels, never a label itself; a fixed share is left out by hash, so that labels are learnable but noisy."""
    lines = wl.table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey")
    part = wl.table(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type", "p_brand", "p_name")
    orders = wl.table(spark, d, "orders").select("o_orderkey", "o_custkey")
    nation = wl.table(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    joined = lines.join(part, "l_partkey").join(orders, "o_orderkey").join(nation, "o_custkey")
    said = F.concat(F.array(F.concat(F.lit("nation "), F.col("c_nationkey").cast("string")), F.concat(F.lit("type "), "p_type"), F.concat(F.lit("brand "), "p_brand")), F.split("p_name", " "))
    tokens = joined.select(F.col("o_orderkey").alias("ex_id"), F.explode(said).alias("token")).distinct()
    kept = tokens.where(unit("said", 0, F.col("ex_id"), F.col("token")) >= drop)
    # a vocabulary of some hundred words, fixed by the tables of nations, types, brands and name words
    vocabulary = written(kept.select("token").distinct())
    order = sorted(r.token for r in vocabulary.limit(MOST_DIMS + 1).collect())
    if len(order) > MOST_DIMS:
        raise ValueError("more tokens than MOST_DIMS")
    numbers = spark.createDataFrame([(t, k) for k, t in enumerate(order)], "token string, i int")
    return kept.join(F.broadcast(numbers), "token").select("ex_id", "i", F.lit(1.0).alias("v"))


def gather(spark: SparkSession, d: str, workload: str, raw: DataFrame | None = None, name: str | None = None, most: int | None = MOST_EXAMPLES) -> Data:
    """The workload's matrices, of all its examples if ``most`` is None."""
    raw = written(catalog.WORKLOADS[workload](spark, d) if raw is None else raw)
    dim = written(labelsets.dictionary(raw))
    packed = labelsets.packed(labelsets.relation(raw, dim))
    if most is not None:
        packed = packed.orderBy(draw("trial", F.col("ex_id")), "ex_id").limit(most)
    rows = sorted((r.ex_id, r.y) for r in packed.collect())
    ids = np.array([i for i, _ in rows], np.int64)
    kept = spark.createDataFrame(pd.DataFrame({"ex_id": ids}))
    cells = written(cells_of(spark, d, workload, kept))
    labels = [r.label for r in dim.orderBy("label_id").collect()]
    dims = (cells.agg(F.max("i").alias("m")).first().m or 0) + 1
    x = dense(cells, ids, dims) if dims <= MOST_DIMS else inner_products(cells, ids)
    return Data(name or workload, ids, x, dims > MOST_DIMS, [np.array(y, np.int64) for _, y in rows], labels)


# ---- learners in the span of the training examples ----


class Span:
    """Coordinates in which training features are orthogonal; other examples go in through inner products with the training ones."""

    def __init__(self, data: Data, train: np.ndarray, others: list[np.ndarray]):
        take = lambda *at: data.x[np.ix_(*at) if at[1:] else at].astype(np.float64)  # noqa: E731  (only what is used is held in full precision)
        own = take(train, train) if data.is_gram else take(train).T @ take(train)
        values, vectors = np.linalg.eigh(own)
        good = values > max(values.max(initial=0), 1e-12) * 1e-7
        self.squares, vectors = values[good], vectors[:, good]
        one = lambda z: np.concatenate([z, np.ones((len(z), 1))], 1).astype(np.float32)
        if data.is_gram:
            root = np.sqrt(self.squares)
            self.train = one(vectors * root)
            self.others = [one(take(rows, train) @ (vectors / root)) for rows in others]
        else:
            self.train, *self.others = (one(take(rows) @ vectors) for rows in (train, *others))


def fit_logistic(z: np.ndarray, squares: np.ndarray, t: np.ndarray, regs: np.ndarray, steps: int = 60) -> np.ndarray:
    """Weights (coordinates and bias, columns) of least mean log loss + reg / 2 * |w|^2; every column has its own reg.

    Accelerated steps under the curvature bound x'x / 4, which is diagonal here; the bias takes its own.
    Momentum starts again for a column when its step goes uphill. Columns that never or always hold are constants.
    """
    n = len(z)
    w = np.zeros((z.shape[1], t.shape[1]), np.float32)
    share = np.clip(t.mean(0), 1e-4, 1 - 1e-4)
    w[-1] = np.log(share / (1 - share))
    # the off-diagonal part between bias and features is covered by doubling both
    bound = 2 * np.concatenate([squares / (4 * n), [0.25]])[:, None].astype(np.float32) + np.concatenate([np.ones(len(squares)), [0]])[:, None].astype(np.float32) * regs[None, :].astype(np.float32)
    penal = regs[None, :].astype(np.float32)
    look, mom = w.copy(), np.ones(t.shape[1], np.float32)
    for _ in range(steps):
        g = z.T @ (1 / (1 + np.exp(-(z @ look))) - t) / n
        g[:-1] += penal * look[:-1]
        new = look - g / bound
        uphill = (g * (new - w)).sum(0) > 0
        mom = np.where(uphill, 1.0, mom).astype(np.float32)
        nxt = (1 + np.sqrt(1 + 4 * mom * mom)) / 2
        look, w, mom = new + ((mom - 1) / nxt) * (new - w), new, nxt
    flat = (t.min(0) == t.max(0)) if n else np.ones(t.shape[1], bool)
    w[:, flat] = 0
    w[-1, flat] = np.where(t[0, flat] > 0, 30, -30) if n else -30
    return w


def fit_grid(span: Span, t: np.ndarray, grid: tuple[float, ...]) -> dict[float, np.ndarray]:
    """Weights of every bit at each grid value, fitted in the same passes. Bits that never or always hold are constants and not fitted."""
    moves = (t.min(0) != t.max(0)) if len(t) else np.zeros(t.shape[1], bool)
    fits = fit_logistic(span.train, span.squares, np.tile(t[:, moves], (1, len(grid))), np.repeat(grid, moves.sum())).reshape(span.train.shape[1], len(grid), moves.sum())
    flat = fit_logistic(span.train, span.squares, t[:, ~moves], np.zeros((~moves).sum()), 0)
    out = {}
    for g, reg in enumerate(grid):
        out[reg] = np.empty((len(flat), t.shape[1]), np.float32)
        out[reg][:, moves], out[reg][:, ~moves] = fits[:, g], flat
    return out


def fit_bits(span: Span, t: np.ndarray, t_valid: np.ndarray, grid: tuple[float, ...] = REG_GRID, known: dict[float, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(weights, reg of each bit): each bit takes the grid value of least validation log loss. ``known`` has fits of the same bits made before."""
    best, loss, chosen = None, None, None
    fits = (known or {}) | fit_grid(span, t, tuple(r for r in grid if r not in (known or {})))
    for reg in grid:
        zv = np.clip(span.others[0] @ fits[reg], -30, 30)
        own = (np.log1p(np.exp(zv)) - t_valid * zv).sum(0)
        if best is None:
            best, loss, chosen = fits[reg].copy(), own, np.full(t.shape[1], reg)
        else:
            better = own < loss
            best[:, better], loss[better], chosen[better] = fits[reg][:, better], own[better], reg
    return best, chosen


def posterior(z: np.ndarray, w: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z @ w, -60, 60)))


def fit_ridge(span: Span, codes: np.ndarray, regs: tuple[float, ...] = REG_GRID) -> Iterator[np.ndarray]:
    """Weights of each reg; the products of the features are made once for all."""
    z = span.train.astype(np.float64)
    own, to_codes = z.T @ z, z.T @ codes
    for reg in regs:
        yield np.linalg.solve(own + reg * len(z) * np.diag([*np.ones(z.shape[1] - 1), 0.0]) + 1e-9 * np.eye(z.shape[1]), to_codes)


# ---- codes and decoders on matrices; tests hold them against the operators ----


def random_code(labels: list[str], n_bits: int, k: int, seed: int = 0) -> np.ndarray:
    code = np.zeros((len(labels), n_bits), np.float32)
    for l, name in enumerate(labels):
        for j in range(k):
            code[l, draw_local("bit", seed, name, j) % n_bits] = 1
    return code


@dataclass
class ClusterCode:
    code: np.ndarray  # (labels, bits); hubs have no row on
    cluster: np.ndarray  # of each label, -1 for hubs
    hubs: list[int]
    n_inner: int

    @property
    def n_bits(self) -> int:
        return self.n_inner + len(self.hubs)

    def encode(self, y: np.ndarray) -> np.ndarray:
        return np.concatenate([(y @ self.code > 0).astype(np.float32), y[:, self.hubs]], 1)


def label_graph(sets: list[np.ndarray]) -> dict[tuple[int, int], float]:
    edges: dict[tuple[int, int], float] = defaultdict(float)
    for s in sets:
        for a, b in itertools.combinations(s.tolist(), 2):
            edges[a, b] += 1
    return edges


@dataclass
class Clustering:
    """What the clusterings of one collection of label sets share: its graph, its ranking for hubs, and the groups found without them."""

    edges: dict[tuple[int, int], float]
    freq: np.ndarray
    rank: list[int]
    groups: dict[int, tuple[list, list]]

    @staticmethod
    def of(sets: list[np.ndarray], n_labels: int, by: str = "degree") -> "Clustering":
        edges, degree = label_graph(sets), Counter()
        for a, b in edges:
            degree[a] += 1
            degree[b] += 1
        freq = np.bincount(np.concatenate([np.zeros(0, np.int64), *sets]), minlength=n_labels)
        rank = sorted(range(n_labels), key=lambda l: ((-degree[l], -freq[l], l) if by == "degree" else (-freq[l], l)))
        return Clustering(edges, freq, rank, {})

    def without(self, n_hubs: int) -> tuple[list, list]:
        """(groups of the rest, its edges)."""
        if n_hubs not in self.groups:
            hubs = set(self.rank[:n_hubs])
            inner = sorted((a, b, w) for (a, b), w in self.edges.items() if a not in hubs and b not in hubs)
            self.groups[n_hubs] = graph.louvain_groups(sorted(set(self.rank) - hubs), inner), inner
        return self.groups[n_hubs]


def cluster_code(known: Clustering, cap: int, n_hubs: int, k: int = 2, merge: str = "pack") -> ClusterCode:
    """Hubs out, Louvain on the rest, large clusters clustered again, small ones merged; then the code keyed on clusters."""
    n_labels, freq, hubs = len(known.rank), known.freq, known.rank[:n_hubs]
    clusters = graph.cut_large(*known.without(n_hubs), cap)
    named = {min(c): c for c in clusters}
    if merge != "none":
        plan = graph.merge_plan(sorted((name, len(c)) for name, c in named.items()), cap, merge)
        joined: dict[int, list[int]] = defaultdict(list)
        for name, c in named.items():
            joined[plan[name]] += c
        named = joined
    clusters = [sorted(named[name], key=lambda l: (-freq[l], l)) for name in sorted(named)]
    cluster = np.full(n_labels, -1)
    q = least_q(max(len(clusters), 1), k)
    slots = max(map(len, clusters), default=0)
    code = np.zeros((n_labels, slots * q), np.float32)
    for p, (own, subset) in enumerate(zip(clusters, itertools.combinations(range(q), k), strict=False)):
        for r, l in enumerate(own):
            cluster[l] = p
            code[l, [r * q + o for o in subset]] = 1
    return ClusterCode(code, cluster, hubs, slots * q)


def decode_clusters(c: ClusterCode, p: np.ndarray, ties: str = "posterior", mode: str = "expected", ex_ids: np.ndarray | None = None) -> np.ndarray:
    """Chances (examples, labels) from posteriors of bits: elect a cluster by its bits on, then its labels by theirs."""
    inner, on = p[:, : c.n_inner], (p[:, : c.n_inner] > 0.5).astype(np.float32)
    k = float(c.code.sum(1).max(initial=1))
    n_clusters = int(c.cluster.max(initial=-1)) + 1
    member = np.zeros((n_clusters, c.code.shape[0]), np.float32)
    own = np.flatnonzero(c.cluster >= 0)
    member[c.cluster[own], own] = 1
    bits = (member @ c.code > 0).astype(np.float32)
    score = on @ bits.T
    top = score.max(1, initial=0)
    # ties are judged by the posteriors of all bits of the tied clusters, on or off
    second = (inner @ bits.T) / max(c.n_inner, 1) / 2 if ties == "posterior" else np.zeros_like(score)
    second -= np.arange(n_clusters) * 1e-7
    winner = np.where(score == top[:, None], second, -np.inf).argmax(1) if n_clusters else np.zeros(len(p), int)
    share = on @ c.code.T / k * (c.cluster[None, :] == winner[:, None]) * (top > 0)[:, None]
    if mode == "threshold":
        share = (share >= 1).astype(np.float32)
    elif mode == "sample":
        u = np.random.default_rng(0).random(share.shape)
        share = (u < share).astype(np.float32)
    share[:, c.hubs] = (p[:, c.n_inner :] > 0.5).astype(np.float32)
    return share


def decode_members(code: np.ndarray, on: np.ndarray) -> np.ndarray:
    return (on @ code.T >= code.sum(1)[None, :]).astype(np.float32)


def projection(labels: list[str], width: int, seed: int = 0) -> np.ndarray:
    sign = [[1.0 if draw_local("proj", seed, name, j) % 2 == 0 else -1.0 for j in range(width)] for name in labels]
    return np.array(sign).reshape(len(labels), width) / math.sqrt(width)


# ---- measures ----


def measures(y: np.ndarray, prob: np.ndarray) -> tuple[float, float, float]:
    """Hamming loss, micro and macro F1, in per cent, of chances."""
    tp, fp, fn = (y * prob).sum(0), ((1 - y) * prob).sum(0), (y * (1 - prob)).sum(0)
    each = np.divide(2 * tp, 2 * tp + fp + fn, out=np.zeros(len(tp)), where=2 * tp + fp + fn > 0)
    total = 2 * tp.sum() + fp.sum() + fn.sum()
    return 100 * float(np.abs(y - prob).mean()), 100 * float(2 * tp.sum() / total) if total else 0.0, 100 * float(each.mean())


def unrecoverable(c: ClusterCode, y: np.ndarray) -> float:
    return 100 * float(np.abs(y - decode_clusters(c, c.encode(y), "first")).mean())


def split_of(ids: np.ndarray, repeat: int) -> dict[str, np.ndarray]:
    """Rows of each part, as ``selection.splits`` has them."""
    u = np.array([draw_local("split", repeat, i) for i in ids.tolist()]) / 2.0**32
    return {"train": np.flatnonzero(u < 0.5), "valid": np.flatnonzero((u >= 0.5) & (u < 0.75)), "test": np.flatnonzero(u >= 0.75)}


# ---- the methods in one trial ----


_LAST: list = []


class Trial:
    """One split of a workload; ``report`` collects a row for every method and variant."""

    def __init__(self, data: Data, repeat: int):
        self.data, self.repeat, self.rows = data, repeat, []
        self.parts = split_of(data.ids, repeat)
        self.y = {s: data.matrix(rows) for s, rows in self.parts.items()}
        if _LAST[:1] != [(data.name, data.x.shape, repeat)]:  # the next task of a worker often has the same split
            _LAST[:] = [(data.name, data.x.shape, repeat), Span(data, self.parts["train"], [self.parts["valid"], self.parts["test"]])]
        self.span = _LAST[1]
        self.valid, self.test = self.span.others
        self.n_labels = len(data.labels)

    def report(self, method: str, b: int, prob: np.ndarray, variant: str = "", chosen: str = "", encode: float = 0.0, train: float = 0.0, decode_s: float = 0.0) -> None:
        self.rows.append((self.data.name, method, variant, int(b), self.repeat, *measures(self.y["test"], prob), chosen, encode, train, decode_s))

    def per_label(self, sizes: list[int], pruned: bool = True) -> None:
        """One classifier per label; and pruned to the labels of the best rate of true to false positives on validation data."""
        began = time.time()
        w, regs = fit_bits(self.span, self.y["train"], self.y["valid"])
        train = time.time() - began
        prob = (posterior(self.test, w) > 0.5).astype(np.float32)
        self.report("per_label", self.n_labels, prob, chosen=f"reg {_commonest(regs)}", train=train)
        hat = posterior(self.valid, w) > 0.5
        ptp, pfp = (hat * self.y["valid"]).mean(0), (hat * (1 - self.y["valid"])).mean(0)
        ratio = np.where(pfp > 0, ptp / np.where(pfp > 0, pfp, 1), np.where(ptp > 0, np.inf, -1.0))
        rank = np.lexsort((np.arange(self.n_labels), -ptp, -ratio))
        for b in sizes if pruned else ():
            kept = np.zeros(self.n_labels, np.float32)
            kept[rank[:b]] = 1
            self.report("pruned", b, prob * kept, train=train)

    def random_code(self, b: int, ks: Iterator[int] = RANDOM_K) -> None:
        best, encode, train = None, 0.0, 0.0
        for k in ks:
            began = time.time()
            code = random_code(self.data.labels, b, k)
            t, tv = ((self.y[s] @ code > 0).astype(np.float32) for s in ("train", "valid"))
            mid = time.time()
            fits = fit_grid(self.span, t, K_GRID)
            w, _ = fit_bits(self.span, t, tv, K_GRID, fits)
            loss = np.abs(self.y["valid"] - decode_members(code, (posterior(self.valid, w) > 0.5).astype(np.float32))).mean()
            encode, train = encode + mid - began, train + time.time() - mid
            if best is None or loss < best[0]:
                best = loss, k, code, t, tv, fits
        _, k, code, t, tv, fits = best
        mid = time.time()
        w, _ = fit_bits(self.span, t, tv, known=fits)
        train += time.time() - mid
        on = (posterior(self.test, w) > 0.5).astype(np.float32)
        began = time.time()
        prob = decode_members(code, on)
        self.report("random_code", b, prob, chosen=f"k {k}", encode=encode, train=train, decode_s=time.time() - began)

    def configurations(self, k: int = 2, caps=None, hubs=HUBS, by: str = "degree", **how) -> Iterator[tuple[float, ClusterCode, int, int]]:
        """(unrecoverable loss on the training sets, code, cap, hubs) of every configuration."""
        caps = caps or (CAPS if self.n_labels >= 5 * min(CAPS) else SMALL_CAPS)
        known = Clustering.of([self.data.sets[r] for r in self.parts["train"]], self.n_labels, by)
        for cap in caps:
            for h in hubs:
                if h < self.n_labels:
                    code = cluster_code(known, cap, h, k, **how)
                    yield unrecoverable(code, self.y["train"]), code, cap, h

    def cluster_code(self, sizes: list[int], k: int = 2, modes=("expected",), ties=("posterior",), variant: str = "", **how) -> None:
        """For each size the configuration of least unrecoverable loss within it; none is reported where no configuration fits."""
        began = time.time()
        found = list(self.configurations(k, **how))
        choosing = time.time() - began
        for b in sizes:
            fit = [(u, c.n_bits, h, cap, c) for u, c, cap, h in found if c.n_bits <= b]
            if not fit:
                continue
            u, n_bits, h, cap, code = min(fit, key=lambda x: x[:4])
            then = time.time()
            t, tv = code.encode(self.y["train"]), code.encode(self.y["valid"])
            mid = time.time()
            w, _ = fit_bits(self.span, t, tv)
            train = time.time() - mid
            p = posterior(self.test, w)
            for tie in ties:
                for mode in modes:
                    after = time.time()
                    prob = decode_clusters(code, p, tie, mode)
                    name = " ".join(x for x in (variant, tie if len(ties) > 1 else "", mode if len(modes) > 1 else "") if x)
                    self.report("clustered_code", b, prob, name, f"cap {cap}, hubs {h}, bits {n_bits}, uhl {u:.4f}", choosing + mid - then, train, time.time() - after)

    def sensing(self, b: int, decoders: tuple[str, ...] = ("pursuit",)) -> None:
        """Ridge on projected codes (one reg for all, by validation error), then the labels by each decoder; their number by validation."""
        began = time.time()
        a = projection(self.data.labels, b)
        codes, codes_valid = self.y["train"] @ a, self.y["valid"] @ a
        mid = time.time()
        fits = [(float(((self.valid @ w - codes_valid) ** 2).mean()), i, r, w) for i, (r, w) in enumerate(zip(REG_GRID, fit_ridge(self.span, codes), strict=True))]
        _, _, reg, w = min(fits, key=lambda x: x[:2])
        train = time.time() - mid
        zv, zt = self.valid @ w, self.test @ w
        for name in decoders:
            then = time.time()
            if name == "lasso":
                prob, chosen = (lasso_all(zt, a) > 0.5).astype(np.float32), ""
            else:
                order = pursuit_all if name == "pursuit" else lambda z, a_, s: np.argsort(-(z @ a_.T), axis=1, kind="stable")[:, :s]
                most = min(max(SET_SIZES), b, self.n_labels)
                ranked = order(zv, a, most)
                hit = np.take_along_axis(self.y["valid"], ranked, 1).cumsum(1).sum(0)
                wrong = np.arange(1, most + 1) * len(ranked) + self.y["valid"].sum() - 2 * hit
                s = int(wrong.argmin()) + 1
                prob = np.zeros_like(self.y["test"])
                np.put_along_axis(prob, order(zt, a, s), 1, 1)
                chosen = f", labels {s}"
            self.report("sensing", b, prob, name if len(decoders) > 1 else "", f"reg {reg:g}{chosen}", mid - began, train, time.time() - then)

    def label_svd(self, b: int) -> None:
        began = time.time()
        values, vectors = np.linalg.eigh((self.y["train"].T @ self.y["train"]).astype(np.float64))
        v = vectors[:, np.argsort(-values, kind="stable")[:b]]
        codes = self.y["train"] @ v
        mid = time.time()
        fits = [(float(np.abs(self.y["valid"] - (self.valid @ w @ v.T > 0.5)).mean()), i, r, w) for i, (r, w) in enumerate(zip(REG_GRID, fit_ridge(self.span, codes), strict=True))]
        _, _, reg, w = min(fits, key=lambda x: x[:2])
        train = time.time() - mid
        z = self.test @ w
        then = time.time()
        prob = (z @ v.T > 0.5).astype(np.float32)
        self.report("label_svd", b, prob, chosen=f"reg {reg:g}", encode=mid - began, train=train, decode_s=time.time() - then)


def _commonest(regs: np.ndarray) -> str:
    return f"{Counter(regs.tolist()).most_common(1)[0][0]:g}" if len(regs) else ""


def pursuit_all(z: np.ndarray, a: np.ndarray, s: int) -> np.ndarray:
    """``decode.omp_one`` of many codes at once: picks in order, the rest kept orthogonal to what was picked."""
    n = len(z)
    rest, picks = z.astype(np.float64).copy(), np.zeros((n, s), np.int64)
    basis = np.zeros((n, s, a.shape[1]))
    for k in range(s):
        c = np.abs(rest @ a.T)
        if k:
            np.put_along_axis(c, picks[:, :k], -1, 1)
        picks[:, k] = c.argmax(1)
        new = a[picks[:, k]].astype(np.float64)
        for _ in range(2):  # once more against rounding
            new = new - np.einsum("nk,nkb->nb", np.einsum("nkb,nb->nk", basis[:, :k], new), basis[:, :k])
        size = np.linalg.norm(new, axis=1, keepdims=True)
        new = np.divide(new, size, out=np.zeros_like(new), where=size > 1e-9)
        basis[:, k] = new
        rest -= (rest * new).sum(1, keepdims=True) * new
    return picks


def lasso_all(z: np.ndarray, a: np.ndarray, lam: float = 0.1, rounds: int = 200) -> np.ndarray:
    """``decode.lasso_one`` of many codes at once."""
    step = 1.0 / max(np.linalg.norm(a, 2) ** 2, 1e-12)
    x = np.zeros((len(z), len(a)))
    y, t = x.copy(), 1.0
    for _ in range(rounds):
        g = y - step * ((y @ a - z) @ a.T)
        new = np.sign(g) * np.maximum(np.abs(g) - step * lam, 0)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        y, x, t = new + (t - 1) / t2 * (new - x), new, t2
    return x


def run(spark: SparkSession, data: Data, work: list[tuple[int, Callable[[Trial], None]]]) -> DataFrame:
    """A report row for everything that ``work`` (split, what to do with its trial) reports; one task for each entry."""
    held = spark.sparkContext.broadcast(data)

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for k in pdf["id"]:
                repeat, do = work[k]
                trial = Trial(held.value, repeat)
                do(trial)
                yield pd.DataFrame(trial.rows, columns=[c.split()[0] for c in REPORT.split(", ")])

    return written(spark.range(0, len(work), 1, max(len(work), 1)).mapInPandas(task, REPORT))


def all_methods(sizes: list[int], repeats: int) -> list[tuple[int, Callable[[Trial], None]]]:
    """Tasks of all splits, the longest first, so that none is begun late."""
    work: list[tuple[int, Callable[[Trial], None]]] = []
    for b in sorted(sizes, reverse=True):
        work += [(r, lambda t, b=b: t.random_code(b)) for r in range(repeats)]
    work += [(r, lambda t: t.per_label(sizes)) for r in range(repeats)]
    work += [(r, lambda t: t.cluster_code(sizes)) for r in range(repeats)]
    for b in sizes:
        work += [(r, lambda t, b=b: (t.sensing(b), t.label_svd(b))) for r in range(repeats)]
    return work


def sign_flip_p(diffs: np.ndarray) -> float:
    """Exact paired test: share of the 2^n sign vectors whose mean is at least as far from 0."""
    n = len(diffs)
    signs = 1 - 2 * ((np.arange(1 << n)[:, None] >> np.arange(n)) & 1)
    return float((np.abs(signs @ diffs) >= abs(diffs.sum()) - 1e-12).mean())


SUMMARY = "workload string, method string, variant string, b int, repeats int, hl double, hl_sd double, f1_micro double, f1_macro double, p_at_size double, best_at_size boolean, best boolean"


def summary(spark: SparkSession, report: DataFrame) -> DataFrame:
    """Means over splits, and the paired test of each method's loss against the least other one of its size.

    ``best_at_size``: below every other method of that size with p < 5 %; ``best``: below every other row. The report is small: a row
    for every method, size and split.
    """
    pdf = report.toPandas()
    held = {k: g.set_index("repeat").sort_index() for k, g in pdf.groupby(["workload", "method", "variant", "b"])}

    def beats(own, others) -> tuple[float | None, bool]:
        ps, below = [], bool(others)
        for o in others:
            both = own.index.intersection(o.index)
            d = (own.loc[both, "hl"] - o.loc[both, "hl"]).to_numpy()
            p = sign_flip_p(d) if 0 < len(d) <= 16 else 1.0
            ps.append((d.mean() if len(d) else 0.0, p))
            below &= bool(len(d) and d.mean() < 0 and p < 0.05)
        return (max(ps)[1] if ps else None), below

    rows = []
    for key, g in held.items():
        workload, method, variant, b = key
        rest = [(k, v) for k, v in held.items() if k != key and k[0] == workload]
        p, at_size = beats(g, [v for k, v in rest if k[3] == b])
        _, overall = beats(g, [v for _, v in rest])
        rows.append((workload, method, variant, int(b), len(g), float(g.hl.mean()), float(g.hl.std(ddof=1)) if len(g) > 1 else 0.0, float(g.f1_micro.mean()), float(g.f1_macro.mean()), p, at_size, overall))
    return spark.createDataFrame(sorted(rows, key=lambda r: r[:4]), SUMMARY)


def sizes_of(data: Data, shares: tuple[float, ...]) -> list[int]:
    return sorted({max(2, round(s * len(data.labels))) for s in shares})


def table(spark: SparkSession, d: str, workload: str, shares: tuple[float, ...] = (0.25, 0.5), repeats: int = 10, raw: DataFrame | None = None, name: str | None = None, most: int | None = MOST_EXAMPLES) -> DataFrame:
    """Every method at every size over ``repeats`` splits, with all choices made on validation data."""
    data = gather(spark, d, workload, raw, name, most)
    return summary(spark, run(spark, data, all_methods(sizes_of(data, shares), repeats)))


def curve(spark: SparkSession, d: str, workload: str = "w_doc_keywords", shares: tuple[float, ...] = (0.1, 0.2, 0.35, 0.5, 0.75, 1.0), repeats: int = 3) -> DataFrame:
    """Loss against code size, all methods."""
    return table(spark, d, workload, shares, repeats)


def sensing_decoders(spark: SparkSession, d: str, workload: str = "w_doc_keywords", shares: tuple[float, ...] = (0.5,), repeats: int = 5) -> DataFrame:
    """Pursuit, Lasso and correlation on learned codes."""
    data = gather(spark, d, workload)
    work = [(r, lambda t, b=b: t.sensing(b, ("pursuit", "lasso", "correlation"))) for r in range(repeats) for b in sizes_of(data, shares)]
    return summary(spark, run(spark, data, work))


def ablations(spark: SparkSession, d: str, workload: str = "w_doc_keywords", share: float = 0.5, repeats: int = 5) -> DataFrame:
    """The clustered code with one choice changed at a time: how labels are emitted and ties broken, what a hub is, merging, and K."""
    data = gather(spark, d, workload)
    b = sizes_of(data, (share,))[0]
    work: list[tuple[int, Callable[[Trial], None]]] = []
    for r in range(repeats):
        work.append((r, lambda t: t.cluster_code([b], modes=("expected", "sample", "threshold"), ties=("posterior", "first"))))
        work.append((r, lambda t: t.cluster_code([b], variant="hubs by frequency", by="frequency")))
        work.append((r, lambda t: t.cluster_code([b], variant="no hubs", hubs=(0,))))
        work.append((r, lambda t: t.cluster_code([b], variant="not merged", merge="none")))
        work.append((r, lambda t: t.cluster_code([b], variant="smallest merged", merge="smallest")))
        work.append((r, lambda t: t.cluster_code([b], k=3, variant="k 3")))
    return summary(spark, run(spark, data, work))


def times(spark: SparkSession, d: str, workload: str = "w_doc_keywords", share: float = 0.5, repeats: int = 3) -> DataFrame:
    """Mean seconds of encoding (with choosing the configuration), training and decoding by method, and of training one classifier with its grid."""
    data = gather(spark, d, workload)
    report = run(spark, data, all_methods(sizes_of(data, (share,)), repeats))
    mean = lambda c: F.round(F.avg(c), 4).alias(c)
    g = report.groupBy("method", "b").agg(mean("encode_s"), mean("train_s"), mean("decode_s"))
    return g.withColumn("train_one_s", F.round(F.col("train_s") / F.col("b"), 5))


def uhl_grid(spark: SparkSession, d: str, workload: str = "w_doc_keywords", hubs: tuple[int, ...] = HUBS) -> DataFrame:
    """Unrecoverable loss and code size of every cap and number of hubs, on the training sets of one split; nothing is learned."""
    raw = written(catalog.WORKLOADS[workload](spark, d))
    dim = written(labelsets.dictionary(raw))
    rows = labelsets.packed(labelsets.relation(raw, dim)).orderBy(draw("trial", F.col("ex_id")), "ex_id").limit(MOST_EXAMPLES).collect()
    rows = sorted((r.ex_id, r.y) for r in rows)
    n_labels = dim.count()
    data = Data(workload, np.array([i for i, _ in rows], np.int64), np.zeros((0, 0)), False, [np.array(y, np.int64) for _, y in rows], [""] * n_labels)
    held = spark.sparkContext.broadcast(data)
    grid = [(cap, h) for cap in CAPS for h in hubs if h < n_labels]

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out, own = [], held.value
            train = split_of(own.ids, 0)["train"]
            known, y = Clustering.of([own.sets[r] for r in train], n_labels), own.matrix(train)
            for k in pdf["id"]:
                code = cluster_code(known, *grid[k])
                out.append((*grid[k], int(code.cluster.max(initial=-1)) + 1, code.n_bits, round(unrecoverable(code, y), 6)))
            yield pd.DataFrame(out, columns=["max_cluster", "hubs", "p", "b", "uhl"])

    return spark.range(0, len(grid), 1, min(len(grid), 16) or 1).mapInPandas(task, "max_cluster int, hubs int, p int, b int, uhl double")


QUERIES = {
    "table_keywords": lambda s, d: table(s, d, "w_doc_keywords"),
    "table_keywords_1000": lambda s, d: table(s, d, "w_doc_keywords", raw=wl.doc_keywords(s, d, 1000), name="w_doc_keywords_1000", most=None),
    "table_topic": lambda s, d: table(s, d, "w_doc_topic", most=None),
    "table_tags": lambda s, d: table(s, d, "w_doc_tags_hubs"),
    "table_basket": lambda s, d: table(s, d, "w_basket_type"),
    "table_vectors": lambda s, d: table(s, d, "w_vectors"),
    "size_curve": curve,
    "sensing_decoders_learned": sensing_decoders,
    "ablations": ablations,
    "method_times": times,
    "uhl_grid": uhl_grid,
    "uhl_grid_topic": lambda s, d: uhl_grid(s, d, "w_doc_topic", tuple(range(0, 301, 50))),
}

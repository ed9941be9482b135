"""Splits, grids and choices made on validation data or on clean codes."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import draws_local, unit
from ..sources.store import written
from . import codes, decode, graph, labelsets

#: Penalties, caps on cluster size and numbers of hubs that are tried.
REG_GRID = (0.0, 1e-1, 1e-2, 1e-3, 1e-4, 1e-5)
CAPS, HUBS = (10, 20, 30, 40, 50), (0, 10, 20, 30, 40, 50, 60, 70, 80, 90, 100)


def splits(ids: DataFrame, repeats: int = 10) -> DataFrame:
    """(repeat, ex_id, split): half train, a quarter valid, a quarter test, by hash."""
    u = unit("split", F.col("repeat"), F.col("ex_id"))
    grid = ids.select("ex_id", F.explode(F.sequence(F.lit(0), F.lit(repeats - 1))).alias("repeat"))
    return grid.select("repeat", "ex_id", F.when(u < 0.5, "train").when(u < 0.75, "valid").otherwise("test").alias("split"))


def unrecoverable(y: DataFrame, codebook: DataFrame, k: int, hubs: DataFrame | None, n: int, n_labels: int) -> DataFrame:
    """(wrong_units, uhl): expected loss of decoding clean codes, over distinct label sets with their counts.

    Hub labels have bits of their own and come back exactly.
    """
    inner = y if hubs is None else y.join(hubs.select("label_id"), "label_id", "left_anti")
    sets = labelsets.distinct_sets(inner).withColumn("ex_id", F.monotonically_increasing_id())
    sets = written(sets)  # ids must not change between the two uses
    long = sets.select("ex_id", F.explode("y").alias("label_id"))
    p = codes.encode(long, codebook, "long").withColumn("p", F.lit(1.0))
    got = decode.labels_in_cluster(p, codebook, decode.elect(p, codebook), k)
    t = long.withColumn("truth", F.lit(k))
    wrong = t.join(got.select("ex_id", "label_id", "sp"), ["ex_id", "label_id"], "full").select("ex_id", F.abs(F.coalesce("truth", F.lit(0)) - F.coalesce("sp", F.lit(0))).alias("u"))
    total = wrong.join(sets.select("ex_id", "n"), "ex_id").agg(F.coalesce(F.sum(F.col("u") * F.col("n")), F.lit(0)).alias("wrong_units"))
    return total.select("wrong_units", F.round(100.0 * F.col("wrong_units") / k / (n * n_labels), 6).alias("uhl"))


def cluster_labels(y: DataFrame, dim: DataFrame, n_hubs: int, cap: int, seed: int = 0, natural: DataFrame | None = None, merge: str = "pack") -> tuple[DataFrame, DataFrame]:
    """(clusters, hubs): hubs out, Louvain (or the given groups), size cap, small clusters merged."""
    edges = written(graph.cooccurrence(y))
    hubs = written(graph.hubs(graph.degree(edges, dim), n_hubs)) if n_hubs else dim.limit(0).select("label_id", F.lit(0).alias("hub_rank"))
    rest = dim.join(hubs.select("label_id"), "label_id", "left_anti")
    if natural is not None:
        found = natural.join(rest.select("label_id"), "label_id", "left_semi")
    else:
        inner = edges.join(hubs.select(F.col("label_id").alias("src")), "src", "left_anti").join(hubs.select(F.col("label_id").alias("dst")), "dst", "left_anti")
        found = graph.louvain(inner, rest, seed)
        found = graph.split_large(inner, found, cap, seed)
        found = graph.merge_small(found, cap, merge)
    return written(found.select("label_id", "cluster_id")), hubs


def sweep_uhl(y: DataFrame, dim: DataFrame, caps: list[int], hub_counts: list[int], k: int = 2, seed: int = 0, natural: DataFrame | None = None) -> DataFrame:
    """frontier(cfg, max_cluster, hubs, p, q, b, uhl): no learning, only clean codes.

    Clustering is label-sized and runs per configuration; examples are reduced to distinct label sets first.
    """
    spark = y.sparkSession
    y, dim = written(y), written(dim)
    n = y.select("ex_id").distinct().count()
    n_labels = dim.count()
    rows = []
    for cap in caps:
        for h in (h for h in hub_counts if h < n_labels):
            clusters, hubs = cluster_labels(y, dim, h, cap, seed, natural)
            slotted = written(codes.slots(clusters, dim))
            shape = slotted.agg(F.count_distinct("cluster_id").alias("p"), F.max("slot").alias("r")).first()
            if not shape.p:
                continue
            q = codes.least_q(shape.p, k)
            cb = written(codes.clustered(slotted, k, shape.p))
            u = unrecoverable(y, cb, k, hubs, n, n_labels).first()
            rows.append((len(rows), cap, h, shape.p, q, (shape.r + 1) * q + h, float(u.uhl)))
    return spark.createDataFrame(rows, "cfg int, max_cluster int, hubs int, p int, q int, b int, uhl double")


def pick(frontier: DataFrame, budget: int) -> DataFrame:
    """The configuration of least loss within ``budget`` bits; ties: fewer bits, fewer hubs, smaller cap."""
    return frontier.where(F.col("b") <= budget).orderBy("uhl", "b", "hubs", "max_cluster").limit(1)


#: Labels up to which losses of flipped codes are counted in matrices, cells of such a matrix at a time, and examples whose equal cases are counted once.
MOST_DENSE, CELLS, TOGETHER = 20_000, 1 << 18, 1 << 20


def flipped_losses(y: DataFrame, coded: dict[str, DataFrame], rates: list[float], n_labels: int, n_bits: int, k: int = 2, seed: int = 0) -> DataFrame:
    """(method, rate, strict, units): wrong labels of codes whose bits are flipped, of all examples, in one pass.

    A codebook with a column cluster_id is decoded by election, in units of 1 / k (strict: all k bits, or expected), any
    other one by membership. A draw is hashed once for an example and a bit, whatever the number of codes and rates; examples
    of the same labels and the same flipped bits are decoded once, with their number.
    Label ids are dense, each label has one cluster.
    """
    held = []
    for name, cb in coded.items():
        code, clusters, own = np.zeros((n_labels, n_bits), np.float32), None, np.full(n_labels, -1)
        rows = cb.collect()
        for r in rows:
            code[r.label_id, r.bit] = 1
        if "cluster_id" in cb.columns:
            ids = {c: i for i, c in enumerate(sorted({r.cluster_id for r in rows}))}
            clusters = np.zeros((len(ids), n_bits), np.float32)
            for r in rows:
                own[r.label_id] = ids[r.cluster_id]
                clusters[own[r.label_id], r.bit] = 1
        held.append((name, code, clusters, own))
    held = y.sparkSession.sparkContext.broadcast(held)
    step, n_bytes = max(64, CELLS // max(n_labels, n_bits)), -(-n_bits // 8)

    def count(sets: list[bytes], cases: np.ndarray, times: np.ndarray, rate: float, total: dict) -> None:
        """``cases``: rows of the number of a label set and its flipped bits."""
        own_sets = [np.frombuffer(s, np.int32) for s in sets]
        for at in range(0, len(cases), step):
            part, n = cases[at : at + step], times[at : at + step]
            labels = [own_sets[i] for i in part[:, :4].copy().view(np.int32)[:, 0].tolist()]
            truth = np.zeros((len(part), n_labels), np.float32)
            truth[np.repeat(np.arange(len(part)), [*map(len, labels)]), np.concatenate(labels)] = 1
            flips = np.unpackbits(part[:, 4:], axis=1, count=n_bits).astype(bool)
            for name, code, clusters, own in held.value:
                need = code.sum(1)
                on = ((truth @ code > 0) != flips).astype(np.float32)
                hits = on @ code.T
                if clusters is None:
                    wrong = {True: np.count_nonzero(((hits == need) & (need > 0)) != (truth > 0), axis=1)}
                else:
                    score = on @ clusters.T
                    won = np.where(score.max(1) > 0, score.argmax(1), -2)
                    hits *= own == won[:, None]
                    wrong = {strict: np.abs(k * truth - got).sum(1, dtype=np.float64).astype(np.int64) for strict, got in ((False, hits), (True, (hits == k) * np.float32(k)))}
                for strict, units in wrong.items():
                    key = (name, rate, strict)
                    total[key] = total.get(key, 0) + int(units @ n)

    def settle(known: dict[bytes, int], waiting: dict[float, list[np.ndarray]], total: dict) -> None:
        for rate, keys in waiting.items():
            got = pc.value_counts(pa.FixedSizeBinaryArray.from_buffers(pa.binary(4 + n_bytes), sum(map(len, keys)), [None, pa.py_buffer(np.concatenate(keys))]))
            cases = np.frombuffer(b"".join(got.field(0).to_pylist()), np.uint8).reshape(-1, 4 + n_bytes)
            count([*known], cases, got.field(1).to_numpy(), rate, total)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict = {}
        ends = [str(b) for b in range(n_bits)]
        known: dict[bytes, int] = {}
        waiting: dict[float, list[np.ndarray]] = {r: [] for r in rates}
        n_waiting = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            sets = batch.column(1)
            offsets, labels = sets.offsets.to_numpy().astype(np.int32), np.ascontiguousarray(sets.values.to_numpy(), np.int32)
            texts = pa.Array.from_buffers(pa.binary(), len(sets), [None, pa.py_buffer(4 * offsets), pa.py_buffer(labels)]).dictionary_encode()
            number = np.array([known.setdefault(s, len(known)) for s in texts.dictionary.to_pylist()], np.int32)[texts.indices.to_numpy()]
            draws = draws_local(f"flip:{seed}", batch.column(0), ends)
            for rate in rates:
                waiting[rate].append(np.concatenate([number[:, None].view(np.uint8), np.packbits(draws < rate * 2.0**32, axis=1)], 1))
            n_waiting += batch.num_rows
            if n_waiting >= TOGETHER:
                settle(known, waiting, total)
                known, waiting, n_waiting = {}, {r: [] for r in rates}, 0
        if n_waiting:
            settle(known, waiting, total)
        if total:
            cols = [*zip(*total, strict=True), total.values()]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, (pa.string(), pa.float64(), pa.bool_(), pa.int64()), strict=True)], names=["method", "rate", "strict", "units"])

    # few bytes, much work: a number of partitions of its own keeps them from being joined into one
    parts = int(y.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sets = labelsets.packed(y.repartition(parts, "ex_id")).select(F.col("ex_id").cast("string").alias("ex_id"), "y")
    return sets.mapInArrow(run, "method string, rate double, strict boolean, units long").groupBy("method", "rate", "strict").agg(F.sum("units").alias("units"))


def choose_k(y: DataFrame, dim: DataFrame, n_bits: int, ks: list[int], rate: float, n: int, n_labels: int, seed: int = 0) -> DataFrame:
    """(k, wrong, hl) of the random code for every K, on bits flipped at ``rate``; the least is the choice."""
    if n_labels > MOST_DENSE:
        return _choose_k_by_joins(y, dim, n_bits, ks, rate, n, n_labels, seed)
    coded = {str(k): codes.random_hash(dim, n_bits, k, seed).select("label_id", "bit") for k in ks}
    got = flipped_losses(y, coded, [rate], n_labels, n_bits, seed=seed).select(F.col("method").cast("int").alias("k"), "units")
    all_ = y.sparkSession.createDataFrame([(k,) for k in ks], "k int").join(got, "k", "left").select("k", F.coalesce("units", F.lit(0)).alias("wrong"))
    return all_.select("k", "wrong", F.round(100.0 * F.col("wrong") / (n * n_labels), 6).alias("hl"))


def _choose_k_by_joins(y: DataFrame, dim: DataFrame, n_bits: int, ks: list[int], rate: float, n: int, n_labels: int, seed: int = 0) -> DataFrame:
    """As ``choose_k``, for any number of labels."""
    out = []
    for k in ks:
        cb = codes.random_hash(dim, n_bits, k, seed)
        p = decode.flipped(codes.encode(y, cb), n_bits, rate, seed)
        got = decode.membership(p, cb).select("ex_id", "label_id", F.lit(1).alias("g"))
        t = y.select("ex_id", "label_id", F.lit(1).alias("t"))
        wrong = t.join(got, ["ex_id", "label_id"], "full").agg(F.count_if(F.col("t").isNull() | F.col("g").isNull()).alias("wrong"))
        out.append(wrong.select(F.lit(k).alias("k"), "wrong", F.round(100.0 * F.col("wrong") / (n * n_labels), 6).alias("hl")))
    return reduce(DataFrame.unionByName, out)


def choose_size(ranked: DataFrame, y: DataFrame, sizes: list[int], n: int, n_labels: int) -> DataFrame:
    """(s, wrong, hl) of keeping the first s labels of a ranked decoding (ex_id, label_id, place)."""
    t = y.select("ex_id", "label_id", F.lit(1).alias("t"))
    true = y.agg(F.count("*").alias("true"))
    j = ranked.join(t, ["ex_id", "label_id"], "left")
    grid = j.select(F.explode(F.array(*map(F.lit, sizes))).alias("s"), "place", "t").where("place <= s")
    g = grid.groupBy("s").agg(F.count_if(F.col("t").isNull()).alias("fp"), F.count_if(F.col("t").isNotNull()).alias("tp")).crossJoin(F.broadcast(true))
    return g.select("s", (F.col("fp") + F.col("true") - F.col("tp")).alias("wrong")).select("s", "wrong", F.round(100.0 * F.col("wrong") / (n * n_labels), 6).alias("hl"))


def reg_per_bit(train: DataFrame, valid: DataFrame, n_bits: int, dims: int, grid: tuple[float, ...] = REG_GRID, steps: int = 150) -> tuple[np.ndarray, np.ndarray]:
    """(reg of each bit, its weights): the grid value of least validation log loss. All values are fitted in the same passes."""
    from .learners import _added, _blocks, _chunked, fit_path, pack_rows

    fits = fit_path(train, n_bits, dims, grid, steps)
    held = train.sparkSession.sparkContext.broadcast(fits)

    def losses(batches):
        total = np.zeros((len(grid), n_bits))
        for x, t in _blocks(batches, dims, range(n_bits)):
            for g, w in enumerate(held.value):
                z = np.clip(x @ w, -30, 30)
                total[g] += (np.log1p(np.exp(z)) - t * z).sum(0)
        yield _chunked(total)

    table = _added(pack_rows(valid).mapInArrow(losses, "chunk int, m binary"), len(grid) * n_bits)
    best = table.reshape(len(grid), n_bits).argmin(0) if len(table) else np.zeros(n_bits, int)
    return np.array(grid)[best], np.stack([fits[g][:, b] for b, g in enumerate(best)], axis=1)

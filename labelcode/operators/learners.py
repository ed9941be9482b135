"""One L2 logistic classifier per bit, all bits in the same passes over the data; ridge regression.

Objective per bit: mean log loss + reg / 2 * |w|^2, bias free of penalty, bit on where p > 0.5.
Weights W are (i, bit) matrices with the bias as the last row; on disk (bit, i, w) with i = -1 for the bias.

Every step sums the gradient over all partitions, so the fit is that of the whole data however it is
partitioned. A pass streams packed blocks of rows; what is shuffled is model-sized. Steps are accelerated, under a
curvature bound of the logistic loss: the Gram matrix of the features over 4 where they are few, else its
largest row. Values of a regularisation grid are more columns of the same passes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.store import written

#: Rows of the weight matrix that travel as one message, and rows of a packed block.
CHUNK, BLOCK_ROWS = 4096, 1024
#: Weights (features x columns) that a worker holds at once; more columns are fitted block after block.
HELD_WEIGHTS = 64_000_000
#: Cells of partial sums that the driver adds up itself (8 bytes each).
HELD_SUMS = 4_000_000
#: Features up to which their Gram matrix bounds the curvature.
GRAM_DIMS = 2048
_PACKED = "n int, at binary, i binary, v binary, bit_at binary, bits binary"


def cells_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row bounds, i, v) of a column of features; a null row has no cell."""
    bounds = np.concatenate([[0], np.cumsum(np.array(column.value_lengths().fill_null(0)))]).astype(np.int64)
    flat = column.flatten()
    return bounds, np.asarray(flat.field("i")).astype(np.int32), np.asarray(flat.field("v")).astype(np.float32)


def dense_rows(bounds: np.ndarray, i: np.ndarray, v: np.ndarray, dims: int) -> np.ndarray:
    """(rows, dims + 1) with the bias last; entries of one feature add up."""
    n = len(bounds) - 1
    x = np.bincount(np.repeat(np.arange(n), np.diff(bounds)) * (dims + 1) + i, v, n * (dims + 1)).reshape(n, dims + 1).astype(np.float32)
    x[:, dims] = 1
    return x


def pack_rows(xy: DataFrame) -> DataFrame:
    """Rows (features, bits) as blocks of plain arrays, in a written table: every pass reads them without parsing rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, BLOCK_ROWS):
                part = batch.slice(a, BLOCK_ROWS)
                bounds, i, v = cells_of(part.column(0))
                on = part.column(1)
                bit_at = np.concatenate([[0], np.cumsum(np.array(on.value_lengths().fill_null(0)))]).astype(np.int64)
                cells = [bounds.tobytes(), i.tobytes(), v.tobytes(), bit_at.tobytes(), np.asarray(on.flatten()).astype(np.int32).tobytes()]
                yield pa.RecordBatch.from_arrays([pa.array([part.num_rows], pa.int32()), *[pa.array([c], pa.binary()) for c in cells]], names=[c.split()[0] for c in _PACKED.split(", ")])

    return written(xy.select("features", "bits").mapInArrow(run, _PACKED))


def _blocks(batches: Iterator[pa.RecordBatch], dims: int, bits: range) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(features, targets of ``bits``) of each packed block."""
    for batch in batches:
        for n, at, i, v, bit_at, on in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            x = dense_rows(np.frombuffer(at, np.int64), np.frombuffer(i, np.int32), np.frombuffer(v, np.float32), dims)
            t = np.zeros((n, len(bits)), np.float32)
            rows, cols = np.repeat(np.arange(n), np.diff(np.frombuffer(bit_at, np.int64))), np.frombuffer(on, np.int32)
            own = (cols >= bits.start) & (cols < bits.stop)
            t[rows[own], cols[own] - bits.start] = 1
            yield x, t


def _added(parts: DataFrame, size: int) -> np.ndarray:
    """Sums matrices of ``size`` cells that come as chunks (chunk, m) of float64 rows, one matrix for each partition at most.

    Small ones go straight to the driver; beyond HELD_SUMS cells in all they are added chunk by chunk in parallel.
    """

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        total = np.sum([np.frombuffer(x) for x in pdf["m"]], axis=0)
        return pd.DataFrame({"chunk": [pdf["chunk"].iloc[0]], "m": [total.tobytes()]})

    if size * parts.rdd.getNumPartitions() > HELD_SUMS:
        parts = parts.groupBy("chunk").applyInPandas(add, "chunk int, m binary")
    held: dict[int, np.ndarray] = {}
    for r in parts.collect():
        m = np.frombuffer(r.m)
        held[r.chunk] = held[r.chunk] + m if r.chunk in held else m
    return np.concatenate([np.zeros(0), *[held[k] for k in sorted(held)]])


def _chunked(m: np.ndarray) -> pa.RecordBatch:
    starts = range(0, len(m), CHUNK)
    return pa.RecordBatch.from_arrays([pa.array(range(len(starts)), pa.int32()), pa.array([m[a : a + CHUNK].astype(np.float64).tobytes() for a in starts], pa.binary())], names=["chunk", "m"])


def _gradient(packed: DataFrame, w: np.ndarray, dims: int, bits: range, copies: int) -> np.ndarray:
    """Summed gradient of the log loss at ``w``, whose columns are ``copies`` of the bits. One pass."""
    held = packed.sparkSession.sparkContext.broadcast(w)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = None
        for x, t in _blocks(batches, dims, bits):
            err = 1 / (1 + np.exp(-np.clip(x @ held.value, -60, 60))) - np.tile(t, (1, copies))
            g = x.T.astype(np.float64) @ err if g is None else g + x.T @ err
        if g is not None:
            yield _chunked(g)

    g = _added(packed.mapInArrow(run, "chunk int, m binary"), w.size)
    held.unpersist()
    return g.reshape(w.shape) if len(g) else np.zeros(w.shape)


def fit_path(xy: DataFrame, n_bits: int, dims: int, grid: tuple[float, ...], steps: int = 150, tolerance: float = 1e-6) -> np.ndarray:
    """Weights (grid value, dims + 1, bit). ``xy`` is (features, bits); stops when no gradient is above ``tolerance``.

    Bits that are never or always on in the data become constants, as do all bits without data.
    """
    packed = pack_rows(xy)
    total = packed.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first().n
    out = np.zeros((len(grid), dims + 1, n_bits), np.float32)
    out[:, dims] = -30.0
    if not total:
        return out
    few = dims <= GRAM_DIMS
    if few:
        values, vectors = np.linalg.eigh(_sums(packed, dims, few))
        curve = np.maximum(values, 0) / (4 * total)
    else:
        curve = 0.25 * float(_sums(packed, dims, few).max())
    per = max(1, HELD_WEIGHTS // ((dims + 1) * len(grid)))
    for first in range(0, n_bits, per):
        bits = range(first, min(first + per, n_bits))
        b = len(bits)
        regs = np.repeat(np.asarray(grid, float), b)
        penal = np.vstack([np.repeat(regs[None, :], dims, 0), np.zeros((1, len(regs)))])
        if few:
            bound = curve[:, None] + np.maximum(regs[None, :], 1e-12)
            back = lambda g, bound=bound: vectors @ ((vectors.T @ g) / bound)
        else:
            back = lambda g, regs=regs: g / (curve + regs[None, :])
        count = _gradient(packed, np.zeros((dims + 1, b), np.float32), dims, bits, 1)[dims]  # half the rows less those that are on
        share = np.tile(np.clip(0.5 - count / total, 0, 1), len(grid))
        flat = (share * total < 0.5) | ((1 - share) * total < 0.5)
        w = np.zeros((dims + 1, len(regs)))
        w[dims] = np.log(np.clip(share, 1e-9, 1 - 1e-9) / (1 - np.clip(share, 1e-9, 1 - 1e-9)))
        look, mom = w.copy(), np.ones(len(regs))
        for _ in range(steps if not flat.all() else 0):
            g = _gradient(packed, look.astype(np.float32), dims, bits, len(grid)) / total + penal * look
            if np.abs(g[:, ~flat]).max() < tolerance:
                w = look
                break
            new = look - back(g)
            mom = np.where((g * (new - w)).sum(0) > 0, 1.0, mom)  # uphill: start again
            nxt = (1 + np.sqrt(1 + 4 * mom * mom)) / 2
            look, w, mom = new + (mom - 1) / nxt * (new - w), new, nxt
        w[:, flat] = 0
        w[dims, flat] = np.where(share[flat] > 0.5, 30.0, -30.0)
        out[:, :, bits.start : bits.stop] = w.reshape(dims + 1, len(grid), b).transpose(1, 0, 2)
    return out


def _sums(packed: DataFrame, dims: int, gram: bool) -> np.ndarray:
    """The Gram matrix of the features with bias, or the squared length of the longest row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for x, _ in _blocks(batches, dims, range(0, 0)):
            part = x.T.astype(np.float64) @ x if gram else np.array([[(x.astype(np.float64) ** 2).sum(1).max()]])
            total = part if total is None else total + part if gram else np.maximum(total, part)
        if total is not None:
            yield _chunked(total)

    parts = packed.mapInArrow(run, "chunk int, m binary")
    if gram:
        return _added(parts, (dims + 1) ** 2).reshape(dims + 1, dims + 1)
    return np.array([np.frombuffer(r.m)[0] for r in parts.collect()])


def logistic_bits(xy: DataFrame, n_bits: int, dims: int, reg: float = 1e-3, steps: int = 150, tolerance: float = 1e-6) -> np.ndarray:
    """W of shape (dims + 1, n_bits) for one value of the penalty."""
    return fit_path(xy, n_bits, dims, (reg,), steps, tolerance)[0]


def predict_bits(x: DataFrame, w: np.ndarray, packed: bool = False, keep_off: bool = False) -> DataFrame:
    """P (ex_id, bit, p) of bits with p > 0.5 (of all bits with ``keep_off``), or (ex_id, posteriors) with all p.

    Arrow batches, weights broadcast; columns beyond HELD_WEIGHTS are refused: ``predict_join`` has no such bound.
    """
    if w.size > HELD_WEIGHTS:
        raise ValueError("weights too large to broadcast; use predict_join")
    out = _by_rows(x, w, "posteriors", lambda z: 1 / (1 + np.exp(-np.clip(z, -60, 60))))
    if packed:
        return out
    long = out.select("ex_id", F.posexplode("posteriors").alias("bit", "p"))
    return long if keep_off else long.where("p > 0.5")


def _by_rows(x: DataFrame, w: np.ndarray, name: str, after) -> DataFrame:
    """(ex_id, array) of features times ``w``."""
    held = x.sparkSession.sparkContext.broadcast(w)
    dims, width = w.shape[0] - 1, w.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, BLOCK_ROWS):
                part = batch.slice(a, BLOCK_ROWS)
                z = after(dense_rows(*cells_of(part.column(1)), dims).astype(np.float64) @ held.value).astype(np.float64)
                rows = pa.ListArray.from_arrays(pa.array(np.arange(len(z) + 1, dtype=np.int32) * width), pa.array(z.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0), rows], names=["ex_id", name])

    return x.select(F.col("ex_id").cast("long").alias("ex_id"), "features").mapInArrow(run, f"ex_id long, {name} array<double>")


def weights_table(spark: SparkSession, w: np.ndarray) -> DataFrame:
    i, b = np.nonzero(w)
    ids = np.where(i == w.shape[0] - 1, -1, i)
    return spark.createDataFrame(pd.DataFrame({"bit": b.astype("int32"), "i": ids.astype("int32"), "w": w[i, b].astype(float)}), "bit int, i int, w double")


def predict_join(x: DataFrame, weights: DataFrame) -> DataFrame:
    """(ex_id, bit, z): logits by joins alone, for weights too large to broadcast."""
    cells = x.select("ex_id", F.explode("features").alias("f")).select("ex_id", "f.i", "f.v")
    cells = cells.unionByName(x.select("ex_id", F.lit(-1).alias("i"), F.lit(1.0).alias("v")))
    return cells.join(weights, "i").groupBy("ex_id", "bit").agg(F.sum(F.col("v") * F.col("w")).alias("z"))


def gradient_step(cells: DataFrame, targets: DataFrame, weights: DataFrame, n: int, reg: float, rate: float) -> DataFrame:
    """One full-batch logistic step in joins: cells (ex_id, i, v) with the bias as i = -1, targets (ex_id, bit, t), weights (bit, i, w)."""
    z = cells.join(weights, "i").groupBy("ex_id", "bit").agg(F.sum(F.col("v") * F.col("w")).alias("z"))
    err = targets.join(z, ["ex_id", "bit"]).select("ex_id", "bit", (1 / (1 + F.exp(-F.col("z"))) - F.col("t")).alias("e"))
    g = err.join(cells, "ex_id").groupBy("bit", "i").agg((F.sum(F.col("e") * F.col("v")) / n).alias("g"))
    penalty = F.when(F.col("i") >= 0, reg * F.col("w")).otherwise(0.0)
    return weights.join(g, ["bit", "i"], "left").select("bit", "i", (F.col("w") - rate * (F.coalesce("g", F.lit(0.0)) + penalty)).alias("w"))


def gram(xz: DataFrame, dims: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(X'X, X'Z) with a bias column, summed over partitions; ``xz`` is (features, z array<double>)."""

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((dims + 1, dims + 1 + width))
        for batch in batches:
            for at in range(0, batch.num_rows, BLOCK_ROWS):
                rows = batch.slice(at, BLOCK_ROWS)
                x = dense_rows(*cells_of(rows.column(0)), dims).astype(np.float64)
                total += x.T @ np.concatenate([x, np.asarray(rows.column(1).flatten()).reshape(len(x), width)], 1)
        yield _chunked(total)

    both = _added(xz.select("features", "z").mapInArrow(part, "chunk int, m binary"), (dims + 1) * (dims + 1 + width)).reshape(dims + 1, dims + 1 + width)
    return both[:, : dims + 1], both[:, dims + 1 :]


def ridge(xz: DataFrame, dims: int, width: int, reg: float) -> np.ndarray:
    """(dims + 1, width): least squares with an L2 penalty, bias free."""
    return ridge_of(*gram(xz, dims, width), reg)


def ridge_of(a: np.ndarray, b: np.ndarray, reg: float) -> np.ndarray:
    """The solution from the sums of ``gram``: every value of the penalty from one pass."""
    dims = len(a) - 1
    penalty = reg * np.eye(dims + 1) * max(a[dims, dims], 1.0)
    penalty[dims, dims] = 1e-9
    return np.linalg.solve(a + penalty + 1e-9 * np.eye(dims + 1), b)


def predict_real(x: DataFrame, w: np.ndarray) -> DataFrame:
    """(ex_id, z array<double>)."""
    return _by_rows(x, w, "z", lambda z: z)

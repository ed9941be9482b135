"""Bloom filters in hash slices: every slice is built where its keys are, and sized by them.

Where a filter only spares work, it may have a bound in bytes: a filter over the bound is folded (so many neighbouring
bits joined by or) in the tasks that hold its slices, before anything reaches the driver. That
raises false positives and loses no key. A filter whose answers are results is never folded.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, mixed, written
from .slices import in_slices, slice_of, slices_streamed

BITS_PER_KEY = 8
PROBES = 3
_STEPS = [U64(0x9E3779B97F4A7C15 * (k + 1) & 0xFFFFFFFFFFFFFFFF) for k in range(PROBES)]


def _spots(keys: np.ndarray, size: np.ndarray | int, probe: int) -> np.ndarray:
    draw = mixed(keys + _STEPS[probe]) >> U64(32)
    return (draw * (size.astype(np.uint64) if isinstance(size, np.ndarray) else U64(size))) >> U64(32)


def mark_slice(keys: np.ndarray) -> np.ndarray:
    """Packed bits of the filter of one slice's distinct keys; a multiple of 64 bytes."""
    size = max(1, -(-len(keys) * BITS_PER_KEY // 512)) * 512
    on = np.zeros(size, bool)
    for probe in range(PROBES):
        on[_spots(keys, size, probe)] = True
    return np.packbits(on, bitorder="little")


@dataclass
class SlicedFilter:
    bits: np.ndarray  # packed, slice after slice
    start: np.ndarray  # of each slice, in bits as they are held
    size: np.ndarray  # of each slice, in bits before folding
    fold: int  # neighbouring bits joined in one
    n_slices: int

    @staticmethod
    def of(parts: list[tuple[int, bytes]], n_slices: int) -> "SlicedFilter":
        """Takes (slice, packed bits) as they were marked; a slice without keys may be missing."""
        return SlicedFilter.folded([(s, 8 * len(b), b) for s, b in parts], n_slices, 1)

    @staticmethod
    def folded(parts: list[tuple[int, int, bytes]], n_slices: int, fold: int) -> "SlicedFilter":
        """Takes (slice, bits before folding, packed bits after)."""
        size, start, at = np.zeros(n_slices, np.int64), np.zeros(n_slices, np.int64), 0
        for s, n, b in parts:
            size[s], start[s] = n, at
            at += 8 * len(b)
        return SlicedFilter(np.frombuffer(b"".join(b for _, _, b in parts), np.uint8), start, size, fold, n_slices)

    def has(self, keys: np.ndarray) -> np.ndarray:
        """For each key whether it may be in the filter; never False for a key that is."""
        at = slice_of(keys, self.n_slices).astype(np.int64)
        live = np.flatnonzero(self.size[at] > 0)
        for probe in range(PROBES):
            if not len(live):
                break
            s = at[live]
            spot = self.start[s] + _spots(keys[live], self.size[s], probe).astype(np.int64) // self.fold
            live = live[(self.bits[spot >> 3] >> (spot & 7).astype(np.uint8)) & 1 == 1]
        out = np.zeros(len(keys), bool)
        out[live] = True
        return out


def fold_bits(packed: bytes, fold: int) -> bytes:
    """Every ``fold`` neighbouring bits as one."""
    on = np.flatnonzero(np.unpackbits(np.frombuffer(packed, np.uint8), bitorder="little"))
    out = np.zeros(-(-8 * len(packed) // fold), bool)
    out[on // fold] = True
    return np.packbits(out, bitorder="little").tobytes()


def bounded_filter(parts: DataFrame, n_slices: int, most_bytes: int) -> SlicedFilter:
    """The filter of written ``parts`` (slice, bits), folded where its slices are until about ``most_bytes`` in all reach the driver."""
    total = parts.agg(F.coalesce(F.sum(F.octet_length("bits")), F.lit(0)).alias("n")).first().n
    fold = max(1, -(-total // most_bytes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            bits = b.column(1).to_pylist()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([8 * len(x) for x in bits], pa.int64()), pa.array([fold_bits(x, fold) if fold > 1 else x for x in bits], pa.binary())], names=["slice", "size", "bits"])

    held = parts.select("slice", "bits").mapInArrow(run, "slice int, size long, bits binary")
    return SlicedFilter.folded([(r.slice, r["size"], bytes(r.bits)) for r in held.toLocalIterator()], n_slices, fold)


def filter_of(hashes: DataFrame, most_bytes: int) -> SlicedFilter:
    """The filter of a column of 64-bit hashes (signed longs), bounded."""
    n_slices = int(hashes.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield in_slices(*np.unique(b.column(0).to_numpy().view(np.uint64), return_counts=True), n_slices, 0)

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for s, _, keys, _ in slices_streamed(batches):
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([mark_slice(np.unique(keys)).tobytes()], pa.binary())], names=["slice", "bits"])

    packed = hashes.mapInArrow(pack, "slice int, kind int, keys binary, counts binary")
    parts = written(packed.repartition(n_slices, "slice").sortWithinPartitions("slice", "kind").mapInArrow(mark, "slice int, bits binary"))
    return bounded_filter(parts, n_slices, most_bytes)

"""Hash slices: counts of 64-bit keys travel as packed arrays, one row per slice, not one row per key."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from .common import U64


def slice_of(keys: np.ndarray, n_slices: int) -> np.ndarray:
    return ((keys >> U64(32)) * U64(n_slices)) >> U64(32)


def slice_bounds(ordered: np.ndarray, n_slices: int) -> np.ndarray:
    """Where each slice starts among keys in ascending order."""
    return np.searchsorted(slice_of(ordered, n_slices), np.arange(n_slices + 1, dtype=np.uint64))


def in_slices(keys: np.ndarray, counts: np.ndarray, n_slices: int, kind: int) -> pa.RecordBatch:
    """Ascending keys and their counts, a row for each slice that has any."""
    cut = slice_bounds(keys, n_slices)
    own = [s for s in range(n_slices) if cut[s] < cut[s + 1]]
    counts = counts.astype(np.uint32)
    return pa.RecordBatch.from_arrays(
        [
            pa.array(own, pa.int32()), pa.array([kind] * len(own), pa.int32()),
            pa.array([keys[cut[s] : cut[s + 1]].tobytes() for s in own], pa.binary()),
            pa.array([counts[cut[s] : cut[s + 1]].tobytes() for s in own], pa.binary()),
        ],
        names=["slice", "kind", "keys", "counts"],
    )


def merge_counts(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sums the counts of equal keys; keys come out in order."""
    order = np.argsort(keys, kind="stable")
    keys, counts = keys[order], counts[order].astype(np.int64)
    if not len(keys):
        return keys, counts
    new = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[new], np.add.reduceat(counts, new)


def slices_streamed(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(slice, kind, keys, counts) of rows sorted by slice and kind, gathered over batches."""
    now, keys, counts = None, [], []

    def close():
        return *now, np.concatenate([np.frombuffer(k, np.uint64) for k in keys]), np.concatenate([np.frombuffer(c, np.uint32) for c in counts])

    for batch in batches:
        for s, kind, k, c in zip(*[x.to_pylist() for x in batch.columns], strict=True):
            if (s, kind) != now:
                if now is not None:
                    yield close()
                now, keys, counts = (s, kind), [], []
            keys.append(k)
            counts.append(c)
    if now is not None:
        yield close()

"""What the text operators share: scratch tables, Arrow row mapping, word hashing.

Semantics that hold for every operator here:

* a null text is an empty text, a null ``doc_id`` is an id of its own (its text form is ``''``);
* rows are never merged or dropped because their ``doc_id`` repeats;
* a result column replaces an input column of the same name (names compare without case).
"""

from __future__ import annotations

import contextlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources import store
from ..sources.store import scratch_dir  # noqa: F401  shared by the operators

#: Whitespace of every word rule here: space, tab, line feed, vertical tab, form feed, return.
SPACES = b" \t\n\x0b\x0c\r"
WORD_BREAK = r"[\x20\x09-\x0D]+"
U64 = np.uint64


#: Bytes of an Arrow batch in passes over texts: a worker and its executor each hold a few.
BATCH_BYTES = 8 << 20


@contextlib.contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Batches of at most BATCH_BYTES (or one row) in what is run inside; the session's own setting comes back."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key, None)
    spark.conf.set(key, str(BATCH_BYTES))
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(key)
        else:
            spark.conf.set(key, before)


def written(df: DataFrame) -> DataFrame:
    """``df`` as a table in the shared folder, made in small batches."""
    with small_batches(df.sparkSession):
        return store.written(df)


def fresh(df: DataFrame, name: str) -> str:
    """``name``, lengthened until no column of ``df`` has it (names compare without case)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def without(df: DataFrame, names: list[str]) -> DataFrame:
    """``df`` less the columns that a result is about to replace."""
    taken = {n.lower() for n in names}
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c.lower() not in taken])


def with_results(df: DataFrame, results: dict[str, Column]) -> DataFrame:
    """Input columns, then results, which win over an input column of the same name."""
    taken = {n.lower() for n in results}
    kept = [F.col(f"`{c}`") for c in df.columns if c.lower() not in taken]
    return df.select(*kept, *[c.alias(n) for n, c in results.items()])


def id_crc(doc_id: Column) -> Column:
    """crc32 of the id as text; a null id counts as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")))


def append_by_arrow(df: DataFrame, ddl: str, make: Callable[[], Callable[[pa.RecordBatch], list]], needs: list[str] | None = None) -> DataFrame:
    """Adds columns that a Python function computes from whole Arrow batches, with no shuffle.

    ``make()`` runs once in a task and returns a function from a batch to the new arrays. With
    ``needs`` only those columns go to Python and come back.
    """
    fields = T._parse_datatype_string(ddl)
    base = df if needs is None else df.select(*needs)
    base = without(base, [f.name for f in fields]) if needs is None else base
    names = [f.name for f in fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            made = work(batch)
            yield pa.RecordBatch.from_arrays([*batch.columns, *made], names=[*batch.schema.names, *names])

    return base.mapInArrow(run, T.StructType([*base.schema.fields, *fields.fields]))


def text_blocks(column: pa.Array, most: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cuts a text column into runs of rows of about ``most`` bytes; a longer text is a run of its own.

    Yields first row, end row, the bytes and the rows' offsets in them. Nulls have no bytes.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64) if n else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        end = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1)
        yield at, end, data[offsets[at] : offsets[end]], offsets[at : end + 1] - offsets[at]
        at = end


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on unsigned 64-bit values."""
    x = x ^ (x >> U64(32))
    x = x * U64(0xD6E8FEB86659FD93)
    x = x ^ (x >> U64(29))
    x = x * U64(0xA0761D6478BD642F)
    return x ^ (x >> U64(32))


def words_of(word_bytes: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words, and for each text the index of its first word (one more at the end)."""
    marks = np.zeros(len(data) + 2, bool)
    np.take(word_bytes, data, out=marks[1:-1])
    starts = np.flatnonzero(marks[1:-1] & ~marks[:-2])
    ends = np.flatnonzero(marks[1:-1] & ~marks[2:]) + 1
    inner = np.unique(offsets[1:-1])
    inner = inner[(inner > 0) & (inner < len(data))]
    torn = inner[marks[inner] & marks[inner + 1]] if len(inner) else inner
    if len(torn):  # two texts meet inside a run
        starts, ends = np.sort(np.concatenate([starts, torn])), np.sort(np.concatenate([ends, torn]))
    return starts, ends, np.searchsorted(starts, offsets)


class WordHasher:
    """Finds the words of a block of texts and hashes each to 64 bits, all by array operations.

    A word is a maximal run of bytes that ``word_bytes`` marks, within one text. A-Z count as
    a-z. The hash is a polynomial over random byte values, taken as a difference of prefix
    sums, so its cost does not depend on the number of words. Sums run over REACH bytes at a time
    (a longer word is summed in parts), so a text of any length needs arrays of that size alone.
    """

    REACH = 1 << 20

    def __init__(self, word_bytes: np.ndarray, seed: int = 20):
        self.marks = word_bytes.astype(bool)
        rng = np.random.default_rng(seed)
        self.value = rng.integers(1, 1 << 63, 256, dtype=np.uint64) | U64(1)
        for upper in range(65, 91):
            self.value[upper] = self.value[upper + 32]
        self.base = int(rng.integers(1 << 40, 1 << 62)) | 1

        def powers(b: int) -> np.ndarray:
            out = np.ones(self.REACH + 1, np.uint64)
            out[1:] = U64(b)
            return np.cumprod(out)

        self.up, self.down = powers(self.base), powers(pow(self.base, -1, 1 << 64))

    def words(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return words_of(self.marks, data, offsets)

    def hashes(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Of words in order."""
        out, at = np.zeros(len(starts), np.uint64), 0
        while at < len(starts):
            begin = int(starts[at])
            end = max(at + 1, int(np.searchsorted(ends, begin + self.REACH, "right")))
            part = data[begin : int(ends[end - 1])]
            if len(part) > self.REACH:  # one word
                pieces = [(k, part[k : k + self.REACH]) for k in range(0, len(part), self.REACH)]
                sums = (int((self.value[x] * self.up[: len(x)]).sum(dtype=np.uint64)) * pow(self.base, k, 1 << 64) for k, x in pieces)
                out[at] = sum(sums) % (1 << 64)
            else:
                total = np.zeros(len(part) + 1, np.uint64)
                np.cumsum(self.value[part] * self.up[: len(part)], out=total[1:])
                s, e = starts[at:end] - begin, ends[at:end] - begin
                out[at:end] = (total[e] - total[s]) * self.down[s]
            at = end
        return mixed(out)


def by_spaces() -> np.ndarray:
    """Word bytes of the rule ``[^\\x20\\x09-\\x0D]+``."""
    marks = np.ones(256, bool)
    marks[list(SPACES)] = False
    return marks


def by_letters() -> np.ndarray:
    """Word bytes of the rule ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+`` after lower-casing A-Z."""
    marks = np.zeros(256, bool)
    marks[48:58] = marks[65:91] = marks[97:123] = True
    marks[128:] = True
    return marks

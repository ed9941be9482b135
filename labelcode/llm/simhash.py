"""SimHash near-duplicates: fingerprints, exact radius search in tiles, linked groups.

A fingerprint has a bit where more than half of the hashes of the text's shingles have it. All
pairs within the radius are found exactly: fingerprints at most r bits apart agree in one of
r + 1 bands, so they meet in a bucket of that band. A bucket's distinct fingerprints, sorted by
population count, are cut into tiles; tile pairs whose population counts differ beyond the
radius are skipped; the rest are compared by exclusive-or and bit counts. Bucket width follows
the number of fingerprints, so work stays near-linear; a large bucket becomes many tile pairs in
many tasks. Each compared pair of tiles returns a spanning forest of its links, not all pairs.

Groups are the connected components of the links, by star contraction over written tables;
nothing but counts reaches the driver. Copies share a fingerprint and are one node.

Edge cases: null, empty or blank text has fingerprint 0 and links like any other; fewer words than a
shingle make one shingle; null ids never name a group unless it has no other; an empty table
gives an empty table; result columns replace input columns.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .bloom import filter_of
from .common import append_by_arrow, written

SEED = 42
TILE = 1024
#: Rows of a tile compared at once with the whole of another.
STRIP = 64
#: Distinct fingerprints aimed at in a bucket.
BUCKET = 2048
#: Bytes of the filter of rows that are looked at twice.
FILTER_BYTES = 64 << 20
_SLICE = 1 << 16


def fingerprint(data: bytes, span: int = 3) -> int:
    """Of a text's UTF-8 bytes."""
    words = data.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= span:
        hashes = np.array([xxhash.xxh64_intdigest(joined, SEED)], np.uint64)
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        starts = np.concatenate([[0], ends[:-span]]).tolist()
        digest = xxhash.xxh64_intdigest
        hashes = np.array([digest(joined[a:b], SEED) for a, b in zip(starts, (ends[span - 1 :] - 1).tolist(), strict=True)], np.uint64)
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), _SLICE):
        part = hashes[at : at + _SLICE]
        ones += np.unpackbits(part.view(np.uint8), bitorder="little").reshape(-1, 64).sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, keep_columns: bool = False) -> DataFrame:
    """Adds ``fp``, the fingerprint as a signed long."""

    def make():
        def work(batch: pa.RecordBatch) -> list:
            texts = batch.column(batch.schema.get_field_index("text")).cast(pa.large_binary())
            made = np.array([fingerprint(t.as_buffer().to_pybytes() if t.is_valid else b"") for t in texts], np.uint64)
            return [pa.array(made.view(np.int64))]

        return work

    if keep_columns:
        return append_by_arrow(docs, "fp long", make)
    return append_by_arrow(docs, "fp long", make, ["doc_id", "text"]).select("doc_id", "fp")


def bands(radius: int) -> list[tuple[int, int]]:
    """(shift, bits) of radius + 1 bands that part 64 bits."""
    cuts = [round(64 * i / (radius + 1)) for i in range(radius + 2)]
    return [(a, b - a) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def tiles_of(nodes: DataFrame, n_nodes: int, radius: int) -> DataFrame:
    """(bucket, tile, low, high, fps): each bucket's fingerprints in order of population count, in tiles."""
    bits = max(0, math.ceil(math.log2(max(1, n_nodes) / BUCKET)))
    keyed = []
    for k, (shift, width) in enumerate(bands(radius)):
        use = min(bits, width)
        value = F.shiftrightunsigned("fp", shift).bitwiseAND((1 << use) - 1)
        keyed.append(F.shiftleft(F.lit(k).cast("long"), 60) + value)
    spread = nodes.select("fp", F.bit_count("fp").alias("ones"), F.explode(F.array(*keyed)).alias("bucket"))
    order = Window.partitionBy("bucket").orderBy("ones", "fp")
    numbered = spread.withColumn("tile", F.floor((F.row_number().over(order) - 1) / TILE).cast("int"))
    return numbered.groupBy("bucket", "tile").agg(F.min("ones").alias("low"), F.max("ones").alias("high"), F.collect_list("fp").alias("fps"))


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect what the links a-b connect among 0 .. n - 1: each to the least of its group."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    own = np.flatnonzero(root != np.arange(n))
    return own, root[own]


def _linked(u: np.ndarray, v: np.ndarray, same: bool, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """A forest of the links between two tiles, in places of u then v. STRIP rows are compared at once, so a dense group never lists its pairs."""
    shift = 0 if same else len(u)
    a = b = np.zeros(0, np.int64)
    for at in range(0, len(u), STRIP):
        i, j = np.nonzero(np.bitwise_count(u[at : at + STRIP, None] ^ v[None, :]) <= radius)
        i += at
        if same:
            i, j = i[i < j], j[i < j]
        if len(i):
            a, b = _forest(len(u) + shift, np.concatenate([a, i]), np.concatenate([b, j + shift]))
    return a, b


def _compare(radius: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x, y, one in zip(batch.column(0), batch.column(1), batch.column(2).to_pylist(), strict=True):
                u, v = (t.values.to_numpy().view(np.uint64) for t in (x, y))
                a, b = _linked(u, v, one, radius)
                if len(a):
                    nodes = (u if one else np.concatenate([u, v])).view(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(nodes[a]), pa.array(nodes[b])], names=["a", "b"])

    return run


def links(nodes: DataFrame, n_nodes: int, radius: int = 2) -> DataFrame:
    """(a, b): a forest whose components are those of all pairs within ``radius``.

    Pairs of tiles are listed by their bounds alone; then the tiles join by bucket and number, and pairs are
    dealt out one by one, so the pairs of a hot bucket spread over all tasks.
    """
    tiles = written(tiles_of(nodes, n_nodes, radius))
    left = tiles.select("bucket", F.col("tile").alias("ta"), F.col("high").alias("ha"))
    right = tiles.select("bucket", F.col("tile").alias("tb"), F.col("low").alias("lb"))
    pairs = left.join(right, "bucket").where("ta <= tb").where(F.col("lb") - F.col("ha") <= radius).select("bucket", "ta", "tb")
    first = tiles.select("bucket", F.col("tile").alias("ta"), F.col("fps").alias("x"))
    second = tiles.select("bucket", F.col("tile").alias("tb"), F.col("fps").alias("y"))
    near = pairs.join(first, ["bucket", "ta"]).join(second, ["bucket", "tb"])
    dealt = near.repartition(F.xxhash64("bucket", "ta", "tb"))
    return dealt.select("x", "y", (F.col("ta") == F.col("tb")).alias("same")).mapInArrow(_compare(radius), "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` but the roots themselves; root is the least node reachable.

    Star contraction: neighbours above a node are tied to the least around it, then those
    below; a fixed point after a few rounds (logarithmic). Every round is a written table.
    """
    now = written(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    state = lambda e: e.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first()
    before = state(now)
    while before[0]:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        now = written(small.unionByName(least.select("a", F.col("m").alias("b"))).distinct())
        after = state(now)
        if after == before:
            break
        before = after
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def groups(printed: DataFrame, radius: int = 2, name: Column | None = None) -> DataFrame:
    """(fp, component_id) for every fingerprint of ``printed`` (doc_id, fp), which should be cheap to read again.

    A component is called by the least ``name`` of its rows, their ids if none is given.
    """
    nodes = written(printed.groupBy("fp").agg(F.min(F.col("doc_id") if name is None else name).alias("first_id")))
    tied = components(links(nodes, nodes.count(), radius))
    rooted = nodes.join(tied, F.col("fp") == F.col("node"), "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    named = rooted.groupBy("root").agg(F.min("first_id").alias("component_id"))
    return rooted.join(named, "root").select("fp", "component_id")


def near_duplicates(docs: DataFrame, radius: int = 2) -> DataFrame:
    """doc_id, fingerprint (hex), component_id: one row per document. Texts are read once and not shuffled."""
    printed = written(fingerprints(docs))
    named = groups(printed, radius)
    return printed.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


#: Null-free columns that tell rows apart: the id and 96 bits of the text. Only whole copies share them.
_ROW_KEY = ["no_id", "id", "text_a", "text_b"]


def _row_key() -> list[Column]:
    own = [F.col("doc_id").isNull(), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.xxhash64("text"), F.hash("text")]
    return [c.alias(n) for n, c in zip(_ROW_KEY, own, strict=True)]


def _sifted(docs: DataFrame, held, maybe: bool) -> DataFrame:
    """(row, row key) of rows whose key's hash may be in the broadcast filter, or those whose is surely not.

    A row travels as one column, so that no name of its columns can clash with those here.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = held.value.has(b.column(b.num_columns - 1).to_numpy().view(np.uint64))
            yield pa.RecordBatch.from_arrays(b.columns[:-1], names=b.schema.names[:-1]).filter(pa.array(own == maybe))

    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), *_row_key())
    hashed = keyed.select("*", F.xxhash64(*_ROW_KEY).alias("key_hash"))
    return hashed.mapInArrow(run, keyed.schema)


def keep_one(docs: DataFrame, radius: int = 2) -> DataFrame:
    """One row of each group of near copies, whole: that of the least id (null comes last), then of the least text hash.

    Ids may be null or repeat; rows of different groups never stand in for each other. Of rows alike in id and
    text one stays. Rows to look at twice (dropped, or whole copies) go into a Bloom filter of bounded size. Rows
    surely not in it stay where they are; only the others are shuffled to the exact list, which decides.
    Whole copies are merged before the shuffle, so they do not meet in one task.
    """
    narrow = fingerprints(docs.select("doc_id", "text"), keep_columns=True)
    printed = written(narrow.select("doc_id", "fp", *_row_key()))
    chosen = groups(printed, radius, F.struct("no_id", "doc_id", "id", "text_a", "text_b")).select("component_id.*").select(*_ROW_KEY).distinct()
    tally = printed.groupBy(*_ROW_KEY).agg(F.count("*").alias("n"))
    listed = tally.join(chosen.withColumn("stays", F.lit(True)), _ROW_KEY, "left").withColumn("stays", F.coalesce("stays", F.lit(False)))
    listed = written(listed.where("n > 1 or not stays").select(*_ROW_KEY, "stays"))
    held = docs.sparkSession.sparkContext.broadcast(filter_of(listed.select(F.xxhash64(*_ROW_KEY)), FILTER_BYTES))
    looked = _sifted(docs, held, True)
    others = [F.col("row").getField(c) for c in docs.columns if c.lower() != "text"]
    single = looked.groupBy(*_ROW_KEY).agg(F.min_by("row", F.to_json(F.struct(*[c.alias(f"c{k}") for k, c in enumerate(others)]))).alias("row"))
    again = single.join(listed, _ROW_KEY, "left").where("stays is null or stays").select("row.*")
    return _sifted(docs, held, False).select("row.*").unionByName(again)

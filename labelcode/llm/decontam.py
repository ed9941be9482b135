"""Benchmark decontamination by a prefix-filtered containment join.

A window is 13 consecutive item words (a shorter item is one window). A document is hit where all
words of a window occur in order. Because containment must be whole, the necessary prefix of
a window is one word: its rarest, by counts over all documents. A document position joins a
window only through that word; the word's place in the window and the document's length bound
the match (start >= 0, end <= words); survivors are verified word hash by word hash and then
byte by byte.

The benchmark is the stated query set. One pass over the documents counts the words of all its items.
Its windows go to the workers in blocks of bounded bytes, and a worker holds one block at a time: the
texts of a batch, hashed once, pass through block after block. Nothing of the documents is shuffled. On the driver
are the distinct words of the benchmark (16 bytes each) and one block.

Edge cases: null texts have no words; equal items all count; an empty benchmark hits nothing; a null item id is the
empty text; repeated rows each have their result; result columns replace input columns.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHasher, append_by_arrow, by_letters, text_blocks

SPAN = 13
#: Bytes of benchmark text in one block.
BLOCK_BYTES = 4 << 20
#: Bytes of documents that pass through all blocks together.
ROUND_BYTES = 8 << 20
_BITS = 20


@dataclass
class Block:
    """Windows of some items, ready to be looked up by their rarest word."""

    ids: list[str]
    words: np.ndarray  # hash of each item word, items one after another
    raw: bytes  # the lower-cased texts
    begin: np.ndarray  # where each item word stands in ``raw``
    end: np.ndarray
    keys: np.ndarray  # sorted hashes of the prefix words
    first: np.ndarray  # postings of keys[k]: first[k] to first[k + 1]
    start: np.ndarray  # a posting's window: its first word among ``words``
    size: np.ndarray
    place: np.ndarray  # where in the window the prefix word stands
    item: np.ndarray

    def maybe(self) -> np.ndarray:
        bits = np.zeros(1 << _BITS, bool)
        bits[self.keys & np.uint64((1 << _BITS) - 1)] = True
        return bits


def _item_words(texts: list[str | None]) -> tuple[np.ndarray, bytes, np.ndarray, np.ndarray, np.ndarray]:
    """(word hashes, lower-cased bytes, begin and end of each word, first word of each text)."""
    hasher = WordHasher(by_letters())
    hashes, begin, end, bounds, raw, at = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(1, np.int64)], [], 0
    for _, _, data, offsets in text_blocks(pa.array(texts, pa.large_string())):
        starts, ends, first = hasher.words(data, offsets)
        hashes.append(hasher.hashes(data, starts, ends))
        begin.append(starts + at)
        end.append(ends + at)
        bounds.append(first[1:] + bounds[-1][-1])
        raw.append(data.tobytes().lower())
        at += len(data)
    return np.concatenate(hashes), b"".join(raw), np.concatenate(begin), np.concatenate(end), np.concatenate(bounds)


def build_block(ids: list[str], texts: list[str | None], known: np.ndarray, frequency: np.ndarray) -> Block:
    """Picks each window's rarest word as its prefix. ``known``: sorted word hashes, with their counts over all documents."""
    words, raw, begin, end, bounds = _item_words(texts)
    rarity = frequency[np.searchsorted(known, words)] if len(words) else np.zeros(0, np.int64)
    length = np.diff(bounds)
    whole = np.flatnonzero(length >= SPAN)
    n = length[whole] - SPAN + 1
    start = np.repeat(bounds[:-1][whole] - (np.cumsum(n) - n), n) + np.arange(n.sum())
    place = np.lib.stride_tricks.sliding_window_view(rarity, SPAN).argmin(1)[start] if len(start) else np.zeros(0, np.int64)
    short = np.flatnonzero((length > 0) & (length < SPAN))
    start = np.concatenate([start, bounds[:-1][short]])
    size = np.concatenate([np.full(n.sum(), SPAN), length[short]])
    place = np.concatenate([place, np.array([rarity[a:b].argmin() for a, b in zip(bounds[:-1][short], bounds[1:][short], strict=True)], np.int64)])
    item = np.concatenate([np.repeat(whole, n), short])
    order = np.lexsort((start, words[start + place])) if len(start) else np.zeros(0, np.int64)
    start, size, place, item = start[order], size[order], place[order], item[order]
    keys, first = np.unique(words[start + place], return_index=True)
    return Block(ids, words, raw, begin, end, keys, np.append(first, len(start)), start, size, place, item)


def word_frequencies(docs: DataFrame, items: np.ndarray) -> np.ndarray:
    """How often each of the sorted word hashes ``items`` occurs in all documents: one pass, a row per item word at most comes back."""
    spark = docs.sparkSession
    known = spark.sparkContext.broadcast(items)

    def count(batches):
        hasher, keys = WordHasher(by_letters()), known.value
        total = np.zeros(len(keys), np.int64)
        maybe = np.zeros(1 << _BITS, bool)
        maybe[keys & np.uint64((1 << _BITS) - 1)] = True
        for batch in batches:
            for _, _, data, offsets in text_blocks(batch.column(0)):
                starts, ends, _ = hasher.words(data, offsets)
                h = hasher.hashes(data, starts, ends)
                h = h[maybe[h & np.uint64((1 << _BITS) - 1)]]
                at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
                total += np.bincount(at[keys[at] == h], minlength=len(keys))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], names=["word", "n"])

    out = np.zeros(len(items), np.int64)
    if len(items):
        counted = docs.select("text").mapInArrow(count, "word int, n long").groupBy("word").agg(F.sum("n").alias("n"))
        for r in counted.toLocalIterator():
            out[r.word] = r.n
    return out


def _block_hits(block: Block, maybe: np.ndarray, h: np.ndarray, first: np.ndarray, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first document word, posting) of every verified occurrence in these texts."""
    none = np.zeros(0, np.int64)
    at = np.flatnonzero(maybe[h & np.uint64((1 << _BITS) - 1)])
    if not len(at) or not len(block.keys):
        return none, none
    k = np.minimum(np.searchsorted(block.keys, h[at]), len(block.keys) - 1)
    same = block.keys[k] == h[at]
    at, k = at[same], k[same]
    if not len(at):
        return none, none
    found_w, found_p = [], []
    fan = block.first[k + 1] - block.first[k]
    cut = 0
    while cut < len(at):  # a bounded number of candidates at once
        end = max(cut + 1, int(np.searchsorted(np.cumsum(fan[cut:]), 1 << 20, "right")) + cut)
        reps = fan[cut:end]
        posting = np.repeat(block.first[k[cut:end]], reps) + (np.arange(reps.sum()) - np.repeat(np.cumsum(reps) - reps, reps))
        place = np.repeat(at[cut:end], reps) - block.place[posting]
        text = np.searchsorted(first, np.repeat(at[cut:end], reps), "right") - 1
        ok = (place >= first[text]) & (place + block.size[posting] <= first[text + 1])
        place, posting = place[ok], posting[ok]
        for j in range(SPAN):
            if not len(place):
                break
            inside = j < block.size[posting]
            ok = ~inside | (h[np.minimum(place + j, len(h) - 1)] == block.words[np.minimum(block.start[posting] + j, len(block.words) - 1)])
            place, posting = place[ok], posting[ok]
        found_w.append(place)
        found_p.append(posting)
        cut = end
    place, posting = np.concatenate(found_w), np.concatenate(found_p)
    ok = np.ones(len(place), bool)
    for n, (w, p) in enumerate(zip(place.tolist(), posting.tolist(), strict=True)):
        s, size = int(block.start[p]), int(block.size[p])
        ok[n] = all(data[starts[w + j] : ends[w + j]].tobytes().lower() == block.raw[block.begin[s + j] : block.end[s + j]] for j in range(size))
    return place[ok], posting[ok]


def _searcher(blocks: list):
    def make():
        hasher = WordHasher(by_letters())
        alone: list[tuple] = []

        def each_block():
            if alone:
                yield alone[0]
                return
            for held in blocks:
                block = held.value
                loaded = block, block.maybe()
                if len(blocks) == 1:
                    alone.append(loaded)
                yield loaded
                if len(blocks) > 1 and getattr(held, "_path", None):  # can be read again
                    vars(held).pop("_value", None)

        def search(texts: list[tuple]) -> Iterator[tuple[list, list, list]]:
            """n_words, n_hit and hit_items of hashed runs of texts."""
            edges = [np.zeros(len(t[0]) + 1, np.int64) for t in texts]
            items: list[dict[int, set[str]]] = [{} for _ in texts]
            for block, maybe in each_block():
                for k, (h, first, data, starts, ends) in enumerate(texts):
                    place, posting = _block_hits(block, maybe, h, first, data, starts, ends)
                    np.add.at(edges[k], place, 1)
                    np.add.at(edges[k], place + block.size[posting], -1)
                    text = np.searchsorted(first, place, "right") - 1
                    for t, i in set(zip(text.tolist(), block.item[posting].tolist(), strict=True)):
                        items[k].setdefault(t, set()).add(block.ids[i])
            for (_, first, *_), edge, found in zip(texts, edges, items, strict=True):
                hit = np.concatenate([[0], np.cumsum(np.cumsum(edge)[:-1] > 0)])
                yield np.diff(first).tolist(), (hit[first[1:]] - hit[first[:-1]]).tolist(), [sorted(found.get(t, ())) for t in range(len(first) - 1)]

        def work(batch: pa.RecordBatch) -> list:
            cells: tuple[list, list, list] = ([], [], [])
            texts, size = [], 0

            def flush():
                for got in search(texts):
                    for cell, more in zip(cells, got, strict=True):
                        cell += more
                texts.clear()

            for _, _, data, offsets in text_blocks(batch.column(batch.schema.get_field_index("text"))):
                starts, ends, first = hasher.words(data, offsets)
                texts.append((hasher.hashes(data, starts, ends), first, data, starts, ends))
                size += len(data)
                if size >= ROUND_BYTES:
                    flush()
                    size = 0
            flush()
            return [pa.array(c, k) for c, k in zip(cells, (pa.int64(), pa.int64(), pa.list_(pa.string())), strict=True)]

        return work

    return make


def _item_blocks(benchmark: DataFrame) -> Iterator[tuple[list[str], list[str]]]:
    """(ids, texts) of about BLOCK_BYTES, one block at a time."""
    ids, texts, size = [], [], 0
    for row in benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("i"), F.col("text").alias("t")).where("t is not null").toLocalIterator():
        ids.append(row.i)
        texts.append(row.t)
        size += len(row.t)
        if size >= BLOCK_BYTES:
            yield ids, texts
            ids, texts, size = [], [], 0
    if ids:
        yield ids, texts


def find_contamination(docs: DataFrame, benchmark: DataFrame, keep_columns: bool = True) -> DataFrame:
    """Input columns plus n_words, n_hit and hit_items (sorted ids of the items with an occurring window)."""
    sc = docs.sparkSession.sparkContext
    known = np.zeros(0, np.uint64)
    for _, texts in _item_blocks(benchmark):
        known = np.union1d(known, _item_words(texts)[0])
    frequency = word_frequencies(docs, known)
    blocks = [sc.broadcast(build_block(ids, texts, known, frequency)) for ids, texts in _item_blocks(benchmark)]
    needs = None if keep_columns else ["doc_id", "text"]
    return append_by_arrow(docs, "n_words long, n_hit long, hit_items array<string>", _searcher(blocks), needs)


def contaminated() -> "F.Column":
    return (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))


def items_digest(ids: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest()

"""Removes byte strings that repeat, by column-wise suffix ordering of many texts.

A byte goes if a string of ``span`` (100) bytes that covers it also starts earlier: in a smaller
doc_id, or earlier in the same document. The order of all suffixes of a collection is built by
inserting one symbol of every text a round: the Burrows-Wheeler transform says where each new
suffix goes, and the common prefixes of neighbours follow from minima kept along the way. A round
reads the columns of the round before once for the places and once for the merge, from start to end in
buffers, and writes them anew; symbols come from a file column by column. What stays in memory is a buffer
and a few numbers a text, not the columns. Neighbours with a common prefix of ``span`` or more are
equal strings; all but the earliest are marked.

One collection of all texts would take as many rounds as the longest text has bytes. So texts are
cut by content: every string of ``span`` bytes belongs to the least hash of its 32-byte pieces,
a run of strings with one such piece is a short text (at most 2 * span - 32 bytes), and equal
strings always meet in the collection of their piece. A piece of very many runs is split once more:
a string that reaches farther to the left of it belongs to the piece and the 32 bytes on its left, any other to
those on its right; both lie inside the string, so equal strings still meet. Three exact reductions come before:
pieces that occur once in the corpus are left out (a Bloom filter of bounded size carries the
repeated ones; a false positive only costs work), equal short texts are one text with their
earliest place, and strings whose 64-bit fingerprint is alone in its collection are left out.

Column files live in the task's own temporary folder and die with the task; a task that is lost starts
again from its shuffled input.

Edge cases: null and short texts lose nothing; a null id orders before all others; an id that is not a whole number
orders by xxhash64 of its text; rows that repeat id and text are one document with one result each; rows that share
an id alone order by a hash of the text; an empty table gives an empty table.
"""

from __future__ import annotations

import contextlib
import os
import tempfile
from collections.abc import Generator, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bloom import SlicedFilter, bounded_filter, mark_slice
from .common import U64, mixed, text_blocks, written
from .slices import in_slices, merge_counts, slice_bounds, slices_streamed

SPAN = 100
PIECE = 32
#: Bytes of the filter of repeated pieces; beyond it the filter is folded, never cut.
FILTER_BYTES = 64 << 20
#: Bytes of a block whose strings are cut into runs at once.
RUN_BYTES = 2 << 20
#: Runs of a piece from which it is split by what is beside it.
HOT = 20_000
#: Texts in one collection. A collection of a single piece may be larger.
COLLECTION = 8192
#: Short texts that are merged and trimmed at once.
ROWS = 32_768
#: Marked runs that a task holds before it sends them on.
MARKS = 1 << 20
#: Values gathered at once for range minima.
GATHER = 1 << 20
#: Rows of a column that are read at once.
BUFFER = 1 << 16
#: Times that strings found alone are trimmed before the ordering; more would only save work.
TRIMS = 2
_POSITION = U64((1 << 24) - 1)
_NULL_ID = -(1 << 63)
_SYMBOLS, _FAR = 257, 1 << 30
_FACTORS = [U64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)]


def piece_hashes(data: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the PIECE bytes at every place of ``data``."""
    n = len(data) - PIECE + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    raw = np.ascontiguousarray(data)
    total = np.zeros(n, np.uint64)
    for k, factor in enumerate(_FACTORS):
        total += np.ndarray((n,), "<u8", raw, 8 * k, (1,)) * factor
        total ^= total >> U64(29)
    return mixed(total)


def runs_of(data: np.ndarray, offsets: np.ndarray, span: int = SPAN) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, start, number of strings, key, place of the piece, hashes left and right of it) of every run of strings that share a piece.

    ``start`` counts from the start of the block. The least hash is the leftmost of equals. The key is the piece's hash.
    A long text passes in windows that overlap by a string, so a run may come in two parts.
    """
    if len(data) <= RUN_BYTES:
        return _runs(data, offsets, span)
    parts = []
    for at in range(0, len(data), RUN_BYTES):
        window = data[at : at + RUN_BYTES + span - 1]
        t, p, n, h, w, beside = _runs(window, np.clip(offsets - at, 0, len(window)), span)
        parts.append((t, p + at, n, h, w + at, beside))
    return tuple(np.concatenate([x[k] for x in parts], axis=-1) for k in range(6))


def _runs(data: np.ndarray, offsets: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    none = (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros((2, 0), np.uint64))
    full = piece_hashes(data)
    width = span - PIECE + 1
    if len(full) < width:
        return none
    parts, reach = [], 1 << 23
    for at in range(0, len(full) - width + 1, reach):  # positions need 24 bits
        h = full[at : at + reach + width - 1]
        low = (h & ~_POSITION) | np.arange(len(h), dtype=np.uint64)
        size = 1
        while 2 * size <= width:
            low = np.minimum(low[:-size], low[size:])
            size *= 2
        if width > size:
            low = np.minimum(low[: len(low) - (width - size)], low[width - size :])
        parts.append((low & _POSITION).astype(np.int64) + at)
    where = np.concatenate(parts)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[: len(where)]
    inside = np.flatnonzero(np.arange(len(where)) + span <= offsets[text + 1])
    if not len(inside):
        return none
    w, t = where[inside], text[inside]
    new = np.flatnonzero(np.concatenate([[True], (w[1:] != w[:-1]) | (t[1:] != t[:-1])]))
    # the least hashes crowd near zero: mixed again, they spread over the slices
    text, start, n, w = t[new], inside[new], np.diff(np.append(new, len(inside))), w[new]
    beside = full[np.clip(np.stack([w - PIECE, w + PIECE]), 0, len(full) - 1)]
    return text, start, n, mixed(full[w]), w, beside


def split_hot(runs: tuple, hot: np.ndarray, span: int = SPAN) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, start, number of strings, key) of runs, those of the sorted ``hot`` keys split by what is beside the piece.

    Strings that start half of the room or more before the piece hold its left neighbour, the others its right one.
    """
    text, start, n, key, w, beside = runs
    half = (span - PIECE + 1) // 2
    if not len(hot) or not len(key) or half < PIECE:
        return text, start, n, key
    many = hot[np.minimum(np.searchsorted(hot, key), len(hot) - 1)] == key
    turn = np.clip(w - half + 1, start, start + n)
    rest, left, right = np.flatnonzero(~many), np.flatnonzero(many & (turn > start)), np.flatnonzero(many & (turn < start + n))
    cells = zip(
        (text, start, n, key), (text[left], start[left], (turn - start)[left], mixed(key[left] + mixed(beside[0, left]))),
        (text[right], turn[right], (start + n - turn)[right], mixed(key[right] ^ mixed(beside[1, right]))), strict=True,
    )
    return tuple(np.concatenate([whole[rest], a, b]) for whole, a, b in cells)


def _piece_counts(n_slices: int, span: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            for _, _, data, offsets in text_blocks(batch.column(0)):
                held.append(runs_of(data, offsets, span)[3])
                size += len(held[-1])
                if size > 1 << 20:
                    yield in_slices(*np.unique(np.concatenate(held), return_counts=True), n_slices, 0)
                    held, size = [], 0
        if size:
            yield in_slices(*np.unique(np.concatenate(held), return_counts=True), n_slices, 0)

    return run


def _repeated_filters(least: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for slice_, _, keys, counts in slices_streamed(batches):
            keys, counts = merge_counts(keys, counts)
            many = counts >= least
            cells = [[slice_], [mark_slice(keys[counts > 1]).tobytes()], [keys[many].tobytes()], [counts[many].tobytes()], [int(counts.sum())]]
            kinds = [pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cells, kinds, strict=True)], names=["slice", "bits", "hot", "times", "runs"])

    return run


def repeated_pieces(docs: DataFrame, n_slices: int, span: int, hot_runs: int = HOT) -> tuple[SlicedFilter, np.ndarray]:
    """(the filter of pieces that occur twice or more, sorted keys of pieces of very many runs: 2^20 of them at most)."""
    counted = docs.select("text").mapInArrow(_piece_counts(n_slices, span), "slice int, kind int, keys binary, counts binary")
    filters = written(counted.repartition(n_slices, "slice").sortWithinPartitions("slice", "kind").mapInArrow(_repeated_filters(hot_runs), "slice int, bits binary, hot binary, times binary, runs long"))
    least = max(hot_runs, (filters.agg(F.coalesce(F.sum("runs"), F.lit(0)).alias("n")).first().n) >> 20)
    hot = [np.zeros(0, np.uint64)]
    for r in filters.where(F.octet_length("hot") > 0).select("hot", "times").toLocalIterator():
        hot.append(np.frombuffer(r.hot, np.uint64)[np.frombuffer(r.times, np.int64) >= least])
    return bounded_filter(filters.select("slice", "bits"), n_slices, FILTER_BYTES), np.sort(np.concatenate(hot))


_KINDS = {"bwt": np.uint16, "shared": np.uint16, "text": np.int32, "size": np.uint16}


class _Column:
    """A column in two files in turn: a round reads one from start to end in buffers and writes the other."""

    def __init__(self, opened: contextlib.ExitStack, path: str, kind: type):
        self.kind = kind
        self.now, self.next = (opened.enter_context(open(f"{path}-{k}", "w+b", buffering=0)) for k in "ab")

    def blocks(self, length: int) -> Iterator[np.ndarray]:
        self.now.seek(0)
        for at in range(0, length, BUFFER):
            yield np.fromfile(self.now, self.kind, min(BUFFER, length - at))

    def write(self, values: np.ndarray) -> None:
        left = memoryview(np.ascontiguousarray(values, self.kind)).cast("B")
        while left:
            left = left[self.next.write(left) :]

    def turn(self) -> None:
        self.now, self.next = self.next, self.now
        self.next.seek(0)


def _range_minima(values: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least of ``values[a:b]`` for each pair; ranges are gathered some at a time."""
    if not len(a):
        return np.zeros(0, values.dtype)
    spans, out = b - a, []
    ends = np.cumsum(spans)
    cut = 0
    while cut < len(a):
        end = max(cut + 1, int(np.searchsorted(ends, (ends[cut - 1] if cut else 0) + GATHER, "right")))
        part = spans[cut:end]
        heads = np.cumsum(part) - part
        out.append(np.minimum.reduceat(values[np.arange(part.sum()) + np.repeat(a[cut:end] - heads, part)], heads))
        cut = end
    return np.concatenate(out)


def _new_places(columns: dict[str, _Column], length: int, place: np.ndarray, base: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One pass: (where the suffixes after those at ``place`` go, places whose common prefix changes, what it becomes).

    ``place`` ascends. ``base``: where the suffixes that begin with each symbol start in the new order. Between blocks
    are kept, for each symbol: how often it came, whether it last came at one of ``place``, and the least prefix since.
    """
    times, least, was_new = np.zeros(_SYMBOLS, np.int64), np.full(_SYMBOLS, _FAR, np.int64), np.zeros(_SYMBOLS, bool)
    to, at, value, begin = [], [], [], 0
    for bwt, shared in zip(columns["bwt"].blocks(length), columns["shared"].blocks(length), strict=True):
        lo, hi = np.searchsorted(place, (begin, begin + len(bwt)))
        new = np.zeros(len(bwt), bool)
        new[place[lo:hi] - begin] = True
        order = np.argsort(bwt, kind="stable")
        symbol = bwt[order]
        head = np.concatenate([[True], symbol[1:] != symbol[:-1]])
        first = np.flatnonzero(head)
        own = symbol[first].astype(np.int64)  # the symbols of this block
        spot = base[symbol] + times[symbol] + np.arange(len(order)) - np.repeat(first, np.diff(np.append(first, len(order))))
        target = np.empty(len(bwt), np.int64)
        target[order] = spot
        to.append(target[place[lo:hi] - begin])
        # neighbours of one symbol inside the block
        pair = np.flatnonzero(~head[1:] & (symbol[1:] > 0) & (new[order[1:]] | new[order[:-1]])) + 1
        at.append(spot[pair])
        value.append(_range_minima(shared, order[pair - 1] + 1, order[pair] + 1).astype(np.int64) + 1)
        # the first of a symbol here and the last before
        heads = order[first]
        low = np.minimum.accumulate(shared.astype(np.int64))
        met = (own > 0) & (times[own] > 0) & (new[heads] | was_new[own])
        at.append(spot[first[met]])
        value.append(np.minimum(least[own[met]], low[heads[met]]) + 1)
        last = order[np.append(first[1:], len(order)) - 1]
        after = np.append(np.minimum.accumulate(shared[::-1].astype(np.int64))[::-1], _FAR)
        np.minimum(least, low[-1], out=least)
        least[own], was_new[own] = after[last + 1], new[last]
        times[own] += np.diff(np.append(first, len(order)))
        begin += len(bwt)
    at, value = np.concatenate(at), np.concatenate(value)
    by_place = np.argsort(at, kind="stable")
    return np.concatenate(to), at[by_place], value[by_place]


def _merged(columns: dict[str, _Column], length: int, to: np.ndarray, new: dict[str, np.ndarray], at: np.ndarray, value: np.ndarray) -> None:
    """One pass: puts new rows at the places ``to`` (ascending) of every column, and the changed prefixes at ``at``."""
    before = to - np.arange(len(to))  # the old row that each stands before
    for name, column in columns.items():
        begin = 0
        for old in column.blocks(length):
            end = begin + len(old)
            lo, hi = np.searchsorted(before, begin), len(to) if end == length else np.searchsorted(before, end)
            made = np.insert(old, before[lo:hi] - begin, new[name][lo:hi])
            if name == "shared":
                a, b = np.searchsorted(at, (begin + lo, begin + lo + len(made)))
                made[at[a:b] - (begin + lo)] = value[a:b]
            column.write(made)
            begin = end
        column.turn()


@contextlib.contextmanager
def suffix_columns(texts: list[bytes]) -> Iterator[tuple[dict[str, _Column], int]]:
    """(columns of all suffixes of the texts in order, their length), while the files live.

    Column by column from the right. Suffix ends compare by the index of their text, so no prefix runs past an end.
    """
    m = len(texts)
    sizes = np.array([len(t) for t in texts], np.int64)
    with tempfile.TemporaryDirectory(prefix="columns-") as folder, contextlib.ExitStack() as opened:
        columns = {name: _Column(opened, os.path.join(folder, name), kind) for name, kind in _KINDS.items()}
        # symbols, column after column: the symbol before the suffix of j bytes; 0: none
        symbols = opened.enter_context(open(os.path.join(folder, "symbols"), "w+b"))
        for j in range(int(sizes.max(initial=0)) + 1):
            symbols.write(np.fromiter((t[-1 - j] + 1 if j < len(t) else 0 for t in texts), np.uint16, m).tobytes())
        symbols.seek(0)
        column = np.fromfile(symbols, np.uint16, m)
        for name, new in (("bwt", column), ("shared", np.zeros(m)), ("text", np.arange(m)), ("size", np.zeros(m))):
            columns[name].write(new)
            columns[name].turn()
        length, place = m, np.arange(m)  # of each text's newest suffix
        counts = np.bincount(column, minlength=_SYMBOLS)
        for j in range(1, int(sizes.max(initial=0)) + 1):
            active = np.flatnonzero(sizes >= j)
            active = active[np.argsort(place[active], kind="stable")]
            base = m + np.cumsum(counts) - counts - counts[0]
            to, at, value = _new_places(columns, length, place[active], base)
            place[active] = to
            in_order = np.argsort(to, kind="stable")
            rows = active[in_order]
            column = np.fromfile(symbols, np.uint16, m)
            _merged(columns, length, to[in_order], {"bwt": column[rows], "shared": np.zeros(len(rows)), "text": rows, "size": np.full(len(rows), j)}, at, value)
            length += len(rows)
            counts += np.bincount(column[rows], minlength=_SYMBOLS)
        yield columns, length


def suffix_order(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All suffixes of the texts in order: (text, length of the suffix, prefix shared with the one before)."""
    with suffix_columns(texts) as (columns, length):
        return tuple(np.concatenate([np.zeros(0, np.int64), *columns[name].blocks(length)]).astype(np.int64) for name in ("text", "size", "shared"))


def _equal_strings(texts: list[bytes], span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, suffix length, group) of the suffixes that begin with a string others begin with too, read in buffers."""
    out, last, is_out, group_id = [(np.zeros(0, np.int64),) * 3], None, False, 0
    with suffix_columns(texts) as (columns, length):
        for text, size, shared in zip(*[columns[n].blocks(length) for n in ("text", "size", "shared")], strict=True):
            same = shared >= span
            group = group_id + np.cumsum(~same)
            if same[0] and not is_out:  # the last of the block before turns out to have an equal
                out.append((*last, np.array([group_id])))
            many = np.flatnonzero(same | np.append(same[1:], False))
            out.append((text[many].astype(np.int64), size[many].astype(np.int64), group[many]))
            last, group_id = (text[-1:].astype(np.int64), size[-1:].astype(np.int64)), int(group[-1])
            is_out = bool(same[-1])
    return tuple(np.concatenate([o[k] for o in out]) for k in range(3))


def later_strings(texts: list[bytes], rank: np.ndarray, first: np.ndarray, span: int = SPAN) -> tuple[np.ndarray, np.ndarray]:
    """(text, offset) of every string of ``span`` bytes that equals one of an earlier place.

    The place of a string is its text's ``rank`` plus its offset, or in general any array
    ``rank`` with ``first`` as the place of offset 0 inside a document.
    """
    text, size, group = _equal_strings(texts, span)
    whole = np.array([len(t) for t in texts], np.int64)
    offset = whole[text] - size
    if not len(text):
        return text, offset
    order = np.lexsort((first[text] + offset, rank[text], group))
    text, offset, group = text[order].astype(np.int64), offset[order], group[order]
    head = np.concatenate([[True], group[1:] != group[:-1]])
    least = np.flatnonzero(head)[np.cumsum(head) - 1]
    spot = first[text] + offset
    later = (rank[text] != rank[text[least]]) | (spot != spot[least])
    return text[later], offset[later]


def _fingerprints(raw: np.ndarray, starts: np.ndarray, counts: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray]:
    """64-bit values of all strings of the short texts, and the short text of each."""
    base = U64(0x9E3779B97F4A7C15)
    up = np.ones(len(raw) + 1, np.uint64)
    up[1:] = base
    up = np.cumprod(up)
    down = np.ones(len(raw) + 1, np.uint64)
    down[1:] = U64(pow(int(base), -1, 1 << 64))
    down = np.cumprod(down)
    total = np.zeros(len(raw) + 1, np.uint64)
    table = mixed(np.arange(1, 257, dtype=np.uint64))
    np.cumsum(table[raw] * up[:-1], out=total[1:])
    owner = np.repeat(np.arange(len(starts)), counts)
    at = np.repeat(starts - (np.cumsum(counts) - counts), counts) + np.arange(counts.sum())
    return mixed((total[at + span] - total[at]) * down[at]), owner


def _decide(h: np.ndarray, ids: np.ndarray, ties: np.ndarray, start: np.ndarray, n: np.ndarray, raw: np.ndarray, begin: np.ndarray, span: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(row, first string, strings) that are later than an equal one. Rows are short texts of one slice.

    Whole pieces at a time, ROWS rows or the rows of one piece, so temporary arrays stay small.
    """
    order = np.argsort(h, kind="stable")
    ends = np.append(np.flatnonzero(h[order][1:] != h[order][:-1]) + 1, len(order))
    cut, held = 0, []
    while cut < len(order):
        fit = int(np.searchsorted(ends, cut + ROWS, "right")) - 1
        end = int(ends[fit]) if fit >= 0 and ends[fit] > cut else int(ends[np.searchsorted(ends, cut, "right")])
        left = yield from _decide_pieces(order[cut:end], h, ids, ties, start, n, raw, begin, span)
        if left:
            held.append(left)
        cut = end
        if held and (cut == len(order) or sum(len(x[0]) for x in held) >= COLLECTION):
            row, off = (np.concatenate([x[k] for x in held]) for k in range(2))
            yield from _in_collections(row, off, [t for x in held for t in x[2]], h, ids, ties, start, span)
            held = []


def _merge_equal(row: np.ndarray, off: np.ndarray, count: np.ndarray, ids: np.ndarray, ties: np.ndarray, start: np.ndarray, raw: np.ndarray, begin: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """(kept, later, texts of the kept) among short texts (row, off, count): of equal texts the earliest is kept."""
    spot = start[row] + off
    order = np.lexsort((spot, ties[row], ids[row]))
    body = [raw[a : a + span - 1 + k].tobytes() for a, k in zip((begin[row] + off)[order].tolist(), count[order].tolist(), strict=True)]
    heads: dict[bytes, int] = {}
    first = np.array([heads.setdefault(t, i) for t, i in zip(body, order.tolist(), strict=True)])
    same = (ids[row[first]] == ids[row[order]]) & (ties[row[first]] == ties[row[order]]) & (spot[first] == spot[order])
    return np.fromiter(heads.values(), np.int64, len(heads)), order[~same], list(heads)


def _decide_pieces(own: np.ndarray, h: np.ndarray, ids: np.ndarray, ties: np.ndarray, start: np.ndarray, n: np.ndarray, raw: np.ndarray, begin: np.ndarray, span: int) -> Generator[tuple[np.ndarray, np.ndarray, np.ndarray], None, tuple | None]:
    """Merges equal texts and trims strings that are alone, a few times in turn; returns (row, first string, text) of what is left to order."""
    row, off, count = own, np.zeros(len(own), np.int64), n[own]
    for turn in range(TRIMS + 1):
        if len(row) < 2:
            return None
        kept, later, texts = _merge_equal(row, off, count, ids, ties, start, raw, begin, span)
        if len(later):
            yield row[later], off[later], count[later]
        by_piece = np.argsort(h[row[kept]], kind="stable")
        kept, texts = kept[by_piece], [texts[k] for k in by_piece.tolist()]
        key = h[row[kept]]
        crowd = np.concatenate([[False], key[1:] == key[:-1]]) | np.concatenate([key[1:] == key[:-1], [False]])
        keep = np.flatnonzero(crowd)
        row, off, count, texts = row[kept[keep]], off[kept[keep]], count[kept[keep]], [texts[k] for k in keep.tolist()]
        if not len(row):
            return None
        if turn == TRIMS:
            break
        marks, owner, at = [], [], []
        for a in range(0, len(row), 2048):
            part = count[a : a + 2048]
            lead = np.cumsum(part + span - 1) - (part + span - 1)
            m, o = _fingerprints(np.frombuffer(b"".join(texts[a : a + 2048]), np.uint8), lead, part, span)
            marks.append(m)
            owner.append(o + a)
            at.append(np.arange(len(o)) - np.repeat(np.cumsum(part) - part, part))
        marks, owner, at = np.concatenate(marks), np.concatenate(owner), np.concatenate(at)
        _, back, times = np.unique(marks, return_inverse=True, return_counts=True)
        pick = np.flatnonzero(times[back] > 1)
        if not len(pick):
            return None
        if len(pick) == len(marks):
            break  # every string is repeated among texts that all differ
        lead = np.flatnonzero(np.concatenate([[True], (owner[pick][1:] != owner[pick][:-1]) | (at[pick][1:] != at[pick][:-1] + 1)]))
        row, off, count = row[owner[pick[lead]]], off[owner[pick[lead]]] + at[pick[lead]], np.diff(np.append(lead, len(pick)))
    return row, off, texts


def _in_collections(row: np.ndarray, off: np.ndarray, texts: list[bytes], h: np.ndarray, ids: np.ndarray, ties: np.ndarray, start: np.ndarray, span: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Orders texts of whole pieces, COLLECTION or so at once, and yields the strings that are later than an equal one."""
    place = np.lexsort((ties[row], ids[row]))
    kinds = np.concatenate([[0], np.cumsum((ids[row][place][1:] != ids[row][place][:-1]) | (ties[row][place][1:] != ties[row][place][:-1]))])
    rank = np.empty(len(row), np.int64)
    rank[place] = kinds
    cut, pieces = 0, h[row]
    while cut < len(row):
        end = min(cut + COLLECTION, len(row))
        while end < len(row) and pieces[end] == pieces[end - 1]:
            end += 1
        part = slice(cut, end)
        t, o = later_strings(texts[part], rank[part], start[row[part]] + off[part], span)
        if len(t):
            yield row[part][t], off[part][t] + o, np.ones(len(t), np.int64)
        cut = end


def _joined(ids: np.ndarray, ties: np.ndarray, start: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of strings in document order; runs of one document that meet or overlap become one."""
    order = np.lexsort((start, ties, ids))
    ids, ties, start, end = ids[order], ties[order], start[order], (start + n)[order]
    if not len(ids):
        return ids, ties, start, end
    doc = np.concatenate([[0], np.cumsum((ids[1:] != ids[:-1]) | (ties[1:] != ties[:-1]))])
    lift = doc * (int(end.max()) + 1)  # ends of earlier documents stay below all starts of later ones
    reach = np.maximum.accumulate(end + lift)
    head = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | ((start + lift)[1:] > reach[:-1])]))
    last = np.append(head[1:], len(ids)) - 1
    return ids[head], ties[head], start[head], reach[last] - lift[last] - start[head]


_MARKS = "slice int, id binary, tie binary, start binary, n binary"


def _packed_marks(parts: list[tuple], n_slices: int) -> pa.RecordBatch:
    """Marked runs, one row for each slice of documents."""
    marks = _joined(*(np.concatenate([p[k] for p in parts]) for k in range(4)))
    key = mixed(marks[0].astype(np.uint64) ^ mixed(marks[1].astype(np.uint64)))
    order = np.argsort(key, kind="stable")
    bounds = slice_bounds(key[order], n_slices)
    own = [s for s in range(n_slices) if bounds[s] < bounds[s + 1]]
    cells = [pa.array([m[order[bounds[s] : bounds[s + 1]]].tobytes() for s in own], pa.binary()) for m in marks]
    return pa.RecordBatch.from_arrays([pa.array(own, pa.int32()), *cells], names=["slice", "id", "tie", "start", "n"])


def _by_document(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row for each document: its marked string starts and run lengths. Rows come sorted by slice."""
    now, held = None, []

    def close() -> pa.RecordBatch:
        ids, ties, start, n = _joined(*(np.concatenate([np.frombuffer(x[k], np.int64) for x in held]) for k in (1, 2, 3, 4)))
        new = np.flatnonzero(np.concatenate([[True], (ids[1:] != ids[:-1]) | (ties[1:] != ties[:-1])]))
        bounds = np.append(new, len(ids)).tolist()
        cells = [start[a:b].astype("<i4").tobytes() + n[a:b].astype("<i4").tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
        return pa.RecordBatch.from_arrays([pa.array(ids[new]), pa.array(ties[new]), pa.array(cells, pa.binary())], names=["id", "tie", "runs"])

    for batch in batches:
        for cells in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            if cells[0] != now:
                if held:
                    yield close()
                now, held = cells[0], []
            held.append(cells)
    if held:
        yield close()


_SHORT = "slice int, h binary, id binary, tie binary, start binary, n binary, raw binary"


def _short_texts(held, n_slices: int, span: int):
    """Sends the runs of repeated pieces to their slices; of equal runs in one flush, the earliest only."""

    def flush(parts: list[tuple], turn: int) -> Iterator[pa.RecordBatch]:
        h, ids, ties, start, n = (np.concatenate([p[k] for p in parts]) for k in range(5))
        body = [b for p in parts for b in p[5]]
        places = np.lexsort((start, ties, ids))
        heads: dict[bytes, int] = {}
        first = np.array([heads.setdefault(body[r], r) for r in places.tolist()])
        again = ~((ids[first] == ids[places]) & (ties[first] == ties[places]) & (start[first] == start[places]))
        copies = places[again]
        if len(copies):  # already known to be later: they travel as marks, without text, to slices in turn
            yield pack(turn % n_slices, np.zeros(0, np.uint64), ids[copies], ties[copies], start[copies], n[copies], b"")
        rows = np.fromiter(heads.values(), np.int64, len(heads))
        rows = rows[np.argsort(h[rows], kind="stable")]
        bounds = slice_bounds(h[rows], n_slices)
        for s in range(n_slices):
            r = rows[bounds[s] : bounds[s + 1]]
            if len(r):
                yield pack(s, h[r], ids[r], ties[r], start[r], n[r], b"".join([body[x] for x in r.tolist()]))

    def pack(s: int, *cells) -> pa.RecordBatch:
        raw = [c if isinstance(c, bytes) else c.tobytes() for c in cells]
        return pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), *[pa.array([c], pa.binary()) for c in raw]], names=["slice", "h", "id", "tie", "start", "n", "raw"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        keep, hot = held.value
        parts, size, turn = [], 0, TaskContext.get().partitionId()
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            ties = batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64)
            for a, _, data, offsets in text_blocks(batch.column(2)):
                runs = runs_of(data, offsets, span)
                good = keep.has(runs[3])
                t, p, n, h = split_hot(tuple(x[..., good] for x in runs), hot, span)
                if not len(t):
                    continue
                raw = data.tobytes()
                body = [raw[x : x + span - 1 + k] for x, k in zip(p.tolist(), n.tolist(), strict=True)]
                parts.append((h, ids[a + t], ties[a + t], (p - offsets[t]).astype(np.int64), n.astype(np.int64), body))
                size += sum(map(len, body))
                if size > 8 << 20:
                    yield from flush(parts, turn)
                    parts, size, turn = [], 0, turn + 1
        if parts:
            yield from flush(parts, turn)

    return run


def _later_runs(n_slices: int, span: int):
    """Decides the short texts of each slice; marks leave packed by slices of documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        marks: list[tuple] = []
        now, counted, size = None, 0, 0

        def close() -> None:
            if not held:
                return
            h = np.concatenate([np.frombuffer(x[1], np.uint64) for x in held])
            ids, ties, start, n = (np.concatenate([np.frombuffer(x[k], np.int64) for x in held]) for k in (2, 3, 4, 5))
            raw = np.frombuffer(b"".join(x[6] for x in held), np.uint8)
            begin = np.cumsum(n + span - 1) - (n + span - 1)
            for row, off, count in _decide(h, ids, ties, start, n, raw, begin, span):
                marks.append((ids[row], ties[row], start[row] + off, count))

        for batch in batches:
            for cells in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if cells[0] != now:
                    close()
                    held, now = [], cells[0]
                if cells[1]:
                    held.append(cells)
                else:
                    marks.append(tuple(np.frombuffer(cells[k], np.int64) for k in (2, 3, 4, 5)))
                if len(marks) > counted:
                    size += sum(len(m[0]) for m in marks[counted:])
                    counted = len(marks)
                if size > MARKS:
                    yield _packed_marks(marks, n_slices)
                    marks, counted, size = [], 0, 0
        close()
        if marks:
            yield _packed_marks(marks, n_slices)

    return run


def covered_spans(runs: bytes | None, span: int = SPAN) -> tuple[np.ndarray, np.ndarray]:
    """Maximal removed runs (start, end) of a document from its marked strings, which come in order and apart."""
    both = np.frombuffer(runs or b"", "<i4").astype(np.int64)
    s, n = both[: len(both) // 2], both[len(both) // 2 :]
    if not len(s):
        return s, n
    e = s + n + span - 1
    new = np.concatenate([[True], s[1:] > e[:-1]])
    return s[new], e[np.append(np.flatnonzero(new)[1:] - 1, len(s) - 1)]


def _cut(span: int):
    import hashlib

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text, runs in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                data = (text or "").encode()
                s, e = covered_spans(runs, span)
                kept, at = hashlib.sha256(), 0
                for a, b in zip(s.tolist(), e.tolist(), strict=True):
                    kept.update(data[at:a])
                    at = b
                kept.update(data[at:])
                rows.append((len(data), int((e - s).sum()), list(map(list, zip(s.tolist(), e.tolist(), strict=True))), kept.hexdigest()))
            cols = list(zip(*rows, strict=True)) if rows else [(), (), (), ()]
            kinds = [pa.int64(), pa.int64(), pa.list_(pa.list_(pa.int64())), pa.string()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], names=["doc_id", "n_bytes", "n_removed", "spans", "kept_sha256"])

    return run


def remove_repeats(docs: DataFrame, span: int = SPAN, hot_runs: int = HOT) -> DataFrame:
    """doc_id, n_bytes, n_removed, spans (start and end of each removed run) and the hash of what is left.

    ``hot_runs``: runs of a piece from which it is split; results do not depend on it.
    """
    spark = docs.sparkSession
    n_slices = int(spark.conf.get("spark.sql.shuffle.partitions"))
    whole_id = F.col("doc_id").cast("long") if dict(docs.dtypes)["doc_id"] in ("bigint", "int", "smallint", "tinyint") else F.xxhash64(F.col("doc_id").cast("string"))
    keyed = docs.select(F.when(F.col("doc_id").isNull(), F.lit(_NULL_ID)).otherwise(whole_id).alias("_id"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("_tie"), "doc_id", "text")
    held = spark.sparkContext.broadcast(repeated_pieces(docs, n_slices, span, hot_runs))
    short = keyed.select("_id", "_tie", "text").mapInArrow(_short_texts(held, n_slices, span), _SHORT)
    marked = short.repartition(n_slices, "slice").sortWithinPartitions("slice").mapInArrow(_later_runs(n_slices, span), _MARKS)
    per_doc = marked.repartition(n_slices, "slice").sortWithinPartitions("slice").mapInArrow(_by_document, "id long, tie long, runs binary")
    whole = keyed.join(per_doc, (F.col("_id") == F.col("id")) & (F.col("_tie") == F.col("tie")), "left")
    return whole.select("doc_id", "text", "runs").mapInArrow(_cut(span), f"doc_id {dict(docs.dtypes)['doc_id']}, n_bytes long, n_removed long, spans array<array<long>>, kept_sha256 string")

"""Language-model scoring with a log-frequency Bloom filter.

A pair or single token seen c times is in the filter once for each level 1 .. 1 + floor(log2 c);
probing level after level until one is missing gives back c to a factor of two, never too low.
Scores smooth the pair estimate towards the single one:
p(v | u) = (c(u v) + K p(v)) / (c(u) + K), p(v) = (c(v) + 1) / (N + V + 1).

Tokens are 64-bit hashes of words (two of n words collide with chance n^2 / 2^65). Counts travel as
packed arrays by hash slice. Each slice makes its part of the filter where its counts
are. The filter grows with the corpus, and nothing of it is folded or left out. Up to MOST_BROADCAST
bytes it is broadcast, in parts of whole slices that a task loads one after another; a larger one
stays where it is, and the probes of a block of texts travel to its slices and their levels back.
Both ways probe the same filter, so scores are the same. Exact counts, for the base score, are not
broadcast: a fixed number of the commonest tokens is broadcast, every other token asks the slice that
holds its count and gets an answer, both as packed arrays. So all tokens count, at any size.

Edge cases: null and blank texts are their end token alone; null ids train; with no training text every
count is 0; rows that repeat an id score each on its own; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from .bloom import SlicedFilter, mark_slice
from .common import U64, WordHasher, by_spaces, id_crc, mixed, text_blocks, written
from .slices import in_slices, merge_counts, slice_bounds, slice_of, slices_streamed

#: Bytes of a part of the filter, what a task holds of it at a time (a slice is never cut).
FILTER_BYTES = 32 << 20
#: Bytes of the filter up to which it is broadcast.
MOST_BROADCAST = 512 << 20
#: Bytes of text whose probes share one pass over the parts, or travel together.
ROUND_BYTES = 8 << 20
#: Keys that are probed at a time.
PROBED = 1 << 18
#: Bytes of text that are hashed at a time.
HASHED_BYTES = 1 << 20
#: Tokens whose exact counts are broadcast (12 bytes each).
COMMON_TOKENS = 1 << 17
#: Weight of the single-token estimate in a pair's, in counts.
SMOOTHING = 8.0
END = mixed(np.array([0x5EED], np.uint64))[0]
START = mixed(np.array([0xB0B], np.uint64))[0]
_PAIR = U64(0xA24BAED4963EE407)
_LEVEL = U64(0x9FB21C651E98DF25)
_FLUSH = 4 << 20


def token_block(hasher: WordHasher, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of a block of texts, each closed by the end token, and where each text starts."""
    starts, ends, first = hasher.words(data, offsets)
    h = hasher.hashes(data, starts, ends)
    out = np.full(len(h) + len(first) - 1, END, np.uint64)
    owner = np.repeat(np.arange(len(first) - 1), np.diff(first))
    out[np.arange(len(h)) + owner] = h
    return out, first + np.arange(len(first))


def pair_keys(tokens: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each token with the one before it, the one before it)."""
    before = np.empty_like(tokens)
    before[1:] = tokens[:-1]
    before[first[:-1]] = START
    return mixed(before * _PAIR + tokens), before


def levels_of(counts: np.ndarray) -> np.ndarray:
    """Levels that a count puts into the filter: 1 + floor(log2 count)."""
    return np.frexp(counts.astype(np.float64))[1]


def level_keys(keys: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Every (key, level) as a hash in the key's slice: the upper half of a key says where it lives."""
    levels = levels_of(counts)
    base = np.repeat(keys, levels)
    level = np.arange(len(base)) - np.repeat(np.cumsum(levels) - levels, levels) + 1
    return at_level(base, level.astype(np.uint64))


def at_level(keys: np.ndarray, level: np.ndarray | int) -> np.ndarray:
    low = mixed(keys + _LEVEL * np.atleast_1d(np.asarray(level, np.uint64)))
    return (keys & ~U64(0xFFFFFFFF)) | (low & U64(0xFFFFFFFF))


def levels_found(filter_: SlicedFilter, keys: np.ndarray) -> np.ndarray:
    """The last level found of each key by repeated probes, 0 if the first is missing."""
    level = np.zeros(len(keys), np.int8)
    for at in range(0, len(keys), PROBED):
        live = np.arange(at, min(at + PROBED, len(keys)))
        for k in range(1, 41):
            live = live[filter_.has(at_level(keys[live], k))]
            if not len(live):
                break
            level[live] = k
    return level


def count_at(level: np.ndarray) -> np.ndarray:
    """The middle of a level's counts."""
    return np.where(level <= 1, level, 1.5 * 2.0 ** (level - 1.0))


def estimated(filter_: SlicedFilter, keys: np.ndarray) -> np.ndarray:
    """Counts by repeated probes: the middle of the last level found, 0 if the first is missing."""
    return count_at(levels_found(filter_, keys))


class FilterParts:
    """A filter of any size as broadcasts of whole slices, none of them folded."""

    def __init__(self, spark: SparkSession, slices: Iterator[tuple[int, bytes]], n_slices: int, most_bytes: int):
        self.n_slices, self.held = n_slices, []
        self.part = np.full(n_slices, -1, np.int16)
        group: list[tuple[int, bytes]] = []

        def close() -> None:
            self.part[[s for s, _ in group]] = len(self.held)
            self.held.append(spark.sparkContext.broadcast(SlicedFilter.of(group, n_slices)))
            group.clear()

        size = 0
        for s, b in slices:
            if group and size + len(b) > most_bytes:
                close()
                size = 0
            group.append((s, b))
            size += len(b)
        if group:
            close()

    def levels(self, keys: np.ndarray) -> np.ndarray:
        """``levels_found`` over all parts, each loaded in turn. A single part stays loaded."""
        at = self.part[slice_of(keys, self.n_slices).astype(np.int64)]
        order = np.argsort(at, kind="stable")
        cut = np.searchsorted(at[order], np.arange(len(self.held) + 1))
        out = np.zeros(len(keys), np.int8)
        for p, held in enumerate(self.held):
            own = order[cut[p] : cut[p + 1]]
            if len(own):
                out[own] = levels_found(held.value, keys[own])
            if len(self.held) > 1 and getattr(held, "_path", None):  # can be read again
                vars(held).pop("_value", None)
        return out


def _train(n_slices: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher(by_spaces())
        singles, pairs, size = [], [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            for kind, held in enumerate((singles, pairs)):
                yield in_slices(*np.unique(np.concatenate(held), return_counts=True), n_slices, kind)

        for batch in batches:
            for _, _, data, offsets in text_blocks(batch.column(0)):
                tokens, first = token_block(hasher, data, offsets)
                singles.append(tokens)
                pairs.append(pair_keys(tokens, first)[0])
                size += len(tokens)
                if size >= _FLUSH:
                    yield from flush()
                    singles, pairs, size = [], [], 0
        if size:
            yield from flush()

    return run


_MODEL = "slice int, tokens long, vocabulary long, keys binary, counts binary, top_keys binary, top_counts binary, bits binary"


def _gather(top: int):
    """One row for each slice: exact token counts, its commonest tokens, its part of the filter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple] = {}

        def row(s: int) -> pa.RecordBatch:
            none = (np.zeros(0, np.uint64), np.zeros(0, np.int64))
            keys, counts = held.get(0, none)
            pair_k, pair_c = held.get(1, none)
            best = np.sort(np.lexsort((keys, -counts))[:top])
            bits = mark_slice(np.concatenate([level_keys(keys, counts), level_keys(pair_k, pair_c)]))
            cells = [s, int(counts.sum()), len(keys), keys.tobytes(), counts.tobytes(), keys[best].tobytes(), counts[best].tobytes(), bits.tobytes()]
            kinds = [pa.int32(), pa.int64(), pa.int64()] + [pa.binary()] * 5
            return pa.RecordBatch.from_arrays([pa.array([c], k) for c, k in zip(cells, kinds, strict=True)], names=[x.split()[0] for x in _MODEL.split(", ")])

        now = None
        for s, kind, keys, counts in slices_streamed(batches):
            if s != now and now is not None:
                yield row(now)
                held = {}
            now = s
            held[kind] = merge_counts(keys, counts)
        if now is not None:
            yield row(now)

    return run


class Model:
    """Sizes and commonest tokens, as broadcast; ``parts``, the filter, is broadcast by itself unless it is too large; ``table`` holds the rest by slice."""

    def __init__(self, table: DataFrame, n_slices: int):
        self.n_slices = n_slices
        small = table.select("tokens", "vocabulary", "top_keys", "top_counts").collect()
        self.tokens, self.vocabulary = sum(r.tokens for r in small), sum(r.vocabulary for r in small)
        keys = np.concatenate([np.zeros(0, np.uint64), *[np.frombuffer(r.top_keys, np.uint64) for r in small]])
        counts = np.concatenate([np.zeros(0, np.int64), *[np.frombuffer(r.top_counts, np.int64) for r in small]])
        order = np.argsort(keys)
        self.keys, self.counts = keys[order], counts[order]
        size = table.agg(F.coalesce(F.sum(F.octet_length("bits")), F.lit(0)).alias("n")).first().n
        slices = ((r.slice, bytes(r.bits)) for r in table.select("slice", "bits").toLocalIterator())
        self.parts = FilterParts(table.sparkSession, slices, n_slices, FILTER_BYTES) if size <= MOST_BROADCAST else None

    def __getstate__(self) -> dict:
        return {k: v for k, v in vars(self).items() if k != "parts"}

    def known(self, tokens: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(exact counts, whether they are among the commonest)."""
        if not len(self.keys):
            return np.zeros(len(tokens), np.int64), np.zeros(len(tokens), bool)
        at = np.minimum(np.searchsorted(self.keys, tokens), len(self.keys) - 1)
        hit = self.keys[at] == tokens
        return np.where(hit, self.counts[at], 0), hit

    def log_probabilities(self, place: np.ndarray, first: np.ndarray, own_level: np.ndarray, pair_level: np.ndarray) -> np.ndarray:
        """log10 of the smoothed probability of every token, from the levels of distinct tokens and of pairs alone."""
        count = count_at(own_level)
        single = ((count + 1) / (self.tokens + self.vocabulary + 1))[place]
        context = np.zeros(len(place))
        context[1:] = count[place][:-1]
        context[first[:-1]] = 0
        seen = np.minimum(np.where(context > 0, 1.0, 0.0) * count_at(pair_level), context)
        return np.log10((seen + SMOOTHING * single) / (context + SMOOTHING))


def train(docs: DataFrame) -> tuple[DataFrame, Model]:
    """Counts tokens and pairs of all ``docs``."""
    n_slices = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counted = docs.select("text").mapInArrow(_train(n_slices), "slice int, kind int, keys binary, counts binary")
    model = counted.repartition(n_slices, "slice").sortWithinPartitions("slice", "kind").mapInArrow(_gather(max(1, COMMON_TOKENS // n_slices)), _MODEL)
    table = written(model)
    return table, Model(table, n_slices)


#: What a block of texts sends on: its documents, questions for exact counts and for levels of tokens and pairs, and its tokens.
DOCUMENT, COUNTS, LEVELS, PAIR_LEVELS, TOKENS = range(5)
_SENT = "origin string, kind int, row int, doc_id {id_type}, n_tokens long, common_sum double, common_known long, score double, slice int, keys binary, rows binary"


def _tokens_of(hasher: WordHasher, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """As ``token_block``, with less held at a time."""
    done = [token_block(hasher, data, offsets) for _, _, data, offsets in text_blocks(texts, HASHED_BYTES)]
    starts = np.cumsum([0, *[len(t) for t, _ in done]])
    return np.concatenate([t for t, _ in done]), np.concatenate([[0], *[f[1:] + at for (_, f), at in zip(done, starts, strict=False)]])


def _score(held, parts: FilterParts | None, schema: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        model: Model = held.value
        hasher = WordHasher(by_spaces())
        total = model.tokens + model.vocabulary + 1
        per_text = lambda x, first: np.add.reduceat(x, first[:-1])  # noqa: E731  every text has its end token

        def sent(origin: str, kind: int, n: int, **cells) -> pa.RecordBatch:
            cells |= {"origin": [origin] * n, "kind": [kind] * n}
            made = [pa.nulls(n, f.type) if f.name not in cells else c if isinstance(c := cells[f.name], pa.Array) else pa.array(c, f.type) for f in schema]
            return pa.RecordBatch.from_arrays(made, schema=schema)

        def by_slice(origin: str, kind: int, keys: np.ndarray, **more: np.ndarray) -> pa.RecordBatch:
            """Ascending keys, and what goes with them, a row for each slice that has any."""
            cut = slice_bounds(keys, model.n_slices)
            own = [s for s in range(model.n_slices) if cut[s] < cut[s + 1]]
            packed = {n: [x[cut[s] : cut[s + 1]].tobytes() for s in own] for n, x in ({"keys": keys} | more).items()}
            return sent(origin, kind, len(own), slice=own, **packed)

        def close(blocks: list[tuple]) -> Iterator[pa.RecordBatch]:
            probes, places, level = [], [], None
            for _, tokens, first in blocks:
                own, place = np.unique(tokens, return_inverse=True)
                probes += [own, pair_keys(tokens, first)[0]]
                places.append(place.astype(np.int32))
            if parts is not None:
                level = np.split(parts.levels(np.concatenate(probes)), np.cumsum([len(x) for x in probes])[:-1])
                probes = []
            for k, (ids, tokens, first) in enumerate(blocks):
                origin, n = uuid.uuid4().hex, len(ids)
                count, hit = model.known(tokens)
                base = np.where(hit, np.log10((count + 1) / total), 0.0)
                cells = {"row": np.arange(n), "doc_id": ids, "n_tokens": np.diff(first), "common_sum": per_text(base, first), "common_known": per_text((hit & (count > 0)).astype(np.int64), first)}
                if level is not None:
                    cells["score"] = per_text(model.log_probabilities(places[k], first, level[2 * k], level[2 * k + 1]), first)
                yield sent(origin, DOCUMENT, n, **cells)
                rare = np.flatnonzero(~hit)
                rare = rare[np.argsort(tokens[rare], kind="stable")]
                yield by_slice(origin, COUNTS, tokens[rare], rows=(np.searchsorted(first, rare, "right") - 1).astype(np.uint32))
                if level is None:
                    yield by_slice(origin, LEVELS, probes[2 * k])
                    yield by_slice(origin, PAIR_LEVELS, np.unique(probes[2 * k + 1]))
                    yield sent(origin, TOKENS, 1, keys=[tokens.tobytes()], rows=[first.astype(np.int64).tobytes()])

        blocks, size = [], 0
        for batch in batches:
            for a, b, data, _ in text_blocks(batch.column(1), ROUND_BYTES):
                if blocks and size + len(data) > ROUND_BYTES:  # batches end a little under it: two would be a round of twice its size
                    yield from close(blocks)
                    blocks, size = [], 0
                blocks.append((pa.concat_arrays([batch.column(0).slice(a, b - a)]), *_tokens_of(hasher, batch.column(1).slice(a, b - a))))
                size += len(data)
                if size >= ROUND_BYTES:
                    yield from close(blocks)
                    blocks, size = [], 0
        if blocks:
            yield from close(blocks)

    return run


def _answer_levels(n_slices: int):
    """Reads a slice's part of the filter (no origin), then its questions; answers with the levels of their keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, part = None, None
        for batch in batches:
            out: list[tuple] = []
            for s, kind, origin, keys in zip(*[x.to_pylist() for x in batch.columns], strict=True):
                if s != now:
                    now, part = s, None
                if origin == "":
                    part = SlicedFilter.of([(s, keys)], n_slices)
                    continue
                asked = np.frombuffer(keys, np.uint64)
                out.append((origin, kind, s, (levels_found(part, asked) if part else np.zeros(len(asked), np.int8)).tobytes()))
            cols = list(zip(*out, strict=True)) if out else [()] * 4
            kinds = [pa.string(), pa.int32(), pa.int32(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["origin", "kind", "slice", "keys"])

    return run


def _score_answered(held):
    """Per origin: the levels of its tokens, then of its pairs (slices in order, so keys in order), then its tokens; out come the scores."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model: Model = held.value
        now, found = None, {LEVELS: [], PAIR_LEVELS: []}
        for batch in batches:
            for origin, kind, _, keys, rows in zip(*[x.to_pylist() for x in batch.columns], strict=True):
                if origin != now:
                    now, found = origin, {LEVELS: [], PAIR_LEVELS: []}
                if kind != TOKENS:
                    found[kind].append(keys)
                    continue
                tokens, first = np.frombuffer(keys, np.uint64), np.frombuffer(rows, np.int64)
                own, pair = (np.frombuffer(b"".join(found[k]), np.int8) for k in (LEVELS, PAIR_LEVELS))
                place = np.unique(tokens, return_inverse=True)[1]
                pair_place = np.unique(pair_keys(tokens, first)[0], return_inverse=True)[1]
                score = np.add.reduceat(model.log_probabilities(place, first, own, pair[pair_place]), first[:-1])
                n = len(score)
                yield pa.RecordBatch.from_arrays([pa.array([origin] * n, pa.string()), pa.array(np.arange(n, dtype=np.int32)), pa.array(score)], names=["origin", "row", "routed_score"])

    return run


def _answer(total: int):
    """Reads a slice's counts (kind 0), then its questions (kind 1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, counts = None, np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for batch in batches:
            out: list[tuple] = []
            for s, kind, origin, k, c in zip(*[x.to_pylist() for x in batch.columns], strict=True):
                if s != now:
                    now, keys, counts = s, np.zeros(0, np.uint64), np.zeros(0, np.int64)
                if kind == 0:
                    keys, counts = np.frombuffer(k, np.uint64), np.frombuffer(c, np.int64)
                    continue
                asked = np.frombuffer(k, np.uint64)
                at = np.minimum(np.searchsorted(keys, asked), max(len(keys) - 1, 0))
                got = np.where(keys[at] == asked, counts[at], 0) if len(keys) else np.zeros(len(asked), np.int64)
                out.append((origin, c, np.minimum(got, 0xFFFFFFFF).astype(np.uint32).tobytes()))
            cols = list(zip(*out, strict=True)) if out else [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), pa.array(cols[1], pa.binary()), pa.array(cols[2], pa.binary())], names=["origin", "rows", "counts"])

    return run


def _sum_up(total: int):
    """Per origin: the answers of all slices, summed by text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now: str | None = None
        rows: list[bytes] = []
        counts: list[bytes] = []

        def close() -> pa.RecordBatch:
            r = np.frombuffer(b"".join(rows), np.uint32)
            c = np.frombuffer(b"".join(counts), np.uint32)
            n = int(r.max()) + 1
            base = np.bincount(r, np.log10((c + 1.0) / total), n)
            known, asked = np.bincount(r, c > 0, n), np.bincount(r, minlength=n)
            own = np.flatnonzero(asked)
            return pa.RecordBatch.from_arrays([pa.array([now] * len(own), pa.string()), pa.array(own.astype(np.int32)), pa.array(base[own]), pa.array(known[own].astype(np.int64))], names=["origin", "row", "rare_sum", "rare_known"])

        for batch in batches:
            for origin, r, c in zip(*[x.to_pylist() for x in batch.columns], strict=True):
                if origin != now and rows:
                    yield close()
                    rows, counts = [], []
                now = origin
                rows.append(r)
                counts.append(c)
        if rows:
            yield close()

    return run


def _routed_scores(passed: DataFrame, table: DataFrame, held, n: int) -> DataFrame:
    """(origin, row, routed_score): probes go to the slices of the filter and levels come back."""
    bits = table.select("slice", F.lit(DOCUMENT).alias("kind"), F.lit("").alias("origin"), F.col("bits").alias("keys"))
    asked = passed.where(F.col("kind").isin(LEVELS, PAIR_LEVELS)).select("slice", "kind", "origin", "keys")
    levels = bits.unionByName(asked).repartition(n, "slice").sortWithinPartitions("slice", "kind").mapInArrow(_answer_levels(n), "origin string, kind int, slice int, keys binary")
    tokens = passed.where(F.col("kind") == TOKENS).select("origin", "kind", F.lit(0).alias("slice"), "keys", "rows")
    gathered = levels.withColumn("rows", F.lit(None).cast("binary")).unionByName(tokens).repartition(n, "origin").sortWithinPartitions("origin", "kind", "slice")
    return gathered.mapInArrow(_score_answered(held), "origin string, row int, routed_score double")


def score_texts(docs: DataFrame, table: DataFrame, model: Model) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score and score of every document."""
    spark, n = docs.sparkSession, model.n_slices
    total = model.tokens + model.vocabulary + 1
    held = spark.sparkContext.broadcast(model)
    ddl = _SENT.format(id_type=dict(docs.dtypes)["doc_id"])
    passed = written(docs.select("doc_id", "text").mapInArrow(_score(held, model.parts, to_arrow_schema(T._parse_datatype_string(ddl))), ddl))
    counts = table.select("slice", F.lit(0).alias("kind"), F.lit("").alias("origin"), "keys", F.col("counts").alias("rows"))
    asked = passed.where(F.col("kind") == COUNTS).select("slice", F.lit(1).alias("kind"), "origin", "keys", "rows")
    answers = counts.unionByName(asked).repartition(n, "slice").sortWithinPartitions("slice", "kind").mapInArrow(_answer(total), "origin string, rows binary, counts binary")
    sums = answers.repartition(n, "origin").sortWithinPartitions("origin").mapInArrow(_sum_up(total), "origin string, row int, rare_sum double, rare_known long")
    scored = passed.where(F.col("kind") == DOCUMENT).select("origin", "row", "doc_id", "n_tokens", "common_sum", "common_known", "score").join(sums, ["origin", "row"], "left")
    if model.parts is None:
        scored = scored.join(_routed_scores(passed, table, held, n), ["origin", "row"]).withColumn("score", F.col("routed_score"))
    return scored.select(
        "doc_id", "n_tokens", (F.col("common_known") + F.coalesce("rare_known", F.lit(0))).alias("n_known"), F.lit(model.tokens).cast("long").alias("train_tokens"),
        (F.col("common_sum") + F.coalesce("rare_sum", F.lit(0.0))).alias("base_score"), "score",
    )


def held_out(doc_id) -> "F.Column":
    return F.pmod(id_crc(doc_id), F.lit(7)) == 2

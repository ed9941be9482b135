"""Token counts by a finite-state transducer compiled from a tokenizer's merges.

A piece ends a text's tokens exactly where it may stand after the token that ends before it, and
two tokens may stand side by side if no merge across their seam comes before the merges that use
up its two sides. So the last token and the number of tokens of every beginning of a text follow
from the symbols one by one. What later symbols can still ask for is the last token at the places
where a longer piece may have begun, and how many tokens fewer there were: that is the state. A
transition is annotated with the tokens that it emits (a late merge emits a negative number); the
sum over a text is the number of its tokens. Equal states are one state, so the machine is
deterministic. States and transitions are compiled when a text first asks for them, in a bounded
table, because a machine for all texts would be far larger than the texts in hand need.

A seam that no piece contains returns the machine to its start. So a chunk of a text maps the
state it is entered in to an exit state and a count by three values: the symbols up to its first
such seam, the tokens emitted after it, and the state at its end. Maps compose associatively. A
long text is cut into chunks that separate tasks summarise, and its maps are composed by a
balanced scan.

Edge cases: null and empty texts have no token; texts are never cut off; equal rows count alike;
result columns replace input columns of the same name; an empty table gives an empty table.
"""

from __future__ import annotations

import pickle
import re
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import append_by_arrow, with_results, without

LIMIT = 4096
#: Code points of a text summarised as one chunk; longer texts are counted by chunks in separate tasks.
CHUNK = 1 << 20
#: States that a worker remembers.
REMEMBERED = 200_000
#: Segments (from one seam that no piece contains to the next, as a word) that a worker remembers as one transition, and their length.
SEGMENTS, LONGEST = 400_000, 64
#: Fixed value: how the model writes a space.
SPACE = "▁"
_NEVER = float("inf")
_START = ((0, "", 0),)


class State(dict):
    """Next states by symbol. ``emit``: tokens that entering it emits.

    ``recent``: the symbols since the earliest place where a longer piece may have begun. ``places``: (symbols
    back, last token there, tokens fewer), the farthest first; the last is where the text is now.
    """

    __slots__ = ("emit", "machine", "places", "recent")

    def __missing__(self, symbol: str) -> "State":
        new = self[symbol] = self.machine.compile(self, symbol)
        return new


class ChunkMap(NamedTuple):
    """What a chunk does to the state it is entered in.

    ``head``: symbols up to the first seam that no piece contains. ``rest``: the state at the end (recent, places)
    and the tokens emitted after that seam; None if there is no such seam.
    """

    head: str
    rest: tuple[tuple[str, tuple], int] | None


class Segments(dict):
    """Tokens emitted from the start over a whole segment: its transitions as one."""

    def __init__(self, machine: "Transducer"):
        self.machine = machine

    def __missing__(self, segment: str) -> int:
        n = self.machine.run(self.machine.start, segment)[1]
        if len(segment) <= LONGEST:
            if len(self) >= SEGMENTS:
                self.clear()
            self[segment] = n
        return n


class Transducer:
    """Compiled from a model of merges by rank (``sentencepiece``) with bytes for symbols it lacks."""

    def __init__(self, path: str):
        import sentencepiece

        library = sentencepiece.SentencePieceProcessor(model_file=path)
        ids = range(library.get_piece_size())
        plain = [i for i in ids if not (library.is_byte(i) or library.is_control(i) or library.is_unknown(i) or library.is_unused(i))]
        self.rank = {library.id_to_piece(i).replace(SPACE, " "): -library.get_score(i) for i in plain}
        long = [p for p in self.rank if len(p) > 1]
        if not any(library.is_byte(i) for i in ids) or not {c for p in long for c in p} <= self.rank.keys():
            raise ValueError("only models whose symbols are pieces, with bytes for others, can be compiled")
        self.heads = {p[:k] for p in long for k in range(1, len(p))}
        self.inner = {p[k : k + 2] for p in long for k in range(len(p) - 1)}
        ranks = sorted(self.rank[p] for p in long)
        self.tied = {a for a, b in zip(ranks, ranks[1:], strict=False) if a == b}
        self.sides: dict[str, tuple] = {}
        self.side_by_side: dict[tuple[str, str], bool] = {}
        self.states: dict[tuple, State] = {}
        self.start = None
        self.start = self.state("", _START, 0)
        self.whole = Segments(self)
        loose = not any(b == " " != a or "\n" in a + b for a, b in self.inner)
        self.segments = re.compile(r"\n| *[^ \n]+| +" if loose else r"(?s).+")

    def merges(self, text: str) -> tuple[list[str], list[tuple[str, str]]]:
        """(pieces of ``text``, its merges in order): least rank first, then leftmost."""
        parts, done = list(text), []
        while True:
            ranked = [(self.rank[a + b], k) for k, (a, b) in enumerate(zip(parts, parts[1:], strict=False)) if a + b in self.rank]
            if not ranked:
                return parts, done
            k = min(ranked)[1]
            done.append((parts[k], parts[k + 1]))
            parts[k : k + 2] = [parts[k] + parts[k + 1]]

    def sides_of(self, token: str) -> tuple[list, list]:
        """The parts at a token's left and right side from the symbol up, each with the rank of the merge that uses it up."""
        found = self.sides.get(token)
        if found is None:
            halves = {a + b: (a, b) for a, b in self.merges(token)[1]}
            found = ([], [])
            for side in (0, 1):
                part, used = token, _NEVER
                while True:
                    found[side].append((part, used))
                    if part not in halves:
                        break
                    part, used = halves[part][side], self.rank[part]
                found[side].reverse()
            self.sides[token] = found
        return found

    def may_follow(self, a: str, b: str) -> bool:
        """Whether the tokens of a + b are a and b."""
        known = self.side_by_side.get((a, b))
        if known is not None:
            return known
        left, right = self.sides_of(a)[1], self.sides_of(b)[0]
        if any(used in self.tied for _, used in left + right):
            apart = self.merges(a + b)[0] == [a, b]
        else:
            i = j = 0
            while True:
                (x, x_used), (y, y_used) = left[i], right[j]
                across = self.rank.get(x + y)
                if across is not None and across < x_used and across <= y_used:
                    apart = False
                    break
                if x_used == y_used == _NEVER:
                    apart = across is None
                    break
                if x_used <= y_used:
                    i += 1
                else:
                    j += 1
        if len(self.side_by_side) >= 4 * REMEMBERED:
            self.side_by_side = {}
        self.side_by_side[a, b] = apart
        return apart

    def state(self, recent: str, places: tuple, emit: int) -> State:
        key = recent, places, emit
        found = self.states.get(key)
        if found is None:
            if len(self.states) >= REMEMBERED:  # states in use live on until they are left
                self.states = {}
                self.start.clear()
            found = self.states[key] = State()
            found.machine, found.recent, found.places, found.emit = self, recent, places, emit
        return found

    def compile(self, state: State, symbol: str) -> State:
        """The state after ``symbol``."""
        if symbol not in self.rank:
            return self.state("", _START, len(symbol.encode()))
        recent, places, before = state.recent, state.places, state.places[-1][1]
        if not before or before[-1] + symbol not in self.inner:
            recent, places = "", _START
        token, emit, grown = "", 0, []
        for back, last, fewer in places:
            end = recent[len(recent) - back :] + symbol
            if not token and end in self.rank and (not last or self.may_follow(last, end)):
                token, emit = end, 1 - fewer
            if end in self.heads:
                grown.append((back + 1, last, fewer))
        recent = (recent + symbol)[len(recent) + 1 - grown[0][0] :] if grown else ""
        return self.state(recent, (*[(back, last, fewer + emit) for back, last, fewer in grown], (0, token, 0)), emit)

    def run(self, state: State, symbols: str) -> tuple[State, int]:
        n = 0
        for c in symbols:
            state = state[c]
            n += state.emit
        return state, n

    def symbols(self, text: str) -> str:
        """The library puts a space before every text that is not empty."""
        return " " + text.replace(SPACE, " ") if text else ""

    def count(self, text: str) -> int:
        return sum(map(self.whole.__getitem__, self.segments.findall(self.symbols(text))))

    # ---- chunks ----

    def summary(self, symbols: str) -> ChunkMap:
        """The map of a chunk of symbols, cut anywhere."""
        for k in range(1, len(symbols)):
            if symbols[k - 1 : k + 1] not in self.inner:
                state, n = self.run(self.start, symbols[k:])
                return ChunkMap(symbols[:k], ((state.recent, state.places), n))
        return ChunkMap(symbols, None)

    def compose(self, a: ChunkMap, b: ChunkMap) -> ChunkMap:
        """The map of a's chunk followed by b's."""
        if not a.head or not b.head:
            return a if a.head else b
        if a.rest is None:
            joined = self.summary(a.head[-1] + b.head)
            if joined.rest is None:
                return ChunkMap(a.head + b.head, b.rest)
            inner = ChunkMap(a.head + joined.head[1:], joined.rest)
            return inner if b.rest is None else ChunkMap(inner.head, (b.rest[0], inner.rest[1] + b.rest[1]))
        state, n = self.run(self.state(*a.rest[0], 0), b.head)
        if b.rest is None:
            return ChunkMap(a.head, ((state.recent, state.places), a.rest[1] + n))
        return ChunkMap(a.head, (b.rest[0], a.rest[1] + n + b.rest[1]))

    def scan(self, maps: list[ChunkMap]) -> ChunkMap:
        """Composes neighbours level by level."""
        while len(maps) > 1:
            maps = [self.compose(*maps[i : i + 2]) if i + 1 < len(maps) else maps[i] for i in range(0, len(maps), 2)]
        return maps[0] if maps else ChunkMap("", None)

    def emitted(self, m: ChunkMap) -> int:
        """Tokens of a whole text whose map is ``m``."""
        return self.run(self.start, m.head)[1] + (m.rest[1] if m.rest else 0)


_MACHINES: dict[str, Transducer] = {}


def machine_of(path: str) -> Transducer:
    """One for each worker process: what one task compiles serves the next."""
    if path not in _MACHINES:
        _MACHINES[path] = Transducer(path)
    return _MACHINES[path]


#: What tells long texts apart: their length and 96 bits of hash.
_KEY = ["_text_length", "_text_hash", "_text_check"]


def _key() -> list:
    return [c.alias(n) for n, c in zip(_KEY, [F.length("text"), F.xxhash64("text"), F.hash("text")], strict=True)]


def _long_counts(long: DataFrame, path: str, chunk: int) -> DataFrame:
    """(key, n_tokens) of different long texts: chunks are summarised wherever they fall, then a text's maps are composed."""
    keyed = long.select("text", *_key())
    cut = keyed.select(*_KEY, "text", F.explode(F.sequence(F.lit(0), F.ceil(F.col("_text_length") / chunk).cast("int") - 1)).alias("part"))
    chunks = cut.select(*_KEY, "part", F.substring("text", F.col("part") * chunk + 1, F.lit(chunk)).alias("chunk")).groupBy(*_KEY, "part").agg(F.first("chunk").alias("chunk"))

    def summarise(batches):
        machine = machine_of(path)
        for batch in batches:
            parts, texts = batch.column(3).to_pylist(), batch.column(4).to_pylist()
            maps = [machine.summary(machine.symbols(t) if p == 0 else t.replace(SPACE, " ")) for p, t in zip(parts, texts, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(list(map(pickle.dumps, maps)), pa.binary())], names=[*_KEY, "part", "map"])

    def compose(batches):
        machine, now, held = machine_of(path), None, []

        def closed() -> pa.RecordBatch:
            n = machine.emitted(machine.scan([pickle.loads(m) for m in held]))
            return pa.RecordBatch.from_arrays([*[pa.array([v], k) for v, k in zip(now, (pa.int32(), pa.int64(), pa.int32()), strict=True)], pa.array([n], pa.int64())], names=[*_KEY, "_counted"])

        for batch in batches:
            for *key, _, m in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if key != now:
                    if held:
                        yield closed()
                    now, held = key, []
                held.append(m)
        if held:
            yield closed()

    ddl = "_text_length int, _text_hash long, _text_check int"
    maps = chunks.mapInArrow(summarise, f"{ddl}, part int, map binary")
    return maps.repartition(*_KEY).sortWithinPartitions(*_KEY, "part").mapInArrow(compose, f"{ddl}, _counted long")


def count_tokens(docs: DataFrame, path: str, keep_columns: bool = True, chunk: int = CHUNK) -> DataFrame:
    """Input columns plus n_bytes and n_tokens, as the library counts them without added tokens."""

    def make():
        machine = machine_of(path)

        def work(batch: pa.RecordBatch) -> list:
            return [pa.array([machine.count(t.as_py() or "") for t in batch.column(batch.schema.get_field_index("text"))], pa.int64())]

        return work

    base = without(docs, ["n_bytes", "n_tokens"]) if keep_columns else docs.select("doc_id", "text")
    is_long = F.coalesce(F.length("text") > chunk, F.lit(False))
    short = append_by_arrow(base.where(~is_long), "n_tokens long", make)
    long = base.where(is_long)
    row = F.struct(*[F.col(f"`{c}`") for c in base.columns]).alias("row")
    joined = long.select(row, *_key()).join(_long_counts(long, path, chunk), _KEY).select("row.*", F.col("_counted").alias("n_tokens"))
    size = F.coalesce(F.octet_length("text").cast("long"), F.lit(0))
    return with_results(short.unionByName(joined), {"n_bytes": size, "n_tokens": F.col("n_tokens")})

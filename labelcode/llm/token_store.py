"""Token ids as binary files: documents compressed one by one with a shared dictionary.

File: magic, id width (2 or 4 bytes), sha256 of the dictionary; one zstandard frame per document
holding its ids as little-endian integers; an index (Arrow: doc_id, n_tokens, offset of the frame);
a tail with the place of the index. One document is read by its index row: no other
frame is touched. The dictionary, trained on the serialised ids of a bounded sample, is a file
beside them; readers check its hash.

Documents are dealt out by ranges of doc_id, so file after file is ascending; a manifest row per file,
committed by Spark, names the files of successful tasks only. Ids of a text are those of its
space-separated words: the tokenizer splits at white space, so each distinct word is encoded once.

Edge cases: null and blank texts hold the end id alone; null ids come first; rows that repeat an id
are adjacent, in order of their text; an empty table gives no file and an empty result.
"""

from __future__ import annotations

import hashlib
import io
import re
import struct
import uuid
import zlib
from collections.abc import Collection, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import by_spaces, scratch_dir, text_blocks, words_of, written

MAGIC = b"LCTOK1\0\0"
TAIL = struct.Struct("<QQ8s")
END_ID = 2
DICTIONARY_BYTES = 64 << 10
#: Documents in the dictionary's training sample, and the most bytes of text of each.
SAMPLE_DOCS, SAMPLE_TEXT = 400, 16 << 10
#: Bytes of text that are encoded at a time.
ENCODED_BYTES = 8 << 20
#: Words whose ids are put together at a time.
PLACED = 1 << 20
#: Words whose ids a worker remembers.
REMEMBERED = 1_200_000


#: What a word of plain letters, digits and ASCII marks falls into, as the tokenizer's own rule cuts it.
_CUT = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[!-/:-@\[-`{-~]+")
_PLAIN = re.compile("[!-~À-ÖØ-öø-ÿ]*")
_PROBES = r"""don't It'S a1b22 Ünïcode x--y. ß ''s hello e.g., WORLD'Lls ÿØå 3,14% a_b `~!@#$%^&*()[]{}|;:\",./?= 'vex 'D'm"""


def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: itself if printable, else one from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = (b for b in range(256) if b not in set(shown))
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(spare)}


class Recent(dict):
    """A bounded memory in two generations: what is not used for a whole generation is forgotten."""

    def __init__(self, most: int):
        super().__init__()
        self.most, self.older = most // 2, {}

    def recall(self, keys: Collection) -> set:
        """Makes the known among ``keys`` current; returns the unknown."""
        new = {k for k in keys if k not in self}
        if len(self) + len(new) > self.most:
            self.older = dict(self)
            self.clear()
            new = set(keys)
        found = {k for k in new if k in self.older}
        self.update([(k, self.older[k]) for k in found])
        return new - found


class WordEncoder:
    """Ids of whole texts by way of their distinct words, and of these by way of the tokenizer's own pieces."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.kind = np.dtype("<u4" if self.tokenizer.get_vocab_size() > 1 << 16 else "<u2")
        self.pieces = Recent(REMEMBERED)
        # remembered words, their ids one after another, how many each has and in which block it was last met; first the end id, as an empty word
        self.words, self.ids = pa.array([b""], pa.large_binary()), np.array([END_ID], self.kind)
        self.size, self.met, self.blocks = np.ones(1, np.int64), np.zeros(1, np.int64), 0
        self.letters = byte_letters()
        self.code = struct.Struct("<I" if self.kind.itemsize == 4 else "<H").pack
        self.spaced = by_spaces()
        self.marks = re.compile("|".join(re.escape(t.content) for t in self.tokenizer.get_added_tokens_decoder().values()) or "(?!)")
        # cutting and merging here must agree with the tokenizer on probes; if not, whole words go to it
        probes = _PROBES.split()
        self.short = self._whole(probes) == self._parted(probes)

    def _whole(self, words: list[str]) -> list[bytes]:
        many = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        return [b"".join(map(self.code, e.ids)) for e in many(words, add_special_tokens=False)]

    def _merged(self, piece: str) -> bytes:
        spelt = piece if piece.isascii() else piece.encode().decode("latin-1").translate(self.letters)
        return b"".join([self.code(t.id) for t in self.tokenizer.model.tokenize(spelt)])

    def _parted(self, words: list[str]) -> list[bytes]:
        cut = [_CUT.findall(w.lower()) for w in words]
        for piece in self.pieces.recall(set().union(*cut)):
            self.pieces[piece] = self._merged(piece)
        get = self.pieces.__getitem__
        return [b"".join(map(get, c)) for c in cut]

    def learn(self, words: list[bytes]) -> list[bytes]:
        """Ids of new words: plain ones by pieces, all others whole."""
        text, out = [w.decode() for w in words], [b""] * len(words)
        plain = [self.short and _PLAIN.fullmatch(t) is not None and self.marks.search(t) is None for t in text]
        for own, encode in ((True, self._parted), (False, self._whole)):
            for at in range(0, len(words), 20_000):
                rows = [k for k in range(at, min(at + 20_000, len(words))) if plain[k] == own]
                if rows:
                    for k, ids in zip(rows, encode([text[k] for k in rows]), strict=True):
                        out[k] = ids
        return out

    def _places(self, distinct: pa.LargeBinaryArray) -> np.ndarray:
        """Where these words are among the remembered ones; new ones are encoded and appended."""
        found = pc.index_in(distinct, value_set=self.words)
        new = found.is_null()
        at, lacking, unknown = found.fill_null(0).to_numpy().astype(np.int64), new.to_numpy(zero_copy_only=False), distinct.filter(new)
        at[lacking] = len(self.words) + np.arange(len(unknown))
        coded = self.learn(unknown.to_pylist())
        self.words = pa.concat_arrays([self.words, unknown])
        self.ids = np.concatenate([self.ids, np.frombuffer(b"".join(coded), self.kind)])
        self.size = np.concatenate([self.size, np.fromiter(map(len, coded), np.int64, len(coded)) // self.kind.itemsize])
        self.met = np.concatenate([self.met, np.zeros(len(coded), np.int64)])
        self.blocks += 1
        self.met[at] = self.blocks
        return at

    def _forget(self) -> None:
        """Keeps the end id and the half met last."""
        self.met[0] = self.blocks + 1
        keep = np.sort(np.argpartition(-self.met, REMEMBERED // 2)[: REMEMBERED // 2])
        begin, size = (np.cumsum(self.size) - self.size)[keep], self.size[keep]
        self.ids = self.ids[np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(size.sum())]
        self.words, self.size, self.met = self.words.take(pa.array(keep)), size, self.met[keep]

    def encode(self, texts: pa.Array | list[bytes]) -> list[bytes]:
        """Serialised ids of each text with the end id."""
        column = texts if isinstance(texts, pa.Array) else pa.array(texts, pa.large_binary())
        return [ids for _, _, data, offsets in text_blocks(column.fill_null(b""), ENCODED_BYTES) for ids in self._block(data, offsets)]

    def _block(self, data: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        """Each distinct word is looked up once; where it occurs its ids are copied."""
        starts, ends, first = words_of(self.spaced, data, offsets)
        at = np.concatenate([[0], np.cumsum(ends - starts)])
        words = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(starts), [None, pa.py_buffer(at), pa.py_buffer(data[self.spaced[data]])]).dictionary_encode()
        known = self._places(words.dictionary)
        texts = np.arange(len(first))
        place = np.zeros(len(starts) + len(first) - 1, np.int64)
        place[np.arange(len(starts)) + np.repeat(texts[:-1], np.diff(first))] = known[words.indices.to_numpy()]
        begin, many, out = np.cumsum(self.size) - self.size, self.size[place], []
        for k in range(0, len(place), PLACED):
            n = many[k : k + PLACED]
            out.append(self.ids[np.repeat(begin[place[k : k + PLACED]] - (np.cumsum(n) - n), n) + np.arange(n.sum())])
        ids = np.concatenate(out)
        cut = np.concatenate([[0], np.cumsum(many)])[first + texts].tolist()
        if len(self.words) > REMEMBERED:
            self._forget()
        return [ids[a:b].tobytes() for a, b in zip(cut, cut[1:], strict=False)]


_ENCODERS: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    """One encoder for all tasks that a worker process runs."""
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def open_uri(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def train_dictionary(samples: list[bytes]) -> bytes:
    """A trained dictionary, or the raw samples where there are too few to train on; may be empty."""
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes() if len(samples) >= 16 else b"".join(samples)[:DICTIONARY_BYTES]
    except zstandard.ZstdError:
        return b"".join(samples)[:DICTIONARY_BYTES]


def _codec(dictionary: bytes) -> dict:
    return {"dict_data": zstandard.ZstdCompressionDict(dictionary)} if dictionary else {}


class FileWriter:
    def __init__(self, out, dictionary: bytes, width: int, id_type: pa.DataType):
        self.out, self.id_type = out, id_type
        self.press = zstandard.ZstdCompressor(level=3, **_codec(dictionary))
        head = MAGIC + struct.pack("<I", width) + hashlib.sha256(dictionary).digest()
        out.write(head)
        self.at, self.width, self.total = len(head), width, 0
        self.ids, self.counts, self.offsets = [], [], []

    def add(self, doc_id, ids: bytes) -> None:
        frame = self.press.compress(ids)
        self.out.write(frame)
        self.ids.append(doc_id)
        self.counts.append(len(ids) // self.width)
        self.offsets.append(self.at)
        self.at += len(frame)
        self.total += self.counts[-1]

    def close(self) -> None:
        table = pa.table({"doc_id": pa.array(self.ids, self.id_type), "n_tokens": pa.array(self.counts, pa.int64()), "offset": pa.array(self.offsets, pa.int64())})
        sink = io.BytesIO()
        with pa.ipc.new_stream(sink, table.schema) as w:
            w.write_table(table)
        self.out.write(sink.getvalue())
        self.out.write(TAIL.pack(self.at, len(sink.getvalue()), MAGIC))
        self.out.close()


class FileReader:
    """Index and single documents of one file, or all of them in order."""

    def __init__(self, uri: str, dictionary: bytes):
        fs, path = open_uri(uri)
        self.file = fs.open_input_file(path)
        size = self.file.size()
        head = self.file.read_at(len(MAGIC) + 36, 0)
        self.index_at, length, magic = TAIL.unpack(self.file.read_at(TAIL.size, size - TAIL.size))
        if head[:8] != MAGIC or magic != MAGIC or head[12:44] != hashlib.sha256(dictionary).digest():
            raise ValueError(f"{uri}: not a token file of this dictionary")
        self.width = struct.unpack("<I", head[8:12])[0]
        self.index = pa.ipc.open_stream(self.file.read_at(length, self.index_at)).read_all()
        self.offsets = [*self.index["offset"].to_pylist(), self.index_at]
        self.unpress = zstandard.ZstdDecompressor(**_codec(dictionary))

    def raw(self, k: int) -> bytes:
        return self.unpress.decompress(self.file.read_at(self.offsets[k + 1] - self.offsets[k], self.offsets[k]))

    def ids(self, k: int) -> np.ndarray:
        return np.frombuffer(self.raw(k), "<u4" if self.width == 4 else "<u2").astype(np.uint32)


def _write(folder: str, tokenizer: str, held, id_type: pa.DataType):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        coder, writer, name = None, None, ""
        for batch in batches:
            if coder is None:
                coder = encoder(tokenizer)
                name = f"{folder}/part-{part:06d}-{uuid.uuid4().hex}.tok"
                fs, path = open_uri(name)
                writer = FileWriter(fs.open_output_stream(path), held.value, coder.kind.itemsize, id_type)
            texts = batch.column(1).cast(pa.large_binary())
            for doc_id, ids in zip(batch.column(0).to_pylist(), coder.encode(texts), strict=True):
                writer.add(doc_id, ids)
        if writer is not None:
            writer.close()
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([name]), pa.array([len(writer.ids)], pa.int64()), pa.array([writer.total], pa.int64())], names=["part", "file", "n_docs", "n_ids"])

    return run


def write_tokens(docs: DataFrame, tokenizer: str, folder: str | None = None) -> tuple[DataFrame, str]:
    """Writes the files; returns the manifest (part, file, n_docs, n_ids, start) and the dictionary's file."""
    spark = docs.sparkSession
    folder = folder or scratch_dir(spark)
    fs, path = open_uri(folder)
    fs.create_dir(path, recursive=True)
    picked = [r.doc_id for r in docs.where("doc_id is not null").select("doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE_DOCS).collect()]
    rows = docs.where(F.col("doc_id").isin(picked)).where(F.octet_length("text") <= SAMPLE_TEXT).select("doc_id", "text").limit(2 * SAMPLE_DOCS).collect() if picked else []
    rows.sort(key=lambda r: (r.doc_id, r.text))
    dictionary = train_dictionary(WordEncoder(tokenizer).encode([r.text.encode() for r in rows]))
    with fs.open_output_stream(f"{path}/dictionary.zdict") as out:
        out.write(dictionary)
    held = spark.sparkContext.broadcast(dictionary)
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    from pyspark.sql.pandas.types import to_arrow_type

    id_type = to_arrow_type(docs.schema["doc_id"].dataType)
    dealt = docs.select("doc_id", "text").repartitionByRange(n, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    manifest = written(dealt.mapInArrow(_write(folder, tokenizer, held, id_type), "part int, file string, n_docs long, n_ids long"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row per file
    return manifest.withColumn("start", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).cast("long")), f"{folder}/dictionary.zdict"


def _read(dictionary_uri: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, path = open_uri(dictionary_uri)
        with fs.open_input_stream(path) as f:
            dictionary = f.read()
        for batch in batches:
            for uri, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                reader = FileReader(uri, dictionary)
                n = len(reader.index)
                crc = np.fromiter((zlib.crc32(reader.ids(k).tobytes()) for k in range(n)), np.int64, n)
                counts = reader.index["n_tokens"].to_numpy()
                starts = start + np.cumsum(counts) - counts
                ids = reader.index["doc_id"].combine_chunks()
                yield pa.RecordBatch.from_arrays([ids, pa.array(starts), pa.array(counts), pa.array(crc)], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return run


def read_digests(manifest: DataFrame, dictionary_uri: str, id_ddl: str) -> DataFrame:
    """Reads all files back: doc_id, start, n_tokens and the crc32 of the ids of every document."""
    n = int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return manifest.select("file", "start").repartition(n).mapInArrow(_read(dictionary_uri), f"doc_id {id_ddl}, start long, n_tokens long, ids_crc32 long")


def read_document(spark: SparkSession, manifest: DataFrame, dictionary_uri: str, file: str, k: int) -> np.ndarray:
    """Ids of the k-th document of a file, without the others."""
    fs, path = open_uri(dictionary_uri)
    with fs.open_input_stream(path) as f:
        return FileReader(file, f.read()).ids(k)

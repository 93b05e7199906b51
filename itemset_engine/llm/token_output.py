"""Token-id binary output: one shared zstandard dictionary, each document in a frame of its own.

A segment file holds consecutive documents (ascending ``doc_id``). Layout, little-endian:

    8 bytes   magic ``TOKSEG01``
    8 bytes   dictionary hash (first 8 bytes of sha256 of the dictionary)
    4 bytes   bytes per id (2 or 4)
    4 bytes   number of documents d
    d * 8     doc_id
    (d+1) * 8 id offset of each document in the segment
    (d+1) * 8 byte offset of each frame after the index
    frames    zstandard frames, one per document

A short document is read by its index entry and its own frame; nothing else is decompressed.
Segments are rows ``(part, segment, first_id, last_id, lead, ids, blob)`` (``lead``: ids before it in its part) of a Parquet table, so that any
store Spark can write to holds them; ``export_segments`` puts the blobs into plain files.
"""

from __future__ import annotations

import gc
import hashlib
import json
import os
import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import scratch, slices


MAGIC = b"TOKSEG01"
SEGMENT_BYTES = 8 << 20
#: Input bytes (as the optimizer estimates them) that a range partition is planned for.
RANGE_BYTES = 64 << 20
SEGMENT = "part long, segment long, first_id long, last_id long, lead long, ids long, blob binary"
#: Words that an encoder remembers, and characters of the longest remembered word.
CACHE_WORDS, CACHE_CHARS = 400_000, 64
_ENCODERS: dict[str, "WordEncoder"] = {}


#: Words whose normal form and pieces a pattern gives: printable ASCII and Latin letters (fixed values).
_PLAIN = re.compile("[!-~À-ÖØ-öø-ÿ]+")
_ALL_PLAIN = re.compile("[!-~À-ÖØ-öø-ÿ]+(?:\n[!-~À-ÖØ-öø-ÿ]+)*+")
_PARTS = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^a-z0-9ß-öø-ÿ\\n]+|\\n")
#: The pre-tokenizer pattern for which that holds.
_KNOWN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def _byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: itself if printable, else one from 256 on."""
    same = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = iter(range(256, 512))
    return {b: chr(b) if b in same else chr(next(others)) for b in range(256)}


class Table:
    """Growing map of strings to id runs."""

    def __init__(self):
        self.index: dict[str, int] = {}
        self.flat, self.size = np.zeros(1 << 16, np.uint32), 0
        self.begin, self.count = np.zeros(1 << 16, np.int64), 0
        self.hits = np.zeros(1 << 16, np.uint16)

    def add(self, keys: list[str], n: np.ndarray, ids: np.ndarray) -> None:
        while self.size + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while self.count + len(keys) + 1 > len(self.begin):
            self.begin = np.concatenate([self.begin, np.zeros_like(self.begin)])
            self.hits = np.concatenate([self.hits, np.zeros_like(self.hits)])
        self.flat[self.size : self.size + len(ids)] = ids
        self.begin[self.count + 1 : self.count + len(keys) + 1] = self.size + np.cumsum(n)
        self.index.update(zip(keys, range(self.count, self.count + len(keys)), strict=True))
        self.size += len(ids)
        self.count += len(keys)

    def places(self, keys: list[str]) -> np.ndarray:
        return np.fromiter(map(self.index.__getitem__, keys), np.int64, len(keys))

    def shrunk(self, most: int) -> "Table":
        """A table of the entries used most often, ``most`` at most; their counts are halved."""
        used = self.hits[: self.count]
        least = 2
        while (used >= least).sum() > most:
            least *= 2
        kept = {k: i for k, i in self.index.items() if used[i] >= least}
        at = np.fromiter(kept.values(), np.int64, len(kept))
        ids, ends = self.gather(at)
        out = Table()
        out.add(list(kept), np.diff(ends, prepend=0), ids)
        out.hits[: len(at)] = used[at] >> 1
        return out

    def gather(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the entries ``at`` end to end, and where each ends."""
        n = self.begin[at + 1] - self.begin[at]
        ends = np.cumsum(n)
        if not len(at):
            return np.zeros(0, np.uint32), ends
        return self.flat[np.repeat(self.begin[at] - (ends - n), n) + np.arange(int(ends[-1]))], ends


class WordEncoder:
    """Ids of whole texts by a word-bounded tokenizer: each distinct word is encoded once.

    White space (ASCII) always ends a token of such a tokenizer, and it leaves no id, so the ids of a
    text are those of its words in order; plain words are cut further into the tokenizer's own
    pre-tokens. ``checked`` verifies both on the tokenizer itself.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks are parallel; threads below them only spin
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.wide = self.tokenizer.get_vocab_size(with_added_tokens=True) > 65536
        known = json.loads(self.tokenizer.to_str())
        shape = json.dumps([known["normalizer"], known["pre_tokenizer"]])
        self.bare = Tokenizer(self.tokenizer.model) if json.dumps(_KNOWN) in shape and '"NFC"' in shape and '"Lowercase"' in shape else None
        self.letters = _byte_letters() | {10: "\n"}
        self.reset()

    @classmethod
    def of(cls, path: str) -> "WordEncoder":
        if path not in _ENCODERS:
            _ENCODERS[path] = cls(path)
        return _ENCODERS[path]

    def reset(self) -> None:
        self.words, self.parts = Table(), Table()

    def learn(self, words: list[str]) -> None:
        plain, other = [], words
        if self.bare is not None:
            every = "\n".join(words)
            if _ALL_PLAIN.fullmatch(every) and "<|" not in every:
                plain, other = words, []
            else:
                plain = [w for w in words if _PLAIN.fullmatch(w) and "<|" not in w]
                seen = set(plain)
                other = [w for w in words if w not in seen]
        for lo in range(0, len(other), 20_000):
            self._encode(self.tokenizer, other[lo : lo + 20_000], other[lo : lo + 20_000], self.words)
        for lo in range(0, len(plain), 50_000):
            part = plain[lo : lo + 50_000]
            flat = _PARTS.findall("\n".join(part).lower())  # a part for each line end as well
            new = [x for x in set(flat).difference(self.parts.index) if x != "\n"]
            for k in range(0, len(new), 20_000):
                names = new[k : k + 20_000]
                self._encode(self.bare, names, "\n".join(names).encode().decode("latin-1").translate(self.letters).split("\n"), self.parts)
            if "\n" not in self.parts.index:
                self.parts.add(["\n"], np.zeros(1, np.int64), np.zeros(0, np.uint32))
            at = self.parts.places(flat)
            self.parts.hits[at] = np.minimum(self.parts.hits[at], 65534) + 1
            ids, ends = self.parts.gather(at)
            last = np.append(np.flatnonzero(at == self.parts.index["\n"]) - 1, len(at) - 1)
            self.words.add(part, np.diff(ends[last], prepend=0), ids)

    @staticmethod
    def _encode(tokenizer, names: list[str], inputs: list[str], table: Table) -> None:
        ids = [e.ids for e in tokenizer.encode_batch_fast(inputs, add_special_tokens=False)]
        n = np.fromiter(map(len, ids), np.int64, len(ids))
        table.add(names, n, np.fromiter(chain.from_iterable(ids), np.uint32, int(n.sum())))

    def split(self, texts: pa.Array) -> pa.Array:
        """Lists of the words of each text."""
        return pc.ascii_split_whitespace(texts)

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of ``texts`` (no nulls) end to end, and where each text begins (one more at the end)."""
        if len(self.words.index) > CACHE_WORDS:
            self.words = self.words.shrunk(CACHE_WORDS // 2)
        if len(self.parts.index) > 2 * CACHE_WORDS:
            self.parts = self.parts.shrunk(CACHE_WORDS)
        split = self.split(texts.cast(pa.large_string()))
        coded = split.flatten().dictionary_encode()
        words = coded.dictionary.to_pylist()
        at = np.fromiter(map(self.words.index.get, words, repeat(-1)), np.int64, len(words))
        lost = np.flatnonzero(at < 0)
        new = [words[k] for k in lost.tolist()]
        collecting = gc.isenabled()
        gc.disable()  # the id lists of a batch hold no cycles
        try:
            self.learn(new)
        finally:
            if collecting:
                gc.enable()
        at[lost] = self.words.places(new)
        self.words.hits[at] = np.minimum(self.words.hits[at], 65534) + 1  # texts' slices that use a word
        out, ends = self.words.gather(at[coded.indices.to_numpy()])
        for w in new:
            if len(w) > CACHE_CHARS:
                del self.words.index[w]
        bounds = split.offsets.to_numpy()
        return out, np.concatenate([[0], ends])[bounds - bounds[0]]


def checked(path: str, texts: list[str]) -> bool:
    """Whether word by word encoding equals whole-text encoding on ``texts``."""
    enc = WordEncoder.of(path)
    ids, at = enc.encode(pa.array(texts))
    want = [e.ids for e in enc.tokenizer.encode_batch(texts, add_special_tokens=False)]
    return all(ids[a:b].tolist() == w for a, b, w in zip(at[:-1], at[1:], want, strict=True))


def train_dictionary(docs: DataFrame, path: str, end_id: int, sample_docs: int = 2000, sample_bytes: int = 32 << 20, dict_bytes: int = 64 << 10) -> bytes:
    """Dictionary trained on the serialised ids of whole documents, about ``sample_docs`` of all files: those with the lowest hash of the id.

    Of rows that repeat an id one is taken, and their texts have at most ``sample_bytes`` together (longer ones
    are passed over). Which documents these are changes the size of the files, never what is read from them. The
    sample also checks that the tokenizer can be used word by word.
    """
    share = min(1.0, 1.2 * sample_docs / max(1, docs.count()))
    mark = F.xxhash64("doc_id")
    some = docs.where((F.pmod(mark, F.lit(1 << 40)) < F.lit(int(share * (1 << 40)))) & (F.octet_length("text") <= sample_bytes // 8))
    one = some.select(mark.alias("mark"), F.struct(F.xxhash64("text"), "text").alias("x")).groupBy("mark").agg(F.min("x").alias("x")).select("mark", "x.text")
    one = one.orderBy("mark").limit(sample_docs).withColumn("size", F.sum(F.octet_length("text")).over(Window.orderBy("mark")))
    rows = one.where(F.col("size") <= sample_bytes).collect()
    if not checked(path, [r.text for r in rows[:200]]):
        raise ValueError("this tokenizer's ids depend on more than the word: it can't be used word by word")
    enc = WordEncoder.of(path)
    kind = "<u4" if enc.wide else "<u2"
    ids, at = enc.encode(pa.array([r.text for r in rows], pa.string()))
    samples = [np.append(ids[a:b], end_id).astype(kind).tobytes() for a, b in zip(at[:-1], at[1:], strict=True)]
    try:
        return zstandard.train_dictionary(dict_bytes, samples).as_bytes()
    except zstandard.ZstdError:  # too few samples to learn from
        return b"".join(samples)[-dict_bytes:] or b"\0" * 8


def _dictionary(blob: bytes) -> zstandard.ZstdCompressionDict:
    return zstandard.ZstdCompressionDict(blob)


def dictionary_hash(blob: bytes) -> bytes:
    return hashlib.sha256(blob).digest()[:8]


def pack_segment(doc_ids: list[int], sizes: list[int], frames: list[bytes], wide: bool, dict_hash: bytes) -> bytes:
    starts = np.concatenate([[0], np.cumsum(sizes)]).astype("<i8")
    places = np.concatenate([[0], np.cumsum([len(f) for f in frames])]).astype("<i8")
    head = MAGIC + dict_hash + struct.pack("<II", 4 if wide else 2, len(doc_ids))
    return b"".join([head, np.asarray(doc_ids, "<i8").tobytes(), starts.tobytes(), places.tobytes(), *frames])


class Segment:
    """Random access to the documents of one segment blob."""

    def __init__(self, blob: bytes, dictionary: bytes):
        if blob[:8] != MAGIC:
            raise ValueError("not a token segment")
        if blob[8:16] != dictionary_hash(dictionary):
            raise ValueError("segment was written with another dictionary")
        width, d = struct.unpack_from("<II", blob, 16)
        self.kind, self.blob = ("<u4" if width == 4 else "<u2"), blob
        self.doc_ids = np.frombuffer(blob, "<i8", d, 24)
        self.starts = np.frombuffer(blob, "<i8", d + 1, 24 + 8 * d)
        self.places = np.frombuffer(blob, "<i8", d + 1, 32 + 16 * d)
        self.body = 40 + 24 * d
        self.reader = zstandard.ZstdDecompressor(dict_data=_dictionary(dictionary))

    def ids(self, k: int) -> np.ndarray:
        """Ids of the k-th document, from its frame alone."""
        frame = self.blob[self.body + int(self.places[k]) : self.body + int(self.places[k + 1])]
        return np.frombuffer(self.reader.decompress(frame), self.kind).astype(np.uint32)


def write_segments(docs: DataFrame, path: str, out: str, dictionary: bytes, end_id: int = 1, partitions: int | None = None) -> DataFrame:
    """Write ``docs(doc_id, text)`` as segments below ``out``; returns the table read back.

    Range partitions of ``doc_id`` are sorted and tokenised in one pass, as many as the input's size asks for; rows
    that repeat an id, or have none, are spread by a seeded random number. A null text gives the end id alone; a null ``doc_id`` sorts first and is stored as the
    least 64-bit integer. An empty table gives no segments.
    """
    spark = docs.sparkSession
    blob = spark.sparkContext.broadcast(dictionary)
    n = partitions or max(int(spark.conf.get("spark.sql.shuffle.partitions")), int(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()) // RANGE_BYTES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = WordEncoder.of(path)
        kind = "<u4" if enc.wide else "<u2"
        packer = zstandard.ZstdCompressor(level=3, dict_data=_dictionary(blob.value))
        mark, part, seg = dictionary_hash(blob.value), None, 0
        ids_, sizes, frames, held, lead = [], [], [], 0, 0

        def flush() -> pa.RecordBatch:
            row = [part, seg, ids_[0], ids_[-1], lead, sum(sizes), pack_segment(ids_, sizes, frames, enc.wide, mark)]
            return pa.RecordBatch.from_arrays([pa.array([c], pa.binary() if k == 6 else pa.int64()) for k, c in enumerate(row)], ["part", "segment", "first_id", "last_id", "lead", "ids", "blob"])

        for batch in batches:
            part = batch.column(2)[0].as_py() if part is None and len(batch) else part
            for rows, _, _ in slices([batch], limit=12 << 20):
                ids, at = enc.encode(rows.column(1).fill_null(""))
                for doc, a, b in zip(rows.column(0).fill_null(-(2**63)).to_pylist(), at[:-1].tolist(), at[1:].tolist(), strict=True):
                    frame = packer.compress(np.append(ids[a:b], np.uint32(end_id)).astype(kind).tobytes())
                    ids_.append(doc)
                    sizes.append(int(b - a) + 1)
                    frames.append(frame)
                    held += len(frame) + 24
                    if held >= SEGMENT_BYTES:
                        yield flush()
                        lead += sum(sizes)
                        ids_, sizes, frames, held, seg = [], [], [], 0, seg + 1
        if ids_:
            yield flush()

    ranged = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.rand(17).alias("salt")).repartitionByRange(n, "doc_id", "salt")
    ordered = ranged.sortWithinPartitions("doc_id", "salt").select("doc_id", "text", F.spark_partition_id().cast("long").alias("part"))
    ordered.mapInArrow(run, SEGMENT).write.option("compression", "uncompressed").parquet(out)
    return spark.read.schema(SEGMENT).parquet(out)


def read_documents(segments: DataFrame, dictionary: bytes) -> DataFrame:
    """``(doc_id, start, n_tokens, ids_crc32)`` of every stored document; start counts all ids before it."""
    spark = segments.sparkSession
    totals = sorted(((r.part, r.n) for r in segments.groupBy("part").agg(F.sum("ids").alias("n")).collect()))
    before, base = {}, 0  # one entry for each range partition
    for part, n in totals:
        before[part], base = base, base + n
    shared = spark.sparkContext.broadcast((before, dictionary))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before, dictionary = shared.value
        for batch in batches:
            for row in batch.to_pylist():
                seg = Segment(row["blob"], dictionary)
                start = before[row["part"]] + row["lead"]
                crc = [zlib.crc32(seg.ids(k).astype("<u4").tobytes()) for k in range(len(seg.doc_ids))]
                ids = pa.array(seg.doc_ids, pa.int64(), mask=seg.doc_ids == -(2**63))
                yield pa.RecordBatch.from_arrays([ids, pa.array(start + seg.starts[:-1]), pa.array(np.diff(seg.starts)), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return segments.select("part", "lead", "blob").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def export_segments(segments: DataFrame, folder: str) -> DataFrame:
    """Write each blob as ``part-segment.bin`` below ``folder``, a URI of a store that all executors reach; returns names and sizes.

    A plain path or ``file:`` URI is accepted on a local master alone.
    """
    if segments.sparkSession.sparkContext.master.startswith("local"):
        folder = folder if "://" in folder else "file://" + folder
    elif "://" not in folder or folder.startswith("file:"):
        raise ValueError("segments must go to a store that all executors reach")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = pafs.FileSystem.from_uri(folder)
        store.create_dir(base, recursive=True)
        for batch in batches:
            for row in batch.to_pylist():
                name = f"{row['part']:06d}-{row['segment']:06d}.bin"
                tmp = f"{base}/.{name}.{uuid.uuid4().hex}"
                with store.open_output_stream(tmp) as f:
                    f.write(row["blob"])
                store.move(tmp, f"{base}/{name}")
                yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([len(row["blob"])], pa.int64())], ["name", "bytes"])

    return segments.select("part", "segment", "blob").mapInArrow(run, "name string, bytes long")


def run_query(spark: SparkSession, docs: DataFrame, vocabulary: str | None = None, end_id: int = 1) -> DataFrame:
    if vocabulary is None:
        from itemset_engine import _tokenizer_assets

        vocabulary = _tokenizer_assets.path("word_bpe_49k.json")
    dictionary = train_dictionary(docs, vocabulary, end_id)
    segments = write_segments(docs, vocabulary, scratch(spark, "token-segments"), dictionary, end_id)
    return read_documents(segments, dictionary)

"""Training-order shards of token ids: a keyed permutation gives every sequence a global slot; shards hold them in slot order.

Documents are tokenised, each ended by a separator, and laid end to end in the order of their ids (rows of one id in the
order of a hash of their tokens); this stream is cut into sequences of fixed length. A keyed Feistel network with
cycle-walking permutes the sequences' numbers, so slot -> sequence is a fixed random order that needs no shuffle table: slot s
lies at byte ``(s % per_shard) * stride`` of shard ``s // per_shard``. A reader that stops at slot s resumes there with one
seek, and the number of any slot's sequence follows from the inverse. Neither the files of the input nor any setting of the
session decide what a shard holds.

Tokens are stored once, compressed. Only (id, hash, count, place in the store) is sorted to find where each document begins
in the stream; the beginnings go back to the store's files as one small side file each, so the tokens themselves are shuffled
once, as pieces of sequences on their way to their shards.
"""

from __future__ import annotations

import base64
import dataclasses
import hashlib
import os
import sys
import uuid
import zlib
from array import array
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import content, durable, map_rows, remove, shared_folder, slices, small_batches, table

DEFAULT_VOCABULARY = os.environ.get("TIKTOKEN_VOCABULARY", "/opt/tokenizers/byte_bpe_multi_50k.tiktoken")
# Fixed value: how the public byte-level vocabularies cut text before merging.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


@dataclass(frozen=True)
class Layout:
    length: int = 512  #: tokens of a sequence
    per_shard: int = 8192  #: sequences of a shard
    key: str = "training-order-1"
    width: int = 2  #: bytes of a token; four for vocabularies of 65,536 ids and more (``for_vocabulary``)

    @property
    def stride(self) -> int:
        return self.width * self.length

    def for_vocabulary(self, ids: int) -> Layout:
        """The layout with tokens wide enough for ``ids`` ids and the end id."""
        return dataclasses.replace(self, width=2 if ids < 65536 else 4)


# ---------------------------------------------------------------------------------------------- permutation


class Permutation:
    """A keyed bijection of 0..size-1. Vectorised; memory does not depend on size."""

    def __init__(self, size: int, key: str, rounds: int = 4):
        self.size = size
        self.half = max(1, ((max(1, size - 1)).bit_length() + 1) // 2)
        self.mask = np.uint64((1 << self.half) - 1)
        digest = hashlib.sha256(key.encode()).digest()
        self.keys = [np.uint64(int.from_bytes(digest[8 * k : 8 * k + 8], "little")) for k in range(rounds)]

    def _mix(self, x: np.ndarray, key: np.uint64) -> np.ndarray:
        x = (x ^ key) * np.uint64(0x9E3779B97F4A7C15)
        x ^= x >> np.uint64(29)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        return (x ^ (x >> np.uint64(32))) & self.mask

    def _once(self, x: np.ndarray, back: bool) -> np.ndarray:
        left, right = x >> np.uint64(self.half), x & self.mask
        for key in reversed(self.keys) if back else self.keys:
            if back:
                left, right = right ^ self._mix(left, key), left
            else:
                left, right = right, left ^ self._mix(right, key)
        return (left << np.uint64(self.half)) | right

    def _walk(self, x: np.ndarray, back: bool) -> np.ndarray:
        """The domain is the next even power of two; images outside 0..size-1 are permuted on until they fall inside."""
        out = self._once(x.astype(np.uint64), back)
        while len(far := np.flatnonzero(out >= np.uint64(self.size))):
            out[far] = self._once(out[far], back)
        return out.astype(np.int64)

    def slots(self, numbers: np.ndarray) -> np.ndarray:
        return self._walk(np.asarray(numbers), False)

    def numbers(self, slots: np.ndarray) -> np.ndarray:
        return self._walk(np.asarray(slots), True)


# ---------------------------------------------------------------------------------------------- tokens


class Tokeniser:
    """Byte-level ids of a vocabulary file's content, packed, little end first. Texts are encoded whole: one call for each
    word that is not in a cache costs more than it saves where many words are rare."""

    def __init__(self, vocabulary: bytes, width: int = 2):
        import tiktoken

        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, vocabulary.splitlines())}
        self.encoding = tiktoken.Encoding("ids", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.end, self.kind, self.code = len(ranks), f"<u{width}", "H" if width == 2 else "I"  # the first free id ends a document

    def packed(self, text: str) -> bytes:
        ids = array(self.code, self.encode(text))
        if sys.byteorder == "big":
            ids.byteswap()
        return ids.tobytes()

    def encode(self, text: str) -> list[int]:
        return self.encoding.encode_ordinary(text)


_LOADED: dict[tuple, Tokeniser] = {}


def _tokeniser(vocabulary: bytes, width: int) -> Tokeniser:
    """One for each worker process and vocabulary, kept over tasks."""
    key = (hashlib.sha256(vocabulary).digest(), width)
    if key not in _LOADED:
        _LOADED[key] = Tokeniser(vocabulary, width)
    return _LOADED[key]


# ---------------------------------------------------------------------------------------------- stream


def tokens(docs: DataFrame, vocabulary: bytes, layout: Layout) -> DataFrame:
    """``(doc_id, n, digest, payload)`` of each row of ``docs(doc_id, text)`` with a text: its packed ids and the end id."""
    sent = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def make():
        tokeniser = _tokeniser(sent.value, layout.width)
        end = np.array([tokeniser.end], tokeniser.kind).tobytes()

        def work(batch: pa.RecordBatch) -> dict:
            given = [(d, t) for d, t in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()) if t is not None]
            packed = [tokeniser.packed(t) + end for _, t in given]
            return {"doc_id": [d for d, _ in given], "n": [len(p) // layout.width for p in packed], "digest": [xxhash.xxh3_64_intdigest(p) >> 1 for p in packed], "payload": packed}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id long, n long, digest long, payload binary", make)


def _files(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def _put(files, folder: str, name: str, data: bytes) -> None:
    """Write a file under a private name and rename it: lost or repeated tasks leave whole files only."""
    files.create_dir(folder, recursive=True)
    temporary = f"{folder}/.{name}-{uuid.uuid4().hex}"
    with files.open_output_stream(temporary) as out:
        out.write(data)
    files.move(temporary, f"{folder}/{name}")


def lay_out(stored: DataFrame, folder: str) -> int:
    """Find where each row of the token store begins in the stream; tokens of the whole stream.

    ``folder`` gets a file for each of the store's files: the beginnings of its rows in their order, as 64-bit integers.
    Rows that agree in id and hash are equal, so their order does not matter; a null id comes first. Only a sum for each
    partition passes through the driver.
    """
    spark = stored.sparkSession
    light = stored.select("doc_id", "digest", "n", F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("row"))
    order = ["doc_id", "digest", "file", "row"]
    light = durable(light.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("part", F.spark_partition_id()))
    sums = sorted((r["part"], r["n"]) for r in light.groupBy("part").agg(F.sum("n").alias("n")).collect())
    begins, total = {}, 0
    for part, n in sums:
        begins[part], total = total, total + n
    small_batches(spark)

    def running(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = None
        for b in batches:
            if b.num_rows:
                at = begins[b.column("part")[0].as_py()] if at is None else at
                n = b.column("n").to_numpy()
                first = at + np.cumsum(n) - n
                at = int(first[-1] + n[-1])
                yield pa.RecordBatch.from_arrays([b.column("file"), b.column("row"), pa.array(first)], names=["file", "row", "first"])

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, root = _files(folder)
        name, parts = None, []
        for b in batches:
            names, first = b.column("file").to_pylist(), b.column("first").to_numpy()
            cuts = [0, *(k for k in range(1, len(names)) if names[k] != names[k - 1]), len(names)]
            for lo, hi in zip(cuts, cuts[1:]):
                if lo < hi:
                    if names[lo] != name and name is not None:
                        _put(files, root, name, b"".join(parts))
                        parts = []
                    name = names[lo]
                    parts.append(first[lo:hi].astype("<i8").tobytes())
        if name is not None:
            _put(files, root, name, b"".join(parts))
        yield pa.RecordBatch.from_arrays([pa.array([0 if name is None else 1], pa.int64())], names=["done"])

    first = light.select("file", "row", "n", "part").mapInArrow(running, "file string, row long, first long")
    first.repartition("file").sortWithinPartitions("file", "row").mapInArrow(put, "done long").agg(F.sum("done")).collect()
    return total


def pieces(stored: DataFrame, folder: str, total: int, layout: Layout, codec: Codec) -> DataFrame:
    """``(doc_id, seq_no, slot, at, payload)``: the parts of sequences that each stored row holds, compressed.

    at is where the part starts in its sequence; seq_no counts the sequences that start in the document.
    """
    size = -(-total // layout.length)
    order = Permutation(max(1, size), layout.key)

    def make():
        files, root = _files(folder)
        compress, known = codec.compressor(), {}

        def work(batch: pa.RecordBatch) -> dict:
            doc, seq, at, no, out = [], [], [], [], []
            for d, payload, name, row in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "payload", "file", "row"))):
                if name not in known:
                    known.clear()
                    with files.open_input_file(f"{root}/{name}") as f:
                        known[name] = np.frombuffer(f.read(), "<i8")
                begin = int(known[name][row])
                end, first = begin + len(payload) // layout.width, -(-begin // layout.length)
                for k in range(begin // layout.length, -(-end // layout.length)):
                    lo, hi = max(begin, k * layout.length), min(end, (k + 1) * layout.length)
                    doc.append(d)
                    seq.append(k)
                    at.append(lo - k * layout.length)
                    no.append(k - first)
                    out.append(compress(payload[(lo - begin) * layout.width : (hi - begin) * layout.width]))
            return {"doc_id": doc, "seq_no": no, "slot": pa.array(order.slots(np.array(seq, np.int64))), "at": at, "payload": out}

        return work

    rows = stored.select("doc_id", "payload", F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("row"))
    return map_rows(rows, "doc_id long, seq_no long, slot long, at int, payload binary", make)


LISTING = "doc_id long, seq_no long, n_tokens long, slot long, shard long, byte_offset long, crc32 long"


def write_shards(
    docs: DataFrame, folder: str, vocabulary: str = DEFAULT_VOCABULARY, layout: Layout = Layout(), most_ranges: int = 50_000, sample: int = 2000
) -> DataFrame:
    """Write the shards of ``docs(doc_id, text)`` to ``folder`` and list them: a row for each sequence.

    Rows: doc_id (the document that the sequence starts in), seq_no (how many sequences started in it before), n_tokens (the
    last sequence is filled up with zeros), slot, shard, byte_offset, crc32 of the payload. Null texts have no ids, empty ones
    the end id alone; repeated rows are repeated; a null id is laid first; an empty table writes no shard; extra columns are
    ignored. ``folder`` is a URI or path that all executors reach; its folder ``listing`` holds the rows, and all intermediate
    files are removed. Pieces are shuffled once, each compressed under a dictionary fitted on ``sample`` rows (it decides the
    size only), in at most ``most_ranges`` tasks of consecutive shards.
    """
    spark = docs.sparkSession
    words = content(spark, vocabulary)
    layout = layout.for_vocabulary(len(words.split()) // 2)
    work = f"{shared_folder(spark)}/tokens-{uuid.uuid4().hex}"
    tokens(docs, words, layout).write.option("compression", "zstd").parquet(f"{work}/store")
    stored = spark.read.parquet(f"{work}/store")
    uri = folder if "://" in folder or folder.startswith("file:") else f"file://{os.path.abspath(folder)}"
    side = f"{work}/begins" if "://" in work or work.startswith("file:") else f"file://{os.path.abspath(work)}/begins"
    total = lay_out(stored, side)
    size = -(-total // layout.length)
    drawn = [bytes(r["payload"])[: layout.stride] for r in stored.select("payload").limit(sample).collect()]
    codec = Codec.fitted(drawn)
    shards = max(1, -(-size // layout.per_shard))
    ranges = min(shards, most_ranges)  # consecutive shards to a task; slots are even, so the ranges need no sampling
    cut = pieces(stored, side, total, layout, codec).withColumn("shard", F.floor(F.col("slot") / layout.per_shard).cast("long"))
    placed = cut.repartitionById(ranges, F.expr(f"cast((shard * {ranges}L) div {shards}L as int)")).sortWithinPartitions("slot", "at")
    _assembled(placed, uri, size, layout, codec).write.mode("overwrite").parquet(f"{uri}/listing")
    remove(spark, work, *_left(spark, uri))
    return spark.read.schema(LISTING).parquet(f"{uri}/listing")


def _left(spark: SparkSession, uri: str) -> list[str]:
    """Private files that tasks which did not end have left."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{uri}/.*-*")
    found = path.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(path) or []
    return [x.getPath().toString() for x in found]


def _assembled(placed: DataFrame, uri: str, size: int, layout: Layout, codec: Codec) -> DataFrame:
    """Join pieces that come in order of slot and place to sequences, write them, and list them."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    out = to_arrow_schema(StructType.fromDDL(LISTING))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer, expand = ShardWriter(uri, layout, size), codec.decompressor()
        rows: list[tuple] = []
        now: tuple | None = None  # doc_id, seq_no and slot of the sequence at hand
        held: list[bytes] = []

        def close() -> None:
            whole = b"".join(held)
            payload = whole.ljust(layout.stride, b"\0")
            writer.add(now[2], payload)
            rows.append((now[0], now[1], len(whole) // layout.width, now[2], now[2] // layout.per_shard, now[2] % layout.per_shard * layout.stride, zlib.crc32(payload)))
            held.clear()

        def listed() -> pa.RecordBatch:
            columns = list(zip(*rows)) if rows else [()] * len(out)
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, out)], schema=out)

        for whole in batches:
            for batch in slices(whole):
                for d, no, slot, at, payload in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "seq_no", "slot", "at", "payload"))):
                    if now is None or slot != now[2]:
                        if now is not None:
                            close()
                        now = (d, no, slot)
                    if sum(map(len, held)) != at * layout.width:
                        raise ValueError(f"a piece of slot {slot} is missing or there twice")
                    held.append(expand(payload))
                yield listed()
        if now is not None:
            close()
            yield listed()

    return placed.mapInArrow(run, LISTING)


@dataclass(frozen=True)
class Codec:
    """Compression of single payloads; what they have in common is in the dictionary (none: empty)."""

    dictionary: bytes
    level: int = 6

    @classmethod
    def fitted(cls, payloads: list[bytes], size: int = 112_000) -> Codec:
        try:
            return cls(zstandard.train_dictionary(size, payloads).as_bytes())
        except (zstandard.ZstdError, ValueError):  # too few to learn from
            return cls(b"")

    def _options(self) -> dict:
        return {"dict_data": zstandard.ZstdCompressionDict(self.dictionary)} if self.dictionary else {}

    def compressor(self):
        return zstandard.ZstdCompressor(level=self.level, **self._options()).compress

    def decompressor(self):
        return zstandard.ZstdDecompressor(**self._options()).decompress


class ShardWriter:
    """Writes payloads that come in slot order; a shard is renamed to its name when its last slot is in."""

    def __init__(self, uri: str, layout: Layout, total: int):
        from pyarrow import fs

        self.files, self.root = fs.FileSystem.from_uri(uri)
        self.files.create_dir(self.root, recursive=True)
        self.layout, self.total, self.out, self.shard = layout, total, None, -1

    def add(self, slot: int, payload: bytes) -> None:
        shard, at = divmod(slot, self.layout.per_shard)
        if at == 0:
            self.shard, self.temporary = shard, f"{self.root}/.{shard:08d}-{uuid.uuid4().hex}"
            self.out = self.files.open_output_stream(self.temporary)
        if self.out is None or shard != self.shard:
            raise ValueError(f"slot {slot} came out of order")
        self.out.write(payload)
        if at == self.layout.per_shard - 1 or slot == self.total - 1:
            self.out.close()
            self.files.move(self.temporary, f"{self.root}/shard-{shard:08d}.bin")
            self.out = None


def read_slots(folder: str, first: int, count: int, layout: Layout = Layout()) -> np.ndarray:
    """Token ids of ``count`` consecutive slots from ``first`` on, fewer at the end: (sequences, length)."""
    from pyarrow import fs

    files, root = fs.FileSystem.from_uri(folder if "://" in folder or folder.startswith("file:") else f"file://{os.path.abspath(folder)}")
    parts, at = [], first
    while at < first + count:
        shard, inside = divmod(at, layout.per_shard)
        path = f"{root}/shard-{shard:08d}.bin"
        if files.get_file_info(path).type == fs.FileType.NotFound:
            break
        want = min(first + count - at, layout.per_shard - inside)
        with files.open_input_file(path) as f:
            f.seek(inside * layout.stride)
            data = f.read(want * layout.stride)
        parts.append(np.frombuffer(data, f"<u{layout.width}").reshape(-1, layout.length))
        at += max(1, len(parts[-1]))
        if len(parts[-1]) < want:
            break
    return np.concatenate(parts) if parts else np.empty((0, layout.length), f"<u{layout.width}")


def query(spark, sf_dir: str) -> DataFrame:
    """Every document as slots of binary shards in the shared folder."""
    folder = f"{shared_folder(spark)}/token-shards-{uuid.uuid4().hex}"
    return write_shards(table(spark, sf_dir, "documents", "doc_id", "text"), folder)

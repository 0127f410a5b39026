"""Token shards as sorted string tables.

A shard holds documents in ascending key order. A key is the id's bytes in an
order-keeping form; a value is the document's token ids. Entries stand in blocks
of about 64 KB: each key stores how much of its forerunner's it shares, with a
full key every 16 entries (the restart points that a block is searched by), and
each block is compressed and closed by a CRC-32. Behind the blocks come the
sparse index (last key, place and size of every block), a Bloom filter over the
keys, and a footer of fixed size. A lookup reads the footer, asks the filter,
searches the index, reads one block and searches its restart points.

Shards are written by range partition, each to a name of its own and then moved
in place, so a repeated task writes the same file again. Null texts are empty
documents (the end id alone); null ids sort first under a key of their own;
equal ids follow each other in the order of their texts' hashes. An empty table
gives no shard.
"""

from __future__ import annotations

import bisect
import io
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from frontier.llm.common import cut, shared_dir
from frontier.llm.tokens import encoder, vocabulary_path

MAGIC = b"TOKSST01"
FOOTER = struct.Struct("<QQQQQQB8s")
BLOCK_BYTES = 1 << 16
RESTART_EVERY = 16
BLOOM_BITS, BLOOM_HASHES = 10, 7


def key_of(doc_id: int | None) -> bytes:
    return b"\x00" if doc_id is None else b"\x01" + struct.pack(">Q", doc_id + (1 << 63))


def id_of(key: bytes) -> int | None:
    return None if key == b"\x00" else struct.unpack(">Q", key[1:])[0] - (1 << 63)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 0x7F:
        out.append(n & 0x7F | 0x80)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        byte = data[at]
        at += 1
        n |= (byte & 0x7F) << shift
        shift += 7
        if byte < 0x80:
            return n, at


def _bloom_places(keys: np.ndarray, bits: int) -> np.ndarray:
    """Bit numbers of key hashes, by two hashes combined."""
    first, second = keys, (keys >> np.uint64(32)) | np.uint64(1)
    return np.stack([(first + np.uint64(i) * second) % np.uint64(bits) for i in range(BLOOM_HASHES)])


def _hash(key: bytes) -> int:
    from xxhash import xxh64_intdigest

    return xxh64_intdigest(key)


class ShardWriter:
    def __init__(self, sink, width: int):
        self.sink, self.width = sink, width
        self.pack = zstandard.ZstdCompressor(level=1).compress
        self.at = self.docs = self.tokens = 0
        self.index: list[tuple[bytes, int, int]] = []
        self.hashes: list[int] = []
        self._fresh()

    def _fresh(self) -> None:
        self.body, self.restarts, self.last, self.entries = bytearray(), [], b"", 0

    def add(self, key: bytes, value: bytes) -> None:
        shared = 0
        if self.entries % RESTART_EVERY == 0:
            self.restarts.append(len(self.body))
        else:
            limit = min(len(key), len(self.last))
            while shared < limit and key[shared] == self.last[shared]:
                shared += 1
        self.body += _varint(shared) + _varint(len(key) - shared) + _varint(len(value)) + key[shared:] + value
        self.last, self.entries = key, self.entries + 1
        self.hashes.append(_hash(key))
        self.docs += 1
        self.tokens += len(value) // self.width
        if len(self.body) >= BLOCK_BYTES:
            self._flush()

    def _write(self, data: bytes) -> tuple[int, int]:
        self.sink.write(data)
        self.at += len(data)
        return self.at - len(data), len(data)

    def _flush(self) -> None:
        if self.entries:
            packed = self.pack(bytes(self.body) + struct.pack(f"<{len(self.restarts)}II", *self.restarts, len(self.restarts)))
            self.index.append((self.last, *self._write(packed + struct.pack("<I", zlib.crc32(packed)))))
            self._fresh()

    def close(self) -> None:
        self._flush()
        index = b"".join(_varint(len(k)) + k + _varint(at) + _varint(size) for k, at, size in self.index)
        index_at, index_size = self._write(index)
        bits = max(64, BLOOM_BITS * self.docs)
        bloom = np.zeros((bits + 7) // 8, np.uint8)
        places = _bloom_places(np.array(self.hashes, np.uint64), bits).ravel().astype(np.int64)
        np.bitwise_or.at(bloom, places >> 3, (1 << (places & 7)).astype(np.uint8))
        bloom_at, _ = self._write(bloom.tobytes())
        self._write(FOOTER.pack(index_at, index_size, bloom_at, bits, self.docs, self.tokens, self.width, MAGIC))


class ShardReader:
    """Reads a shard from a seekable file."""

    def __init__(self, source):
        self.source = source
        source.seek(0, io.SEEK_END)
        end = source.tell()
        if end < FOOTER.size:
            raise ValueError("too short for a shard")
        (self.index_at, index_size, self.bloom_at, self.bits, self.docs, self.tokens, self.width, magic) = FOOTER.unpack(self._at(end - FOOTER.size, FOOTER.size))
        if magic != MAGIC:
            raise ValueError("not a shard")
        data, at, self.index = self._at(self.index_at, index_size), 0, []
        while at < len(data):
            size, at = _read_varint(data, at)
            key, at = data[at : at + size], at + size
            place, at = _read_varint(data, at)
            length, at = _read_varint(data, at)
            self.index.append((key, place, length))
        self._bloom: np.ndarray | None = None

    def _at(self, place: int, size: int) -> bytes:
        self.source.seek(place)
        return self.source.read(size)

    def _block(self, number: int) -> tuple[bytes, list[int]]:
        _, place, size = self.index[number]
        data = self._at(place, size)
        if struct.unpack("<I", data[-4:])[0] != zlib.crc32(data[:-4]):
            raise ValueError("a block's checksum differs")
        data = zstandard.ZstdDecompressor().decompress(data[:-4])
        count = struct.unpack("<I", data[-4:])[0]
        tail = len(data) - 4 - 4 * count
        return data[:tail], list(struct.unpack(f"<{count}I", data[tail:-4]))

    @staticmethod
    def _entries(data: bytes, at: int) -> Iterator[tuple[bytes, bytes]]:
        key = b""
        while at < len(data):
            shared, at = _read_varint(data, at)
            own, at = _read_varint(data, at)
            size, at = _read_varint(data, at)
            key = key[:shared] + data[at : at + own]
            yield key, data[at + own : at + own + size]
            at += own + size

    def __iter__(self) -> Iterator[tuple[int | None, np.ndarray]]:
        for number in range(len(self.index)):
            for key, value in self._entries(self._block(number)[0], 0):
                yield id_of(key), np.frombuffer(value, f"<u{self.width}")

    def may_hold(self, key: bytes) -> bool:
        if self._bloom is None:
            self._bloom = np.frombuffer(self._at(self.bloom_at, (self.bits + 7) // 8), np.uint8)
        places = _bloom_places(np.array([_hash(key)], np.uint64), self.bits).ravel().astype(np.int64)
        return bool((self._bloom[places >> 3] >> (places & 7) & 1).all())

    def get(self, doc_id: int | None) -> np.ndarray | None:
        """The ids of the first document under this id; None if there is none."""
        key = key_of(doc_id)
        if not self.may_hold(key):
            return None
        number = bisect.bisect_left(self.index, key, key=lambda e: e[0])
        if number == len(self.index):
            return None
        data, restarts = self._block(number)
        first = bisect.bisect_left(restarts, key, key=lambda at: next(self._entries(data, at))[0])
        for found, value in self._entries(data, restarts[max(0, first - 1)]):
            if found >= key:
                return np.frombuffer(value, f"<u{self.width}") if found == key else None
        return None


def _filesystem(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def write_shards(docs: DataFrame, path: str, vocabulary: str, partitions: int | None = None) -> DataFrame:
    """Encode and write; (shard, file, n_docs, n_tokens, n_bytes), one row a shard,
    already written when this returns."""
    spark = docs.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("tie", F.xxhash64("text"))
    ranged = rows.repartitionByRange(n, "doc_id", "tie").sortWithinPartitions("doc_id", "tie").select("doc_id", "text", F.spark_partition_id().alias("shard"))
    schema = StructType.fromDDL("shard int, file string, n_docs long, n_tokens long, n_bytes long")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = sink = None
        for batch in batches:
            if not batch.num_rows:
                continue
            encode = encoder(vocabulary)
            if writer is None:
                shard = batch.column(2)[0].as_py()
                system, folder = _filesystem(path)
                system.create_dir(folder, recursive=True)
                name = f"part-{shard:06d}.sst"
                draft = f"{folder}/.{name}.{uuid.uuid4().hex}"
                sink = system.open_output_stream(draft)
                writer = ShardWriter(sink, encode.width)
            for doc_id, ids in zip(batch.column(0).to_pylist(), encode.encode_ended(batch.column(1))):
                writer.add(key_of(doc_id), ids)
        if writer is not None:
            writer.close()
            sink.close()
            system.move(draft, f"{folder}/{name}")
            made = {"shard": [shard], "file": [name], "n_docs": [writer.docs], "n_tokens": [writer.tokens], "n_bytes": [writer.at]}
            yield pa.RecordBatch.from_pydict(made, schema=to_arrow_schema(schema))

    return cut(ranged.mapInArrow(write, schema))


def read_shards(spark: SparkSession, path: str, manifest: DataFrame, at_once: int = 4096) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document in the files;
    ``start`` counts the ids of all documents before it. Only the manifest, one
    row a shard, passes through the driver."""
    shards, before, rows = sorted(manifest.collect()), 0, []
    for r in shards:
        rows.append((r["file"], before))
        before += r["n_tokens"]
    schema = StructType.fromDDL("doc_id long, start long, n_tokens long, ids_crc32 long")
    files = spark.createDataFrame(rows, "file string, start long")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(schema)
        for batch in batches:
            for name, start in zip(*(c.to_pylist() for c in batch.columns)):
                system, folder = _filesystem(path)
                with system.open_input_file(f"{folder}/{name}") as source:
                    out: list[tuple] = []
                    for doc_id, ids in ShardReader(source):
                        out.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                        start += len(ids)
                        if len(out) == at_once:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), arrow.types)], schema=arrow)
                            out = []
                    if out:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), arrow.types)], schema=arrow)

    return files.repartition(max(1, len(rows))).mapInArrow(read, schema)


def lookup(path: str, manifest_files: list[str], doc_id: int | None) -> np.ndarray | None:
    """The ids of one document, by filters and binary search over the shards."""
    system, folder = _filesystem(path)
    for name in manifest_files:
        with system.open_input_file(f"{folder}/{name}") as source:
            found = ShardReader(source).get(doc_id)
            if found is not None:
                return found
    return None


def round_trip(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """Write the table's shards into the shared folder and read them back."""
    path = shared_dir(docs.sparkSession)
    manifest = write_shards(docs, path, vocabulary or vocabulary_path())
    return read_shards(docs.sparkSession, path, manifest)

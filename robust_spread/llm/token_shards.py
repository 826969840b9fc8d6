"""Token ids in sorted-string-table shards.

A shard holds entries of ascending keys in blocks. Within a block a key is stored as the length of the prefix it shares
with the key before it and the rest; a block is compressed with zstd. After the blocks come the sparse block index
(last key, place and length of each block), a Bloom filter of the keys, and a footer that says where those begin.
A lookup asks the Bloom filter, finds the block by binary search, and reads that block alone.
"""

from __future__ import annotations

import bisect
import struct
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import claim_memory, drop_shuffle_files, filesystem, load, n_partitions, shared_folder, sliced, text_or_empty, written
from .token_counts import encoder

#: File mark, footer layout (index place and length, filter place and length, entries, ids, mark).
MARK = b"RSSST\x01\r\n"
FOOTER = struct.Struct("<QQQQQQ8s")
ENTRY, PLACE = struct.Struct("<BBI"), struct.Struct("<BQI")
BLOCK_BYTES, BITS_PER_KEY, PROBES, BATCH_BYTES, END_ID = 1 << 18, 10, 7, 4 << 20, 0
SHARDS = "shard int, path string, n_docs long, n_ids long"
ROWS = "doc_id long, start long, n_tokens long, ids_crc32 long"


def key_of(doc_id: int | None) -> bytes:
    """Big-endian with the sign bit turned, so that byte order is number order; null is the empty key, before all."""
    return b"" if doc_id is None else struct.pack(">Q", doc_id + (1 << 63))


def id_of(key: bytes) -> int | None:
    return struct.unpack(">Q", key)[0] - (1 << 63) if key else None


def _probes(key: bytes, bits: int) -> Iterator[int]:
    a, b = zlib.crc32(key), zlib.crc32(key, 0x9E3779B9) | 1
    return ((a + i * b) % bits for i in range(PROBES))


class ShardWriter:
    """Takes (key, ids) in ascending key order."""

    def __init__(self, out, block_bytes: int = BLOCK_BYTES):
        self.out, self.block_bytes, self.at = out, block_bytes, 0
        self.block, self.last, self.index, self.keys, self.n_ids = bytearray(), b"", [], [], 0
        self.zstd = zstandard.ZstdCompressor(level=1)

    def add(self, key: bytes, ids: np.ndarray) -> None:
        shared = 0
        if self.block:
            most = min(len(key), len(self.last))
            while shared < most and key[shared] == self.last[shared]:
                shared += 1
        width = 2 if not len(ids) or int(ids.max()) < 1 << 16 else 4
        body = bytes([width]) + ids.astype(f"<u{width}").tobytes()
        self.block += ENTRY.pack(shared, len(key) - shared, len(body)) + key[shared:] + body
        self.last, self.n_ids = key, self.n_ids + len(ids)
        self.keys.append(key)
        if len(self.block) >= self.block_bytes:
            self._end_block()

    def _write(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def _end_block(self) -> None:
        if self.block:
            data = self.zstd.compress(bytes(self.block))
            self.index.append((self.last, self.at, len(data)))
            self._write(data)
            self.block = bytearray()

    def close(self) -> None:
        self._end_block()
        bits = max(64, BITS_PER_KEY * len(self.keys))
        filter_bits = np.zeros(bits, bool)
        for key in set(self.keys):
            filter_bits[list(_probes(key, bits))] = True
        index = b"".join(PLACE.pack(len(k), at, n) + k for k, at, n in self.index)
        index_at = self.at
        self._write(index)
        bloom, bloom_at = struct.pack("<Q", bits) + np.packbits(filter_bits).tobytes(), self.at
        self._write(bloom)
        self._write(FOOTER.pack(index_at, len(index), bloom_at, len(bloom), len(self.keys), self.n_ids, MARK))


class ShardReader:
    def __init__(self, uri: str):
        files, path = filesystem(uri)
        self.file = files.open_input_file(path)
        size = self.file.size()
        self.index_at, n, bloom_at, m, self.n_docs, self.n_ids, mark = FOOTER.unpack(self.file.read_at(FOOTER.size, size - FOOTER.size))
        if mark != MARK:
            raise ValueError(f"{uri} is not a shard")
        index, bloom = self.file.read_at(n, self.index_at), self.file.read_at(m, bloom_at)
        self.bits, self.bloom = struct.unpack("<Q", bloom[:8])[0], np.unpackbits(np.frombuffer(bloom, np.uint8, offset=8))
        self.last_keys, self.places, at = [], [], 0
        while at < n:
            k, where, length = PLACE.unpack_from(index, at)
            at += PLACE.size + k
            self.last_keys.append(index[at - k : at])
            self.places.append((where, length))
        self.blocks_read = 0

    def block(self, number: int) -> Iterator[tuple[bytes, np.ndarray]]:
        where, length = self.places[number]
        data, at, key = zstandard.ZstdDecompressor().decompress(self.file.read_at(length, where)), 0, b""
        self.blocks_read += 1
        while at < len(data):
            shared, own, n = ENTRY.unpack_from(data, at)
            at += ENTRY.size
            key = key[:shared] + data[at : at + own]
            at += own
            yield key, np.frombuffer(data, f"<u{data[at]}", (n - 1) // data[at], at + 1)
            at += n

    def scan(self) -> Iterator[tuple[bytes, np.ndarray]]:
        for number in range(len(self.places)):
            yield from self.block(number)

    def get(self, key: bytes) -> list[np.ndarray]:
        """All values of key."""
        if not all(self.bloom[x] for x in _probes(key, self.bits)):
            return []
        found = []
        for number in range(bisect.bisect_left(self.last_keys, key), len(self.places)):
            for k, ids in self.block(number):
                if k > key:
                    return found
                if k == key:
                    found.append(ids)
        return found


def _write_shard(batches: Iterable[pa.RecordBatch], folder: str, name: str, block_bytes: int) -> Iterator[pa.RecordBatch]:
    claim_memory("chunks", encoder.cache_clear)
    encode = encoder(name)
    task = TaskContext.get()
    uri = f"{folder}/shard-{task.partitionId():06d}-{task.taskAttemptId()}.sst"
    files, path = filesystem(uri)
    files.create_dir(path.rpartition("/")[0], recursive=True)
    with files.open_output_stream(path) as out:
        writer = ShardWriter(out, block_bytes)
        for batch in sliced(batches, "text", BATCH_BYTES):
            texts = batch.column("text").to_pylist()
            for doc_id, ids in zip(batch.column("doc_id").to_pylist(), encode(texts), strict=True):
                writer.add(key_of(doc_id), np.append(np.frombuffer(ids, "<u4"), np.uint32(END_ID)))
        writer.close()
    if writer.keys:
        yield pa.RecordBatch.from_arrays([pa.array([task.partitionId()], pa.int32()), pa.array([uri]), pa.array([len(writer.keys)]), pa.array([writer.n_ids])], ["shard", "path", "n_docs", "n_ids"])


def write_shards(docs: DataFrame, folder: str, name: str = "byte_bpe_50k.json", n_shards: int | None = None, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Writes docs (doc_id, text) in ascending doc_id order; one row per shard: shard, path, n_docs, n_ids.

    Null text is the end id alone; a null doc_id comes first; rows that repeat an id all stay, ordered by a hash of their
    text. A task that is run again writes another file, and only files named in the result count.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).withColumn("tie", F.xxhash64("text"))
    order = [F.col("doc_id").asc_nulls_first(), F.col("tie")]
    dealt = rows.repartitionByRange(n_shards or n_partitions(docs.sparkSession), *order).sortWithinPartitions(*order)
    shards = written(dealt.mapInArrow(lambda b: _write_shard(b, f"{folder}/files", name, block_bytes), SHARDS), folder, "shards")
    drop_shuffle_files(docs.sparkSession)
    return shards


def _read_shard(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for uri, base in zip(batch.column("path").to_pylist(), batch.column("base").to_pylist(), strict=True):
            rows = []
            for key, ids in ShardReader(uri).scan():
                rows.append((id_of(key), base, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                base += len(ids)
                if len(rows) == 50_000:
                    yield _rows(rows)
                    rows = []
            if rows:
                yield _rows(rows)


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*rows, strict=True)], ["doc_id", "start", "n_tokens", "ids_crc32"])


def read_shards(shards: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every entry, from the files. Each task reads whole shards.

    The driver sees one row per shard, to sum the ids before each.
    """
    spark, base, placed = shards.sparkSession, 0, []
    for x in sorted(shards.collect(), key=lambda x: x.shard):
        placed.append((x.path, base))
        base += x.n_ids
    table = spark.createDataFrame(placed, "path string, base long")
    return table.repartitionByRange(max(1, len(placed)), "path").mapInArrow(_read_shard, ROWS)


def op8_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents written to shards and what reading the files back gives; nulls and repeats as in write_shards()."""
    return read_shards(write_shards(load(spark, sf_dir, "documents"), shared_folder(spark, "token_shards")))

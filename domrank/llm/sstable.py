"""Token ids as sorted-string-table shards: prefix-compressed blocks, sparse block index, Bloom
filter and footer, found by binary search.

Keys are a document identifier (null first, then ascending) and an ordinal among equal
identifiers. A writer task gets one range of the order; it writes files under names that carry its
attempt and reports them in a manifest, so a repeated or lost task leaves no half file in the
result: only what the manifest names is ever read.

Defined results: a null text is an empty document (its end id alone); a null identifier sorts
first; equal identifiers sort by the hash of their text, then by text; an empty table gives no
shard and no row; further columns are ignored.
"""

from __future__ import annotations

import bisect
import struct
import uuid
import zlib
from collections.abc import Iterable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .tokens import encoder, public_path

MAGIC = b"DRSST\x00\x00\x01"
BLOCK_BYTES = 32 << 10
SHARD_BYTES = 16 << 20
BLOOM_BITS, BLOOM_HASHES = 10, 7
FOOTER = struct.Struct("<QQQQQQQIB3x8s")


def _varint(n: int, out: bytearray) -> None:
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)


def _unvarint(buf: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = buf[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def key_of(doc_id: int | None, ordinal: int = 0) -> bytes:
    """Bytes that sort as (null first, identifier, ordinal)."""
    return (b"\0" * 9 if doc_id is None else b"\1" + struct.pack(">Q", doc_id + (1 << 63))) + struct.pack(">I", ordinal)


def doc_of(key: bytes) -> int | None:
    return struct.unpack(">Q", key[1:9])[0] - (1 << 63) if key[0] else None


def _probes(doc_key: bytes, bits: int) -> list[int]:
    a, b = zlib.crc32(doc_key), zlib.crc32(doc_key, 0x9E3779B9) | 1
    return [(a + i * b + i * i) % bits for i in range(BLOOM_HASHES)]


class ShardWriter:
    """Builds one shard in memory from entries in key order."""

    def __init__(self, width: int):
        self.width, self.out, self.block = width, bytearray(MAGIC), bytearray()
        self.index: list[tuple[bytes, int, int, int]] = []
        self.prev, self.first, self.keys = b"", b"", []
        self.n = self.tokens = 0

    def add(self, key: bytes, value: bytes) -> None:
        shared = 0
        if self.block:
            while shared < len(key) and shared < len(self.prev) and key[shared] == self.prev[shared]:
                shared += 1
        for x in (shared, len(key) - shared, len(value)):
            _varint(x, self.block)
        self.block += key[shared:]
        self.block += value
        self.prev = key
        self.keys.append(key[:9])
        self.n += 1
        self.tokens += len(value) // self.width
        if len(self.block) >= BLOCK_BYTES:
            self._flush()

    def _flush(self) -> None:
        if self.block:
            self.index.append((self.prev, len(self.out), len(self.block), zlib.crc32(self.block)))
            self.out += self.block
            self.block = bytearray()

    def size(self) -> int:
        return len(self.out) + len(self.block)

    def finish(self) -> bytearray:
        self._flush()
        at_index = len(self.out)
        for key, at, size, crc in self.index:
            self.out += struct.pack("<B", len(key)) + key + struct.pack("<QII", at, size, crc)
        at_bloom = len(self.out)
        docs = set(self.keys)
        bits = max(64, (BLOOM_BITS * len(docs) + 7) // 8 * 8)
        bloom = np.zeros(bits // 8, np.uint8)
        for k in docs:
            for p in _probes(k, bits):
                bloom[p >> 3] |= 1 << (p & 7)
        self.out += bloom.tobytes()
        crc = zlib.crc32(memoryview(self.out)[at_index:])
        self.out += FOOTER.pack(at_index, at_bloom - at_index, len(self.index), at_bloom, bits, self.n, self.tokens, crc, self.width, MAGIC)
        return self.out


class ShardReader:
    """Reads a shard's bytes: all entries in order, or one document by binary search."""

    def __init__(self, buf: bytes):
        if len(buf) < FOOTER.size + len(MAGIC) or buf[: len(MAGIC)] != MAGIC:
            raise ValueError("not a shard")
        self.buf = buf
        at_index, n_index_bytes, n_blocks, at_bloom, self.bits, self.n, self.tokens, crc, self.width, magic = FOOTER.unpack(buf[-FOOTER.size :])
        if magic != MAGIC or zlib.crc32(memoryview(buf)[at_index : len(buf) - FOOTER.size]) != crc:
            raise ValueError("damaged shard")
        self.bloom = np.frombuffer(buf, np.uint8, self.bits // 8, at_bloom)
        self.blocks, at = [], at_index
        for _ in range(n_blocks):
            size = buf[at]
            key = buf[at + 1 : at + 1 + size]
            self.blocks.append((key, *struct.unpack_from("<QII", buf, at + 1 + size)))
            at += 1 + size + 16

    def _block(self, i: int) -> Iterator[tuple[bytes, bytes]]:
        _, at, size, crc = self.blocks[i]
        block = self.buf[at : at + size]
        if zlib.crc32(block) != crc:
            raise ValueError("damaged block")
        key, at = b"", 0
        while at < size:
            shared, at = _unvarint(block, at)
            more, at = _unvarint(block, at)
            length, at = _unvarint(block, at)
            key = key[:shared] + block[at : at + more]
            at += more
            yield key, block[at : at + length]
            at += length

    def __iter__(self) -> Iterator[tuple[bytes, bytes]]:
        for i in range(len(self.blocks)):
            yield from self._block(i)

    def may_hold(self, doc_id: int | None) -> bool:
        return all(self.bloom[p >> 3] >> (p & 7) & 1 for p in _probes(key_of(doc_id)[:9], self.bits))

    def lookup(self, doc_id: int | None) -> list[np.ndarray]:
        """Ids of every document with that identifier in this shard."""
        found: list[np.ndarray] = []
        if not self.may_hold(doc_id):
            return found
        want = key_of(doc_id)[:9]
        for i in range(bisect.bisect_left([b[0] for b in self.blocks], want), len(self.blocks)):
            for key, value in self._block(i):
                if key[:9] == want:
                    found.append(np.frombuffer(value, f"<u{self.width}"))
                elif key[:9] > want:
                    return found
        return found


def _filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    if "://" not in uri:
        return pafs.LocalFileSystem(), uri.removeprefix("file:")
    return pafs.FileSystem.from_uri(uri)


def _write(batches: Iterator[pa.RecordBatch], folder: str, path: str, keeps_space: bool, width: int, end_id: int) -> Iterator[pa.RecordBatch]:
    enc, (fs, root) = encoder(path, keeps_space, width), _filesystem(folder)
    fs.create_dir(root, recursive=True)
    part, attempt = TaskContext.get().partitionId(), uuid.uuid4().hex[:8]
    end = np.array([end_id], f"<u{width}").tobytes()
    done: list[tuple] = []
    w, prev, ordinal = ShardWriter(width), (), 0

    def close() -> None:
        nonlocal w
        if w.n:
            name = f"{root}/part-{part:06d}-{len(done):05d}-{attempt}.sst"
            with fs.open_output_stream(name) as f:
                f.write(w.finish())
            done.append((part, len(done), name.rsplit("/", 1)[1], w.n, w.tokens))
        w = ShardWriter(width)

    for b in common.slices(batches, "text"):
        texts = [t or "" for t in b.column(b.schema.get_field_index("text")).to_pylist()]
        for doc, ids in zip(b.column(b.schema.get_field_index("doc_id")).to_pylist(), enc.encode_batch(texts)):
            ordinal = ordinal + 1 if prev == (doc,) else 0
            prev = (doc,)
            w.add(key_of(doc, ordinal), ids + end)
            if w.size() >= SHARD_BYTES:
                close()
    close()
    yield pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64()))], ["part", "no", "file", "n_docs", "n_ids"])


def _read(batches: Iterable[pa.RecordBatch], folder: str) -> Iterator[pa.RecordBatch]:
    fs, root = _filesystem(folder)
    for b in batches:
        for row in b.to_pylist():
            with fs.open_input_file(f"{root}/{row['file']}") as f:
                shard = ShardReader(f.read())
            at, docs, starts, counts, crcs = row["base"], [], [], [], []
            for key, value in shard:
                n = len(value) // shard.width
                docs.append(doc_of(key))
                starts.append(at)
                counts.append(n)
                crcs.append(zlib.crc32(np.frombuffer(value, f"<u{shard.width}").astype("<u4").tobytes()))
                at += n
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (docs, starts, counts, crcs)], ["doc_id", "start", "n_tokens", "ids_crc32"])


def write_shards(docs: DataFrame, folder: str | None = None, tokenizer: str | None = None, end_id: int = 2, keeps_space: bool = True, width: int = 2) -> DataFrame:
    """Encode ``docs(doc_id, text)`` and write shards; the manifest (part, no, file, n_docs, n_ids, folder, base).

    ``base`` is the number of ids in all shards before. The order is range-partitioned by
    identifier and text hash, so one identifier with many rows spreads over partitions too.
    ``width`` is the bytes stored per id; the vocabulary must fit it.
    """
    spark = docs.sparkSession
    folder = folder or common.workdir(spark, "sstable")
    ordered = docs.select("doc_id", "text", F.xxhash64("text").alias("h")).repartitionByRange("doc_id", "h").sortWithinPartitions("doc_id", "h", "text")
    fn = partial(_write, folder=folder, path=tokenizer or public_path("byte_bpe_50k.json"), keeps_space=keeps_space, width=width, end_id=end_id)
    manifest = common.materialize(common.arrow_map(ordered.drop("h"), fn, "part long, no long, file string, n_docs long, n_ids long"), "sstable-manifest")
    before = Window.orderBy("part", "no").rowsBetween(Window.unboundedPreceding, -1)  # one row per shard
    return manifest.withColumn("folder", F.lit(folder)).withColumn("base", F.coalesce(F.sum("n_ids").over(before), F.lit(0)))


def read_shards(manifest: DataFrame) -> DataFrame:
    """Every document of the shards a manifest names: doc_id, start, n_tokens, ids_crc32."""
    spark = manifest.sparkSession
    head = manifest.select("folder").first()
    if head is None:
        return spark.createDataFrame([], "doc_id long, start long, n_tokens long, ids_crc32 long")
    shards = manifest.select("file", "base").repartition(max(1, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return common.arrow_map(shards, partial(_read, folder=head.folder), "doc_id long, start long, n_tokens long, ids_crc32 long")


def lookup(manifest: DataFrame, doc_id: int | None) -> list[np.ndarray]:
    """Ids of one document, by each shard's Bloom filter, block index and a scan of one block."""
    out: list[np.ndarray] = []
    for row in manifest.orderBy("part", "no").toLocalIterator():
        fs, root = _filesystem(row.folder)
        with fs.open_input_file(f"{root}/{row.file}") as f:
            out += ShardReader(f.read()).lookup(doc_id)
    return out


def query(spark, sf_dir: str) -> DataFrame:
    return read_shards(write_shards(common.table(spark, sf_dir, "documents")))

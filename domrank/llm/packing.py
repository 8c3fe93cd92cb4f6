"""Sequence packing along a Hilbert curve: documents become hashed vectors of few dimensions, are
range-sorted by their Hilbert key, and fill sequences in that order.

Each range of the curve packs on its own: full sequences of ``capacity`` ids, then its rest as
sequences whose lengths are powers of two, so that no sequence needs padding. Texts are encoded
once; the ids are written, and only ids are shuffled.

Defined results: a null or empty text is its end id alone; equal documents have the same curve
position and are told apart by a hash of identifier and text; an empty table gives no row;
further columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .tokens import encoder, public_path

DIMS, BITS = 4, 7
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def projection(vocabulary: int, dims: int = DIMS) -> np.ndarray:
    """A fixed random vector for each token id."""
    return np.random.default_rng(20_177).standard_normal((vocabulary, dims)).astype(np.float32)


def hilbert_key(cells: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Position on the Hilbert curve of each row of integer cells, by Gray-code untangling of all
    rows at once."""
    x = cells.astype(np.int64).T.copy()
    dims = len(x)
    for level in range(bits - 1, 0, -1):
        bit, low = 1 << level, (1 << level) - 1
        for i in range(dims):
            on = (x[i] & bit) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(on, low, swap)
            x[i] ^= swap
    for i in range(1, dims):
        x[i] ^= x[i - 1]
    flip = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        flip ^= np.where(x[-1] & (1 << level), (1 << level) - 1, 0)
    x ^= flip
    key = np.zeros_like(x[0])
    for level in range(bits - 1, -1, -1):
        for i in range(dims):
            key = key << 1 | x[i] >> level & 1
    return key


def cells_of(vectors: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Grid cells of vectors about N(0, 1) in each dimension."""
    u = 0.5 * (1 + np.tanh(0.8 * vectors))
    return np.clip((u * (1 << bits)).astype(np.int64), 0, (1 << bits) - 1)


_MATRIX: dict[int, np.ndarray] = {}


def _encode(batches: Iterator[pa.RecordBatch], path: str, keeps_space: bool, end_id: int, vocabulary: int) -> Iterator[pa.RecordBatch]:
    enc = encoder(path, keeps_space, 2)
    if vocabulary not in _MATRIX:
        _MATRIX[vocabulary] = projection(vocabulary)
    matrix, end = _MATRIX[vocabulary], np.array([end_id], "<u2").tobytes()
    for b in common.slices(batches, "text"):
        ids = [x + end for x in enc.encode_batch([t or "" for t in b.column(1).to_pylist()])]
        sums = np.zeros((len(ids), DIMS), np.float32)
        for i, x in enumerate(ids):
            a = np.frombuffer(x, "<u2")
            sums[i] = matrix[a].sum(axis=0) / np.sqrt(len(a))
        key = hilbert_key(cells_of(sums))
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(key, pa.int64()), pa.array(ids, pa.binary())], ["doc_id", "tie", "curve", "ids"])


def _pack(batches: Iterator[pa.RecordBatch], capacity: int) -> Iterator[pa.RecordBatch]:
    base = TaskContext.get().partitionId() << 40
    seq = fill = 0
    held: list[tuple] = []  # pieces of the sequence being filled, with their ids, until its length is known

    def row(doc, start, ids, total, seq_id, offset):
        return doc, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), total, seq_id, offset

    def batch(rows):
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in range(7)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    for b in batches:
        rows = []
        for doc, buf in zip(b.column(0).to_pylist(), b.column(1)):
            ids = np.frombuffer(buf.as_buffer(), "<u2")
            at = 0
            while at < len(ids):
                piece = ids[at : at + capacity - fill]
                held.append((doc, at, piece, len(ids), fill))
                at += len(piece)
                fill += len(piece)
                if fill == capacity:
                    rows += [row(*h[:4], base + seq, h[4]) for h in held]
                    held, fill, seq = [], 0, seq + 1
        held = [(d, s, np.array(p), t, o) for d, s, p, t, o in held]  # free the batch
        if rows:
            yield batch(rows)
    rows, room, offset = [], 0, 0
    for doc, start, piece, total, _ in held:  # what is left: powers of two, the largest first
        at = 0
        while at < len(piece):
            if not room:
                room, offset = 1 << (fill.bit_length() - 1), 0
                fill -= room
            part = piece[at : at + room]
            rows.append(row(doc, start + at, part, total, base + seq, offset))
            at += len(part)
            offset += len(part)
            room -= len(part)
            seq += not room
    if rows:
        yield batch(rows)


def pack(docs: DataFrame, capacity: int = 2048, tokenizer: str | None = None, end_id: int = 1, keeps_space: bool = False, vocabulary: int = 1 << 16) -> DataFrame:
    """Pieces of ``docs(doc_id, text)`` and their places in sequences of at most ``capacity`` ids.

    ``capacity`` must be a power of two and the vocabulary must fit 16 bits.
    """
    rows = docs.select(F.col("doc_id"), F.coalesce("text", F.lit("")).alias("text"), F.xxhash64("doc_id", "text").alias("tie"))
    encoded = common.arrow_map(rows, partial(_encode, path=tokenizer or public_path("word_bpe_49k.json"), keeps_space=keeps_space, end_id=end_id, vocabulary=vocabulary), "doc_id long, tie long, curve long, ids binary")
    table = common.materialize(encoded, "packing")
    ordered = table.repartitionByRange("curve", "tie").sortWithinPartitions("curve", "tie", "doc_id").select("doc_id", "ids")
    return common.arrow_map(ordered, partial(_pack, capacity=capacity), SCHEMA)


def query(spark, sf_dir: str) -> DataFrame:
    return pack(common.table(spark, sf_dir, "documents"))

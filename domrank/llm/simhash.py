"""SimHash near-duplicates through a segment-popcount embedding.

A fingerprint becomes the vector of the bit counts of its two-bit segments. The Manhattan distance
of two such vectors is at most the Hamming distance of the fingerprints, so vectors farther apart
than the radius cannot link. The vectors are joined on a grid: segments form B blocks, and vectors
within the radius r agree on B - r blocks at least, so each choice of B - r blocks is a grid cell
key. B follows from the number of distinct fingerprints (more blocks: more keys, smaller cells) and
never changes the result. Within a cell the lower bound is tested first, then the exact distance;
a cell of many vectors gives a spanning forest of its links, not its pairs, and one of more than
``CHUNK`` vectors is split into chunks that meet in pairs of chunks.

Defined results: a null text has no words and the fingerprint zero, which links like any other; a
null ``doc_id`` never is a component's id unless the component has no other (then null); repeated
rows each get a row; an empty table gives no row; further columns can be kept by name.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

RADIUS, SHINGLE, SEED = 4, 4, 42
#: Vectors of one cell that are compared in one piece.
CHUNK = 1 << 16
#: Rows up to which the classes of linked fingerprints are broadcast.
BROADCAST_ROWS = 500_000
_PAIRS = np.uint64(0x5555555555555555)


def shingles(text: str | None, shingle: int) -> np.ndarray:
    """Hashes of a text's word shingles in their order; none of a text without words."""
    import xxhash

    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, "<u8")
    buf = b" ".join(words)
    if len(words) <= shingle:
        return np.array([xxhash.xxh64_intdigest(buf, SEED)], "<u8")
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    begins = np.concatenate([[0], ends[:-1] + 1])
    digest = xxhash.xxh64_intdigest
    return np.array([digest(buf[a:b], SEED) for a, b in zip(begins[: len(words) - shingle + 1].tolist(), ends[shingle - 1 :].tolist())], "<u8")


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """64-bit fingerprint of a text's word shingles, as a signed integer."""
    return majority(shingles(text, shingle))


def majority(a: np.ndarray) -> int:
    """The bits set in over half of the hashes, as a signed integer; zero without any."""
    if not len(a):
        return 0
    on = np.zeros(64, np.int64)
    for at in range(0, len(a), 100_000):
        part = a[at : at + 100_000]
        on += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = np.packbits(2 * on > len(a), bitorder="little")
    return int(bits.view("<i8")[0])


def embed(fps: np.ndarray) -> np.ndarray:
    """Bit counts of the 32 two-bit segments of each fingerprint, two bits each, in one word."""
    return fps - (fps >> np.uint64(1) & _PAIRS)


def manhattan(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Manhattan distance of embedded vectors."""
    total = np.zeros(np.broadcast(a, b).shape, np.int16)
    for shift in range(0, 64, 2):
        s = np.uint64(shift)
        total += np.abs(((a >> s) & np.uint64(3)).astype(np.int8) - ((b >> s) & np.uint64(3)).astype(np.int8))
    return total


def blocks_for(n: int, radius: int = RADIUS) -> int:
    """Number of blocks with the least expected keys and candidates for each of ``n`` fingerprints.

    Random two-bit counts agree with probability 3/8.
    """
    def cost(b: int) -> float:
        keys = comb(b, radius)
        return keys + n * keys * 0.375 ** (32 * (b - radius) / b)

    return min(range(radius + 2, 33), key=cost)


def masks(blocks: int, radius: int = RADIUS) -> list[int]:
    """For each choice of ``blocks - radius`` blocks the bits of their segments."""
    edges = [2 * round(32 * i / blocks) for i in range(blocks + 1)]
    block = [((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in range(blocks)]
    return [sum(block[i] for i in chosen) for chosen in combinations(range(blocks), blocks - radius)]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ x >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ x >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
    return x ^ x >> np.uint64(31)


def _fingerprints(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    for b in common.slices(batches, "text"):
        at = b.schema.get_field_index("text")
        fps = [fingerprint(t, shingle) for t in b.column(at).to_pylist()]
        others = [i for i in range(b.num_columns) if i != at]
        yield pa.RecordBatch.from_arrays([*[b.column(i) for i in others], pa.array(fps, pa.int64())], [*[b.schema.names[i] for i in others], "fp"])


def _cells(batches: Iterator[pa.RecordBatch], chosen: list[int]) -> Iterator[pa.RecordBatch]:
    salt = _mix(np.arange(1, len(chosen) + 1, dtype=np.uint64))
    for b in batches:
        for at in range(0, b.num_rows, 4096):
            fps = b.column(0).slice(at, 4096).to_numpy().astype(np.int64).view(np.uint64)
            e = embed(fps)
            keys = np.concatenate([_mix((e & np.uint64(m)) ^ s) for m, s in zip(chosen, salt)])
            yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(np.tile(fps, len(chosen)).view(np.int64))], ["cell", "fp"])


def _near(x: np.ndarray, ys: np.ndarray, radius: int) -> np.ndarray:
    """Which of ``ys`` are within the radius of ``x``: exact distance where the lower bound allows."""
    return np.bitwise_count(x ^ ys) <= radius


def forest(fps: np.ndarray, radius: int) -> tuple[list, list]:
    """Links that connect what the links among ``fps`` connect, fewer than their number."""
    left, a, b = fps, [], []
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            x = queue.pop()
            hit = _near(x, left, radius)
            if hit.any():
                found = left[hit]
                a += [x] * len(found)
                b += list(found)
                queue += list(found)
                left = left[~hit]
    return a, b


def _links(batches: Iterator[pa.RecordBatch], radius: int, chunk: int) -> Iterator[pa.RecordBatch]:
    """Links (a, b) within cells of rows sorted by cell; members (cell, chunk, a) of split cells."""
    key, held, chunks = None, np.zeros(0, np.uint64), 0

    def out(a, b, cell=None, no=None):
        n = len(a)
        return pa.RecordBatch.from_arrays([pa.array(np.array(a, np.uint64).view(np.int64)), pa.nulls(n, pa.int64()) if b is None else pa.array(np.array(b, np.uint64).view(np.int64)), pa.array([cell] * n, pa.int64()), pa.array([no] * n, pa.int32())], ["a", "b", "cell", "chunk"])

    def close(split: bool):
        """Finish the held members; ``split``: they are a chunk of a larger cell."""
        nonlocal held
        a, b = forest(held, radius)
        if a:
            yield out(a, b)
        if split:
            yield out(held, None, int(key), chunks)
        held = np.zeros(0, np.uint64)

    for batch in batches:
        cells = batch.column(0).to_numpy()
        fps = batch.column(1).to_numpy().view(np.uint64)
        edges = np.flatnonzero(np.diff(cells)) + 1
        begins, ends = np.concatenate([[0], edges]), np.concatenate([edges, [len(cells)]])
        inner = np.zeros(len(cells), bool)  # rows of small cells that lie within this batch
        for g in range(len(begins)):
            lo, hi = int(begins[g]), int(ends[g])
            if g not in (0, len(begins) - 1) and hi - lo <= 32:
                inner[lo:hi] = True
                continue
            if key is None or cells[lo] != key:
                if len(held):
                    yield from close(chunks > 0)
                key, chunks = cells[lo], 0
            held = np.concatenate([held, fps[lo:hi]])
            while len(held) >= chunk:
                rest = held[chunk:]
                held = held[:chunk]
                yield from close(True)
                chunks += 1
                held = rest
        at = np.flatnonzero(inner)
        if len(at):
            c, f = cells[at], fps[at]
            e, a, b = embed(f), [], []
            for lag in range(1, 32):
                if lag >= len(c):
                    break
                same = np.flatnonzero(c[lag:] == c[:-lag])
                if not len(same):
                    break
                same = same[manhattan(e[same + lag], e[same]) <= radius]
                same = same[_near(f[same + lag], f[same], radius)]
                a.append(f[same])
                b.append(f[same + lag])
            if a and sum(map(len, a)):
                pairs = np.unique(np.stack([np.concatenate(a), np.concatenate(b)]), axis=1)
                yield out(pairs[0], pairs[1])
    if len(held):
        yield from close(chunks > 0)


def _across(batches: Iterator[pa.RecordBatch], radius: int) -> Iterator[pa.RecordBatch]:
    """Links among the members of two chunks, for each (cell, i, j) of rows sorted by those."""
    key, held = None, []

    def close():
        a, b = forest(np.array(held, np.int64).view(np.uint64), radius)
        return pa.RecordBatch.from_arrays([pa.array(np.array(v, np.uint64).view(np.int64)) for v in (a, b)], ["a", "b"])

    for batch in batches:
        for *at, fp in zip(*[c.to_pylist() for c in batch.columns]):
            if at != key:
                if held:
                    yield close()
                key, held = at, []
            held.append(fp)
    if held:
        yield close()


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns of ``docs`` and the fingerprint of its ``text`` as ``fp``."""
    kept = docs.select(*keep, "text")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema if f.name != "text")
    return common.arrow_map(kept, partial(_fingerprints, shingle=shingle), f"{schema}, fp long")


def links(fps: DataFrame, radius: int = RADIUS, chunk: int = CHUNK, blocks: int | None = None) -> DataFrame:
    """Links (a, b) of distinct fingerprints ``fps(fp)`` whose transitive closure is that of all
    pairs within the radius."""
    chosen = masks(blocks or blocks_for(fps.count(), radius), radius)
    cells = common.arrow_map(fps, partial(_cells, chosen=chosen), "cell long, fp long")
    by_cell = cells.repartition("cell").sortWithinPartitions("cell")
    found = common.materialize(common.arrow_map(by_cell, partial(_links, radius=radius, chunk=chunk), "a long, b long, cell long, chunk int"), "simhash-links", small=True)
    out = found.where("b is not null").select("a", "b")
    split = found.where("b is null").select("cell", "chunk", F.col("a").alias("fp"))
    if split.head(1):
        last = split.groupBy("cell").agg(F.max("chunk").alias("last"))
        met = split.join(last, "cell").select("cell", "chunk", "fp", F.explode(F.sequence(F.lit(0), "last")).alias("other")).where("other <> chunk")
        met = met.select("cell", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"), "fp")
        met = met.repartition("cell", "i", "j").sortWithinPartitions("cell", "i", "j")
        out = out.union(common.arrow_map(met, partial(_across, radius=radius), "a long, b long"))
    return common.materialize(out.distinct(), "simhash-edges")


def classes(edges: DataFrame) -> DataFrame:
    """Connected components of links (a, b): fp, root. Rounds of hooking each vertex's larger
    neighbours to its smallest, then its smaller ones, until nothing changes; every round is written
    to shared storage."""

    def hook(e: DataFrame, both: bool) -> DataFrame:
        sided = e.union(e.select("b", "a").toDF("a", "b")) if both else e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        least = sided.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        joined = sided.join(least, "a")
        if both:
            return joined.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        return joined.select(F.col("b").alias("a"), F.col("m").alias("b")).union(least.select("a", F.col("m").alias("b"))).where("a <> b").distinct()

    state, seen = edges.where("a <> b"), None
    while True:
        state = common.materialize(hook(hook(state, True), False), "simhash-classes")
        mark = state.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark == seen:
            return state.select(F.col("a").alias("fp"), F.col("b").alias("root"))
        seen = mark


def near_duplicates(docs: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE, keep: tuple[str, ...] = (), chunk: int = CHUNK) -> DataFrame:
    """doc_id, fingerprint (hex), component_id, root (smallest fingerprint of the class) and the kept
    columns for each row of ``docs``."""
    rows = common.materialize(fingerprints(docs.withColumn("doc_id", F.col("doc_id").cast("long")), shingle, ("doc_id", *keep)), "simhash", small=True)
    distinct = rows.groupBy("fp").agg(F.min("doc_id").alias("low"))
    found = classes(links(distinct.select("fp"), radius, chunk))
    few = found.count() <= BROADCAST_ROWS
    known = distinct.join(F.broadcast(found) if few else found, "fp", "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    lows = known.groupBy("root").agg(F.min("low").alias("component_id"))
    member = common.materialize(known.join(lows, "root").select("fp", "root", "component_id"), "simhash-members")  # a side of its own: a hot fingerprint's rows can be split
    return rows.join(member, "fp").select("doc_id", *keep, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "root")


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(common.table(spark, sf_dir, "documents")).select("doc_id", "fingerprint", "component_id")

"""Near-duplicates by the Jaccard similarity of word shingles.

Texts of equal shingle sets are one set. Sets meet where their fingerprints link by segment popcounts
(``simhash.links``: the grid of agreeing blocks, the lower bound, the exact distance of ``RADIUS`` bits) and,
as fingerprints of sets at the threshold differ by about ten bits, in bands of minima: ``BANDS`` keys of ``ROWS``
minima each, so two sets of similarity s share no band with probability (1 - s^ROWS)^BANDS, which is
3e-6 at the threshold and less above. Members of a class or band whose minima agree too seldom for a similar
pair (``LIKELY``: 4.7 standard deviations below the threshold) are told apart where they meet, so
texts that only share a common passage never become pairs. What is left forms families; each set is
read once, with its family, and only there the exact similarity decides which sets are linked. Both
steps give a spanning forest of the links they see, not their pairs, and a class, band or family of more
than ``CHUNK`` sets is dealt out as pairs of chunks.

Defined results: a null text has no words; texts without words are equal; a text of fewer words than
a shingle is a shingle.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, simhash

SHINGLE = 5
#: The least similarity of near-duplicates, as a fraction of whole numbers.
LEAST = (4, 5)
BANDS, ROWS = 32, 5
#: Equal bytes among the ``BANDS * ROWS`` minima below which two sets aren't similar: at the threshold
#: 128 are expected with a standard deviation of 5.1, and unlike minima share a byte once in 256.
LIKELY = 104
#: Sets of one band or family that are compared in one piece.
CHUNK = 1 << 13
#: Shingles whose minima are taken in one piece.
PIECE = 2048

_U = np.random.default_rng(42).integers(0, 1 << 64, (3, BANDS * ROWS), np.uint64, endpoint=False)
_TIMES, _PLUS, _JOIN = _U[0][:, None] | np.uint64(1), _U[1][:, None], (_U[2] | np.uint64(1)).reshape(BANDS, ROWS)


def minima(shingles: np.ndarray) -> np.ndarray:
    """The least value of a set of distinct shingles under each of the hash functions."""
    least = np.full(BANDS * ROWS, ~np.uint64(0))
    for at in range(0, len(shingles), PIECE):
        least = np.minimum(least, (shingles[None, at : at + PIECE] * _TIMES + _PLUS).min(axis=1))
    return least


def bands(least: np.ndarray) -> np.ndarray:
    """The keys under which a set of these minima meets others."""
    return simhash._mix((least.reshape(BANDS, ROWS) * _JOIN).sum(axis=1, dtype=np.uint64) ^ np.arange(1, BANDS + 1, dtype=np.uint64))


def _signed(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    """The other columns, the digest of the text's shingle set, its size, fingerprint, a byte of each minimum and its bands."""
    import xxhash

    for b in common.slices(batches, "text"):
        at = b.schema.get_field_index("text")
        sets = [np.unique(simhash.shingles(t, shingle)) for t in b.column(at).to_pylist()]
        digests = np.array([xxhash.xxh64_intdigest(s.tobytes(), simhash.SEED) for s in sets], np.uint64)
        least = [minima(s) for s in sets]
        keys = pa.array(np.concatenate([bands(x) for x in least]).view(np.int64))
        marks = pa.array([(x >> np.uint64(56)).astype(np.uint8).tobytes() for x in (simhash._mix(x) for x in least)], pa.binary())
        others = [i for i in range(b.num_columns) if i != at]
        yield pa.RecordBatch.from_arrays(
            [*[b.column(i) for i in others], pa.array(digests.view(np.int64)), pa.array([len(s) for s in sets], pa.int32()), pa.array([simhash.majority(s) for s in sets], pa.int64()), marks, pa.ListArray.from_arrays(pa.array(np.arange(len(sets) + 1) * BANDS, pa.int32()), keys)],
            [*[b.schema.names[i] for i in others], "fp", "size", "code", "marks", "bands"],
        )


def _sets(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    for b in common.slices(batches, "text"):
        sets = [np.unique(simhash.shingles(t, shingle)).view(np.int64) for t in b.column(2).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sets, pa.list_(pa.int64()))], ["key", "fp", "shingles"])


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[list[pa.RecordBatch]]:
    """Runs of one key from rows sorted by their first column, as lists of slices."""
    held: list[pa.RecordBatch] = []
    last = None
    for b in batches:
        keys = b.column(0).to_numpy()
        if not len(keys):
            continue
        edges = [0, *(np.flatnonzero(np.diff(keys)) + 1).tolist(), len(keys)]
        for lo, hi in zip(edges, edges[1:]):
            if held and keys[lo] != last:
                yield held
                held = []
            last = keys[lo]
            held.append(b.slice(lo, hi - lo))
    if held:
        yield held


def _forest(fps: np.ndarray, near) -> Iterator[tuple[int, int]]:
    """Links that connect what the links among the sets connect; ``near(x, others)`` says which of
    the numbers ``others`` are linked to ``x``."""
    left = np.arange(len(fps))
    while len(left) > 1:
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            x = queue.pop()
            hit = near(x, left)
            for y in left[hit]:
                yield fps[x], fps[y]
            queue += left[hit].tolist()
            left = left[~hit]


def _links(runs: Iterator[list[pa.RecordBatch]], judge) -> Iterator[pa.RecordBatch]:
    out: list[tuple[int, int]] = []
    for run in runs:
        if len(run) > 1 or run[0].num_rows > 1:
            fps = np.concatenate([b.column(1).to_numpy() for b in run])
            out += _forest(fps, judge(run))
        if len(out) > 10_000:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out)], ["a", "b"])
            out = []
    if out:
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out)], ["a", "b"])


def _likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links among rows (key, fp, size, marks) of a class or band that may be similar."""
    up, down = LEAST

    def judge(run):
        size = np.concatenate([b.column(2).to_numpy() for b in run]).astype(np.int64)
        marks = np.frombuffer(b"".join(m for b in run for m in b.column(3).to_pylist()), np.uint8).reshape(len(size), -1)

        def near(x, others):
            ok = np.minimum(size[x], size[others]) * down >= np.maximum(size[x], size[others]) * up
            at = np.flatnonzero(ok)
            for lo in range(0, len(at), 1 << 14):
                part = at[lo : lo + (1 << 14)]
                ok[part] = (marks[others[part]] == marks[x]).sum(axis=1) >= LIKELY
            return ok

        return near

    return _links(_runs(batches), judge)


def _exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links among rows (key, fp, shingles) of a family whose similarity is the least one or more."""
    up, down = LEAST

    def judge(run):
        lengths = np.concatenate([np.diff(b.column(2).offsets.to_numpy()) for b in run]).astype(np.int64)
        flat = np.concatenate([b.column(2).flatten().to_numpy() for b in run]).view(np.uint64)
        begins = np.concatenate([[0], np.cumsum(lengths)])

        def near(x, others):
            mine = flat[begins[x] : begins[x + 1]]
            ok = np.zeros(len(others), bool)
            for i, y in enumerate(others):
                short, long = sorted((lengths[x], lengths[y]))
                if short * down >= long * up and long:
                    his = flat[begins[y] : begins[y + 1]]
                    at = np.minimum(np.searchsorted(mine, his), len(mine) - 1)
                    ok[i] = int((mine[at] == his).sum()) * (up + down) >= (lengths[x] + lengths[y]) * up
            return ok

        return near

    return _links(_runs(batches), judge)


def _dealt(members: DataFrame, by: str, chunk: int) -> DataFrame:
    """``members`` with a ``key`` for what is compared in one piece: groups of more than ``chunk``
    rows are cut into chunks by hash, and every two chunks meet."""
    sizes = members.groupBy(by).agg(F.count("*").alias("n")).where("n > 1")
    m = members.join(sizes, by).withColumn("chunks", F.ceil(F.col("n") / chunk))
    m = m.withColumn("i", F.pmod(F.xxhash64("fp", F.lit(1)), "chunks")).withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
    m = m.where("chunks = 1 or i <> j").withColumn("key", F.when(F.col("chunks") == 1, F.col(by)).otherwise(F.xxhash64(by, F.least("i", "j"), F.greatest("i", "j"))))
    return m.drop("n", "chunks", "i", "j")


def coded(sets: DataFrame) -> DataFrame:
    """fp, cell: the class of each set (fp, code) whose fingerprint links to another's by segment popcounts,
    or is another's, as a place where sets meet."""
    found = simhash.classes(simhash.links(sets.select(F.col("code").alias("fp")).distinct())).withColumnRenamed("fp", "code")
    few = found.count() <= simhash.BROADCAST_ROWS
    return sets.join(F.broadcast(found) if few else found, "code", "left").select("fp", F.xxhash64(F.lit("code"), F.coalesce("root", "code")).alias("cell"))


def near_duplicates(docs: DataFrame, row: str, shingle: int = SHINGLE, chunk: int = CHUNK) -> DataFrame:
    """doc_id, the row number and ``root`` (the smallest set digest of the class) for each row of
    ``docs``; ``row`` numbers the rows and must be the same each time ``docs`` is read."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    texts = docs.select("doc_id", row, "text")
    rows = common.materialize(common.arrow_map(texts, partial(_signed, shingle=shingle), f"doc_id {kind}, `{row}` long, fp long, size int, code long, marks binary, bands array<long>"), "overlap", small=True)
    sets = rows.groupBy("fp").agg(F.min(row).alias("first"), F.first("size").alias("size"), F.first("code").alias("code"), F.first("marks").alias("marks"), F.first("bands").alias("bands"))
    meetings = sets.select("fp", F.explode("bands").alias("cell")).unionByName(coded(rows.select("fp", "code").distinct()))
    cells = common.materialize(_dealt(meetings, "cell", chunk).select("key", "fp"), "overlap-cells")
    known = rows.select("fp", "size", "marks").distinct()
    met = cells.join(known, "fp").select("key", "fp", "size", "marks").repartition("key").sortWithinPartitions("key")
    likely = common.materialize(common.arrow_map(met, _likely, "a long, b long").distinct(), "overlap-likely", small=True)
    joined = simhash.classes(likely)
    families = joined.union(joined.select("root", "root").distinct().toDF("fp", "root"))
    # Copies of one set are one member, so a text is read once whatever the number of its copies.
    wanted = common.materialize(_dealt(families, "root", chunk).select("key", "fp").join(sets.select("fp", "first"), "fp"), "overlap-wanted", small=True)
    few = wanted.count() <= simhash.BROADCAST_ROWS
    read = texts.join(F.broadcast(wanted) if few else wanted, F.col(row) == F.col("first")).select("key", "fp", "text")
    of = common.arrow_map(read, partial(_sets, shingle=shingle), "key long, fp long, shingles array<long>").repartition("key").sortWithinPartitions("key")
    links = common.materialize(common.arrow_map(of, _exact, "a long, b long").distinct(), "overlap-links", small=True)
    final = simhash.classes(links)
    few = final.count() <= simhash.BROADCAST_ROWS
    return rows.join(F.broadcast(final) if few else final, "fp", "left").select("doc_id", row, F.coalesce("root", "fp").alias("root"))

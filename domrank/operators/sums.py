"""Dominated mass of every instance, exactly and without pairs of instances.

Each dimension of the query space is cut into bins of about equal count, in which frequent values lie
alone. An instance dominates (1) what lies in later bins of every dimension (in its own bin too, where
that holds one value): a lookup in the suffix sums of a table of cells; and (2) for each dimension i in
which its bin holds several values, what shares that bin and lies in such later bins of the dimensions
before i: one shuffle by bin, then ``dominated`` within each bin. The bins, not the objects or queries,
bound what a task holds. What an object dominates of itself is found in the same way within the object.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import cols, to_query_space
from ..plans.storage import materialize, ship, spread
from .model import dimensions

#: Cells of the tables of all queries, about (bins of frequent values come on top).
CELLS = 1 << 20
#: Rows for each cell beyond that number, and cells at most: bins stay small where there are many rows.
CELL_ROWS, MAX_CELLS = 8, 1 << 22
#: Rows of a bin that are worth a bin of their own.
BIN_ROWS = 20_000
#: Rows of a shuffle partition, about.
TASK_ROWS = 150_000
#: Quantiles that are looked at for cuts and frequent values.
FINE = 512
#: Values of a dimension up to which each gets its own bin.
FEW = 128


# --- within groups ---


def _stable(key: np.ndarray) -> np.ndarray:
    """Stable order of non-negative integers, 16 bits at a time (numpy sorts those by counting)."""
    order = np.argsort((key & 0xFFFF).astype(np.uint16), kind="stable")
    top, shift = (int(key.max()) if len(key) else 0) >> 16, 16
    while top:
        order = order[np.argsort(((key[order] >> shift) & 0xFFFF).astype(np.uint16), kind="stable")]
        top, shift = top >> 16, shift + 16
    return order


def _dense(*keys: np.ndarray) -> np.ndarray:
    """Numbers from 0 of the runs of equal keys."""
    new = reduce(np.logical_or, (np.diff(k) != 0 for k in keys)) if len(keys[0]) > 1 else np.zeros(0, bool)
    return np.concatenate([np.zeros(min(1, len(keys[0])), np.int64), np.cumsum(new)])


def ranks(group: np.ndarray, value: np.ndarray) -> np.ndarray:
    """Dense rank of each value within its group."""
    order = np.lexsort((value, group))
    dense, g = _dense(group[order], value[order]), group[order]
    first = np.flatnonzero(np.concatenate([[True], np.diff(g) != 0])) if len(g) else np.zeros(0, np.int64)
    out = np.empty(len(g), np.int64)
    out[order] = dense - np.repeat(dense[first], np.diff(np.append(first, len(g))))
    return out


def dominated(group: np.ndarray, value: np.ndarray, source: list[np.ndarray], target: list[np.ndarray], p: np.ndarray, ask: np.ndarray) -> np.ndarray:
    """For each row t with ``ask``: the sum of p over the rows s of its group that are not smaller in
    value, nor in any code (``source`` of s against ``target`` of t), and not equal in all of them.

    A code that is larger differs first in some bit, where it has 1 and the smaller one 0 after an equal
    prefix. So the rows are grouped by prefix once for each bit and each dimension, and what comes later
    by (value, codes) in such a group is summed.
    """
    n, out = len(value), np.zeros(len(value))
    bits = [int(max(s.max(), t.max())).bit_length() if n else 0 for s, t in zip(source, target)]

    def start() -> list[np.ndarray]:
        order = np.lexsort((*source[::-1], value))
        pos = np.empty(n, np.int32)
        pos[order] = _dense(value[order], *(c[order] for c in source))
        rows = np.concatenate([np.arange(n, dtype=np.int32), np.flatnonzero(ask).astype(np.int32)])
        is_t = np.arange(len(rows)) >= n
        order = _stable(2 * pos[rows] + is_t)
        order = order[_stable(group[rows[order]])]
        return [rows[order], is_t[order], _dense(group[rows[order]]).astype(np.int32)]

    def cut(rows: np.ndarray, is_t: np.ndarray, g: np.ndarray) -> tuple[np.ndarray, ...]:
        """From the first asker to the last source of each group."""
        at, first = np.arange(len(rows), dtype=np.int32), np.flatnonzero(np.concatenate([[True], np.diff(g) != 0]))
        size = np.diff(np.append(first, len(rows)))
        keep = at >= np.repeat(np.minimum.reduceat(np.where(is_t, at, np.int32(len(rows))), first), size)
        keep &= at <= np.repeat(np.maximum.reduceat(np.where(is_t, np.int32(-1), at), first), size)
        return (rows, is_t, g) if keep.all() else (rows[keep], is_t[keep], g[keep])

    def part(rows: np.ndarray, is_t: np.ndarray, g: np.ndarray, code: np.ndarray, b: int) -> list[np.ndarray]:
        """The rows that differ first in bit ``b`` of the code (-1: equal codes), grouped by what comes before it."""
        if b < 0:
            prefix = code
        else:
            here = ((code >> b) & 1 == 1) != is_t
            rows, is_t, g, prefix = rows[here], is_t[here], g[here], code[here] >> (b + 1)
        o = _stable(prefix)
        o = o[_stable(g[o])]
        return [rows[o], is_t[o], _dense(g[o], prefix[o]).astype(np.int32)]

    def descend(held: list[np.ndarray], j: int) -> None:
        """``held`` is emptied, so that a level's rows go before the next one's come."""
        rows, is_t, g = held
        held.clear()
        if len(rows) > 1:
            rows, is_t, g = cut(rows, is_t, g)
        if len(rows) < 2:
            return
        if j == len(source):
            total = np.cumsum(np.where(is_t, 0.0, p[rows]))
            last = np.append(np.flatnonzero(np.diff(g) != 0), len(g) - 1)
            through = np.repeat(total[last], np.diff(np.concatenate([[-1], last])))
            out[rows[is_t]] += (through - total)[is_t]
            return
        code = np.where(is_t, target[j][rows], source[j][rows]).astype(np.int32)
        for b in range(-1, bits[j]):
            descend(part(rows, is_t, g, code, b), j + 1)

    descend(start(), 0)
    return out


def _packed(rows: np.ndarray, key: np.ndarray) -> Iterator[np.ndarray]:
    """Rows of whole keys, some ``TASK_ROWS`` at a time at most, or one key."""
    order = np.argsort(key, kind="stable")
    ends = np.append(np.flatnonzero(np.diff(key[order])) + 1, len(key))
    begin = 0
    for end, after in zip(ends, [*ends[1:], None]):
        if after is None or after - begin > TASK_ROWS:
            yield np.sort(rows[order[begin:end]])
            begin = end


# --- bins and tables ---


@dataclass
class Layout:
    """Bins of a query: where they start (but the first) and whether they hold one value, by dimension."""

    cuts: list[np.ndarray]
    single: list[np.ndarray]

    def shape(self) -> tuple[int, ...]:
        return tuple(len(s) for s in self.single)

    def bins(self, y: list[np.ndarray]) -> list[np.ndarray]:
        return [np.searchsorted(c, v, "right") for c, v in zip(self.cuts, y)]


def _merged(cuts: np.ndarray, single: np.ndarray, count: np.ndarray, share: float) -> tuple[np.ndarray, np.ndarray]:
    """Fine bins joined to bins of at least ``share`` rows; frequent values stay alone."""
    starts, alone, held, closed = [], [], 0.0, True
    for b in np.flatnonzero(count):
        own = bool(single[b]) and count[b] >= share
        if closed or own:
            starts.append(b)
            alone.append(bool(single[b]))
            held = 0.0
        else:
            alone[-1] = False
        held += count[b]
        closed = own or held >= share
    return (cuts[np.array(starts[1:], dtype=int) - 1] if len(starts) > 1 else np.zeros(0)), np.array(alone or [True])


def plan(fine: list[tuple[np.ndarray, np.ndarray]], counts: list[np.ndarray], budget: int) -> Layout:
    """Bins from fine ones and their counts, with about ``budget`` cells."""
    n = max(1, int(counts[0].sum()))
    used = [int((c > 0).sum()) for c in counts]
    few = [i for i, (c, (_, s)) in enumerate(zip(counts, fine)) if used[i] <= FEW and s[c > 0].all()]
    cells = lambda: int(np.prod([used[i] for i in few], dtype=float))
    while few and cells() > budget:
        few.remove(max(few, key=lambda i: used[i]))
    others = len(fine) - len(few)
    bins = min(FINE, max(1, n // BIN_ROWS), max(1, int((budget / max(1, cells())) ** (1 / max(1, others)))))
    both = [_merged(c, s, k, 1 if i in few else n / bins) for i, ((c, s), k) in enumerate(zip(fine, counts))]
    return Layout([c for c, _ in both], [s for _, s in both])


def _fine(quantiles: list[float]) -> tuple[np.ndarray, np.ndarray]:
    """Cuts below each quantile and above each frequent one, and which bins hold one value."""
    q = np.array(quantiles, dtype=float)
    value, n = np.unique(q, return_counts=True)
    heavy = value[(n > 1) & np.isfinite(value)]
    cuts = np.union1d(value, np.nextafter(heavy, np.inf))
    single = np.zeros(len(cuts) + 1, bool)
    single[np.searchsorted(cuts, heavy, "right")] = True
    return cuts, single


def _suffix(table: np.ndarray) -> np.ndarray:
    """Sums over later cells in every dimension, with a zero margin."""
    out = np.pad(table, [(0, 1)] * table.ndim)
    for axis in range(table.ndim):
        out = np.flip(np.cumsum(np.flip(out, axis), axis), axis)
    return out


# --- on the executors ---


def _columns(t: pa.Table | pa.RecordBatch, d: int) -> list[np.ndarray]:
    return [t.column(n).to_numpy() for n in cols("y", d)]


def _by_query(t: pa.Table | pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
    query = t.column("query_id").to_numpy()
    for q in np.unique(query):
        yield int(q), np.flatnonzero(query == q)


def _count_bins(batches: Iterator[pa.RecordBatch], fine, d: int) -> Iterator[pa.RecordBatch]:
    total = {q: [np.zeros(len(s), np.int64) for _, s in dims] for q, dims in fine.value.items()}
    for b in batches:
        y = _columns(b, d)
        for q, at in _by_query(b):
            for i, (cuts, single) in enumerate(fine.value[q]):
                total[q][i] += np.bincount(np.searchsorted(cuts, y[i][at], "right"), minlength=len(single))
    rows = [(q, i, k, int(n)) for q, dims in total.items() for i, c in enumerate(dims) for k, n in enumerate(c) if n]
    yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], t) for c, t in enumerate((pa.int64(), pa.int32(), pa.int64(), pa.int64()))], ["query_id", "dim", "bin", "n"])


def _cell_masses(batches: Iterator[pa.RecordBatch], layouts, d: int) -> Iterator[pa.RecordBatch]:
    total = {}
    for b in batches:
        y, p = _columns(b, d), b.column("p").to_numpy()
        for q, at in _by_query(b):
            shape = layouts.value[q].shape()
            size = int(np.prod(shape))
            cell = np.ravel_multi_index(layouts.value[q].bins([v[at] for v in y]), shape)
            here = np.unique(cell, return_inverse=True)
            total.setdefault(q, np.zeros(size))[here[0]] += np.bincount(here[1], p[at], len(here[0]))
    for q, mass in total.items():
        cell = np.flatnonzero(mass)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(cell), q)), pa.array(cell), pa.array(mass[cell])], ["query_id", "cell", "mass"])


def _looked_up(batches: Iterator[pa.RecordBatch], layouts, tables, d: int) -> Iterator[pa.RecordBatch]:
    """Part (1): the mass in later cells, less the row's own cell where that is one point."""
    for b in batches:
        if not b.num_rows:
            continue
        y, p, s = _columns(b, d), b.column("p").to_numpy(), np.zeros(b.num_rows)
        for q, at in _by_query(b):
            layout, (table, suffix) = layouts.value[q], tables.value[q]
            bins = layout.bins([v[at] for v in y])
            alone = [single[k] for single, k in zip(layout.single, bins)]
            found = suffix[tuple(k + ~a for k, a in zip(bins, alone))]
            s[at] = p[at] * (found - np.where(np.logical_and.reduce(alone), table[tuple(bins)], 0.0))
        yield pa.RecordBatch.from_arrays([b.column("query_id"), b.column("object_id"), pa.array(s)], ["query_id", "object_id", "s"])


def _dealt(batches: Iterator[pa.RecordBatch], layouts, d: int) -> Iterator[pa.RecordBatch]:
    """Rows with the bins of several values that they lie in: one for each such dimension."""
    for b in batches:
        y = _columns(b, d)
        row, dim, bin_ = [], [], []
        for q, at in _by_query(b):
            layout = layouts.value[q]
            for i, k in enumerate(layout.bins([v[at] for v in y])):
                many = ~layout.single[i][k]
                row.append(at[many])
                dim.append(np.full(many.sum(), i, np.int32))
                bin_.append(k[many])
        if row:
            kept = b.take(pa.array(np.concatenate(row)))
            yield pa.RecordBatch.from_arrays([*kept.columns, pa.array(np.concatenate(dim)), pa.array(np.concatenate(bin_).astype(np.int64))], [*kept.schema.names, "dim", "bin"])


def _whole(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    held = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(held) if held else None


def _answer(t: pa.Table, s: np.ndarray, ask: np.ndarray) -> Iterator[pa.RecordBatch]:
    at = np.flatnonzero(ask & (s != 0))
    yield from t.select(["query_id", "object_id"]).take(pa.array(at)).append_column("s", pa.array(s[at])).to_batches(max_chunksize=50_000)


def _in_bins(batches: Iterator[pa.RecordBatch], layouts, d: int) -> Iterator[pa.RecordBatch]:
    """Part (2), for whole bins."""
    t = _whole(batches)
    if t is None:
        return
    y, p, ask = _columns(t, d), t.column("p").to_numpy(), t.column("ask").to_numpy()
    dim, bin_, s = t.column("dim").to_numpy(), t.column("bin").to_numpy(), np.zeros(t.num_rows)
    t = t.select(["query_id", "object_id"])
    for q, of_query in _by_query(t):
        layout = layouts.value[q]
        for i in range(d):
            mine = of_query[dim[of_query] == i]
            for at in _packed(mine, bin_[mine]) if len(mine) else ():
                s[at] = p[at] * _in_bin([v[at] for v in y], p[at], ask[at], bin_[at], layout, i)
    yield from _answer(t, s, ask)


def _in_bin(y: list[np.ndarray], p: np.ndarray, ask: np.ndarray, bin_: np.ndarray, layout: Layout, i: int) -> np.ndarray:
    source, target = [], []
    for j, cuts in enumerate(layout.cuts):
        if j < i:
            b = np.searchsorted(cuts, y[j], "right")
            source.append((2 * b).astype(np.int32))
            target.append((2 * b + ~layout.single[j][b]).astype(np.int32))
        elif j > i:
            source.append(ranks(bin_, y[j]).astype(np.int32))
            target.append(source[-1])
    value = y[i]
    del y
    return dominated(bin_, value, source, target, p, ask)


def _in_objects(batches: Iterator[pa.RecordBatch], d: int) -> Iterator[pa.RecordBatch]:
    """What objects dominate of themselves, for whole objects, as a loss."""
    t = _whole(batches)
    if t is None:
        return
    y, p = _columns(t, d), t.column("p").to_numpy()
    code = t.column("object_id").combine_chunks().dictionary_encode().indices.to_numpy(zero_copy_only=False).astype(np.int64)
    group = np.unique(np.stack([t.column("query_id").to_numpy().astype(np.int64), code]), axis=1, return_inverse=True)[1].reshape(-1)
    codes = [ranks(group, v) for v in y[1:]]
    everyone = np.ones(t.num_rows, bool)
    yield from _answer(t, -p * dominated(group, y[0], codes, codes, p, everyone), everyone)


# --- the operator ---


def scores(instances: DataFrame, queries: DataFrame, wanted: DataFrame | None = None) -> DataFrame:
    """query_id, object_id, score of the objects that dominate some mass of others: all, or those of
    ``wanted`` (query_id, object_id). ``queries`` has one row for each query_id; without query points
    the attributes themselves are compared."""
    spark, d = instances.sparkSession, dimensions(instances)
    points = [c for c in cols("q", d) if c in queries.columns]
    queries = materialize(queries.select(F.col("query_id").alias("outer"), *points).coalesce(1).withColumn("query_id", F.monotonically_increasing_id()), "asked")
    inst = instances.select("object_id", *cols("a", d), "p")
    y = to_query_space(inst, queries, d) if points else inst.crossJoin(F.broadcast(queries)).withColumnsRenamed(dict(zip(cols("a", d), cols("y", d))))
    there = reduce(lambda a, b: a & b, (F.col(c).isNotNull() for c in (*cols("y", d), "p", "object_id")))
    y = y.where(there).select("query_id", "object_id", F.col("p").cast("double").alias("p"), *[F.when(F.isnan(c), float("inf")).otherwise(F.col(c) + 0.0).cast("double").alias(c) for c in cols("y", d)])
    if wanted is None:
        y = y.withColumn("ask", F.lit(True))
    else:
        inner = wanted.withColumnRenamed("query_id", "outer").join(F.broadcast(queries.select("outer", "query_id")), "outer").select("query_id", "object_id", F.lit(True).alias("ask")).distinct()
        y = y.join(inner, ["query_id", "object_id"], "left").withColumn("ask", F.coalesce("ask", F.lit(False)))
    y = materialize(y.repartition(spread(y)), "query-space")
    ship(spark)
    send = spark.sparkContext.broadcast
    at = F.array(*[F.lit(k / FINE) for k in range(1, FINE)])
    q = y.groupBy("query_id").agg(F.count("*").alias("n"), *[F.percentile_approx(c, at, 10_000).alias(c) for c in cols("y", d)]).collect()
    n = sum(r.n for r in q)
    fine = {int(r.query_id): [_fine(r[c]) for c in cols("y", d)] for r in q}
    counts = {k: [np.zeros(len(s), np.int64) for _, s in dims] for k, dims in fine.items()}
    for r in y.mapInArrow(partial(_count_bins, fine=send(fine), d=d), "query_id long, dim int, bin long, n long").groupBy("query_id", "dim", "bin").agg(F.sum("n").alias("n")).collect():
        counts[r.query_id][r.dim][r.bin] = r.n
    cells = min(MAX_CELLS, max(CELLS, n // CELL_ROWS))
    plans = {k: plan(fine[k], counts[k], max(1, cells // len(fine))) for k in fine}
    layouts = send(plans)
    masses = y.mapInArrow(partial(_cell_masses, layouts=layouts, d=d), "query_id long, cell long, mass double").groupBy("query_id", "cell").agg(F.sum("mass").alias("mass")).toArrow()
    tables = {k: np.zeros(v.shape()) for k, v in plans.items()}
    for k, rows in _by_query(masses):
        tables[k].reshape(-1)[masses.column("cell").to_numpy()[rows]] = masses.column("mass").to_numpy()[rows]
    key = f"`object_id` {y.schema['object_id'].dataType.simpleString()}"
    out = f"query_id long, {key}, s double"
    parts = lambda rows: max(spread(y), -(-rows // TASK_ROWS))
    far = y.where("ask").mapInArrow(partial(_looked_up, layouts=layouts, tables=send({k: (t, _suffix(t)) for k, t in tables.items()}), d=d), out)
    many = sum(int(np.bincount(np.searchsorted(plans[k].cuts[i], _starts(fine[k][i][0]), "right"), counts[k][i], len(plans[k].single[i]))[~plans[k].single[i]].sum()) for k in plans for i in range(d))
    dealt = y.mapInArrow(partial(_dealt, layouts=layouts, d=d), f"query_id long, {key}, p double, {', '.join(f'y{i} double' for i in range(1, d + 1))}, ask boolean, dim int, bin long")
    near = dealt.repartition(parts(many), "query_id", "dim", "bin").mapInArrow(partial(_in_bins, layouts=layouts, d=d), out)
    own = y.where("ask").repartition(parts(n), "query_id", "object_id").mapInArrow(partial(_in_objects, d=d), out)
    total = far.unionByName(near).unionByName(own).groupBy("query_id", "object_id").agg(F.sum("s").alias("s"))
    return total.join(F.broadcast(queries), "query_id").select(F.col("outer").alias("query_id"), "object_id", F.greatest(F.col("s"), F.lit(0.0)).alias("score"))


def _starts(cuts: np.ndarray) -> np.ndarray:
    """A value in each fine bin."""
    return np.concatenate([[-np.inf], cuts])

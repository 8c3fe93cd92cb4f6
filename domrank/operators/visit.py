"""Vectorised visits of the upper levels of a pyramid, run in Arrow batches on the executors.

Levels of at most ``BROADCAST_CELLS`` cells are held as arrays, which are broadcast; their size does
not follow the data. A probe is a box or a point with padded anchors, and a frontier holds pairs of
probes and cells, level by level: cells inside a probe's region count whole, cells outside end their
branch, only cut ones are opened. Joins express the same (``bounds.walk`` below the arrays does), but
take some hundred times longer for each pair, as each becomes a row.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions.geometry import anchor_names
from ..plans.storage import ship

#: Pairs of a frontier that are looked at in one piece.
PIECE = 1 << 20
#: Probes that share a frontier.
PROBES = 256


@dataclass
class Level:
    """Cells of a level in ascending order, their boxes, masses, whole objects and children."""

    cell: np.ndarray
    lo: np.ndarray  # (dimension, cell)
    hi: np.ndarray
    mass: np.ndarray
    whole: np.ndarray
    first: np.ndarray  # of the children, in the next level
    last: np.ndarray


def arrays(table: pa.Table, d: int, last: int) -> list[Level]:
    """Levels 0 to ``last`` from the rows of the pyramid."""
    col = lambda n: table.column(n).to_numpy()
    level, cell = col("level"), col("cell")
    out: list[Level] = []
    for v in range(last + 1):
        at = np.flatnonzero(level == v)
        at = at[np.argsort(cell[at], kind="stable")]
        side = lambda n: np.ascontiguousarray([col(f"{n}{i}")[at] for i in range(1, d + 1)], dtype=float).reshape(d, len(at))
        out.append(Level(cell[at], side("lo"), side("hi"), col("agg")[at], col("whole_objects")[at], np.zeros(0, np.int64), np.zeros(0, np.int64)))
    for up, down in zip(out, out[1:]):
        up.first, up.last = (np.searchsorted(down.cell >> d, up.cell, side) for side in ("left", "right"))
    return out


def _beyond(right, left, probe, x, y, node) -> np.ndarray:
    """Whether x lies right of the right anchors or y left of the left ones, in every dimension."""
    ok = None
    for r, l_, a, b in zip(right, left, x, y):
        here = (a[node] >= r[probe]) | (b[node] <= l_[probe])
        ok = here if ok is None else ok & here
    return ok


def _opened(level: Level, probe: np.ndarray, node: np.ndarray, *more: np.ndarray) -> tuple[np.ndarray, ...]:
    """Pairs with the children of their nodes; ``more`` goes along."""
    n = level.last[node] - level.first[node]
    start = np.repeat(level.first[node] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) if len(n) else np.zeros(0, np.int64)
    return np.repeat(probe, n), np.arange(n.sum()) + start, *(np.repeat(m, n) for m in more)


def visit(levels: list[Level], anchors: tuple[np.ndarray, ...], want_open: bool = False):
    """For probes with anchors (dimension, probe): the mass in cells that are surely inside, in cells
    that may be reached, the number of cells opened and, on demand, the pairs (probe, cell number) of
    the last level that are cut."""
    ur, ul, sr, sl = anchors
    n = ur.shape[1]
    sure, possible, count = np.zeros(n), np.zeros(n), np.zeros(n, np.int64)
    cut_p, cut_c = [], []
    for lo in range(0, n, PROBES):
        here = np.arange(lo, min(n, lo + PROBES))
        stack = [(min(1, len(levels) - 1), np.repeat(here, len(levels[min(1, len(levels) - 1)].cell)), np.tile(np.arange(len(levels[min(1, len(levels) - 1)].cell)), len(here)))]
        while stack:
            v, probe, node = stack.pop()
            if len(probe) > PIECE:
                half = len(probe) // 2
                stack += [(v, probe[:half], node[:half]), (v, probe[half:], node[half:])]
                continue
            level = levels[v]
            may = _beyond(ur, ul, probe, level.hi, level.lo, node)
            probe, node = probe[may], node[may]
            must = _beyond(sr, sl, probe, level.lo, level.hi, node)
            sure += np.bincount(probe[must], level.mass[node[must]], n)
            probe, node = probe[~must], node[~must]
            if v + 1 == len(levels):
                possible += np.bincount(probe, level.mass[node], n)
                if want_open:
                    cut_p.append(probe)
                    cut_c.append(node)
            elif len(probe):
                count += np.bincount(probe, minlength=n)
                stack.append((v + 1, *_opened(level, probe, node)))
    cut = (np.concatenate(cut_p), np.concatenate(cut_c)) if cut_p else (np.zeros(0, np.int64),) * 2
    return sure, sure + possible, count, cut


# --- on the executors ---


def _matrix(batch: pa.RecordBatch, names: list[str]) -> np.ndarray:
    return np.ascontiguousarray([batch.column(n).to_numpy() for n in names], dtype=float)


def _anchors(batch: pa.RecordBatch, d: int) -> tuple[np.ndarray, ...]:
    return tuple(_matrix(batch, [f"{k}{i}" for i in range(1, d + 1)]) for k in ("ur", "ul", "sr", "sl"))


def _sums(batches: Iterator[pa.RecordBatch], tree, d: int, keep: list[str], upto: int) -> Iterator[pa.RecordBatch]:
    for b in batches:
        if b.num_rows:
            sure, possible, count, _ = visit(tree.value[: upto + 1], _anchors(b, d))
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in keep], pa.array(sure), pa.array(possible), pa.array(count)], [*keep, "sure", "possible", "opened"])


def _cells(batches: Iterator[pa.RecordBatch], tree, d: int, level: int) -> Iterator[pa.RecordBatch]:
    levels, cut = tree.value[: level + 1], np.zeros(0, np.int64)
    for b in batches:
        for lo in range(0, b.num_rows, PROBES):
            cut = np.union1d(cut, visit(levels, _anchors(b.slice(lo, PROBES), d), True)[3][1])
    yield pa.RecordBatch.from_arrays([pa.array(levels[-1].cell[cut])], ["cell"])


def _rows(batches: Iterator[pa.RecordBatch], tree, d: int, keep: list[str]) -> Iterator[pa.RecordBatch]:
    last = tree.value[-1]
    for b in batches:
        for lo in range(0, b.num_rows, PROBES):
            part = b.slice(lo, PROBES)
            sure, _, _, (probe, node) = visit(tree.value, _anchors(part, d), True)
            at = pa.array(np.concatenate([np.arange(part.num_rows), probe]))
            n = part.num_rows
            yield pa.RecordBatch.from_arrays(
                [*[part.column(c).take(at) for c in keep], pa.array(np.concatenate([np.full(n, -1), last.cell[node]])), pa.array(np.concatenate([sure, last.mass[node]])), pa.array(np.arange(n + len(node)) < n)],
                [*keep, "node", "mass", "whole"],
            )


def _pages(batches: Iterator[pa.RecordBatch], tree, points, d: int, level: int) -> Iterator[pa.RecordBatch]:
    """Mass that points dominate among the rows (cell, code, p, a*) of cells they cut, by point; ``code``
    stands for the object, whose own rows don't count."""
    last, (pid, code, q, y, anchors) = tree.value[level], points.value
    ur, ul, sr, sl = anchors
    total, everyone = np.zeros(len(pid)), np.arange(len(pid))
    for b in batches:
        cells = b.column("cell").to_numpy()
        edges = [0, *(np.flatnonzero(np.diff(cells)) + 1).tolist(), len(cells)] if len(cells) else []
        x, p, own = _matrix(b, [f"a{i}" for i in range(1, d + 1)]), b.column("p").to_numpy(), b.column("code").to_numpy(zero_copy_only=False)
        for lo, hi in zip(edges, edges[1:]):
            node = np.searchsorted(last.cell, cells[lo])
            one = np.array([node])
            at = np.zeros(len(pid), np.int64)
            may = np.flatnonzero(_beyond(ur, ul, everyone, last.hi[:, one], last.lo[:, one], at))
            cut = may[~_beyond(sr, sl, may, last.lo[:, one], last.hi[:, one], at[may])]
            step = max(1, PIECE // max(1, hi - lo))
            for s in range(0, len(cut), step):
                c = cut[s : s + step]
                weak = strict = None
                for i in range(d):
                    z, mine = np.abs(x[i, lo:hi][None, :] - q[i, c][:, None]), y[i, c][:, None]
                    weak = (mine <= z) if weak is None else weak & (mine <= z)
                    strict = (mine < z) if strict is None else strict | (mine < z)
                hit = weak & strict & (code[c][:, None] != own[lo:hi][None, :])
                total[c] += hit @ p[lo:hi]
    found = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(pid[found]), pa.array(total[found])], ["pid", "s"])


def _typed(df: DataFrame, keep: list[str]) -> str:
    return ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep)


def sums(probes: DataFrame, index, keep: list[str], upto: int | None = None) -> DataFrame:
    """keep..., sure, possible, opened for each probe, by the levels held as arrays, or those up to one."""
    upto = index.upper if upto is None else min(upto, index.upper)
    ship(probes.sparkSession)
    return probes.select(*keep, *anchor_names(index.d)).mapInArrow(partial(_sums, tree=index.arrays, d=index.d, keep=keep, upto=upto), f"{_typed(probes, keep)}, sure double, possible double, opened long")


def cut_cells(probes: DataFrame, index, level: int) -> DataFrame:
    """The cells of a level held as arrays that some probe's region cuts."""
    ship(probes.sparkSession)
    return probes.select(*anchor_names(index.d)).mapInArrow(partial(_cells, tree=index.arrays, d=index.d, level=level), "cell long").distinct()


def rows(probes: DataFrame, index, keep: list[str]) -> DataFrame:
    """keep..., node, mass, whole: a row with the mass surely inside for each probe, and one for each
    cell of the last level held as arrays that it cuts."""
    ship(probes.sparkSession)
    wanted = list(dict.fromkeys([*keep, *anchor_names(index.d)]))
    return probes.select(*wanted).mapInArrow(partial(_rows, tree=index.arrays, d=index.d, keep=keep), f"{_typed(probes, keep)}, node long, mass double, whole boolean")


def page_scores(instances: DataFrame, index, points, level: int) -> DataFrame:
    """pid, s: what broadcast points dominate among instances (cell, code, p, a*) sorted by their cell
    of a level held as arrays."""
    ship(instances.sparkSession)
    return instances.mapInArrow(partial(_pages, tree=index.arrays, points=points, d=index.d, level=level), "pid long, s double")

"""Sketch search: bounds from probabilistic sketches of the mass outside a dominance region."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from functools import partial, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import anchor_names, box_anchors, cols, query_boxes
from ..operators import bounds as B
from ..operators import sketch as S
from ..operators.exact import refine_topk, select_topk
from ..operators.pyramid import Index
from .search import _cell_threshold
from .storage import materialize, ship, spread

#: The sketch search starts at the first level with so many cells.
SKETCH_CELLS = 512


def sketches(index: Index, bins: int = 11, cells: int = S.CELLS, hashes: int = 1, id_: str = "group") -> tuple[DataFrame, list[tuple[float, float]]]:
    """Stored sketches per dimension and bin, and the domain. ``id_``: what counts as one identifier
    with its probability: 'group', 'instance' or 'object'."""
    d = index.d
    root = index.cells(0).first()
    domain = [(root[f"lo{i}"], root[f"hi{i}"]) for i in range(1, d + 1)]
    if id_ == "group":
        rows = index.groups.select(F.concat_ws(":", "object_id", "group_no").alias("key"), F.least("agg", F.lit(1.0)).alias("p"), *[((F.col(f"lo{i}") + F.col(f"hi{i}")) / 2).alias(f"a{i}") for i in range(1, d + 1)])
    else:
        key = F.col("object_id").cast("string") if id_ == "object" else F.concat_ws(":", "object_id", "inst_no")
        rows = index.instances.select(key.alias("key"), "p", *cols("a", d))
    flat = S.bins(rows, d, bins, domain)
    return materialize(S.build(flat, F.col("key"), F.col("p"), ["dim", "bin"], cells, hashes), "sketches"), domain


@dataclass
class Model:
    """What estimates need, of a size that parameters fix: running sums of the sketches over bins, the
    domain, the whole mass and the factor by which estimates are divided (the sketches' own on the whole
    of the first dimension)."""

    d: int
    bins: int
    survive: np.ndarray  # (dimension, hash, bins + 1, cell): sums of the logarithms up to each bin
    certain: np.ndarray
    domain: list
    mass: float
    factor: float
    boundary: str

    def bin(self, x: np.ndarray, i: int) -> np.ndarray:
        lo, hi = self.domain[i]
        return np.clip(np.floor((x - lo) / ((hi - lo) / self.bins or 1.0)), 0, self.bins - 1).astype(np.int64)

    def outside(self, left: np.ndarray, right: np.ndarray, edge: str) -> np.ndarray:
        """Estimated mass in the union of the slabs between anchors (dimension, row), the median over
        hash functions; the same identifier in several slabs counts more than once, as merging does."""
        survive = certain = 0.0
        for i in range(self.d):
            a, b = self.bin(left[i], i), self.bin(right[i], i)
            if edge == "exclude":
                a, b = a + 1, b - 1
            b = np.maximum(b, a - 1)
            survive = survive + self.survive[i][:, b + 1] - self.survive[i][:, a]
            certain = certain + self.certain[i][:, b + 1] - self.certain[i][:, a]
        held = np.where(certain > 0.5, 1.0, 1 - np.exp(np.minimum(survive, 0.0)))  # (hash, row, cell)
        total, free = np.zeros(held.shape[:2]), np.ones(held.shape[:2])
        for c in range(held.shape[2] - 1, -1, -1):
            total += 2.0 ** (c + 1) * held[:, :, c] * free
            free *= 1 - held[:, :, c]
        return np.median(total, axis=0) / self.factor


def prepare(index: Index, stored: DataFrame, domain, bins: int, cells: int = S.CELLS, boundary: str = "include") -> Model:
    """The model of stored sketches. ``boundary``: whether the bins that a slab's borders cut are part of
    it ('include'), are not ('exclude'), or the mean of both is taken ('interpolate'); 'raw' includes
    them and leaves estimates undivided."""
    mass = float(index.cells(0).first()["agg"])
    t = stored.toArrow()  # a row per dimension, bin, hash function and cell
    at = [t.column(c).to_numpy() for c in ("dim", "hash_no", "bin", "cell")]
    hashes = int(at[1].max()) + 1 if t.num_rows else 1
    survive, certain = np.zeros((index.d, hashes, bins + 1, cells)), np.zeros((index.d, hashes, bins + 1, cells))
    place = (at[0] - 1, at[1], at[2] + 1, at[3] - 1)
    survive[place], certain[place] = t.column("log_survive").to_numpy(), t.column("n_certain").to_numpy()
    model = Model(index.d, bins, survive.cumsum(axis=2), certain.cumsum(axis=2), list(domain), mass, 1.0, boundary)
    if boundary != "raw":
        lo, hi = domain[0]
        everywhere = np.array([[lo]] + [[domain[i][0]] for i in range(1, index.d)])
        one = replace(model, d=1)
        model.factor = float(one.outside(everywhere[:1], np.array([[hi]]), "include")[0] or mass) / mass
    return model


def _estimates(batches: Iterator[pa.RecordBatch], model, keep: list[str]) -> Iterator[pa.RecordBatch]:
    m = model.value
    edges = {"interpolate": ("include", "exclude"), "raw": ("include",)}.get(m.boundary, (m.boundary,))
    for b in batches:
        for lo in range(0, b.num_rows, 4096):
            part = b.slice(lo, 4096)
            side = lambda n, part=part: np.array([part.column(f"{n}{i}").to_numpy() for i in range(1, m.d + 1)])
            ub, lb = (m.mass - np.mean([m.outside(side(x), side(y), e) for e in edges], axis=0) for x, y in (("ul", "ur"), ("sl", "sr")))
            yield pa.RecordBatch.from_arrays([*[part.column(c) for c in keep], pa.array(lb), pa.array(np.maximum(lb, ub))], [*keep, "lb", "ub"])


def estimated(rows: DataFrame, keep: list[str], model: Model) -> DataFrame:
    """keep..., lb, ub: estimated bounds of boxes with anchors, C minus the mass outside."""
    spark = rows.sparkSession
    ship(spark)
    schema = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in keep)
    wanted = rows.select(*keep, *anchor_names(model.d)).repartition(spread(rows))
    return wanted.mapInArrow(partial(_estimates, model=spark.sparkContext.broadcast(model), keep=keep), f"{schema}, lb double, ub double")


def sketch_bounds(index: Index, model: Model, queries: DataFrame, groups: DataFrame | None = None) -> DataFrame:
    """query_id, object_id, cur_agg, lb, ub estimated for all objects, or for those of some groups of each
    query (with a column query_id)."""
    d = index.d
    if groups is None:
        g = B.anchored(index.groups, queries, d)
    else:
        g = groups.join(F.broadcast(query_boxes(queries, d)), "query_id").select("query_id", "object_id", "group_no", "agg", *box_anchors(d))
    return B.object_bounds(estimated(g, ["query_id", "object_id", "group_no", "agg"], model))


def sketch_descend(index: Index, model: Model, queries: DataFrame, k: int, trace: list | None = None) -> DataFrame:
    """The same bounds for the objects that a descent over cells leaves. A cell's bounds are estimated
    on their own, so no target is visited and no bound is revised: the first level, then the leaves."""
    d = index.d
    start = next((v for v in sorted(index.sizes) if index.sizes[v] >= SKETCH_CELLS), index.levels)
    live, best = None, {}
    for level in dict.fromkeys((start, index.levels)):
        cells = index.cells(level).select("cell", "whole_objects", *[f"{n}{i}" for i in range(1, d + 1) for n in ("lo", "hi")])
        rows = B.anchored(cells, queries, d)
        if live is not None:
            rows = rows.withColumn("up", F.shiftright("cell", (level - start) * d)).join(live.select("query_id", F.col("cell").alias("up")), ["query_id", "up"], "left_semi")
        cand = materialize(estimated(rows, ["query_id", "cell", "whole_objects"], model), "sketch-cells")
        for r in _cell_threshold(cand, k).collect():  # a row per query of the batch
            best[r.query_id] = max(r.thr, best.get(r.query_id, 0.0))
        thr = cand.sparkSession.createDataFrame([*best.items()], f"query_id {cand.schema['query_id'].dataType.simpleString()}, thr double")
        live = B.prune(cand, thr)
        if trace is not None:
            trace.append({"step": f"sketch level {level}", "reads": cand.count(), "live": live.count()})
    seen = sketch_bounds(index, model, queries, index.groups.join(live.select("query_id", "cell"), "cell")).join(F.broadcast(thr), "query_id", "left")
    return seen.withColumn("ub", B.partial_interval(F.col("cur_agg"), F.col("ub"), F.coalesce("thr", F.lit(0.0)))).drop("thr")


def topk_sketch(index: Index, queries: DataFrame, k: int, bins: int = 50, cells: int = S.CELLS, hashes: int = 16, boundary: str = "include", id_: str = "group", refine_: bool = True, stored=None, trace: list | None = None, descend: bool = True) -> DataFrame:
    """Approximate search: a descent by estimated bounds, the same pruning, and exact refinement of what
    is left; with ``refine_=False`` objects are ranked by the middle of their estimated bounds, and with
    ``descend=False`` every object is estimated. Uncertain queries are several weighted rows each."""
    table, domain = stored or sketches(index, bins, cells, hashes, id_)
    model = prepare(index, table, domain, bins, cells, boundary)
    found = sketch_descend(index, model, queries, k, trace) if descend else sketch_bounds(index, model, queries)
    b = materialize(found, "sketch-bounds")
    if not refine_:
        return select_topk(b.select("query_id", "object_id", ((F.col("lb") + F.col("ub")) / 2).alias("score")), k)
    left = materialize(B.prune(b, B.threshold(b, k)), "sketch-candidates")
    if trace is not None:
        trace.append({"step": "candidates", "rows": left.count(), "of": b.count()})
    return refine_topk(left, index, queries, k, trace)


def union_estimate(groups: DataFrame, d: int, boxes: list[tuple[float, float]], variant: str = "merge", cells: int = S.CELLS, hashes: int = 16) -> float:
    """Mass in a union of one slab per dimension (lo, hi) by different unions: 'merge' (sketches added,
    overlaps count again), 'hll_world' and 'theta_world' (each id realised with its probability by
    hash, then an idempotent distinct sketch), 'grid' (exact)."""
    key = F.concat_ws(":", "object_id", "group_no")
    mid = [(F.col(f"lo{i}") + F.col(f"hi{i}")) / 2 for i in range(1, d + 1)]
    inside = [(m > lo) & (m < hi) for m, (lo, hi) in zip(mid, boxes)]
    if variant == "grid":
        return float(groups.where(reduce(lambda a, b: a | b, inside)).agg(F.coalesce(F.sum("agg"), F.lit(0.0))).first()[0])
    slabs = [groups.where(c).select(key.alias("key"), F.least("agg", F.lit(1.0)).alias("p"), F.lit(i).alias("dim")) for i, c in enumerate(inside)]
    rows = reduce(DataFrame.unionByName, slabs)
    if variant == "merge":
        return float(S.estimate(S.merge(S.build(rows, F.col("key"), F.col("p"), ["dim"], cells, hashes), []), [], cells).first()[0] or 0.0)
    worlds = rows.withColumn("world", F.explode(F.sequence(F.lit(0), F.lit(hashes - 1)))).where(F.pmod(F.xxhash64("key", "world"), F.lit(1 << 20)) < F.col("p") * (1 << 20))
    if variant == "hll_world":
        counted = worlds.groupBy("dim", "world").agg(F.hll_sketch_agg("key").alias("s")).groupBy("world").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("n"))
    elif variant == "theta_world":
        counted = worlds.groupBy("dim", "world").agg(F.theta_sketch_agg("key").alias("s")).groupBy("world").agg(F.theta_sketch_estimate(F.theta_union_agg("s")).alias("n"))
    else:
        raise ValueError(variant)
    return float(counted.agg(F.sum("n") / F.lit(hashes)).first()[0] or 0.0)

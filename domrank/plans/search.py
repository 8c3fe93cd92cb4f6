"""Exact searches for the top k: scan, descent, grid, and all of them with uncertain queries.

A query batch is ``queries(query_id, q1..qd)``; an uncertain query has several rows with a
probability in column ``w``. The searches differ in how they bound scores; all end by exact
refinement of the objects whose upper bound reaches the k-th largest lower bound.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import box_anchors, cols, padded, query_boxes
from ..operators import bounds as B
from ..operators import tables
from ..operators.exact import nested_loop_topk, refine_topk, scores, scores_1d, select_topk
from ..operators.model import DECIMALS
from ..operators.pyramid import Index, grid_bin, prefix_grid
from .storage import materialize, spread

#: Descent starts at the first level with so many cells, or at the leaves.
START_CELLS = 256
#: Cells of the first round whose objects give each query's first threshold.
SEED_CELLS = 2
#: Cells of the cumulative grid, in each of the 2^d directions.
GRID_CELLS = 1 << 15


def fuzzy(queries: DataFrame, lam: float, domain: float = 100.0, instances: int = 5) -> DataFrame:
    """Uncertain queries: ``instances`` equally likely points on the diagonals of a box of side
    ``domain * lam`` around each point; the point itself is among them."""
    d = sum(c[:1] == "q" and c[1:].isdigit() for c in queries.columns)
    half = domain * lam / 2
    step = F.explode(F.array(*[F.lit(j) for j in range(instances)])).alias("qinst_no")
    rows = queries.select("query_id", *cols("q", d), step)

    def shift(i: int):
        size = half * ((F.col("qinst_no") + 1) / 2).cast("int") / max(1, instances // 2)
        sign = F.when(F.col("qinst_no") % 2 == 0, 1).otherwise(-1 if i % 2 else 1)
        return (F.col(f"q{i}") + size * sign).alias(f"q{i}")

    return rows.select("query_id", "qinst_no", *[shift(i) for i in range(1, d + 1)], F.lit(1.0 / instances).alias("w"))


def _finish(index: Index, queries: DataFrame, bounded: DataFrame, k: int, trace: list | None, what: str) -> DataFrame:
    """Prune by the k-th lower bound, refine, rank."""
    bounded = materialize(bounded, f"bounds-{what}")
    if trace is not None and "reads" in bounded.columns:
        trace.append({"step": "groups", "reads": bounded.agg(F.sum("reads")).first()[0] or 0})
    survivors = materialize(B.prune(bounded, B.threshold(bounded, k)).select("query_id", "object_id", "lb", "ub"), f"candidates-{what}")
    if trace is not None:
        of = next((t["of"] for t in trace if t["step"] == "boxes"), None)
        trace.append({"step": "candidates", "rows": survivors.count(), "of": bounded.count() if of is None else of})
    return refine_topk(survivors, index, queries, k, trace)


def _asked(index: Index, queries: DataFrame):
    return index.groups.sparkSession.sparkContext.broadcast(tables.Asked.of(queries, index.d))


def _looked_up(groups: DataFrame, index: Index, asked) -> DataFrame:
    """query_id, object_id, lb, ub, reads of the objects of some groups (with query_id and the query's
    threshold ``thr``) by lookups; a lookup counts as one read. Groups that are missing count with the
    threshold, and an object's own mass, at most 1, is taken off its lower bound."""
    seen = tables.bounds(groups.repartition(spread(groups)), index, asked, ["query_id", "object_id", "agg", "thr"])
    seen = seen.groupBy("query_id", "object_id").agg(F.sum("agg").alias("cur_agg"), F.sum(F.col("agg") * F.col("sure")).alias("lb"), F.sum(F.col("agg") * F.col("possible")).alias("ub"), F.max("thr").alias("thr"), F.count("*").alias("reads"))
    ub = B.partial_interval(F.col("cur_agg"), F.col("ub"), F.coalesce("thr", F.lit(0.0)))
    return seen.select("query_id", "object_id", F.greatest(F.col("lb") - F.col("cur_agg"), F.lit(0.0)).alias("lb"), ub.alias("ub"), "reads")


def _table_descent_bounds(index: Index, queries: DataFrame, k: int, trace: list | None) -> DataFrame:
    """The descent by lookups: all levels of cells in one pass over the queries, then the groups of live cells."""
    start = min(index.upper, next((v for v in sorted(index.sizes) if index.sizes[v] >= START_CELLS), index.levels))
    asked = _asked(index, queries)
    live = materialize(tables.live_cells(queries, index, asked, k, start, 10.0 ** -(DECIMALS + 1)), "live-cells")
    if trace is not None:
        per = live.groupBy("query_id").agg(F.max("reads").alias("reads"), F.count("*").alias("live"))
        row = per.agg(F.sum("reads"), F.sum("live")).first()
        trace.append({"step": "cells", "reads": row[0] or 0, "live": row[1] or 0})
    up = (index.levels - index.upper) * index.d
    groups = index.groups.withColumn("cell", F.shiftright("cell", up)).join(live.drop("reads"), "cell")
    return _looked_up(groups, index, asked)


def scan_bounds(index: Index, queries: DataFrame, trace: list | None = None, own: bool = True) -> DataFrame:
    """Bounds of every object: each of its groups visits the pyramid on its own, to full depth. With
    ``own=False`` an object's own mass stays in its lower bound, which is unsound (an ablation)."""
    if index.lookups:
        groups = index.groups.crossJoin(F.broadcast(queries.select("query_id").distinct()))
        return _looked_up(groups.withColumn("thr", F.lit(None).cast("double")), index, _asked(index, queries))
    bounded = B.object_bounds(B.recursive_bounds(index, queries, trace=trace))
    return B.minus_self(bounded, B.own_contribution(index.groups, queries, index.d)) if own else bounded


def topk_scan(index: Index, queries: DataFrame, k: int, trace: list | None = None) -> DataFrame:
    """Scan search: bound every object, then prune and refine. An index with tables compares the boxes of
    every object with each query first; only those not far off are bounded to full depth."""
    if index.lookups or index.screens:
        asked = _asked(index, queries)
        found = tables.scan(index, asked, k, 10.0 ** -(DECIMALS + 1), index.lookups)
        if trace is not None:
            boxes, objects = (n * len(asked.value.ids) for n in index.n_boxes)
            trace.append({"step": "boxes", "reads": boxes, "of": objects})
        if index.screens:
            left = materialize(found.select("query_id", "object_id"), "screened")
            seen = B.object_bounds(B.recursive_bounds(index, queries, index.groups.join(left, "object_id"), trace))
            found = B.minus_self(seen, B.own_contribution(index.groups, queries, index.d, left))
        return _finish(index, queries, found, k, trace, "scan")
    return _finish(index, queries, scan_bounds(index, queries, trace), k, trace, "scan")


def _cell_threshold(cand: DataFrame, k: int) -> DataFrame:
    """query_id, thr: a score that k objects lying whole in single cells reach at least. A cell's own
    bound may count its objects' own mass, at most 1."""
    best_first = Window.partitionBy("query_id").orderBy(F.desc("lb")).rowsBetween(Window.unboundedPreceding, 0)
    return cand.where("whole_objects > 0").withColumn("held", F.sum("whole_objects").over(best_first)).where(F.col("held") >= k).groupBy("query_id").agg(F.max(F.greatest(F.col("lb") - 1, F.lit(0.0))).alias("thr"))


def _seeds(index: Index, queries: DataFrame, cand: DataFrame, level: int, k: int) -> DataFrame:
    """query_id, thr: the k-th lower bound among the objects with a group in the most promising cells.
    Bounds of objects are far tighter than those of their cells, so most cells fall at once."""
    best = cand.withColumn("r", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("lb"), F.desc("ub"), "cell"))).where(F.col("r") <= SEED_CELLS)
    up = (index.levels - level) * index.d
    groups = index.groups.withColumn("up", F.shiftright("cell", up)).join(F.broadcast(best.select("query_id", F.col("cell").alias("up"))), "up")
    seen = materialize(B.object_bounds(B.recursive_bounds(index, queries, groups)), "seeds")
    return B.threshold(B.minus_self(seen, B.own_contribution(index.groups, queries, index.d, seen.select("query_id", "object_id"))), k)


def descend(index: Index, queries: DataFrame, k: int, trace: list | None = None) -> tuple[DataFrame, DataFrame]:
    """Level by level down to the leaves: live cells (query_id, cell) and the thresholds (query_id, thr).

    A round bounds the children of the live cells for the whole batch of queries; each visits the
    pyramid to one level below its own, as deeper ones hardly sharpen the bounds of a box of its size.
    Thresholds rise by cells that hold whole objects, and by the objects of the best cells of the first round.
    """
    d, boxes = index.d, F.broadcast(query_boxes(queries, index.d))
    sides, keep = [f"{n}{i}" for i in range(1, d + 1) for n in ("lo", "hi")], ["query_id", "cell", "whole_objects"]
    level = next((v for v in sorted(index.sizes) if index.sizes[v] >= START_CELLS), index.levels)
    probes, thr = B.anchored(index.cells(level).select("cell", "whole_objects", *sides), queries, d), None
    while True:
        seen = materialize(B.reached(probes.repartition(spread(probes)), index, keep, level + 1), "cells")
        cand = seen.select(*keep, F.col("sure").alias("lb"), F.col("possible").alias("ub"))
        found = _cell_threshold(cand, k).unionByName(_seeds(index, queries, cand, level, k) if thr is None else thr)
        thr = materialize(found.groupBy("query_id").agg(F.max("thr").alias("thr")), "thresholds")
        live = B.prune(cand, thr).select("query_id", "cell")
        if trace is not None:
            trace.append({"step": f"level {level}", "reads": int(seen.agg(F.sum("opened")).first()[0] or 0) + cand.count(), "live": live.count()})
        if level == index.levels:
            return live, thr
        level += 1
        kids = index.broadcast(level, index.cells(level).select(F.col("parent_cell").alias("up"), "cell", "whole_objects", *sides))
        probes = live.withColumnRenamed("cell", "up").join(kids, "up").join(boxes, "query_id").select(*keep, *box_anchors(d)).withColumns(padded(d))


def descent_bounds(index: Index, queries: DataFrame, k: int, trace: list | None = None) -> DataFrame:
    """Bounds of the objects that the descent leaves; groups of dropped cells count with the best
    threshold, which their bounds were below."""
    if index.lookups:
        return _table_descent_bounds(index, queries, k, trace)
    live, best = descend(index, queries, k, trace)
    groups = index.groups.join(live, "cell")
    seen = B.object_bounds(B.recursive_bounds(index, queries, groups, trace))
    seen = materialize(seen, "seen").join(F.broadcast(best), "query_id", "left")
    closed = seen.withColumn("ub", B.partial_interval(F.col("cur_agg"), F.col("ub"), F.coalesce("thr", F.lit(0.0))))
    closed = closed.where(B.keeps(F.col("ub"), F.col("thr"))).drop("thr")
    return B.minus_self(closed, B.own_contribution(index.groups, queries, index.d, closed.select("query_id", "object_id")))


def topk_descent(index: Index, queries: DataFrame, k: int, trace: list | None = None) -> DataFrame:
    """Descent search: bound cells, drop whole subtrees below the threshold, bound what is left."""
    return _finish(index, queries, descent_bounds(index, queries, k, trace), k, trace, "descent")


def grid_bounds(index: Index, queries: DataFrame, bins: int | None = None) -> DataFrame:
    """Bounds of every object from the oriented cumulative grid: 2^d equi-lookups for each group and
    bound, whatever the number of targets."""
    d = index.d
    bins = bins or int(GRID_CELLS ** (1 / d))
    grid, domain = prefix_grid(index, bins)
    width = [(hi - lo) / bins or 1.0 for lo, hi in domain]
    g = B.anchored(index.groups, queries, d)
    key = F.explode(F.array(*[F.struct(F.lit(s).alias("side"), F.lit(b).alias("bound")) for s in range(1 << d) for b in ("lb", "ub")])).alias("look")
    look = g.select("query_id", "object_id", "group_no", "agg", *[f"{n}{i}" for i in range(1, d + 1) for n in ("ur", "ul", "sr", "sl")], key)
    at = []
    for i in range(1, d + 1):
        (lo, hi), w = domain[i - 1], width[i - 1]
        left = F.shiftright("look.side", i - 1).bitwiseAND(F.lit(1)) == 1
        sure = F.col("look.bound") == "lb"
        fuzz = w * 1e-6
        right_sure = F.floor((F.col(f"sr{i}") + fuzz - lo) / w) + 1  # first bin that starts beyond the anchor
        left_sure = F.ceil((F.col(f"sl{i}") - fuzz - lo) / w) - 2  # last bin that ends before it
        right_may, left_may = F.floor((F.col(f"ur{i}") - fuzz - lo) / w), F.floor((F.col(f"ul{i}") + fuzz - lo) / w)
        b = F.when(left, F.when(sure, left_sure).otherwise(left_may)).otherwise(F.when(sure, right_sure).otherwise(right_may)).cast("int")
        out = F.when(left, b < 0).otherwise(b > bins - 1)
        at.append(F.when(out, None).when(left, F.least(b, F.lit(bins - 1))).otherwise(F.greatest(b, F.lit(0))).alias(f"b{i}"))
    wanted = look.select("query_id", "object_id", "group_no", "agg", F.col("look.side").alias("side"), F.col("look.bound").alias("bound"), *at)
    hit = wanted.join(F.broadcast(grid), ["side", *cols("b", d)], "left")
    total = F.lit(0.0) + F.coalesce("mass", F.lit(0.0))
    per = hit.groupBy("query_id", "object_id", "group_no", "agg").agg(F.sum(F.when(F.col("bound") == "lb", total).otherwise(0.0)).alias("lb"), F.sum(F.when(F.col("bound") == "ub", total).otherwise(0.0)).alias("ub"))
    return B.minus_self(B.object_bounds(per), B.own_contribution(index.groups, queries, d))


def topk_grid(index: Index, queries: DataFrame, k: int, bins: int | None = None, trace: list | None = None) -> DataFrame:
    """Grid search: constant work for each group's bounds, two scans and the candidates."""
    return _finish(index, queries, grid_bounds(index, queries, bins), k, trace, "grid")


def topk_fuzzy(index: Index, query_instances: DataFrame, k: int, method: str = "descent", trace: list | None = None) -> DataFrame:
    """Uncertain queries by any of the searches: the score is the mean over query instances."""
    return {"scan": topk_scan, "descent": topk_descent, "grid": topk_grid}[method](index, query_instances, k, trace=trace)


def fuzzy_scores(instances: DataFrame, query_instances: DataFrame) -> DataFrame:
    """Exact scores for uncertain queries: weighted sum of the scores at the query instances."""
    each = query_instances.withColumn("both", F.struct("query_id", "qinst_no")).withColumnRenamed("query_id", "outer").withColumn("query_id", F.monotonically_increasing_id())
    each = materialize(each.drop("both"), "query-instances")
    s = scores(instances, each.drop("outer", "qinst_no", "w"))
    return s.join(F.broadcast(each.select("query_id", "outer", "w")), "query_id").groupBy(F.col("outer").alias("query_id"), "object_id").agg(F.sum(F.col("w") * F.col("score")).alias("score"))


def choose(index: Index, n_queries: int = 1) -> str:
    """Method for an index: nested loop for tiny data, running sums in one dimension, else descent."""
    n = index.cells(0).agg(F.sum("n_groups")).first()[0] or 0
    if index.d == 1:
        return "one_dimension"
    return "nested_loop" if n * n * n_queries <= 1_000_000 else "descent"


def topk(index: Index, queries: DataFrame, k: int, method: str = "auto", trace: list | None = None) -> DataFrame:
    """The k best objects of each precise query by a method, or by the one that suits the index."""
    method = choose(index) if method == "auto" else method
    if method == "one_dimension":
        return select_topk(scores_1d(index.instances.drop("group_no", "cell"), queries), k)
    if method == "nested_loop":
        return nested_loop_topk(index.instances.drop("group_no", "cell"), queries, k)
    return {"scan": topk_scan, "descent": topk_descent, "grid": topk_grid}[method](index, queries, k, trace=trace)


def survivors_check(answers: DataFrame, survivors: DataFrame) -> DataFrame:
    """True answers that a pruning step lost (none)."""
    return answers.join(survivors.select("query_id", "object_id"), ["query_id", "object_id"], "left_anti")

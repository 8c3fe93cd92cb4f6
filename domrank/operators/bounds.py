"""Score bounds of objects and their pruning."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import anchor_names, box_anchors, box_inside, box_touches, cols, may_dominate, must_dominate, near_far, padded, query_boxes
from ..plans.storage import materialize, spread
from . import visit
from .model import DECIMALS, dimensions


def corners(grouped: DataFrame, queries: DataFrame, mode: str = "box") -> DataFrame:
    """query_id, object_id, group_no, agg, near*, far*: nearest and farthest corner of each group for
    precise queries. ``box``: of the group's box; ``tight``: of its instances' distances."""
    d = dimensions(grouped)
    q = F.broadcast(queries)
    if mode == "tight":
        y = grouped.crossJoin(q)
        dist = [F.abs(F.col(f"a{i}") - F.col(f"q{i}")) for i in range(1, d + 1)]
        return y.groupBy("query_id", "object_id", "group_no").agg(F.sum("p").alias("agg"), *[F.min(x).alias(f"near{i}") for i, x in enumerate(dist, 1)], *[F.max(x).alias(f"far{i}") for i, x in enumerate(dist, 1)])
    g = grouped.groupBy("object_id", "group_no").agg(F.sum("p").alias("agg"), *[F.min(f"a{i}").alias(f"lo{i}") for i in range(1, d + 1)], *[F.max(f"a{i}").alias(f"hi{i}") for i in range(1, d + 1)]).crossJoin(q)
    sides = [near_far(F.col(f"lo{i}"), F.col(f"hi{i}"), F.col(f"q{i}")) for i in range(1, d + 1)]
    return g.select("query_id", "object_id", "group_no", "agg", *[n.alias(f"near{i}") for i, (n, _) in enumerate(sides, 1)], *[f.alias(f"far{i}") for i, (_, f) in enumerate(sides, 1)])


def group_bounds(grouped: DataFrame, queries: DataFrame, mode: str = "box", targets: str = "instances") -> DataFrame:
    """query_id, object_id, group_no, agg, lb, ub: mass of other objects that each group surely, or
    possibly, dominates; tested on instances or on boxes of groups."""
    d = dimensions(grouped)
    own = corners(grouped, queries, mode)
    if targets == "instances":
        t = grouped.crossJoin(F.broadcast(queries)).select(F.col("query_id").alias("query_t"), F.col("object_id").alias("other"), F.col("p").alias("mass"), *[F.abs(F.col(f"a{i}") - F.col(f"q{i}")).alias(f"tn{i}") for i in range(1, d + 1)])
        t = t.select("*", *[F.col(f"tn{i}").alias(f"tf{i}") for i in range(1, d + 1)])
    else:
        t = corners(grouped, queries, mode).select(F.col("query_id").alias("query_t"), F.col("object_id").alias("other"), F.col("agg").alias("mass"), *[F.col(f"near{i}").alias(f"tn{i}") for i in range(1, d + 1)], *[F.col(f"far{i}").alias(f"tf{i}") for i in range(1, d + 1)])
    c = lambda n: [F.col(x) for x in cols(n, d)]
    touch = box_touches(c("tf"), c("near"))
    j = own.repartition("query_id", "object_id", "group_no").join(t, (F.col("query_id") == F.col("query_t")) & (F.col("object_id") != F.col("other")) & touch, "left")
    return j.groupBy("query_id", "object_id", "group_no", "agg").agg(F.coalesce(F.sum(F.when(box_inside(c("tn"), c("far")), F.col("mass"))), F.lit(0.0)).alias("lb"), F.coalesce(F.sum("mass"), F.lit(0.0)).alias("ub"))


def object_bounds(bounded_groups: DataFrame) -> DataFrame:
    """query_id, object_id, cur_agg, lb, ub: group bounds weighted by the groups' masses."""
    return bounded_groups.groupBy("query_id", "object_id").agg(F.sum("agg").alias("cur_agg"), F.sum(F.col("agg") * F.col("lb")).alias("lb"), F.sum(F.col("agg") * F.col("ub")).alias("ub"))


def anchored(groups: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """Groups or cells of every query with the padded anchors of their boxes."""
    return groups.crossJoin(F.broadcast(query_boxes(queries, d))).select("query_id", *groups.columns, *box_anchors(d)).withColumns(padded(d))


def targets(cells: DataFrame, d: int) -> DataFrame:
    """Cells as targets: target, mass, c*, e*."""
    return cells.select(F.col("cell").alias("target"), F.col("agg").alias("mass"), *[F.col(f"lo{i}").alias(f"c{i}") for i in range(1, d + 1)], *[F.col(f"hi{i}").alias(f"e{i}") for i in range(1, d + 1)])


def children(index, level: int) -> DataFrame:
    """The cells of a level as targets, with the cell ``above`` each."""
    return targets(index.cells(level), index.d).withColumn("above", F.shiftright("target", index.d))


def walk(probes: DataFrame, index, keep: list[str]) -> DataFrame:
    """keep..., node, mass, whole: what counts for each probe with padded anchors, found by visiting the
    pyramid from its top. A cell inside the region counts whole and isn't opened, one outside ends its
    branch, and only cut cells are opened; those of the last level are returned with ``whole`` false.

    The levels of bounded size are visited as arrays; deeper ones are joined by the parent cell, a level
    in each round, for the cut cells only.
    """
    d = index.d
    anchors, edges = anchor_names(d), [f"{n}{i}" for i in range(1, d + 1) for n in "ce"]
    if index.upper == index.levels:
        return visit.rows(probes, index, keep)
    at, closed = visit.rows(probes, index, [*keep, *[a for a in anchors if a not in keep]]), []
    for level in range(index.upper + 1, index.levels + 1):
        at = materialize(at, f"walk-{level}")
        closed.append(at.where("whole").select(*keep, "node", "mass", "whole"))
        kids = children(index, level).select("target", "above", F.col("mass").alias("part"), *edges)
        at = at.where("not whole").join(kids, F.col("node") == F.col("above")).where(may_dominate(d))
        at = at.select(*keep, *[a for a in anchors if a not in keep], F.col("target").alias("node"), F.col("part").alias("mass"), must_dominate(d).alias("whole"))
    return reduce(DataFrame.unionByName, closed, at.select(*keep, "node", "mass", "whole"))


def reached(probes: DataFrame, index, keep: list[str], upto: int | None = None) -> DataFrame:
    """keep..., sure, possible, opened: the mass that each probe surely dominates and may reach, and the
    cells opened for it in the levels of bounded size (or those up to one), which bound it soundly on
    their own."""
    return visit.sums(probes, index, keep, upto)


def recursive_bounds(index, queries: DataFrame, groups: DataFrame | None = None, trace: list | None = None) -> DataFrame:
    """query_id, object_id, group_no, agg, lb, ub: bounds of groups (own mass included) by a visit of
    the pyramid for each of them; all groups, or some of each query (with a column query_id)."""
    d, key = index.d, ["query_id", "object_id", "group_no", "agg"]
    if groups is None:
        probes = anchored(index.groups, queries, d)
    else:
        probes = groups.join(F.broadcast(query_boxes(queries, d)), "query_id").select(*key, *box_anchors(d)).withColumns(padded(d))
    found = reached(probes.repartition(spread(index.groups)), index, key)
    if trace is not None:
        found = materialize(found, "visited")
        trace.append({"step": "groups", "reads": int(found.agg(F.sum("opened")).first()[0] or 0)})
    return found.select(*key, F.col("sure").alias("lb"), F.col("possible").alias("ub"))


def against_cells(groups: DataFrame, cells: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """The same bounds against all cells of one level at once, without a visit: for few cells, which
    are broadcast."""
    left = anchored(groups, queries, d).repartition(spread(groups), "query_id", "object_id", "group_no")
    pairs = left.join(F.broadcast(targets(cells, d)), may_dominate(d), "left")
    return pairs.groupBy("query_id", "object_id", "group_no", "agg").agg(F.coalesce(F.sum(F.when(must_dominate(d), F.col("mass"))), F.lit(0.0)).alias("lb"), F.coalesce(F.sum("mass"), F.lit(0.0)).alias("ub"))


def own_contribution(groups: DataFrame, queries: DataFrame, d: int, wanted: DataFrame | None = None) -> DataFrame:
    """query_id, object_id, own_lb, own_ub: what an object's own groups add to its bounds, for all objects
    or the ``wanted`` (query_id, object_id). A cell that counts has the same relation to the groups in
    it, so taking these off is sound."""
    if wanted is None:
        left = anchored(groups, queries, d)
    else:
        groups = materialize(groups.join(wanted, "object_id"), "own-groups")
        left = groups.join(F.broadcast(query_boxes(queries, d)), "query_id").select(*groups.columns, *box_anchors(d)).withColumns(padded(d))
        groups = groups.drop("query_id").distinct()
    other = groups.select(F.col("object_id").alias("same"), F.col("agg").alias("mass"), *[F.col(f"lo{i}").alias(f"c{i}") for i in range(1, d + 1)], *[F.col(f"hi{i}").alias(f"e{i}") for i in range(1, d + 1)])
    pairs = left.join(other, F.col("object_id") == F.col("same")).where(may_dominate(d))
    return pairs.groupBy("query_id", "object_id").agg(F.sum(F.when(must_dominate(d), F.col("agg") * F.col("mass")).otherwise(0.0)).alias("own_lb"), F.sum(F.col("agg") * F.col("mass")).alias("own_ub"))


def minus_self(bounded: DataFrame, own: DataFrame) -> DataFrame:
    """Object bounds without the objects' own contributions: only the lower bound must lose them."""
    j = bounded.join(own, ["query_id", "object_id"], "left")
    return j.select(*[c for c in bounded.columns if c != "lb"], F.greatest(F.col("lb") - F.coalesce("own_lb", F.lit(0.0)), F.lit(0.0)).alias("lb"))


def threshold(bounded: DataFrame, k: int) -> DataFrame:
    """query_id, thr: the k-th largest lower bound; no row for a query with fewer than k objects."""
    ranked = bounded.select("query_id", "lb", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("lb"))).alias("r")).where(F.col("r") <= k)
    return ranked.groupBy("query_id").agg(F.min("lb").alias("thr"), F.count("*").alias("n")).where(F.col("n") == k).select("query_id", "thr")


def keeps(ub: Column, thr: Column) -> Column:
    """Whether an upper bound reaches a threshold (none: always); ties stay."""
    return thr.isNull() | (ub >= thr - F.lit(10.0 ** -(DECIMALS + 1)))


def prune(bounded: DataFrame, thr: DataFrame) -> DataFrame:
    """Objects whose upper bound reaches the threshold of their query."""
    return bounded.join(F.broadcast(thr), "query_id", "left").where(keeps(F.col("ub"), F.col("thr"))).drop("thr")


def partial_interval(cur_agg: Column, cur_ub: Column, rest_ub: Column) -> Column:
    """Upper bound of an object of which the mass ``cur_agg`` is seen, with ``cur_ub`` weighted by it:
    the rest is at most ``rest_ub``, which must bound all that is unseen."""
    return cur_ub + F.greatest(1 - cur_agg, F.lit(0.0)) * rest_ub


def node_upper(cells: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """query_id, cell, ub: upper bound of any instance below each cell, the cell itself included."""
    pairs = anchored(cells.select("cell", *[f"{n}{i}" for i in range(1, d + 1) for n in ("lo", "hi")]), queries, d).join(F.broadcast(targets(cells, d)), may_dominate(d), "left")
    return pairs.groupBy("query_id", "cell").agg(F.coalesce(F.sum("mass"), F.lit(0.0)).alias("ub"))


def violations(bounded: DataFrame, scored: DataFrame, eps: float = 1e-6) -> DataFrame:
    """Objects whose score leaves its bounds (none)."""
    return bounded.join(scored, ["query_id", "object_id"]).where((F.col("lb") > F.col("score") + eps) | (F.col("ub") < F.col("score") - eps)).select("query_id", "object_id", "lb", "ub", "score")

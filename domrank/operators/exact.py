"""Exact scores: by the definition, by the rewritten sum, in one dimension, and for candidates only."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import anchor_names, box_anchors, cols, dominates, must_dominate, padded, to_query_space
from ..plans.storage import materialize, spread
from . import bounds as B
from . import sums, tables, visit
from .model import DECIMALS, dimensions

#: Candidates of all queries up to which they are broadcast (some ten bytes each).
BROADCAST_CANDIDATES = 1_000_000
#: Candidate points that are broadcast as arrays at a time (about a hundred bytes each).
POINTS = 500_000
#: Candidate points up to which they visit the pyramid one by one; beyond, dominance sums cost less.
VISITS = 100_000
#: Finalist points for each query instance up to which cut bins are compared; beyond, sums cost less.
CUT_POINTS = 20_000
#: Pairs of instances of the same candidates that are compared in arrays of the driver.
OWN_PAIRS = 20_000_000
#: Instances of a cell held as arrays, on average, up to which cut cells are compared in it.
PAGE_LIMIT = 5000
#: Pairs of instances and queries beyond which the nested loop refuses.
MAX_PAIRS = 50_000_000_000


def _sides(instances: DataFrame, queries: DataFrame, parts: int | None = None):
    """Probe and build side of the dominance join, with distances y* and z*. Files come as one
    partition, so the probe side is dealt out first."""
    d = dimensions(instances)
    y = to_query_space(instances, queries, d)
    probe = y.repartition(parts) if parts else y.repartition("query_id", "object_id", "inst_no")
    build = y.select(F.col("query_id").alias("query_s"), F.col("object_id").alias("other"), F.col("inst_no").alias("inst_s"), *[F.col(f"y{i}").alias(f"z{i}") for i in range(1, d + 1)], F.col("p").alias("p_s"))
    hit = (F.col("query_id") == F.col("query_s")) & (F.col("object_id") != F.col("other")) & dominates([F.col(c) for c in cols("y", d)], [F.col(c) for c in cols("z", d)])
    return probe, build, hit


def pair_probability(instances: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, object_id, other, prob: the probability that one object dominates another."""
    probe, build, hit = _sides(instances, queries)
    return probe.join(build, hit).groupBy("query_id", "object_id", "other").agg(F.sum(F.col("p") * F.col("p_s")).alias("prob"))


def instance_region_sums(instances: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, object_id, inst_no, p, mass: the probability mass each instance dominates."""
    probe, build, hit = _sides(instances, queries)
    return probe.join(build, hit, "left").groupBy("query_id", "object_id", "inst_no", "p").agg(F.coalesce(F.sum("p_s"), F.lit(0.0)).alias("mass"))


def _with_zeros(found: DataFrame, instances: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, object_id, score of every object: zero where nothing was found."""
    every_object = instances.select("object_id").distinct().crossJoin(F.broadcast(queries.select("query_id").distinct()))
    return every_object.join(found, ["query_id", "object_id"], "left").select("query_id", "object_id", F.coalesce("score", F.lit(0.0)).alias("score"))


def pair_scores(instances: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, object_id, score of every object, zero scores included: one weighted sum over pairs of
    instances, without any state for pairs of objects."""
    probe, build, hit = _sides(instances, queries)
    found = probe.join(build, hit).groupBy("query_id", "object_id").agg(F.sum(F.col("p") * F.col("p_s")).alias("score"))
    return _with_zeros(found, instances, queries)


def scores(instances: DataFrame, queries: DataFrame) -> DataFrame:
    """The same scores by dominance sums, which form no pairs."""
    return _with_zeros(sums.scores(instances, queries), instances, queries)


def select_topk(scored: DataFrame, k: int, tie_policy: str = "cut") -> DataFrame:
    """query_id, rank, object_id, score of the k best: by rounded score, then identifier. With
    ``tie_policy='all'`` every object that ties with the last rank is kept."""
    rounded = scored.withColumn("score", F.round(F.col("score").cast("double"), DECIMALS))
    if tie_policy == "all":
        ranked = rounded.withColumn("rank", F.rank().over(Window.partitionBy("query_id").orderBy(F.desc("score"))))
    else:
        ranked = rounded.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "object_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "object_id", "score")


def nested_loop_topk(instances: DataFrame, queries: DataFrame, k: int, max_pairs: int = MAX_PAIRS) -> DataFrame:
    """The straightforward method: every instance against every other. Refuses beyond ``max_pairs``."""
    n = instances.count()
    if n * n * queries.count() > max_pairs:
        raise ValueError(f"{n} instances are too many for the nested loop; use a search")
    return select_topk(pair_scores(instances, queries), k)


def sums_topk(instances: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """The k best of all exact scores, for any number of instances."""
    return select_topk(scores(instances, queries), k)


def score_by_worlds(instances: DataFrame, queries: DataFrame, max_worlds: int = 1 << 16) -> DataFrame:
    """Scores from the definition: all combinations of one instance from each object. Only for tiny
    inputs; refuses more than ``max_worlds`` combinations."""
    d = dimensions(instances)
    sizes = {r.object_id: r["count"] for r in instances.groupBy("object_id").count().limit(40).collect()}
    if len(sizes) > 32 or reduce(lambda a, b: a * b, sizes.values(), 1) > max_worlds:
        raise ValueError("too many combinations")
    one = lambda o: instances.where(F.col("object_id") == F.lit(o)).select(F.array(F.struct("object_id", "inst_no", *cols("a", d))).alias("w"), F.col("p").alias("pr"))
    worlds = reduce(lambda x, y: x.crossJoin(y.toDF("w2", "p2")).select(F.concat("w", "w2").alias("w"), (F.col("pr") * F.col("p2")).alias("pr")), [one(o) for o in sorted(sizes)])
    placed = worlds.withColumn("world_id", F.monotonically_increasing_id()).crossJoin(F.broadcast(queries))
    ys = lambda s: [F.abs(s[f"a{i}"] - F.col(f"q{i}")) for i in range(1, d + 1)]
    t = placed.select("query_id", "pr", "w", F.explode("w").alias("t"), *cols("q", d)).select("query_id", "pr", "t", F.explode("w").alias("s"), *cols("q", d))
    hit = (t["t"]["object_id"] != t["s"]["object_id"]) & dominates(ys(F.col("t")), ys(F.col("s")))
    return t.groupBy("query_id", F.col("t.object_id").alias("object_id")).agg(F.sum(F.when(hit, F.col("pr")).otherwise(0.0)).alias("score"))


def scores_1d(instances: DataFrame, queries: DataFrame) -> DataFrame:
    """One dimension: mass strictly farther, by range-partitioned running sums instead of a join.

    Distances are range-partitioned; sums within partitions and totals of the partitions after give
    each distance the mass beyond it. Own mass is taken off by the same sum within the object.
    """
    y = to_query_space(instances, queries, 1)
    by_value = y.groupBy("query_id", "y1").agg(F.sum("p").alias("m")).repartitionByRange("query_id", "y1").withColumn("part", F.spark_partition_id())
    by_value = materialize(by_value, "ranges")  # both readers must see the same partitions
    within = Window.partitionBy("query_id", "part").orderBy(F.desc("y1")).rowsBetween(Window.unboundedPreceding, -1)
    local = by_value.withColumn("beyond", F.coalesce(F.sum("m").over(within), F.lit(0.0)))
    totals = by_value.groupBy("query_id", "part").agg(F.sum("m").alias("t"))
    later = totals.select("query_id", "part", F.coalesce(F.sum("t").over(Window.partitionBy("query_id").orderBy(F.desc("part")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)).alias("base"))
    beyond = local.join(F.broadcast(later), ["query_id", "part"]).select("query_id", "y1", (F.col("beyond") + F.col("base")).alias("beyond"))
    own = y.groupBy("query_id", "object_id", "y1").agg(F.sum("p").alias("p"))
    farther = Window.partitionBy("query_id", "object_id").orderBy(F.desc("y1")).rowsBetween(Window.unboundedPreceding, -1)
    own = own.withColumn("self", F.coalesce(F.sum("p").over(farther), F.lit(0.0)))
    return own.join(beyond, ["query_id", "y1"]).groupBy("query_id", "object_id").agg(F.sum(F.col("p") * (F.col("beyond") - F.col("self"))).alias("score"))


def candidate_points(candidates: DataFrame, index, queries: DataFrame) -> DataFrame:
    """The instances of candidates (query_id, object_id) for each instance of their query, numbered
    (``pid``), with weight ``pw``, distances y* and padded anchors. Candidates are broadcast only up to
    ``BROADCAST_CANDIDATES``."""
    d = index.d
    q = queries if "w" in queries.columns else queries.withColumn("w", F.lit(1.0))
    wanted = candidates.select("query_id", "object_id").distinct()
    few = candidates.count() <= BROADCAST_CANDIDATES
    mine = index.instances.join(F.broadcast(wanted) if few else wanted, "object_id").join(F.broadcast(q), "query_id")
    mine = mine.withColumns({f"q{n}{i}": F.col(f"q{i}") for i in range(1, d + 1) for n in "lh"})
    mine = mine.select("query_id", "object_id", "inst_no", (F.col("p") * F.col("w")).alias("pw"), *cols("q", d), *[F.abs(F.col(f"a{i}") - F.col(f"q{i}")).alias(f"y{i}") for i in range(1, d + 1)], *box_anchors(d, "a", "a"))
    return materialize(mine.withColumns(padded(d)).repartition(spread(mine)).withColumn("pid", F.monotonically_increasing_id()), "points")


def own_whole(points: DataFrame, index, level: int | None = None) -> DataFrame:
    """query_id, object_id, own: what an object's own mass adds where it lies in cells that count whole,
    if visits end at ``level``. A cell inside a region has all its descendants inside, so the object's
    cells of that level tell."""
    d, level = index.d, index.levels if level is None else level
    mine = points.select("object_id").distinct()
    cell = F.shiftright("cell", (index.levels - level) * d).alias("cell")
    held = index.instances.join(mine, "object_id").groupBy("object_id", cell).agg(F.sum("p").alias("held"))
    boxes = index.cells(level).select("cell", *[F.col(f"lo{i}").alias(f"c{i}") for i in range(1, d + 1)], *[F.col(f"hi{i}").alias(f"e{i}") for i in range(1, d + 1)])
    cells = held.join(index.broadcast(level, boxes), "cell")
    inside = points.select("query_id", "object_id", "pw", *anchor_names(d)).join(cells, "object_id").where(must_dominate(d))
    return inside.groupBy("query_id", "object_id").agg(F.sum(F.col("pw") * F.col("held")).alias("own"))


def point_bounds(points: DataFrame, index) -> DataFrame:
    """query_id, object_id, lb, ub of candidates by a visit of the pyramid for each of their instances."""
    seen = B.reached(points.repartition(spread(points)), index, ["query_id", "object_id", "pw"])
    total = seen.groupBy("query_id", "object_id").agg(F.sum(F.col("pw") * F.col("sure")).alias("sure"), F.sum(F.col("pw") * F.col("possible")).alias("possible"))
    j = total.join(own_whole(points, index, index.upper), ["query_id", "object_id"], "left")
    less = F.coalesce("own", F.lit(0.0))
    return j.select("query_id", "object_id", F.greatest(F.col("sure") - less, F.lit(0.0)).alias("lb"), F.greatest(F.col("possible") - less, F.lit(0.0)).alias("ub"))


def point_scores(points: DataFrame, index) -> DataFrame:
    """query_id, object_id, score: cells inside a point's region add their mass; the instances of the
    cells it cuts are compared one by one."""
    key = ["query_id", "object_id"]
    arrays = index.upper == index.levels or index.page_rows <= PAGE_LIMIT
    whole, part = _by_pages(points, index) if arrays else _by_joins(points, index)
    own = own_whole(points, index, index.page_level if arrays else index.levels).select(*key, (-F.col("own")).alias("s"))
    total = whole.unionByName(part).unionByName(own).groupBy(*key).agg(F.sum("s").alias("s"))
    return points.select(*key).distinct().join(total, key, "left").select(*key, F.greatest(F.coalesce("s", F.lit(0.0)), F.lit(0.0)).alias("score"))


def _by_pages(points: DataFrame, index) -> tuple[DataFrame, DataFrame]:
    """Whole mass by a visit, the rest from the instances of cut cells, which are read once for at most
    ``POINTS`` points at a time; those points are broadcast as arrays. Objects are told apart by hashes
    of 64 bits of their identifiers."""
    d, key = index.d, ["query_id", "object_id"]
    points = materialize(points, "finalists")
    spark, level = points.sparkSession, index.page_level
    up = (index.levels - level) * d
    whole = B.reached(points.repartition(spread(points)), index, [*key, "pw"], level).select(*key, (F.col("pw") * F.col("sure")).alias("s"))
    cut = visit.cut_cells(points.repartition(spread(points)), index, level)
    code = F.xxhash64("object_id").alias("code")
    inst = index.instances.withColumn("cell", F.shiftright("cell", up)).join(F.broadcast(cut), "cell", "left_semi").select("cell", code, "p", *cols("a", d))
    inst = inst.repartition(4 * spread(points), "cell").sortWithinPartitions("cell")
    parts = -(-points.count() // POINTS)
    sums = []
    for i in range(parts):
        here = points if parts == 1 else points.where(F.pmod(F.xxhash64("pid"), F.lit(parts)) == i)
        t = here.select("pid", code, *cols("q", d), *cols("y", d), *anchor_names(d)).toArrow()  # some POINTS rows
        side = lambda n, t=t: np.ascontiguousarray([t.column(f"{n}{j}").to_numpy() for j in range(1, d + 1)], dtype=float)
        arrays = (t.column("pid").to_numpy(), t.column("code").to_numpy(), side("q"), side("y"), tuple(side(n) for n in ("ur", "ul", "sr", "sl")))
        sums.append(visit.page_scores(inst, index, spark.sparkContext.broadcast(arrays), level))
    found = reduce(DataFrame.unionByName, sums) if sums else spark.createDataFrame([], "pid long, s double")
    found = found.groupBy("pid").agg(F.sum("s").alias("s"))
    return whole, points.select(*key, "pid", "pw").join(found, "pid").select(*key, (F.col("pw") * F.col("s")).alias("s"))


def _by_joins(points: DataFrame, index) -> tuple[DataFrame, DataFrame]:
    """The same where cells held as arrays have too many instances each: levels below are joined, and cut
    leaves with their instances, a row for each pair."""
    d, key = index.d, ["query_id", "object_id"]
    seen = materialize(B.walk(points.repartition(spread(points)), index, [*key, "pw", *cols("y", d), *cols("q", d)]), "walked")
    whole = seen.where("whole").select(*key, (F.col("pw") * F.col("mass")).alias("s"))
    inst = index.instances.select(F.col("cell").alias("node"), F.col("object_id").alias("other"), F.col("p").alias("p_s"), *[F.col(f"a{i}").alias(f"b{i}") for i in range(1, d + 1)])
    far = [F.abs(F.col(f"b{i}") - F.col(f"q{i}")) for i in range(1, d + 1)]
    hit = (F.col("object_id") != F.col("other")) & dominates([F.col(c) for c in cols("y", d)], far)
    return whole, seen.where("not whole").join(inst, "node").where(hit).select(*key, (F.col("pw") * F.col("p_s")).alias("s"))


def refine(candidates: DataFrame, index, queries: DataFrame) -> DataFrame:
    """query_id, object_id, score of candidate objects only. ``queries`` may hold several weighted
    instances of a query (column ``w``)."""
    return point_scores(candidate_points(candidates, index, queries), index)


def candidate_sums(candidates: DataFrame, index, queries: DataFrame) -> DataFrame:
    """query_id, object_id, score of candidates by dominance sums for each instance of their query."""
    wanted = materialize(candidates.select("query_id", "object_id").distinct(), "wanted")
    q = queries if "w" in queries.columns else queries.withColumn("w", F.lit(1.0))
    each = materialize(q.withColumnRenamed("query_id", "outer").coalesce(1).withColumn("query_id", F.monotonically_increasing_id()), "query-instances")
    ids = F.broadcast(each.select("query_id", "outer", "w"))
    asked = wanted.withColumnRenamed("query_id", "outer").join(ids, "outer").select("query_id", "object_id")
    found = sums.scores(index.instances, each, asked).join(ids, "query_id").groupBy(F.col("outer").alias("query_id"), "object_id").agg(F.sum(F.col("w") * F.col("score")).alias("score"))
    return wanted.join(found, ["query_id", "object_id"], "left").select("query_id", "object_id", F.coalesce("score", F.lit(0.0)).alias("score"))


def refine_topk(candidates: DataFrame, index, queries: DataFrame, k: int, trace: list | None = None) -> DataFrame:
    """The k best of the candidates: their instances are bounded one by one first, which leaves few
    objects whose cut leaves must be opened. More than ``VISITS`` instances get their exact scores at
    once, by dominance sums over all instances."""
    if index.lookups:
        return _refine_by_tables(candidates, index, queries, k, trace)
    points = candidate_points(candidates, index, queries)
    if points.count() > VISITS:
        return select_topk(candidate_sums(candidates, index, queries), k)
    bounded = materialize(point_bounds(points, index), "point-bounds")
    left = materialize(B.prune(bounded, B.threshold(bounded, k)).select("query_id", "object_id"), "finalists")
    if trace is not None:
        trace.append({"step": "finalists", "rows": left.count(), "of": bounded.count()})
    return select_topk(point_scores(points.join(left, ["query_id", "object_id"], "left_semi"), index), k)


def _refine_by_tables(candidates: DataFrame, index, queries: DataFrame, k: int, trace: list | None) -> DataFrame:
    """The same by lookups: the candidates' instances are bounded at each instance of their query, and
    what is left is compared with the instances of the bins that its borders cut."""
    d, key = index.d, ["query_id", "object_id"]
    asked = index.instances.sparkSession.sparkContext.broadcast(tables.Asked.of(queries, d))
    wanted = candidates.select(*key).distinct()
    few = candidates.count() <= BROADCAST_CANDIDATES
    mine = index.instances.join(F.broadcast(wanted) if few else wanted, "object_id")
    seen = materialize(tables.bounds(mine.repartition(spread(mine)), index, asked, [*key, *cols("a", d), "p"], "a", "a"), "candidate-points")
    if seen.count() * len(asked.value.point) <= min(POINTS, CUT_POINTS * asked.value.weight.size):
        found = _refine_here(seen, index, asked.value, k, trace)
        if found is not None:
            return found
    own = F.sum("p")  # an object's own mass, which the lookups count, is at most this
    bounded = materialize(seen.groupBy(*key).agg(F.greatest(F.sum(F.col("p") * F.col("sure")) - own * own, F.lit(0.0)).alias("lb"), F.sum(F.col("p") * F.col("possible")).alias("ub")), "point-bounds")
    left = materialize(B.prune(bounded, B.threshold(bounded, k)).select(*key), "finalists")
    if trace is not None:
        trace.append({"step": "finalists", "rows": left.count(), "of": bounded.count()})
    points = candidate_points(left, index, queries)
    if points.count() > CUT_POINTS * asked.value.weight.size:
        return select_topk(candidate_sums(left, index, queries), k)
    return select_topk(table_scores(points, index), k)


def _refine_here(seen: DataFrame, index, asked: tables.Asked, k: int, trace: list | None) -> DataFrame | None:
    """The same for at most ``POINTS`` points, whose bounds and own masses are put together in arrays here;
    the instances are still compared on the executors. None for objects of very many instances."""
    d, spark, table = index.d, seen.sparkSession, index.table.value
    t = seen.toArrow()  # some POINTS rows
    name = t.column("object_id").combine_chunks().dictionary_encode()
    key = np.searchsorted(asked.ids, t.column("query_id").to_numpy()) * (len(name.dictionary) or 1) + name.indices.to_numpy(zero_copy_only=False)
    each, at = np.unique(key, return_inverse=True)
    query, n = each // (len(name.dictionary) or 1), np.bincount(at, minlength=len(each))
    if (n.astype(float) ** 2).sum() * len(asked.point) > OWN_PAIRS:
        return None
    p = t.column("p").to_numpy()
    total = lambda x: np.bincount(at, p * x, len(each))
    lb, ub = np.maximum(total(t.column("sure").to_numpy()) - total(1.0) ** 2, 0.0), total(t.column("possible").to_numpy())
    order = np.lexsort((-lb, query))
    begin = np.searchsorted(query[order], np.arange(len(asked.ids) + 1))
    thr = np.array([lb[order[x + k - 1]] if y - x >= k else -np.inf for x, y in zip(begin, begin[1:])])
    keep = ub >= thr[query] - 10.0 ** -(DECIMALS + 1)
    if trace is not None:
        trace.append({"step": "finalists", "rows": int(keep.sum()), "of": len(each)})
    rows = np.flatnonzero(keep[at])
    rows = rows[np.argsort(at[rows], kind="stable")]
    a, group = np.stack([t.column(c).to_numpy() for c in cols("a", d)])[:, rows], at[rows]
    q = asked.point[:, :, query[group]]  # instance, dimension, row
    y = np.abs(a - q)
    flat = lambda x: np.ascontiguousarray(x.transpose(1, 0, 2).reshape(d, -1))
    mass = tables.cut_masses(flat(q), flat(y), index).reshape(len(q), -1)
    first = np.searchsorted(group, group)
    me, other = tables.expand(first, first + n[group] - 1)
    score = np.zeros(len(each))
    for j, w in enumerate(asked.weight.T):
        z = np.abs(a[:, other] - q[j][:, me])
        hit = (y[j][:, me] <= z).all(axis=0) & (y[j][:, me] < z).any(axis=0)
        own = np.bincount(me, np.where(hit, p[rows][other], 0.0), len(rows))
        score += np.bincount(group, w[query[group]] * p[rows] * (mass[j] - own), len(each))
    left = np.flatnonzero(keep)
    ids = name.dictionary.take(pa.array(each[left] % (len(name.dictionary) or 1)))
    found = pa.table([pa.array(asked.ids[query[left]].astype(np.int64)), ids, pa.array(np.maximum(score[left], 0.0))], ["query_id", "object_id", "score"])
    return select_topk(spark.createDataFrame(found, f"query_id long, `object_id` {seen.schema['object_id'].dataType.simpleString()}, score double"), k)


def table_scores(points: DataFrame, index) -> DataFrame:
    """query_id, object_id, score of candidates' points: lookups, cut bins, less what objects dominate of themselves."""
    d, key = index.d, ["query_id", "object_id"]
    found = tables.point_masses(points, index, POINTS).groupBy("pid").agg(F.sum("s").alias("s"))
    inst = index.instances.join(points.select("object_id").distinct(), "object_id").select(F.col("object_id").alias("same"), F.col("p").alias("p_s"), *[F.col(f"a{i}").alias(f"b{i}") for i in range(1, d + 1)])
    hit = dominates([F.col(c) for c in cols("y", d)], [F.abs(F.col(f"b{i}") - F.col(f"q{i}")) for i in range(1, d + 1)])
    own = points.join(inst, F.col("object_id") == F.col("same")).where(hit).select(*key, (-F.col("pw") * F.col("p_s")).alias("s"))
    total = points.join(found, "pid").select(*key, (F.col("pw") * F.col("s")).alias("s")).unionByName(own).groupBy(*key).agg(F.sum("s").alias("s"))
    return points.select(*key).distinct().join(total, key, "left").select(*key, F.greatest(F.coalesce("s", F.lit(0.0)), F.lit(0.0)).alias("score"))

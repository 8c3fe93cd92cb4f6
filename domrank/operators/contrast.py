"""Queries that the ranking is compared with: dominance over certain data, skylines, ranked queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import cols, dominates, to_query_space
from .exact import _sides, scores, select_topk
from .model import dimensions


def mean_points(instances: DataFrame) -> DataFrame:
    """Objects collapsed to their expected position, as certain data."""
    d = dimensions(instances)
    means = [(F.sum(F.col(f"a{i}") * F.col("p")) / F.sum("p")).alias(f"a{i}") for i in range(1, d + 1)]
    return instances.groupBy("object_id").agg(*means).select("object_id", F.lit(1).alias("inst_no"), *cols("a", d), F.lit(1.0).alias("p"))


def certain_topk(points: DataFrame, k: int, queries: DataFrame | None = None) -> DataFrame:
    """Top-k dominating points of certain data: static (smaller values are better) without queries,
    dynamic with them."""
    if queries is not None:
        return select_topk(scores(points, queries), k)
    origin = points.sparkSession.createDataFrame([(0,)], "query_id int")
    return select_topk(scores(points.withColumn("p", F.lit(1.0)), origin), k)


def mean_collapse(instances: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """The ranking of expected positions, which ignores uncertainty."""
    return certain_topk(mean_points(instances), k, queries)


def skyline(points: DataFrame, queries: DataFrame | None = None) -> DataFrame:
    """Points that no point dominates: static, or dynamic for each query."""
    d = dimensions(points)
    if queries is None:
        queries = points.sparkSession.createDataFrame([(0, *[0.0] * d)], f"query_id int, {', '.join(f'q{i} double' for i in range(1, d + 1))}")
        y = points.crossJoin(F.broadcast(queries)).select("query_id", "object_id", *[F.col(f"a{i}").alias(f"y{i}") for i in range(1, d + 1)])
    else:
        y = to_query_space(points, queries, d)
    z = y.select(F.col("query_id").alias("query_s"), F.col("object_id").alias("other"), *[F.col(f"y{i}").alias(f"z{i}") for i in range(1, d + 1)])
    by = (F.col("query_id") == F.col("query_s")) & dominates([F.col(c) for c in cols("z", d)], [F.col(c) for c in cols("y", d)])
    return y.repartition("query_id", "object_id").join(z, by, "left_anti").select("query_id", "object_id")


def prob_skyline(instances: DataFrame, queries: DataFrame, tau: float = 0.0) -> DataFrame:
    """query_id, object_id, prob of objects that are undominated with probability above ``tau``:
    for each instance the product over other objects of one minus their dominating mass."""
    d = dimensions(instances)
    probe, build, _ = _sides(instances, queries)
    hit = (F.col("query_id") == F.col("query_s")) & (F.col("object_id") != F.col("other")) & dominates([F.col(c) for c in cols("z", d)], [F.col(c) for c in cols("y", d)])
    above = probe.join(build, hit, "left").groupBy("query_id", "object_id", "inst_no", "p", "other").agg(F.coalesce(F.sum("p_s"), F.lit(0.0)).alias("m"))
    free = above.groupBy("query_id", "object_id", "inst_no", "p").agg(F.count_if(F.col("m") >= 1 - 1e-12).alias("sure"), F.sum(F.when(F.col("m") < 1 - 1e-12, F.log1p(-F.col("m"))).otherwise(0.0)).alias("ls"))
    prob = F.sum(F.col("p") * F.when(F.col("sure") > 0, 0.0).otherwise(F.exp("ls")))
    return free.groupBy("query_id", "object_id").agg(prob.alias("prob")).where(F.col("prob") > tau)


def rank_distribution(instances: DataFrame, weights: list[float], k: int) -> DataFrame:
    """object_id, rank, prob for ranks 1..k under a linear function (smaller is better): a running
    product over other objects' chances to be better, for each instance."""
    value = sum((F.lit(float(w)) * F.col(f"a{i}") for i, w in enumerate(weights, 1)), F.lit(0.0))
    v = instances.select("object_id", "inst_no", "p", value.alias("v"))
    s = v.select(F.col("object_id").alias("other"), F.col("p").alias("p_s"), F.col("v").alias("v_s"))
    better = (F.col("v_s") < F.col("v")) | ((F.col("v_s") == F.col("v")) & (F.col("other") < F.col("object_id")))
    beat = v.repartition("object_id", "inst_no").join(s, (F.col("object_id") != F.col("other")) & better, "left").groupBy("object_id", "inst_no", "p", "other").agg(F.coalesce(F.sum("p_s"), F.lit(0.0)).alias("b"))
    start = F.array(F.lit(1.0), *[F.lit(0.0)] * (k - 1))
    step = lambda acc, b: F.zip_with(acc, F.concat(F.array(F.lit(0.0)), F.slice(acc, 1, k - 1)) if k > 1 else F.array(F.lit(0.0)), lambda here, before: here * (1 - b) + before * b)
    each = beat.groupBy("object_id", "inst_no", "p").agg(F.array_sort(F.collect_list("b")).alias("bs")).select("object_id", "p", F.posexplode(F.aggregate("bs", start, step)).alias("r", "pr"))
    return each.groupBy("object_id", (F.col("r") + 1).alias("rank")).agg(F.sum(F.col("p") * F.col("pr")).alias("prob"))


def ranked_query(instances: DataFrame, weights: list[float], k: int) -> DataFrame:
    """For each rank up to k the object that most likely holds it: rank, object_id, prob."""
    r = rank_distribution(instances, weights, k).withColumn("prob", F.round("prob", 6))
    best = Window.partitionBy("rank").orderBy(F.desc("prob"), "object_id")
    return r.withColumn("r", F.row_number().over(best)).where("r = 1").select("rank", "object_id", "prob")

"""Queries of the ranking methods, with DuckDB oracles."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads as W
from .functions import geometry
from .functions.hashing import uniform_sql
from .operators import bounds as B
from .operators import contrast, exact, grouping, metrics, model, sketch
from .plans import approx, search
from .sources import datagen

Query = Callable[[SparkSession, str], DataFrame]
BATCH = [(35.0, 50.0), (10.0, 20.0), (90.0, 75.0)]
FUZZY = [(30.0, 45.0), (35.0, 50.0), (42.0, 53.0)]
FUZZY_P = [(0, 0.25), (0, 0.5), (0, 0.25)]
#: The three objects of the worked example and its two query points.
TRIO = [("u", 1, 6.0, 2.0, 1.0), ("v", 1, 6.0, 4.0, 0.3), ("v", 2, 4.0, 3.0, 0.7), ("w", 1, 3.0, 3.0, 0.5), ("w", 2, 2.0, 2.0, 0.5)]
TRIO_Q = [(0.0, 0.0), (7.0, 5.0)]


def trio(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TRIO, "object_id string, inst_no int, a1 double, a2 double, p double")


#: Query points for market segments.
SEGMENT_Q = [(4500.0, 0.0), (4600.0, 600.0)]
SEGMENT_SQL = """SELECT object_id, inst_no, a1, a2, a2 / sum(a2) OVER (PARTITION BY object_id) AS p FROM (SELECT c_mktsegment AS object_id, CAST(c_nationkey % 5 + 1 AS INTEGER) AS inst_no,
avg(c_acctbal) AS a1, CAST(count(*) AS DOUBLE) AS a2 FROM customer WHERE c_mktsegment IS NOT NULL AND c_nationkey IS NOT NULL AND c_acctbal IS NOT NULL GROUP BY 1, 2)"""
SUPPLIER_Q = [(5000.0, 12.0), (0.0, 3.0)]
SUPPLIER_SQL = "SELECT s_suppkey AS object_id, CAST(1 AS INTEGER) AS inst_no, s_acctbal AS a1, CAST(s_nationkey AS DOUBLE) AS a2 FROM supplier"


def segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Market segments of all customers as objects of five instances: mean balance and number of the
    customers in a fifth of the nations, likely in proportion to that number."""
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_mktsegment", "c_nationkey", "c_acctbal").dropna()
    g = c.groupBy(F.col("c_mktsegment").alias("object_id"), (F.col("c_nationkey") % 5 + 1).cast("int").alias("inst_no")).agg(F.avg("c_acctbal").alias("a1"), F.count("*").cast("double").alias("a2"))
    return search.materialize(g.withColumn("p", F.col("a2") / F.sum("a2").over(Window.partitionBy("object_id"))), "segments")


def _suppliers(spark, sf_dir) -> DataFrame:
    s = spark.read.parquet(f"{sf_dir}/supplier.parquet")
    return s.select(F.col("s_suppkey").alias("object_id"), F.lit(1).alias("inst_no"), F.col("s_acctbal").alias("a1"), F.col("s_nationkey").cast("double").alias("a2"))


def _edt(name: str, spark, sf_dir) -> DataFrame:
    m = W.MAPPINGS[name]
    inst, q = W.instances(spark, sf_dir, m), W.query_frame(spark, [m.q])
    if len(m.attrs) == 1:
        return exact.select_topk(exact.scores_1d(inst, q), m.k)
    return exact.sums_topk(inst, q, m.k)


def _users(spark, sf_dir) -> DataFrame:
    return W.instances(spark, sf_dir, W.MAPPINGS["edt_users_d2"])


def _q(spark, points=BATCH[:1]) -> DataFrame:
    return W.query_frame(spark, points)


def _fuzzy(spark) -> DataFrame:
    rows = [(qid, i, *p, w) for i, (p, (qid, w)) in enumerate(zip(FUZZY, FUZZY_P))]
    return spark.createDataFrame(rows, "query_id int, qinst_no int, q1 double, q2 double, w double")


def _six(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(F.col(n).cast("double"), 6) for n in names})


def _pairs(spark, sf_dir):
    m = W.MAPPINGS["edt_brands_d2"]
    return _six(exact.pair_probability(W.instances(spark, sf_dir, m), W.query_frame(spark, [m.q])), "prob")


def _static(spark, sf_dir):
    pts = spark.read.parquet(f"{sf_dir}/part.parquet").select(F.col("p_partkey").alias("object_id"), F.lit(1).alias("inst_no"), F.col("p_size").cast("double").alias("a1"), F.col("p_retailprice").alias("a2"), F.lit(1.0).alias("p"))
    return pts


def _grouped(spark, sf_dir, name="edt_brands_d2", m=3):
    return grouping.make_groups(W.instances(spark, sf_dir, W.MAPPINGS[name]), m)


def _bounds(spark, sf_dir, m, targets="boxes"):
    mp = W.MAPPINGS["edt_brands_d2"]
    return _six(B.object_bounds(B.group_bounds(_grouped(spark, sf_dir, m=m), W.query_frame(spark, [mp.q]), "box", targets)), "cur_agg", "lb", "ub").select("query_id", "object_id", "cur_agg", "lb", "ub")


def _verdict(found: DataFrame, control: DataFrame) -> DataFrame:
    """One row: what a check found (nothing), and whether it finds something where it should."""
    return found.agg(F.count("*").alias("violations")).crossJoin(control.agg((F.count("*") > 0).alias("control_fails")))


def _raised(bounded: DataFrame) -> DataFrame:
    """Bounds that don't hold: both above the upper one."""
    return bounded.withColumns({"lb": F.col("ub") + 1, "ub": F.col("ub") + 2})


def _violations(spark, sf_dir):
    mp = W.MAPPINGS["edt_brands_d2"]
    q = W.query_frame(spark, [mp.q])
    s = exact.scores(W.instances(spark, sf_dir, mp), q)
    out = control = None
    for m, mode, targets in ((1, "box", "instances"), (1, "tight", "boxes"), (3, "box", "boxes"), (3, "tight", "instances")):
        b = B.object_bounds(B.group_bounds(_grouped(spark, sf_dir, m=m), q, mode, targets))
        v, bad = (B.violations(x, s).select("object_id") for x in (b, _raised(b)))
        out, control = (v, bad) if out is None else (out.union(v), control)
    return _verdict(out, control)


def _fuzzy_violations(spark, sf_dir):
    b, s = search.scan_bounds(W.mapped_index(spark, sf_dir, "edt_users_d2"), _fuzzy(spark)), search.fuzzy_scores(_users(spark, sf_dir), _fuzzy(spark))
    return _verdict(B.violations(b, s), B.violations(_raised(b), s))


def _nesting(spark, sf_dir):
    g, q = _grouped(spark, sf_dir), W.query_frame(spark, [W.MAPPINGS["edt_brands_d2"].q])
    boxes = grouping.boxes(g)
    return _verdict(geometry.check_nesting(g, boxes, q, 2), geometry.check_nesting(g, boxes.withColumn("hi1", F.col("lo1")), q, 2))


def _lost(spark, sf_dir):
    """True answers among what pruning drops: none of the rule's, some where the threshold is too high."""
    b = search.materialize(search.scan_bounds(W.mapped_index(spark, sf_dir, "edt_users_d2"), _q(spark)), "bounds")
    thr, top = B.threshold(b, 5), search.materialize(exact.sums_topk(_users(spark, sf_dir), _q(spark), 5), "answers")
    high = thr.withColumn("thr", F.lit(1e12))
    return _verdict(search.survivors_check(top, B.prune(b, thr)), search.survivors_check(top, B.prune(b, high)))


def _descent_lost(spark, sf_dir):
    """The same for the cells that the descent drops."""
    ix, q = W.mapped_index(spark, sf_dir, "edt_users_d3"), _q(spark, [(35.0, 50.0, 50.0)])
    top = search.materialize(exact.sums_topk(W.instances(spark, sf_dir, W.MAPPINGS["edt_users_d3"]), q, 5), "answers")
    kept = search.materialize(search.descent_bounds(ix, q, 5), "kept")
    return _verdict(search.survivors_check(top, kept), search.survivors_check(top, kept.where("lb < 0")))


def _invalid(spark, sf_dir):
    inst = _users(spark, sf_dir)
    return _verdict(model.validate(inst), model.validate(inst.withColumn("p", F.col("p") * 0.9)))


def _sensor(spark, sf_dir, **how):
    return W.index_of(spark, sf_dir, "sensor_uniform", "events", lambda: datagen.family(spark, sf_dir, "sensor_uniform"), **how)


def _sensor_queries(spark, sf_dir, n=2):
    return search.materialize(datagen.query_points(datagen.centers(spark, sf_dir, "sensor_uniform"), n), "queries")


def _recall(spark, sf_dir):
    ix, q = _sensor(spark, sf_dir), _sensor_queries(spark, sf_dir, 8)
    return metrics.recall(approx.topk_sketch(ix, q, 10), search.topk_descent(ix, q, 10))


def _additivity(spark, sf_dir):
    """Objects whose group scores do not add up to their score: none, but some without the first groups."""
    m = W.MAPPINGS["edt_brands_d2"]
    q = W.query_frame(spark, [m.q])
    g = _grouped(spark, sf_dir)
    mass = exact.instance_region_sums(g.drop("group_no"), q).join(g.select("object_id", "inst_no", "group_no"), ["object_id", "inst_no"])
    scored = exact.scores(g.drop("group_no"), q)
    off = lambda x: x.groupBy("object_id", "group_no").agg(F.sum(F.col("p") * F.col("mass")).alias("s")).groupBy("object_id").agg(F.sum("s").alias("s")).join(scored, "object_id").where(F.abs(F.col("s") - F.col("score")) > 1e-9)
    return _verdict(off(mass), off(mass.where("group_no > 1")))


def _unions(spark, sf_dir):
    """Mass in a union of three slabs by each union of sketches, and exactly."""
    groups = _sensor(spark, sf_dir).groups
    rows = [(v, approx.union_estimate(groups, 3, [(20.0, 40.0), (30.0, 45.0), (50.0, 60.0)], v)) for v in ("merge", "hll_world", "theta_world", "grid")]
    return spark.createDataFrame(rows, "variant string, mass double")


def _sketch_rows(spark, sf_dir):
    rows = _users(spark, sf_dir).withColumn("dim", F.lit(1)).withColumn("bin", F.floor(F.col("a1") / 50).cast("int"))
    return sketch.build(rows, F.concat_ws(":", "object_id", F.format_number("a1", 3), F.format_number("a2", 3)), F.col("p"), ["dim", "bin"], 10, 1, "md5")


def _with(search_fn, spark, sf_dir, points=BATCH, **kw):
    return search_fn(W.mapped_index(spark, sf_dir, "edt_users_d2"), _q(spark, points), 5, **kw)


def _index_cost(spark, sf_dir):
    """Seconds to build an index, its files and bytes."""
    return spark.createDataFrame([metrics.index_cost(W.instances(spark, sf_dir, W.MAPPINGS["edt_users_d2"]))], "seconds double, files long, bytes long, cells long")


def _node_keys(spark, sf_dir):
    """Objects whose upper bound exceeds the key of every cell that holds a group of theirs: none, but some
    where keys leave out the cell itself."""
    ix, q = W.mapped_index(spark, sf_dir, "edt_users_d2"), _q(spark)
    cells = ix.cells(1)
    keys = B.node_upper(cells, q, 2)
    groups = ix.groups.select("object_id", "group_no", F.shiftright("cell", 2 * (ix.levels - 1)).alias("cell"))
    best = B.recursive_bounds(ix, q).join(groups, ["object_id", "group_no"]).groupBy("query_id", "cell").agg(F.max("ub").alias("most")).join(keys, ["query_id", "cell"])
    without = best.join(cells.select("cell", F.col("agg").alias("own")), "cell")
    return _verdict(best.where("most > ub + 1e-9"), without.where("most > ub - own + 1e-9"))


def _whole_objects(spark, sf_dir):
    """Objects at the root, and whether the number that lie whole in a cell falls level by level."""
    ix = W.mapped_index(spark, sf_dir, "edt_users_d2")
    n = ix.pyramid.groupBy("level").agg(F.sum("whole_objects").alias("n"))
    return n.agg(F.max_by("n", -F.col("level")).alias("root"), (F.transform(F.array_sort(F.collect_list(F.struct("level", "n"))), lambda x: x["n"]) == F.reverse(F.array_sort(F.collect_list("n")))).alias("falls"))  # a row per level


def _box_relations(spark, sf_dir):
    """How often each object's groups lie inside the surely dominated region of another's, reach into the
    possibly dominated one, and are cut by it."""
    c = B.corners(_grouped(spark, sf_dir), W.query_frame(spark, [W.MAPPINGS["edt_brands_d2"].q]))
    t = c.select(F.col("object_id").alias("other"), *[F.col(f"{n}{i}").alias(f"t{n}{i}") for n in ("near", "far") for i in (1, 2)])
    v = lambda n: [F.col(f"{n}{i}") for i in (1, 2)]
    j = c.repartition("object_id", "group_no").join(F.broadcast(t), F.col("object_id") != F.col("other"))
    return j.groupBy("other").agg(F.count("*").alias("n"), F.count_if(geometry.box_inside(v("tnear"), v("far"))).alias("inside"), F.count_if(geometry.box_touches(v("tfar"), v("near"))).alias("touches"), F.count_if(geometry.box_partial(v("tnear"), v("tfar"), v("near"))).alias("partial"))


def _event_points(spark, sf_dir):
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    return ev.select(F.col("event_id").alias("object_id"), F.lit(1).alias("inst_no"), F.col("value").alias("a1"), F.get_json_object("props", "$.k").cast("double").alias("a2"), F.lit(1.0).alias("p"))


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {name: partial(_edt, name) for name in W.MAPPINGS}
    out |= {
        "edt_batch_queries": lambda s, d: exact.sums_topk(_users(s, d), _q(s, BATCH), 5),
        "edt_ties_all": lambda s, d: exact.select_topk(contrast_scores(s, d), 10, "all"),
        "edt_static": lambda s, d: contrast.certain_topk(_static(s, d), 10),
        "worlds_table1": lambda s, d: _six(exact.score_by_worlds(segments(s, d), _q(s, SEGMENT_Q)), "score"),
        "rewritten_trio": lambda s, d: _six(exact.scores(segments(s, d), _q(s, SEGMENT_Q)), "score"),
        "pair_probability": _pairs,
        "instance_region_sums": lambda s, d: _six(exact.instance_region_sums(segments(s, d), _q(s, SEGMENT_Q)), "p", "mass"),
        "mirror_corners": lambda s, d: _six(_suppliers(s, d).crossJoin(_q(s, SUPPLIER_Q)).select("query_id", "object_id", F.posexplode(geometry.mirror_corners(2)).alias("side", "c")).select("query_id", "object_id", "side", F.col("c")[0].alias("x"), F.col("c")[1].alias("y")), "x", "y"),
        "inverse_slabs": lambda s, d: _six(geometry.to_query_space(_suppliers(s, d), _q(s, SUPPLIER_Q), 2).join(F.broadcast(_q(s, SUPPLIER_Q)), "query_id").select("query_id", "object_id", "inst_no", F.inline(geometry.slabs(2))), "lo", "hi"),
        "nesting_violations": _nesting,
        "groups_boxes": lambda s, d: _six(grouping.boxes(_grouped(s, d)), "agg"),
        "groups_space": lambda s, d: _six(grouping.boxes(grouping.make_groups(W.instances(s, d, W.MAPPINGS["edt_brands_d2"]), 4, "space")), "agg"),
        "pyramid_mass": lambda s, d: W.mapped_index(s, d, "edt_users_d2").pyramid.groupBy("level").agg(F.round(F.sum("agg"), 6).alias("mass"), F.sum("n_groups").cast("long").alias("n_groups")),
        "bounds_single_group": lambda s, d: _bounds(s, d, 1, "instances"),
        "bounds_multi_group": lambda s, d: _bounds(s, d, 3, "boxes"),
        "bounds_violations": _violations,
        "threshold_k": lambda s, d: _six(B.threshold(_bounds(s, d, 1, "instances"), 5), "thr"),
        "candidates": lambda s, d: B.prune(b := _bounds(s, d, 1, "instances"), B.threshold(b, 5)).select("query_id", "object_id"),
        "scan_topk": lambda s, d: _with(search.topk_scan, s, d),
        "descent_topk": lambda s, d: _with(search.topk_descent, s, d),
        "grid_topk": lambda s, d: _with(search.topk_grid, s, d),
        "fuzzy_scan_topk": lambda s, d: search.topk_fuzzy(W.mapped_index(s, d, "edt_users_d2"), _fuzzy(s), 5, "scan"),
        "fuzzy_topk": lambda s, d: search.topk_fuzzy(W.mapped_index(s, d, "edt_users_d2"), _fuzzy(s), 5, "descent"),
        "fuzzy_bounds_violations": _fuzzy_violations,
        "sketch_cells": lambda s, d: _six(_sketch_rows(s, d), "log_survive"),
        "sketch_merge": lambda s, d: _six(sketch.merge(_sketch_rows(s, d), ["dim"]), "log_survive"),
        "sketch_topk": lambda s, d: approx.topk_sketch(_sensor(s, d), _sensor_queries(s, d), 10),
        "sketch_estimate_only": lambda s, d: approx.topk_sketch(_sensor(s, d), _sensor_queries(s, d), 10, refine_=False),
        "sketch_fuzzy_topk": lambda s, d: approx.topk_sketch(_sensor(s, d), search.fuzzy(_sensor_queries(s, d, 2), 0.1), 10),
        "fm_distinct": lambda s, d: sketch.fm_distinct(s.read.parquet(f"{d}/events.parquet"), "user_id"),
        "sensor_scan_topk": lambda s, d: search.topk_scan(_sensor(s, d), _sensor_queries(s, d), 10),
        "sensor_descent_topk": lambda s, d: search.topk_descent(_sensor(s, d), _sensor_queries(s, d), 10),
        "sensor_grid_topk": lambda s, d: search.topk_grid(_sensor(s, d), _sensor_queries(s, d), 10),
        "recall": _recall,
        "answers_lost": _lost,
        "descent_answers_lost": _descent_lost,
        "validate_objects": _invalid,
        "pruning_ratio": lambda s, d: metrics.pruning(b := _bounds(s, d, 1, "instances"), B.prune(b, B.threshold(b, 5))),
        "interval_width": lambda s, d: metrics.interval_width(_bounds(s, d, 1, "instances")).select("query_id", "mean_width"),
        "group_additivity": _additivity,
        "union_variants": _unions,
        "index_size": lambda s, d: s.createDataFrame([(k, int(v)) for k, v in metrics.index_size(W.mapped_index(s, d, "edt_users_d2")).items() if k in ("instances", "groups")], "what string, n long"),
        "index_cost": _index_cost,
        "node_keys": _node_keys,
        "whole_objects": _whole_objects,
        "pages_groups": lambda s, d: grouping.boxes(grouping.make_groups(W.instances(s, d, W.MAPPINGS["edt_brands_d2"]), None, "data", 1024)).groupBy("object_id").agg(F.count("*").alias("n_groups"), F.sum("n_inst").alias("n_inst")),
        "partial_interval": lambda s, d: _six(_bounds(s, d, 3, "boxes").select("object_id", B.partial_interval(F.col("cur_agg") / 2, F.col("ub") / 2, F.lit(3.0)).alias("ub")), "ub"),
        "box_relations": _box_relations,
        "tight_corners": lambda s, d: _six(B.corners(_grouped(s, d, m=1), W.query_frame(s, [W.MAPPINGS["edt_brands_d2"].q]), "tight"), "agg", "near1", "near2", "far1", "far2").drop("group_no"),
        "prob_skyline": lambda s, d: _six(contrast.prob_skyline(W.instances(s, d, W.MAPPINGS["edt_brands_d2"]), W.query_frame(s, [(25.0, 950.0)]), 1e-4), "prob"),
        "skyline_dynamic": lambda s, d: contrast.skyline(_event_points(s, d), _q(s)),
        "skyline_static": lambda s, d: contrast.skyline(_static(s, d)).select("object_id"),
        "certain_topk": lambda s, d: contrast.certain_topk(_event_points(s, d), 10, _q(s)),
        "mean_collapse": lambda s, d: contrast.mean_collapse(_users(s, d), _q(s), 5),
        "rank_distribution": lambda s, d: contrast.ranked_query(W.instances(s, d, W.MAPPINGS["edt_brands_d2"]), [1.0, 0.05], 5),
    }
    return out


def contrast_scores(s, d) -> DataFrame:
    return exact.scores(_event_points(s, d), _q(s))


def sensor_sql(n_queries: int, k: int, rmax: float = 3.0, n: int = 6) -> str:
    """The sensor family with uniform radii, its query points and its top k in DuckDB SQL."""
    raw = ("value", "CAST(json_extract(props, '$.k') AS DOUBLE)", "CAST(hour(ts) * 3600 + minute(ts) * 60 + second(ts) AS DOUBLE)")
    dims = range(1, 4)
    u = uniform_sql
    normal = lambda i: f"sqrt(-2 * ln(greatest({u('key', f'g{i}')}, 1e-12))) * cos({2 * math.pi!r} * {u('key', f'h{i}')})"
    return f"""WITH raw AS (SELECT CAST(event_id AS VARCHAR) AS ck, {', '.join(f'{x} AS r{i}' for i, x in enumerate(raw, 1))} FROM events),
lim AS (SELECT {', '.join(f'min(r{i}) AS mn{i}, max(r{i}) AS mx{i}' for i in dims)} FROM raw),
cent AS (SELECT ck, {', '.join(f'(r{i} - mn{i}) / (mx{i} - mn{i}) * 100 AS a{i}' for i in dims)} FROM raw, lim),
q AS (SELECT row_number() OVER (ORDER BY h, ck) - 1 AS query_id, a1 AS q1, a2 AS q2, a3 AS q3 FROM (SELECT *, CAST('0x' || substr(md5(ck || ':query'), 1, 8) AS BIGINT) AS h FROM cent ORDER BY h, ck LIMIT {n_queries})),
keyed AS (SELECT ck, a1, a2, a3, ck || '/' || CAST(i AS VARCHAR) AS key, {rmax!r}::DOUBLE * {u('ck', 'r')} AS radius FROM cent, range(1, {n + 1}) AS r(i)),
g AS (SELECT *, {', '.join(f'{normal(i)} AS g{i}' for i in dims)}, radius * power({u('key', 'u')}, 1.0::DOUBLE / 3) AS len FROM keyed),
y AS (SELECT query_id, ck AS object_id, {', '.join(f'abs(a{i} + len * g{i} / sqrt(g1 * g1 + g2 * g2 + g3 * g3) - q{i}) AS y{i}' for i in dims)} FROM g, q),
pairs AS (SELECT t.query_id, t.object_id, count(*) / {float(n * n)!r}::DOUBLE AS s FROM y t JOIN y s ON t.query_id = s.query_id AND t.object_id <> s.object_id AND {W.dominance_sql(3)} GROUP BY 1, 2),
scored AS (SELECT o.query_id, o.object_id, round(coalesce(s, 0), 6) AS score FROM (SELECT DISTINCT query_id, object_id FROM y) o LEFT JOIN pairs USING (query_id, object_id))
SELECT * FROM (SELECT CAST(query_id AS INTEGER) AS query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, object_id) AS INTEGER) AS rank, object_id, score FROM scored) WHERE rank <= {k}"""


def oracle_sql() -> dict[str, str]:
    out = {n: W.topk_sql(W.instances_sql(m), len(m.attrs), W.values_sql([m.q]), m.k) for n, m in W.MAPPINGS.items()}
    users, brands = W.instances_sql(W.MAPPINGS["edt_users_d2"]), W.MAPPINGS["edt_brands_d2"]
    batch = W.topk_sql(users, 2, W.values_sql(BATCH), 5)
    t1 = W.scores_sql(SEGMENT_SQL, 2, W.values_sql(SEGMENT_Q)) + " SELECT query_id, object_id, round(score, 6) AS score FROM scored"
    y2 = "SELECT query_id, object_id, p, abs(a1 - q1) AS y1, abs(a2 - q2) AS y2 FROM inst, "
    pts = "SELECT event_id AS object_id, value AS a1, CAST(json_extract(props, '$.k') AS DOUBLE) AS a2, 1.0::DOUBLE AS p FROM events"
    binst, bq = W.instances_sql(brands), W.values_sql([brands.q])
    static = "SELECT p_partkey AS object_id, CAST(p_size AS DOUBLE) AS y1, p_retailprice AS y2 FROM part"
    verdict = "SELECT CAST(0 AS BIGINT) AS violations, true AS control_fails"
    fuzzy = W.scores_sql(users, 2, W.values_sql(FUZZY, FUZZY_P))
    fuzzy_top = fuzzy + ", ranked AS (SELECT query_id, object_id, round(score, 6) AS score, CAST(row_number() OVER (PARTITION BY query_id ORDER BY round(score, 6) DESC, object_id) AS INTEGER) AS rank FROM scored) SELECT query_id, rank, object_id, score FROM ranked WHERE rank <= 5"
    morton = grouping.morton_sql(["b1", "b2"])
    fine = lambda i: f"CASE WHEN max(a{i}) OVER o > min(a{i}) OVER o THEN CAST(least(floor((a{i} - min(a{i}) OVER o) / (max(a{i}) OVER o - min(a{i}) OVER o) * 256), 255) AS DOUBLE) ELSE 0.0 END AS b{i}"
    grouped = f"""g0 AS (SELECT *, {fine(1)}, {fine(2)} FROM inst WINDOW o AS (PARTITION BY object_id)),
g AS (SELECT *, CAST(floor((row_number() OVER (PARTITION BY object_id ORDER BY {morton}, a1, a2) - 1) * 3 / count(*) OVER (PARTITION BY object_id)) + 1 AS INTEGER) AS group_no FROM g0),
b AS (SELECT object_id, group_no, min(a1) AS lo1, max(a1) AS hi1, min(a2) AS lo2, max(a2) AS hi2, sum(p) AS agg, count(*) AS n_inst FROM g GROUP BY 1, 2)"""
    half = lambda i: f"CASE WHEN max(a{i}) OVER o > min(a{i}) OVER o THEN least(floor((a{i} - min(a{i}) OVER o) / (max(a{i}) OVER o - min(a{i}) OVER o) * 2), 1) ELSE 0 END AS b{i}"
    space = f"WITH inst AS ({binst}), g AS (SELECT *, {half(1)}, {half(2)} FROM inst WINDOW o AS (PARTITION BY object_id)) SELECT object_id, CAST(1 + b1 + 2 * b2 AS INTEGER) AS group_no, min(a1) AS lo1, max(a1) AS hi1, min(a2) AS lo2, max(a2) AS hi2, round(sum(p), 6) AS agg, count(*) AS n_inst FROM g GROUP BY 1, 2"
    near_far = lambda lo, hi: ", ".join(f"greatest({lo}{i} - q{i}, q{i} - {hi}{i}, 0) AS n{i}, greatest(abs({lo}{i} - q{i}), abs({hi}{i} - q{i})) AS f{i}" for i in (1, 2))
    dom = lambda a, b: f"({a}1 <= {b}1 AND {a}2 <= {b}2 AND ({a}1 < {b}1 OR {a}2 < {b}2))"
    single = f"""WITH inst AS ({binst}), b AS (SELECT object_id, min(a1) AS lo1, max(a1) AS hi1, min(a2) AS lo2, max(a2) AS hi2, sum(p) AS agg FROM inst GROUP BY 1),
c AS (SELECT query_id, object_id, agg, {near_far('lo', 'hi')} FROM b, {bq}), y AS ({y2}{bq}),
bounded AS (SELECT c.query_id, c.object_id, round(any_value(agg), 6) AS cur_agg, round(any_value(agg) * coalesce(sum(CASE WHEN {dom('c.f', 'y.y')} THEN p END), 0), 6) AS lb,
  round(any_value(agg) * coalesce(sum(CASE WHEN {dom('c.n', 'y.y')} THEN p END), 0), 6) AS ub FROM c LEFT JOIN y ON c.query_id = y.query_id AND c.object_id <> y.object_id GROUP BY 1, 2)"""
    multi = f"""WITH inst AS ({binst}), {grouped}, c AS (SELECT query_id, object_id, group_no, agg, {near_far('lo', 'hi')} FROM b, {bq}),
gb AS (SELECT c.query_id, c.object_id, c.group_no, any_value(c.agg) AS agg, coalesce(sum(CASE WHEN {dom('c.f', 't.n')} THEN t.agg END), 0) AS lb, coalesce(sum(CASE WHEN {dom('c.n', 't.f')} THEN t.agg END), 0) AS ub
  FROM c LEFT JOIN c t ON c.query_id = t.query_id AND c.object_id <> t.object_id GROUP BY 1, 2, 3)
SELECT query_id, object_id, round(sum(agg), 6) AS cur_agg, round(sum(agg * lb), 6) AS lb, round(sum(agg * ub), 6) AS ub FROM gb GROUP BY 1, 2"""
    thr = "thr AS (SELECT query_id, min(lb) AS thr FROM (SELECT query_id, lb, row_number() OVER (PARTITION BY query_id ORDER BY lb DESC) AS r FROM bounded) WHERE r <= 5 GROUP BY 1 HAVING count(*) = 5)"
    h = "CAST('0x' || substr(md5(key || ':0'), 1, 8) AS BIGINT)"
    cells = f"""WITH inst AS ({users}), k AS (SELECT 1 AS dim, CAST(floor(a1 / 50) AS INTEGER) AS bin, CAST(object_id AS VARCHAR) || ':' || format('{{:,.3f}}', a1) || ':' || format('{{:,.3f}}', a2) AS key, p FROM inst),
r AS (SELECT dim, bin, 0 AS hash_no, CAST(least(10, CASE WHEN {h} = 0 THEN 33 ELSE 33 - length(bin({h})) END) AS INTEGER) AS cell, p FROM k)"""
    sums = "round(coalesce(sum(CASE WHEN p < 1 THEN ln(1 - p) END), 0), 6) AS log_survive, count(*) FILTER (p >= 1) AS n_certain FROM r GROUP BY ALL"
    out |= {name: sensor_sql(2, 10) for name in ("sensor_scan_topk", "sensor_descent_topk", "sensor_grid_topk")}
    out |= {
        "pyramid_mass": "WITH o AS (SELECT user_id, count(*) AS n FROM events GROUP BY 1), l AS (SELECT CAST(greatest(1, ceil(log2(greatest(1, sum(n) / 128.0)) / 2)) AS BIGINT) AS levels FROM o) SELECT CAST(level AS INTEGER) AS level, round(CAST(count(*) AS DOUBLE), 6) AS mass, CAST(sum(least(3, n)) AS BIGINT) AS n_groups FROM o, (SELECT unnest(range(levels + 1)) AS level FROM l) GROUP BY 1",
        "index_size": "SELECT 'instances' AS what, count(*) AS n FROM events UNION ALL SELECT 'groups', CAST(sum(least(3, n)) AS BIGINT) FROM (SELECT user_id, count(*) AS n FROM events GROUP BY 1)",
        "whole_objects": "SELECT count(DISTINCT user_id) AS root, true AS falls FROM events",
        "pages_groups": f"SELECT object_id, CAST(ceil(count(*) / 32.0) AS BIGINT) AS n_groups, count(*) AS n_inst FROM ({binst}) GROUP BY 1",
        "partial_interval": multi.replace("SELECT query_id, object_id, round(sum(agg), 6) AS cur_agg, round(sum(agg * lb), 6) AS lb, round(sum(agg * ub), 6) AS ub FROM gb GROUP BY 1, 2", "SELECT object_id, round(round(sum(agg * ub), 6) / 2 + (1 - round(sum(agg), 6) / 2) * 3, 6) AS ub FROM gb GROUP BY 1"),
        "tight_corners": f"WITH inst AS ({binst}) SELECT query_id, object_id, round(sum(p), 6) AS agg, round(min(abs(a1 - q1)), 6) AS near1, round(min(abs(a2 - q2)), 6) AS near2, round(max(abs(a1 - q1)), 6) AS far1, round(max(abs(a2 - q2)), 6) AS far2 FROM inst, {bq} GROUP BY 1, 2",
        "box_relations": f"WITH inst AS ({binst}), {grouped}, c AS (SELECT object_id, group_no, {near_far('lo', 'hi')} FROM b, {bq}) SELECT t.object_id AS other, count(*) AS n, count(*) FILTER ({dom('c.f', 't.n')}) AS inside, count(*) FILTER ({dom('c.n', 't.f')}) AS touches, count(*) FILTER ({dom('c.n', 't.f')} AND NOT {dom('c.n', 't.n')}) AS partial FROM c JOIN c t ON c.object_id <> t.object_id GROUP BY 1",
        "pruning_ratio": f"{single}, {thr} SELECT query_id, count(*) AS objects, count(*) FILTER (ub >= thr - 1e-7) AS candidates, round(1 - count(*) FILTER (ub >= thr - 1e-7) / count(*), 6) AS pruned FROM bounded JOIN thr USING (query_id) GROUP BY 1",
        "descent_answers_lost": verdict,
        "node_keys": verdict,
        "inverse_slabs": f"WITH inst AS ({SUPPLIER_SQL}) SELECT query_id, object_id, inst_no, CAST(dim AS INTEGER) AS dim, round(CASE dim WHEN 1 THEN q1 - abs(a1 - q1) ELSE q2 - abs(a2 - q2) END, 6) AS lo, round(CASE dim WHEN 1 THEN q1 + abs(a1 - q1) ELSE q2 + abs(a2 - q2) END, 6) AS hi FROM inst, {W.values_sql(SUPPLIER_Q)}, range(1, 3) AS d(dim)",
        "edt_batch_queries": batch,
        "edt_ties_all": W.scores_sql(pts, 2, W.values_sql(BATCH[:1])) + " SELECT * FROM (SELECT query_id, CAST(rank() OVER (PARTITION BY query_id ORDER BY round(score, 6) DESC) AS INTEGER) AS rank, object_id, round(score, 6) AS score FROM scored) WHERE rank <= 10",
        "edt_static": f"WITH y AS ({static}), c AS (SELECT t.object_id, CAST(count(s.object_id) AS DOUBLE) AS score FROM y t LEFT JOIN y s ON t.object_id <> s.object_id AND {W.dominance_sql(2)} GROUP BY 1) SELECT * FROM (SELECT 0 AS query_id, CAST(row_number() OVER (ORDER BY score DESC, object_id) AS INTEGER) AS rank, object_id, score FROM c) WHERE rank <= 10",
        "worlds_table1": t1,
        "rewritten_trio": t1,
        "pair_probability": f"WITH inst AS ({binst}), y AS ({y2}{bq}) SELECT t.query_id, t.object_id, s.object_id AS other, round(sum(t.p * s.p), 6) AS prob FROM y t JOIN y s ON t.object_id <> s.object_id AND {W.dominance_sql(2)} GROUP BY 1, 2, 3",
        "instance_region_sums": f"WITH inst AS ({SEGMENT_SQL}), y AS (SELECT inst_no, query_id, object_id, p, abs(a1 - q1) AS y1, abs(a2 - q2) AS y2 FROM inst, {W.values_sql(SEGMENT_Q)}) SELECT t.query_id, t.object_id, t.inst_no, round(t.p, 6) AS p, round(coalesce(sum(s.p), 0), 6) AS mass FROM y t LEFT JOIN y s ON t.query_id = s.query_id AND t.object_id <> s.object_id AND {W.dominance_sql(2)} GROUP BY t.query_id, t.object_id, t.inst_no, t.p",
        "mirror_corners": f"WITH inst AS ({SUPPLIER_SQL}) SELECT query_id, object_id, CAST(side AS INTEGER) AS side, round(q1 + (a1 - q1) * (CASE WHEN side % 2 = 1 THEN -1 ELSE 1 END), 6) AS x, round(q2 + (a2 - q2) * (CASE WHEN side >= 2 THEN -1 ELSE 1 END), 6) AS y FROM inst, {W.values_sql(SUPPLIER_Q)}, range(4) AS r(side)",
        "nesting_violations": verdict,
        "groups_boxes": f"WITH inst AS ({binst}), {grouped} SELECT * REPLACE (round(agg, 6) AS agg) FROM b",
        "groups_space": space,
        "bounds_single_group": single + " SELECT * FROM bounded",
        "bounds_multi_group": multi,
        "bounds_violations": verdict,
        "threshold_k": f"{single}, {thr} SELECT * FROM thr",
        "candidates": f"{single}, {thr} SELECT query_id, object_id FROM bounded JOIN thr USING (query_id) WHERE ub >= thr - 1e-7",
        "scan_topk": batch,
        "descent_topk": batch,
        "grid_topk": batch,
        "fuzzy_scan_topk": fuzzy_top,
        "fuzzy_topk": fuzzy_top,
        "fuzzy_bounds_violations": verdict,
        "sketch_cells": f"{cells} SELECT dim, bin, hash_no, cell, {sums}",
        "sketch_merge": f"{cells} SELECT dim, hash_no, cell, {sums.replace('FROM r', 'FROM (SELECT * EXCLUDE (bin) FROM r)')}",
        "validate_objects": verdict,
        "group_additivity": verdict,
        "interval_width": f"{single} SELECT query_id, round(avg(ub - lb), 6) AS mean_width FROM bounded GROUP BY 1",
        "answers_lost": verdict,
        "prob_skyline": f"""WITH inst AS ({binst}), n AS (SELECT *, row_number() OVER () AS rid FROM inst), y AS (SELECT rid, {y2[7:].replace('FROM inst', 'FROM n')}{W.values_sql([(25.0, 950.0)])}),
m AS (SELECT t.query_id, t.object_id, t.rid, t.p, s.object_id AS other, coalesce(sum(s.p), 0) AS m FROM y t LEFT JOIN y s ON t.object_id <> s.object_id AND {W.dominance_sql(2, 's', 't')} GROUP BY 1, 2, 3, 4, 5),
f AS (SELECT query_id, object_id, rid, p, CASE WHEN max(m) >= 1 - 1e-12 THEN 0 ELSE exp(sum(CASE WHEN m < 1 - 1e-12 THEN ln(1 - m) END)) END AS free FROM m GROUP BY 1, 2, 3, 4)
SELECT query_id, object_id, round(sum(p * free), 6) AS prob FROM f GROUP BY 1, 2 HAVING sum(p * free) > 1e-4""",
        "skyline_dynamic": f"WITH inst AS ({pts}), y AS ({y2}{W.values_sql(BATCH[:1])}) SELECT query_id, object_id FROM y t WHERE NOT EXISTS (SELECT 1 FROM y s WHERE {W.dominance_sql(2, 's', 't')})",
        "skyline_static": f"WITH y AS ({static}) SELECT object_id FROM y t WHERE NOT EXISTS (SELECT 1 FROM y s WHERE {W.dominance_sql(2, 's', 't')})",
        "certain_topk": W.topk_sql(pts, 2, W.values_sql(BATCH[:1]), 10),
        "mean_collapse": W.topk_sql(f"SELECT object_id, sum(a1 * p) / sum(p) AS a1, sum(a2 * p) / sum(p) AS a2, 1.0::DOUBLE AS p FROM ({users}) GROUP BY 1", 2, W.values_sql(BATCH[:1]), 5),
    }
    return out

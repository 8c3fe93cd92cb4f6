"""Worked examples, exact baselines and soundness of bounds, searches and sketches."""

import itertools
import math
import random
import time
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from domrank import core_queries as C
from domrank import workloads as W
from domrank.functions import geometry as G
from domrank.operators import bounds as B
from domrank.operators import contrast, exact, grouping, metrics, model, pyramid, sketch
from domrank.plans import approx, search, storage
from domrank.sources import connectors

SF = "/root/testdata/sf0.001"


def frame(spark, rows, d):
    return spark.createDataFrame(rows, f"object_id long, inst_no int, {', '.join(f'a{i} double' for i in range(1, d + 1))}, p double")


def brute(rows, q, d):
    """Scores by plain loops."""
    y = [(r[0], [abs(r[2 + i] - q[i]) for i in range(d)], r[-1]) for r in rows]
    score = {o: 0.0 for o, _, _ in y}
    for o, a, p in y:
        for s, b, ps in y:
            if s != o and all(x <= z for x, z in zip(a, b)) and any(x < z for x, z in zip(a, b)):
                score[o] += p * ps
    return score


def world(seed, n=9, d=2):
    rng = random.Random(seed)
    rows = []
    for o in range(n):
        m = rng.randint(1, 4)
        base = [rng.randint(0, 8) for _ in range(d)]
        rows += [(o, i + 1, *[float(b + rng.randint(0, 3)) for b in base], 1 / m) for i in range(m)]
    return rows


def as_dict(df, value="score"):
    return {(r.query_id, r.object_id): r[value] for r in df.collect()}


def test_trio_worlds_and_scores(spark):
    t, q = C.trio(spark), W.query_frame(spark, C.TRIO_Q)
    want = {(0, "w"): 1.5, (0, "u"): 0.3, (0, "v"): 0.0, (1, "v"): 1.3, (1, "u"): 0.5, (1, "w"): 0.0}
    for got in (exact.score_by_worlds(t, q), exact.scores(t, q)):
        assert as_dict(got) == pytest.approx(want)
    fuzzy = spark.createDataFrame([(0, 0, 0.0, 0.0, 0.4), (0, 1, 7.0, 5.0, 0.6)], "query_id int, qinst_no int, q1 double, q2 double, w double")
    assert as_dict(search.fuzzy_scores(t, fuzzy)) == pytest.approx({(0, "v"): 0.78, (0, "w"): 0.6, (0, "u"): 0.42})


def test_trio_bounds_pruning_and_skyline(spark):
    t, q = C.trio(spark).withColumn("group_no", F.lit(1)), W.query_frame(spark, C.TRIO_Q[:1])
    got = {}
    for targets in ("instances", "boxes"):
        b = B.object_bounds(B.group_bounds(t, q, "box", targets))
        got[targets] = {r.object_id: (r.lb, r.ub) for r in b.collect()}
        kept = {r.object_id for r in B.prune(b, B.threshold(b, 1)).collect()}
        assert kept == ({"w", "u"} if targets == "boxes" else {"w"})
    assert got["instances"] == {"w": pytest.approx((1, 2)), "u": pytest.approx((0.3, 0.3)), "v": (0, 0)}
    assert got["boxes"] == {"w": pytest.approx((1, 2)), "u": pytest.approx((0, 1)), "v": (0, 0)}
    sky = {r.object_id: r.prob for r in contrast.prob_skyline(C.trio(spark), q, -1).collect()}
    assert sky == {"w": pytest.approx(1), "u": pytest.approx(0.5), "v": pytest.approx(0)}


def test_pair_probability_example(spark):
    rows = [(1, 1, 1.0, 1.0, 0.5), (1, 2, 3.0, 3.0, 0.5), (2, 1, 2.0, 2.0, 1 / 3), (2, 2, 4.0, 4.0, 1 / 3), (2, 3, 0.5, 5.0, 1 / 3)]
    got = exact.pair_probability(frame(spark, rows, 2), W.query_frame(spark, [(0, 0)]))
    assert {(r.object_id, r.other): r.prob for r in got.collect()}[1, 2] == pytest.approx(0.5)


@pytest.mark.parametrize("seed,d", [(1, 2), (2, 3), (3, 1)])
def test_searches_equal_brute_force_with_ties(spark, seed, d):
    rows = world(seed, 24, d)
    inst, qs = frame(spark, rows, d), [(3.0,) * d, (12.0,) * d]
    q = W.query_frame(spark, qs)
    want = {(i, o): round(s, 6) for i, x in enumerate(qs) for o, s in brute(rows, x, d).items()}
    assert {k: round(v, 6) for k, v in as_dict(exact.scores(inst, q)).items()} == pytest.approx(want)
    if d == 1:
        assert {k: round(v, 6) for k, v in as_dict(exact.scores_1d(inst, q)).items()} == pytest.approx(want)
    top = {(r.query_id, r["rank"]): (r.object_id, r.score) for r in exact.nested_loop_topk(inst, q, 4).collect()}
    index = pyramid.build(inst, m=2, levels=2)
    for run in (search.topk_scan, search.topk_descent, search.topk_grid):
        assert {(r.query_id, r["rank"]): (r.object_id, r.score) for r in run(index, q, 4).collect()} == top, run.__name__
    assert len(search.topk_scan(index, q, 100).collect()) == 2 * 24  # k beyond the objects returns them all


def test_levels_beyond_the_arrays(spark, monkeypatch):
    """Levels too large to broadcast are joined; a small limit stands for large data."""
    inst, q = frame(spark, world(9, 40), 2), W.query_frame(spark, [(4, 5), (9, 0)])
    monkeypatch.setattr(pyramid, "BROADCAST_CELLS", 20)
    index = pyramid.build(inst, m=2, levels=4)
    assert 0 < index.upper < index.levels
    want = {(r.query_id, r["rank"]): (r.object_id, r.score) for r in exact.nested_loop_topk(inst, q, 4).collect()}
    for run in (search.topk_scan, search.topk_descent):
        assert {(r.query_id, r["rank"]): (r.object_id, r.score) for r in run(index, q, 4).collect()} == want, run.__name__
    assert pyramid.levels_for(10**12, 3) > pyramid.levels_for(10**6, 3) > pyramid.levels_for(10**4, 3)


def test_deep_levels_are_scored_without_pairs(spark, monkeypatch):
    """Candidates of an index with levels beyond the arrays are compared in cells, with the scores of joins;
    what a stored table was shuffled for leaves no files."""
    inst, q = frame(spark, world(9, 40), 2), W.query_frame(spark, [(4, 5), (9, 0)])
    monkeypatch.setattr(pyramid, "BROADCAST_CELLS", 20)
    index = pyramid.build(inst, m=2, levels=4)
    found, stored = {}, []
    keep = exact.materialize
    monkeypatch.setattr(exact, "materialize", lambda df, what, *a: stored.append(what) or keep(df, what, *a))
    for limit in (exact.PAGE_LIMIT, 0):
        stored.clear()
        monkeypatch.setattr(exact, "PAGE_LIMIT", limit)
        found[limit] = as_dict(exact.refine(inst.select("object_id").distinct().crossJoin(q.select("query_id")), index, q))
        assert ("walked" in stored) == (limit == 0)
    first, second = found.values()
    assert first == pytest.approx(second) and len(first) == 80


def test_stored_tables_leave_no_shuffle_files(spark):
    folder = Path(spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs()[0].getPath())
    count = lambda: sum(1 for _ in folder.rglob("shuffle_*.data"))
    before = count()
    out = storage.materialize(spark.range(1000).repartition(3, "id"), "numbers")
    for _ in range(50):
        if count() <= before:
            break
        time.sleep(0.1)
    assert count() <= before and out.count() == 1000


def test_bounds_hold_and_self_exclusion(spark):
    rows = [(1, 1, 1.0, 0.5), (1, 2, 5.0, 0.5), (2, 1, 3.0, 1.0)]
    inst, q = frame(spark, rows, 1), W.query_frame(spark, [(0,)])
    g = inst.withColumn("group_no", F.col("inst_no"))
    b = {r.object_id: r for r in B.object_bounds(B.group_bounds(g, q, "box", "boxes")).collect()}
    assert b[1].lb == pytest.approx(0.5) and b[2].lb == pytest.approx(0.5)
    for seed in range(3):
        rows = world(seed, 12)
        index = pyramid.build(frame(spark, rows, 2), m=2, levels=2)
        s = exact.scores(frame(spark, rows, 2), qq := W.query_frame(spark, [(4, 5)]))
        assert B.violations(search.scan_bounds(index, qq), s).count() == 0
        assert B.violations(search.grid_bounds(index, qq, 5), s).count() == 0
        assert G.check_nesting(grouping.make_groups(frame(spark, rows, 2), 2), grouping.boxes(grouping.make_groups(frame(spark, rows, 2), 2)), qq, 2).count() == 0


def test_fuzzy_search_and_straddling_box(spark):
    rows = world(7, 15)
    inst = frame(spark, rows, 2)
    fq = spark.createDataFrame([(0, i, float(x), float(y), w) for i, (x, y, w) in enumerate([(1, 9, 0.5), (6, 2, 0.25), (9, 9, 0.25)])], "query_id int, qinst_no int, q1 double, q2 double, w double")
    index = pyramid.build(inst, m=2, levels=2)
    want = exact.select_topk(search.fuzzy_scores(inst, fq), 5).collect()
    for method in ("scan", "descent", "grid"):
        assert search.topk_fuzzy(index, fq, 5, method).collect() == want, method
    box = spark.createDataFrame([(-3.0, 12.0, 0.0, 10.0, -4.0)], "lo1 double, hi1 double, ql1 double, qh1 double, t double")
    tests = box.select("*", *G.box_anchors(1)).withColumn("c1", F.col("t")).withColumn("e1", F.col("t"))
    assert tests.select(G.must_dominate(1, strict=True)).first()[0] is False
    a = tests.first()
    assert (a.sr1, a.sl1) == (23.0, -12.0)


def test_groups_and_pyramid_masses(spark):
    inst = frame(spark, world(5, 20), 2)
    for method in ("data", "space"):
        g = grouping.boxes(grouping.make_groups(inst, 4, method))
        assert g.agg(F.round(F.sum("agg"), 9)).first()[0] == 20
    index = pyramid.build(inst, m=2, levels=3)
    by_level = {r.level: (r.mass, r.n) for r in index.pyramid.groupBy("level").agg(F.round(F.sum("agg"), 9).alias("mass"), F.sum("n_groups").alias("n")).collect()}
    assert len(set(by_level.values())) == 1 and sorted(by_level) == [0, 1, 2, 3]
    assert index.n_objects == 20
    assert grouping.page_capacity(3) == 4096 // 40


def test_slabs_and_bins():
    bins = lambda lo, hi: set(range(math.floor(lo), math.ceil(hi)))
    assert bins(3.9, 6.1) == {3, 4, 5, 6} and bins(4.2, 7.2) == {4, 5, 6, 7}


def test_sketch_arithmetic(spark):
    rows = spark.createDataFrame([(0, 1, 2 * math.log1p(-0.5), 0), (0, 2, math.log1p(-0.2), 0)], "hash_no int, cell int, log_survive double, n_certain long")
    assert sorted(r.value for r in sketch.values(rows).collect()) == pytest.approx([0.2, 0.75])
    assert sketch.estimate(rows, [], 2).first()[0] == pytest.approx(2.0)
    half = spark.createDataFrame([(0, 0, 1, math.log1p(-0.5), 0), (1, 0, 1, math.log1p(-0.5), 0)], "part int, hash_no int, cell int, log_survive double, n_certain long")
    assert sketch.values(sketch.merge(half, [])).first().value == pytest.approx(0.75)
    sure = spark.createDataFrame([(0, 0, 1, 0.0, 1), (1, 0, 1, 0.0, 1)], half.schema)
    assert sketch.values(sketch.merge(sure, [])).first().value == 1.0
    ids = spark.range(4000).withColumn("part", F.col("id") % 4)
    whole = sketch.build(ids, F.col("id"), F.lit(0.5), [], 16)
    parts = sketch.merge(sketch.build(ids, F.col("id"), F.lit(0.5), ["part"], 16), [])
    key = lambda df: {(r.hash_no, r.cell): (round(r.log_survive, 6), r.n_certain) for r in df.collect()}
    assert key(whole) == key(parts)


def test_sketch_search_recall(spark):
    index = C._sensor(spark, SF)
    q = C._sensor_queries(spark, SF, 8)
    truth = search.topk_descent(index, q, 10)
    r = metrics.recall(approx.topk_sketch(index, q, 10), truth).first()
    assert r.n_true == 80 and r.recall >= 0.5
    for variant in ("merge", "hll_world", "theta_world", "grid"):
        assert approx.union_estimate(index.groups, 3, [(20, 60)] * 3, variant) > 0


def test_metamorphic(spark):
    rows = world(11, 14)
    q = (4.0, 5.0)
    base = as_dict(exact.scores(frame(spark, rows, 2), W.query_frame(spark, [q])))
    scaled = [(o, i, a * 8, b, p) for o, i, a, b, p in rows]
    assert as_dict(exact.scores(frame(spark, scaled, 2), W.query_frame(spark, [(32.0, 5.0)]))) == pytest.approx(base)
    split = [x for o, i, a, b, p in rows for x in ((o, 2 * i, a, b, p / 2), (o, 2 * i + 1, a, b, p / 2))]
    assert as_dict(exact.scores(frame(spark, split, 2), W.query_frame(spark, [q]))) == pytest.approx(base)
    far = [*rows, (99, 1, 1000.0, 1000.0, 1.0)]
    more = as_dict(exact.scores(frame(spark, far, 2), W.query_frame(spark, [q])))
    assert more[0, 99] == 0 and all(more[k] == pytest.approx(v + 1) for k, v in base.items())


def test_validation_and_edges(spark):
    bad = frame(spark, [(1, 1, 1.0, 0.5), (2, 1, None, 1.0), (3, 1, float("nan"), 1.0), (4, 1, 1.0, 1.5), (5, 1, 2.0, 1.0)], 1)
    assert {r.object_id: r.problem for r in model.validate(bad).collect()} == {1: "total", 2: "attribute", 3: "attribute", 4: "probability"}
    assert {r.object_id for r in model.validate(bad, allow_absent=True).collect()} == {2, 3, 4}
    one = frame(spark, [(1, 1, 1.0, 1.0)], 1)
    assert [tuple(r) for r in exact.nested_loop_topk(one, W.query_frame(spark, [(0,)]), 3).collect()] == [(0, 1, 1, 0.0)]
    same = frame(spark, [(o, 1, 2.0, 3.0, 1.0) for o in range(5)], 2)
    assert [r.object_id for r in search.topk_descent(pyramid.build(same, 1), W.query_frame(spark, [(0, 0)]), 3).collect()] == [0, 1, 2]
    df = spark.createDataFrame([(1, 1.0), (1, None), (None, 2.0)], "k long, v double")
    assert [tuple(r) for r in model.uncertain(df, "k", ["v"]).collect()] == [(1, 1, 1.0, 1.0)]
    with pytest.raises(Exception, match="null or NaN"):
        model.uncertain(df, "k", ["v"], on_null="error").collect()
    with pytest.raises(ValueError):
        exact.nested_loop_topk(same, W.query_frame(spark, [(0, 0)]), 3, max_pairs=2)


def test_golden_values_of_given_tables(spark):
    golden = {14: 4.634784, 3: 4.425912, 1: 3.926136, 13: 3.851549, 7: 3.692858}
    assert {r.object_id: r.score for r in C.queries()["edt_users_d2"](spark, SF).collect()} == golden


def test_rank_distribution_sums(spark):
    rows = world(3, 5)
    r = contrast.rank_distribution(frame(spark, rows, 2), [1.0, 2.0], 5)
    for row in r.groupBy("object_id").agg(F.sum("prob").alias("s")).collect():
        assert row.s == pytest.approx(1)
    objects = {}
    for o, _, a, b, p in rows:
        objects.setdefault(o, []).append((a + 2 * b, p))
    first = dict.fromkeys(objects, 0.0)
    for combo in itertools.product(*objects.values()):
        first[min(zip([c[0] for c in combo], objects))[1]] += math.prod(c[1] for c in combo)
    assert {x.object_id: x.prob for x in r.where("rank = 1").collect()} == pytest.approx(first)


def test_saved_index_gives_the_same_answers(spark, tmp_path):
    index = pyramid.build(frame(spark, world(8, 20), 2), m=2, levels=2)
    q = W.query_frame(spark, [(4, 5)])
    back = connectors.load_index(spark, connectors.save_index(index, f"file://{tmp_path}/ix"))
    assert search.topk_descent(back, q, 5).collect() == search.topk_descent(index, q, 5).collect()


def test_plans_have_no_cartesian_product(spark):
    index, q = C._sensor(spark, SF), W.query_frame(spark, [(40, 50, 50)])
    plan = search.topk_grid(index, q, 10)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan
    scan = C.queries()  # the registered names are unique and callable
    assert all(callable(f) for f in scan.values())

"""Searches by lookups against the nested loop: bounds, scores, ties, uncertain queries and few arrays."""

import random

import pytest

from domrank import experiments as E
from domrank import workloads as W
from domrank.operators import exact, pyramid, tables, visit
from domrank.plans import search
from tests.test_ranking import frame, world
from tests.test_sums import no_pairs


def scattered(seed, n, d):
    rng = random.Random(seed)
    return [(o, i + 1, *[rng.random() * 100 for _ in range(d)], 1 / 3) for o in range(n) for i in range(3)]


@pytest.fixture
def lookups_only(monkeypatch):
    """No probe visits the pyramid, no pairs of all instances are formed."""
    for name in ("sums", "rows", "cut_cells", "page_scores"):
        monkeypatch.setattr(visit, name, no_pairs)
    monkeypatch.setattr(exact, "candidate_sums", no_pairs)


@pytest.mark.parametrize("rows,d,cells", [(world(12, 24, 2), 2, 256), (scattered(14, 40, 3), 3, 3000), (scattered(15, 30, 5), 5, 3000)])
def test_lookup_searches_equal_nested_loop(spark, monkeypatch, lookups_only, rows, d, cells):
    monkeypatch.setattr(tables, "CELLS", cells)
    inst, q = frame(spark, rows, d), W.query_frame(spark, [(3.0,) * d, (40.0,) * d])
    fuzzy = spark.createDataFrame([(7, i, *[float(x)] * d, w) for i, (x, w) in enumerate([(9, 0.5), (6, 0.25), (55, 0.25)])] + [(9, 0, *[4.0] * d, 1.0)], f"query_id int, qinst_no int, {', '.join(f'q{i} double' for i in range(1, d + 1))}, w double")
    want = exact.nested_loop_topk(inst, q, 4).collect()
    want_fuzzy = exact.select_topk(search.fuzzy_scores(inst, fuzzy), 4).collect()
    index = pyramid.build(inst, m=2, levels=2, lookups=True)
    for run in (search.topk_scan, search.topk_descent):
        trace = []
        assert sorted(run(index, q, 4, trace).collect()) == sorted(want), run.__name__
        assert sum(t.get("reads", 0) for t in trace) > 0
        assert sorted(run(index, fuzzy, 4).collect()) == sorted(want_fuzzy), run.__name__
    assert len(search.topk_scan(index, q, 100).collect()) == 2 * len({r[0] for r in rows})


def test_lookups_with_levels_beyond_the_arrays(spark, monkeypatch, lookups_only):
    inst, q = frame(spark, world(9, 40), 2), W.query_frame(spark, [(4, 5), (9, 0)])
    monkeypatch.setattr(pyramid, "BROADCAST_CELLS", 20)
    monkeypatch.setattr(search, "START_CELLS", 4)
    monkeypatch.setattr(exact, "POINTS", 7)  # points in several parts
    index = pyramid.build(inst, m=2, levels=4, lookups=True)
    assert index.upper < index.levels
    assert sorted(search.topk_descent(index, q, 3).collect()) == sorted(exact.nested_loop_topk(inst, q, 3).collect())


def test_sweeps_bound_by_lookups(spark, monkeypatch, lookups_only):
    """A setting of a sweep, precise and uncertain: no visit, and both exact methods agree."""
    sf, fam = "/root/testdata/sf0.001", "skewed_gauss"
    index, q = E._index(spark, sf, fam), E._queries(spark, sf, fam, n=3)
    for queries in (q, search.fuzzy(q, 0.1)):
        rows = E.measure("k", fam, 5, index, queries, 5)
        assert [r[3] for r in rows] == ["scan", "descent"] and all(r[11] == 1.0 and r[8] > 0 for r in rows)


@pytest.mark.parametrize("screens", [False, True])
def test_scan_of_many_tasks_and_few_seeds(spark, monkeypatch, screens):
    """The scan drops far objects and still gives the nested loop's answers, whatever a task holds."""
    rows = scattered(21, 150, 3) + [(1000 + i, 1, 50.0, 50.0, 50.0, 0.5) for i in range(5)]
    inst, q = frame(spark, rows, 3), W.query_frame(spark, [(3.0,) * 3, (50.0,) * 3, (200.0, 50.0, -90.0)])
    want = sorted(exact.nested_loop_topk(inst, q, 3).collect())
    monkeypatch.setattr(tables, "SEEDS", 1)
    index = pyramid.build(inst, m=2, levels=2, lookups=not screens, screens=screens)
    asked = search._asked(index, q)
    for boxes in (40, 500_000):
        monkeypatch.setattr(tables, "TASK_BOXES", boxes)
        assert sorted(search.topk_scan(index, q, 3).collect()) == want
    assert tables.scan(index, asked, 3, 1e-7, not screens).count() < 3 * 155


@pytest.mark.parametrize("d", [2, 3])
def test_scan_is_asked_every_query_point(spark, monkeypatch, d):
    """All methods of a setting run on all query points, and recall counts all of them."""
    asked = []
    answer = spark.createDataFrame([(i, 7) for i in range(5)], "query_id long, object_id long")
    for name in ("topk_scan", "topk_descent"):
        monkeypatch.setattr(E.search, name, lambda index, q, k, trace, name=name: asked.append((name, q.count())) or answer.where("query_id < 4" if name == "topk_scan" else "true"))
    index = type("Index", (), {"d": d})
    rows = E.measure("d", "uniform_uniform", d, index, W.query_frame(spark, [(float(i),) * d for i in range(5)]), 1)
    assert asked == [("topk_scan", 5), ("topk_descent", 5)]
    assert [r[11] for r in rows] == [0.8, 1.0]


def test_few_candidates_are_refined_in_arrays(spark, monkeypatch, lookups_only):
    """Without tables of points, and with the answers of the way for many of them."""
    inst = frame(spark, scattered(31, 40, 2) + [(99, i, 50.0 + i, 50.0 - i, 0.2) for i in range(3)], 2)
    fuzzy = spark.createDataFrame([(7, 0, 9.0, 50.0, 0.5), (7, 1, 55.0, 50.0, 0.5), (9, 0, 4.0, 4.0, 1.0)], "query_id int, qinst_no int, q1 double, q2 double, w double")
    index = pyramid.build(inst, m=2, levels=2, lookups=True)
    want = exact.select_topk(search.fuzzy_scores(inst, fuzzy), 4).collect()
    everyone = spark.createDataFrame([(i, o) for i in (7, 9) for o in [*range(40), 99]], "query_id long, object_id long")
    assert sorted(exact.refine_topk(everyone, index, fuzzy, 4).collect()) == sorted(want)
    with monkeypatch.context() as m:
        m.setattr(exact, "candidate_points", no_pairs)
        assert sorted(exact.refine_topk(everyone, index, fuzzy, 4).collect()) == sorted(want)

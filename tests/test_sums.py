"""Dominance sums against pairs of instances, and the queries that need them."""

import os
import random
import tracemalloc
from types import SimpleNamespace

import duckdb
import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__ as entry
from domrank import workloads as W
from domrank.operators import exact, pyramid, sums
from domrank.plans import search
from tests.test_ranking import as_dict, frame, world

SF = "/root/testdata/sf0.001"
#: Queries that must not form pairs of instances.
NAMES = ["edt_orders96_d3", "edt_brands_d2", "edt_customers_d2", "edt_parts_d5", "edt_sources_d2", "edt_suppliers_d3", "edt_ties_all", "edt_user_days_d3", "edt_users_d2", "edt_users_d3", "edt_weighted", "certain_topk", "edt_static", "edt_batch_queries", "bounds_violations", "answers_lost", "descent_answers_lost"]


@pytest.fixture
def small_bins(monkeypatch):
    """Many bins on a small table."""
    monkeypatch.setattr(sums, "BIN_ROWS", 12)
    monkeypatch.setattr(sums, "FEW", 4)


def no_pairs(*_):
    raise AssertionError("pairs of instances")


@pytest.mark.parametrize("d,values", [(1, 30), (2, 4), (2, 90), (3, 5), (3, 500)])
def test_sums_equal_pairs(spark, small_bins, monkeypatch, d, values):
    rng = random.Random(values + d)
    rows = [(rng.randrange(40), i, *[float(rng.choice([7, rng.randrange(values)])) for _ in range(d)], rng.random()) for i in range(300)]
    inst = frame(spark, [*rows, (99, 0, *[None] * d, 1.0)], d)
    q = W.query_frame(spark, [(3.0,) * d, (values / 2,) * d])
    want = as_dict(exact.pair_scores(inst, q))
    plans, plan = [], sums.plan
    monkeypatch.setattr(sums, "plan", lambda *a: plans.append(plan(*a)) or plans[-1])
    assert as_dict(exact.scores(inst, q)) == pytest.approx(want)
    assert all(not s.all() for p in plans for s in p.single[:1]) or values < 6
    some = {(0, 3), (1, 5), (1, 7)}
    got = as_dict(sums.scores(inst, q, spark.createDataFrame(sorted(some), "query_id int, object_id long")))
    assert {k for k in got if got[k]} <= some and got == pytest.approx({k: want[k] for k in got})


def test_a_bin_is_one_value_or_few_rows(small_bins):
    value = np.concatenate([np.full(5000, 3.0), np.random.default_rng(1).random(5000) * 10])
    fine = [sums._fine(np.quantile(value, np.arange(1, 512) / 512, method="lower").tolist())]
    counts = [np.bincount(np.searchsorted(fine[0][0], value, "right"), minlength=len(fine[0][1]))]
    made = sums.plan(fine, counts, 40)
    held = np.bincount(made.bins([value])[0], minlength=len(made.single[0]))
    assert held[made.single[0]].max() == 5000 and held[~made.single[0]].max() < 600 and len(held) < 90


@pytest.mark.parametrize("name", NAMES)
def test_no_pairs_and_equal_to_sql(spark, small_bins, monkeypatch, name):
    monkeypatch.setattr(exact, "_sides", no_pairs)
    con = duckdb.connect()
    for f in os.listdir(SF):
        if f.endswith(".parquet"):
            con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{SF}/{f}'")
    got = [tuple(r) for r in entry.queries()[name](spark, SF).collect()]
    want = con.execute(entry.oracle_sql()[name]).fetchall()
    assert [r[:-1] for r in sorted(got)] == [r[:-1] for r in sorted(want)]
    assert [float(r[-1]) for r in sorted(got)] == pytest.approx([float(r[-1]) for r in sorted(want)], abs=2e-6)


def test_searches_refine_many_candidates_by_sums(spark, monkeypatch):
    """Beyond ``VISITS`` points refinement doesn't visit the pyramid for each; precise and uncertain queries."""
    inst = frame(spark, world(5, 30), 2)
    index = pyramid.build(inst, m=2, levels=2)
    q = W.query_frame(spark, [(3.0, 3.0), (12.0, 5.0)])
    fuzzy = spark.createDataFrame([(0, i, float(x), float(y), w) for i, (x, y, w) in enumerate([(1, 9, 0.5), (6, 2, 0.25), (9, 9, 0.25)])], "query_id int, qinst_no int, q1 double, q2 double, w double")
    want, want_fuzzy = exact.nested_loop_topk(inst, q, 4).collect(), exact.select_topk(search.fuzzy_scores(inst, fuzzy), 4).collect()
    monkeypatch.setattr(exact, "VISITS", 0)
    monkeypatch.setattr(exact, "point_bounds", no_pairs)
    for run in (search.topk_scan, search.topk_descent, search.topk_grid):
        assert sorted(run(index, q, 4).collect()) == sorted(want), run.__name__
        assert sorted(run(index, fuzzy, 4).collect()) == sorted(want_fuzzy), run.__name__


def test_a_bin_takes_little_memory_for_each_row():
    """One large bin in five dimensions, as tasks hold them on large tables."""
    n, rng = 20_000, np.random.default_rng(5)
    layout = sums.Layout([np.arange(1, 6) - 0.5, np.zeros(0), np.arange(1, 4) - 0.5, np.zeros(0), np.zeros(0)], [np.ones(6, bool), np.zeros(1, bool), np.ones(4, bool), np.zeros(1, bool), np.zeros(1, bool)])
    y = [rng.integers(0, 6, n).astype(float), rng.random(n), rng.integers(0, 4, n).astype(float), rng.random(n), rng.integers(0, 50, n).astype(float)]
    t = pa.table({"query_id": np.zeros(n, np.int64), "object_id": np.arange(n), "p": np.ones(n), **{f"y{i}": v for i, v in enumerate(y, 1)}, "ask": np.ones(n, bool), "dim": np.ones(n, np.int32), "bin": np.zeros(n, np.int64)})
    tracemalloc.start()
    try:
        list(sums._in_bins(iter(t.to_batches()), SimpleNamespace(value={0: layout}), 5))
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak < 420 * n


def test_packed_bins_are_whole(monkeypatch):
    monkeypatch.setattr(sums, "TASK_ROWS", 5)
    key = np.array([3, 1, 3, 3, 2, 3, 3, 3, 1, 9, 9, 8])
    pieces = [list(x) for x in sums._packed(np.arange(100, 112), key)]
    assert sorted(sum(pieces, [])) == list(range(100, 112))
    assert [sorted(set(key[np.array(x) - 100])) for x in pieces] == [[1, 2], [3], [8, 9]]

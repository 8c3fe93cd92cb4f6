"""Queries over whole tables against plain Python on a small table."""

from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from domrank import core_queries, relational_queries
from domrank import workloads as W
from domrank.operators import exact


def test_windows_rank_every_user(spark, tmp_path):
    rows = [(i, u, f"2024-01-0{day} 03:00:00", v, f'{{"k": {k}}}') for i, (u, day, v, k) in enumerate([(3, 1, 90.0, 5), (3, 2, 70.0, 60), (45, 1, 36.0, 51), (45, 3, 34.0, 48), (99, 2, 40.0, 40), (7, 1, 10.0, 90), (7, 1, 500.0, 1)])]
    spark.createDataFrame(rows, "event_id long, user_id long, ts string, value double, props string").withColumn("ts", F.to_timestamp("ts")).write.parquet(f"{tmp_path}/events.parquet")
    inst, q = defaultdict(list), W.MAPPINGS["edt_users_d2"].q
    for _, u, _, v, p in rows:
        inst[u].append((abs(v - q[0]), abs(float(p[6:-1]) - q[1])))
    dom = lambda x, y: all(a <= b for a, b in zip(x, y)) and x != y
    score = {u: sum(dom(x, y) / len(xs) / len(ys) for o, ys in inst.items() if o != u for x in xs for y in ys) for u, xs in inst.items()}
    want = sorted(((round(s, 6), -u) for u, s in score.items()), reverse=True)[:3]
    windows = defaultdict(list)
    for r in relational_queries.Q["stream_window_topk"](spark, str(tmp_path)).collect():
        windows[r.window_start].append((r["rank"], round(r.score, 6), -r.object_id))
    assert [sorted(w) for w in windows.values()] == [[(i, *x) for i, x in enumerate(want, 1)]]
    assert want[0][1] == -45


@pytest.mark.parametrize("name", ["edt_suppliers_d3", "edt_parts_d5", "edt_weighted"])
def test_all_line_items_count(spark, tmp_path, name):
    li = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").where("l_orderkey % 4 = 0")
    li.write.parquet(f"{tmp_path}/lineitem.parquet")
    m = W.MAPPINGS[name]
    inst = W.instances(spark, str(tmp_path), m)
    assert inst.count() == li.count()
    want = exact.nested_loop_topk(inst, W.query_frame(spark, [m.q]), m.k).collect()
    got = core_queries.queries()[name](spark, str(tmp_path)).collect()
    assert sorted((r["rank"], r.object_id) for r in got) == sorted((r["rank"], r.object_id) for r in want)
    assert sorted(r.score for r in got) == pytest.approx(sorted(r.score for r in want), abs=2e-6)


def test_an_index_follows_its_files(spark, tmp_path):
    path = f"{tmp_path}/part.parquet"
    part = spark.read.parquet("/root/testdata/sf0.001/part.parquet")
    part.where("p_partkey % 2 = 0").write.parquet(path)
    half = W.mapped_index(spark, str(tmp_path), "edt_brands_d2")
    assert W.mapped_index(spark, str(tmp_path), "edt_brands_d2") is half
    part.write.mode("overwrite").parquet(path)
    assert W.mapped_index(spark, str(tmp_path), "edt_brands_d2").instances.count() == part.count()

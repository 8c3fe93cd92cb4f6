"""Queries with SQL oracles against DuckDB, and streams against batches."""

import math

import duckdb
import pytest
from pyspark.sql import functions as F

from domrank import core_queries, experiments, relational_queries
from domrank.sources import datagen
from domrank.streaming import windows as S

SF = "/root/testdata/sf0.001"
QUERIES = core_queries.queries() | relational_queries.Q
ORACLES = core_queries.oracle_sql() | relational_queries.ORACLE


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings".split():
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def norm(rows):
    return sorted(tuple("null" if v is None or (isinstance(v, float) and math.isnan(v)) else f"{v:.6g}" if isinstance(v, float) else str(v) for v in r) for r in rows)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_oracle(spark, duck, name):
    want = duck.sql(ORACLES[name])
    cols = sorted(want.columns)
    got = QUERIES[name](spark, SF)
    assert sorted(got.columns) == cols
    assert norm(tuple(r) for r in got.select(cols).collect()) == norm(want.project(", ".join(f'"{c}"' for c in cols)).fetchall())


def test_every_oracle_has_a_query():
    assert set(ORACLES) <= set(QUERIES) and not set(QUERIES) & set(experiments.QUERIES)


def test_stream_windows_equal_batch(spark):
    batch = {(r.key, r.window_start, r.n) for r in S.counts(spark.read.parquet(f"{SF}/events.parquet"), "user_id", "1 day").collect()}
    stream = {(r.key, r.window_start, r.n) for r in relational_queries.drain(spark, S.counts(relational_queries.event_stream(spark, SF, 3), "user_id", "1 day", late="1 hour")).collect()}
    assert stream and stream <= batch
    open_from = max(w for _, w, _ in batch)
    assert {x for x in batch if (open_from - x[1]).days > 1} <= stream


def test_stream_ranking_equals_batch(spark):
    attrs = [F.col("value"), relational_queries.k_of()]
    q = core_queries._q(spark)
    batch = S.score_window(S.as_instances(S.windowed(spark.read.parquet(f"{SF}/events.parquet"), "user_id", attrs, "7 days"), 2), q, 3)
    want = {tuple(r) for r in batch.collect()}
    got: list = []
    from domrank.sources import connectors

    objects = S.windowed(relational_queries.event_stream(spark, SF, 2), "user_id", attrs, "7 days")
    run = S.continuous(objects, q, 3, 2, lambda df, epoch: got.extend(tuple(r) for r in df.collect()))
    run.option("checkpointLocation", connectors.scratch(spark, "state")).trigger(availableNow=True).start().awaitTermination()
    assert got and set(got) <= want


def test_stream_deduplicates_and_keeps_sketches(spark):
    one = relational_queries.event_stream(spark, SF, 2)
    again = relational_queries.drain(spark, S.deduplicated(one.union(relational_queries.event_stream(spark, SF, 2))).select("event_id"))
    assert again.count() == 1000
    keyed = spark.range(100).select("id", F.col("id").cast("string").alias("key"), F.lit(1).alias("dim"), F.lit(0).alias("bin"), F.lit(0.5).alias("p"))
    assert S.sketch_stream(keyed).agg(F.sum("log_survive")).first()[0] == pytest.approx(100 * math.log(0.5))


def test_generated_families(spark):
    for name in datagen.FAMILIES:
        f = datagen.family(spark, SF, name, 1.0, 3.0, share=0.2, n=3)
        c = datagen.centers(spark, SF, name).withColumnRenamed("center_key", "object_id")
        far = f.join(c.select("object_id", *[F.col(f"a{i}").alias(f"c{i}") for i in (1, 2, 3)]), "object_id")
        dist = F.sqrt(sum((F.pow(F.col(f"a{i}") - F.col(f"c{i}"), 2) for i in (1, 2, 3)), F.lit(0.0)))
        row = far.agg(F.max(dist).alias("m"), F.count("*").alias("n")).first()
        assert row.n > 0 and row.m <= 3.0 + 1e-9
    assert datagen.query_points(datagen.centers(spark, SF, "sensor_uniform"), 7).count() == 7

"""Relational operators around the methods: scans, joins, aggregates, windows, sets, functions,
subqueries, extensions, streams and sinks, each with a DuckDB oracle where SQL can express it."""

from __future__ import annotations


import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import core_queries as C
from . import workloads as W
from .functions import sqlfunctions
from .functions.geometry import dominates_arrays
from .functions.hashing import md5_u32, uniform
from .operators import exact
from .operators.sketch import bin_number, fm_distinct
from .plans.storage import materialize
from .sources import connectors
from .streaming import windows as S

Q: dict = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None):
    """Register a function under its name, with its oracle."""

    def add(fn):
        Q[fn.__name__] = fn
        if sql:
            ORACLE[fn.__name__] = sql
        return fn

    return add


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def k_of(props: str = "props"):
    return F.get_json_object(props, "$.k").cast("double")


_EV = "SELECT event_id, user_id, value, CAST(json_extract(props, '$.k') AS DOUBLE) AS k FROM events"
_PTS = "SELECT p_partkey AS id, p_brand AS object_id, CAST(p_size AS DOUBLE) AS a1, p_retailprice AS a2 FROM part"


def points(s, d) -> DataFrame:
    return t(s, d, "part").select(F.col("p_partkey").alias("id"), F.col("p_brand").alias("object_id"), F.col("p_size").cast("double").alias("a1"), F.col("p_retailprice").alias("a2"))


def brand_scores(s, d) -> DataFrame:
    m = W.MAPPINGS["edt_brands_d2"]
    return exact.scores(W.instances(s, d, m), W.query_frame(s, [m.q])).select("object_id", F.round("score", 6).alias("score"))


_BRANDS = W.scores_sql(W.instances_sql(W.MAPPINGS["edt_brands_d2"]), 2, W.values_sql([W.MAPPINGS["edt_brands_d2"].q])) + ", b AS (SELECT object_id, round(score, 6) AS score FROM scored)"


@query("SELECT l_orderkey, l_quantity, l_extendedprice, l_discount FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1997-01-01'")
def scan_prune(s, d):
    ship = F.col("l_shipdate")
    return t(s, d, "lineitem").where((ship >= F.lit("1996-01-01").cast("timestamp_ntz")) & (ship < F.lit("1997-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_quantity", "l_extendedprice", "l_discount")


@query("SELECT c_custkey AS query_id, c_acctbal AS q1, CAST(c_nationkey AS DOUBLE) AS q2, format FROM customer, (VALUES ('csv'), ('json'), ('orc')) AS f(format)")
def csv_json_roundtrip(s, d):
    """Query points at all customers, written and read back in three formats."""
    q = t(s, d, "customer").select(F.col("c_custkey").alias("query_id"), F.col("c_acctbal").alias("q1"), F.col("c_nationkey").cast("double").alias("q2"))
    schema = "query_id long, q1 double, q2 double"
    out = []
    for fmt in ("csv", "json", "orc"):
        path = connectors.write(q, connectors.scratch(s, fmt), fmt)
        out.append(connectors.read(s, path, fmt, schema if fmt != "orc" else None).withColumn("format", F.lit(fmt)))
    return out[0].unionByName(out[1]).unionByName(out[2])


@query("SELECT event_id, round((value - (SELECT min(value) FROM events)) / ((SELECT max(value) FROM events) - (SELECT min(value) FROM events)) * 100, 6) AS scaled FROM events")
def project_scale(s, d):
    e = t(s, d, "events").select("event_id", "value")
    lim = e.agg(F.min("value").alias("lo"), F.max("value").alias("hi"))
    return e.crossJoin(F.broadcast(lim)).select("event_id", F.round((F.col("value") - F.col("lo")) / (F.col("hi") - F.col("lo")) * 100, 6).alias("scaled"))


@query("SELECT event_id, TRY_CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events WHERE value BETWEEN 10 AND 60 AND user_id IN (1, 2, 3, 5, 8, 13) AND event_type LIKE '%c%' AND user_id IS NOT DISTINCT FROM user_id")
def filter_predicates(s, d):
    e = t(s, d, "events").where(F.col("value").between(10, 60) & F.col("user_id").isin(1, 2, 3, 5, 8, 13) & F.col("event_type").like("%c%") & F.col("user_id").eqNullSafe(F.col("user_id")))
    return e.select("event_id", F.get_json_object("props", "$.k").try_cast("int").alias("k"))


@query("SELECT o_orderkey, c_custkey, n_name, o_totalprice, c_acctbal FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey")
def join_inner_attach(s, d):
    o, c, n = t(s, d, "orders"), t(s, d, "customer"), t(s, d, "nation")  # the optimizer broadcasts by size
    return o.join(c, o.o_custkey == c.c_custkey).join(n, c.c_nationkey == n.n_nationkey).select("o_orderkey", "c_custkey", "n_name", "o_totalprice", "c_acctbal")


@query(_BRANDS + ", p AS (SELECT DISTINCT p_brand AS object_id FROM part) SELECT p.object_id, coalesce(score, 0) AS score FROM p LEFT JOIN (SELECT * FROM b WHERE score > 6) USING (object_id)")
def join_left_zero(s, d):
    objects = t(s, d, "part").select(F.col("p_brand").alias("object_id")).distinct()
    return objects.join(brand_scores(s, d).where("score > 6"), "object_id", "left").na.fill(0, ["score"])


@query(_BRANDS + ", x AS (SELECT * FROM b WHERE score > 5), z AS (SELECT * FROM b WHERE score < 7) SELECT coalesce(x.object_id, z.object_id) AS object_id, x.score AS high, z.score AS low FROM x FULL JOIN z ON x.object_id = z.object_id")
def join_full_compare(s, d):
    b = materialize(brand_scores(s, d), "brands")
    return b.where("score > 5").withColumnRenamed("score", "high").join(b.where("score < 7").withColumnRenamed("score", "low"), "object_id", "full")


@query(_BRANDS + f" SELECT id FROM ({_PTS}) WHERE object_id IN (SELECT object_id FROM b WHERE score > 6)")
def join_semi_candidates(s, d):
    return points(s, d).join(brand_scores(s, d).where("score > 6"), "object_id", "left_semi").select("id")


@query(_BRANDS + f" SELECT id FROM ({_PTS}) WHERE object_id NOT IN (SELECT object_id FROM b WHERE score > 6)")
def join_anti_pruned(s, d):
    return points(s, d).join(brand_scores(s, d).where("score > 6"), "object_id", "left_anti").select("id")


@query(f"WITH y AS ({_PTS}) SELECT t.id, count(s.id) AS n FROM y t JOIN y s ON t.a1 <= s.a1 AND t.a2 <= s.a2 AND (t.a1 < s.a1 OR t.a2 < s.a2) GROUP BY 1")
def join_theta_dominance(s, d):
    x, y = points(s, d).repartition("id"), points(s, d).select(F.col("id").alias("other"), F.col("a1").alias("b1"), F.col("a2").alias("b2"))
    hit = (F.col("a1") <= F.col("b1")) & (F.col("a2") <= F.col("b2")) & ((F.col("a1") < F.col("b1")) | (F.col("a2") < F.col("b2")))
    return x.join(y, hit).groupBy("id").agg(F.count("other").alias("n"))


@query("SELECT e.event_id, g.g AS slab FROM events e JOIN range(8) g(g) ON value >= g * 30 AND value < g * 30 + 45")
def join_range_bins(s, d):
    slabs = s.range(8).select(F.col("id").alias("slab"), (F.col("id") * 30.0).alias("lo"), (F.col("id") * 30.0 + 45).alias("hi")).withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / 15), F.floor(F.col("hi") / 15))))
    e = t(s, d, "events").select("event_id", "value", F.floor(F.col("value") / 15).alias("bin"))
    return e.join(slabs, "bin").where((F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi"))).select("event_id", "slab")


_QT = "(SELECT event_id AS qid, ts AS qt, user_id AS quser FROM events)"


@query(f"SELECT q.qid, count(*) AS n FROM {_QT} q JOIN events e ON e.ts >= q.qt - INTERVAL 30 MINUTE AND e.ts <= q.qt + INTERVAL 30 MINUTE GROUP BY 1")
def join_interval_windows(s, d):
    e = t(s, d, "events").select(F.col("ts").cast("timestamp").alias("ts"), "event_id")
    hour = lambda c: F.floor(F.unix_seconds(c) / 3600)
    q = e.select(F.col("event_id").alias("qid"), F.col("ts").alias("qt")).withColumn("h", F.explode(F.sequence(hour(F.col("qt")) - 1, hour(F.col("qt")) + 1)))
    half = F.expr("INTERVAL 30 MINUTES")
    return e.withColumn("h", hour(F.col("ts"))).join(q, "h").where((F.col("ts") >= F.col("qt") - half) & (F.col("ts") <= F.col("qt") + half)).groupBy("qid").agg(F.count("*").alias("n"))


@query(f"SELECT q.qid, max_by(e.event_id, (e.ts, e.event_id)) AS last_event FROM {_QT} q JOIN events e ON e.user_id = q.quser AND e.ts < q.qt GROUP BY 1")
def join_asof_reading(s, d):
    """Each event's last earlier reading of its user: the last of its day by a window over the user's day,
    else that of the days before, so no task holds more than a user's day."""
    e = t(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    e = e.withColumn("day", F.floor(F.col("at") / 86_400_000_000))
    here = Window.partitionBy("user_id", "day").orderBy("at").rangeBetween(Window.unboundedPreceding, -1)
    days = e.groupBy("user_id", "day").agg(F.max(F.struct("at", "event_id")).alias("last"))
    before = Window.partitionBy("user_id").orderBy("day").rowsBetween(Window.unboundedPreceding, -1)
    days = days.select("user_id", "day", F.max("last").over(before).alias("earlier"))
    last = e.withColumn("same", F.max(F.struct("at", "event_id")).over(here)).join(days, ["user_id", "day"])
    return last.select(F.col("event_id").alias("qid"), F.coalesce("same", "earlier")["event_id"].alias("last_event")).where("last_event is not null")


@query(f"SELECT query_id, count(*) AS n, round(sum(abs(value - q1) + abs(k - q2)), 3) AS total FROM ({_EV}), {W.values_sql(C.BATCH)} GROUP BY 1")
def cross_query_batch(s, d):
    e = t(s, d, "events").select("value", k_of().alias("k"))
    j = e.crossJoin(F.broadcast(W.query_frame(s, C.BATCH)))
    return j.groupBy("query_id").agg(F.count("*").alias("n"), F.round(F.sum(F.abs(F.col("value") - F.col("q1")) + F.abs(F.col("k") - F.col("q2"))), 3).alias("total"))


@query("SELECT user_id AS object_id, min(value) AS lo1, max(value) AS hi1, count(*) AS n_inst, round(sum(1.0::DOUBLE / c), 6) AS agg FROM (SELECT *, count(*) OVER (PARTITION BY user_id) AS c FROM events) GROUP BY 1")
def agg_mass(s, d):
    u = W.instances(s, d, W.MAPPINGS["edt_users_d2"])
    return u.groupBy("object_id").agg(F.min("a1").alias("lo1"), F.max("a1").alias("hi1"), F.count("*").alias("n_inst"), F.round(F.sum("p"), 6).alias("agg"))


@query("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def agg_distinct(s, d):
    return t(s, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@query()
def agg_approx_distinct(s, d):
    e = t(s, d, "events")
    built_in = e.agg(F.approx_count_distinct("user_id").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("hll"), F.theta_sketch_estimate(F.theta_sketch_agg("user_id")).alias("theta"), F.countDistinct("user_id").alias("exact"))
    return built_in.crossJoin(fm_distinct(e, "user_id").withColumnRenamed("estimate", "fm"))


_BIN = "CAST(floor(value / 25) AS BIGINT)"


@query(f"SELECT coalesce(c2, -1) AS c2, coalesce(c1, -1) AS c1, coalesce(c0, -1) AS c0, CAST(count(*) AS BIGINT) AS n FROM (SELECT {_BIN} // 4 AS c2, {_BIN} // 2 AS c1, {_BIN} AS c0 FROM events) GROUP BY ROLLUP (c2, c1, c0)")
def agg_rollup_levels(s, d):
    b = F.floor(F.col("value") / 25).cast("long")
    return t(s, d, "events").select(F.floor(b / 4).alias("c2"), F.floor(b / 2).alias("c1"), b.alias("c0")).rollup("c2", "c1", "c0").agg(F.count("*").alias("n")).na.fill(-1)


@query("SELECT coalesce(event_type, 'all') AS event_type, coalesce(h, -1) AS h, CAST(grouping(event_type) * 2 + grouping(h) AS BIGINT) AS gid, count(*) AS n FROM (SELECT event_type, CAST(hour(ts) AS INTEGER) AS h FROM events) GROUP BY CUBE (event_type, h)")
def agg_cube_dims(s, d):
    return t(s, d, "events").select("event_type", F.hour("ts").alias("h")).cube("event_type", "h").agg(F.grouping_id().alias("gid"), F.count("*").alias("n")).na.fill("all").na.fill(-1)


@query(f"SELECT coalesce(b1, -1) AS b1, coalesce(b2, -1) AS b2, count(*) AS n FROM (SELECT {_BIN} AS b1, CAST(floor(k / 10) AS BIGINT) AS b2 FROM ({_EV})) GROUP BY GROUPING SETS ((b1), (b2))")
def agg_grouping_sets(s, d):
    e = t(s, d, "events").select(F.floor(F.col("value") / 25).alias("b1"), F.floor(k_of() / 10).alias("b2"))
    return e.groupingSets([["b1"], ["b2"]], "b1", "b2").agg(F.count("*").alias("n")).na.fill(-1)


@query("SELECT round(quantile_cont(value, 0.25), 6) AS q1, round(quantile_cont(value, 0.5), 6) AS q2, round(quantile_cont(value, 0.75), 6) AS q3 FROM events")
def agg_percentiles(s, d):
    return t(s, d, "events").agg(*[F.round(F.percentile("value", x), 6).alias(f"q{i}") for i, x in enumerate((0.25, 0.5, 0.75), 1)])


@query("SELECT event_type, round(CASE WHEN count(*) FILTER (p >= 1) > 0 THEN 0 ELSE exp(sum(CASE WHEN p < 1 THEN ln(1 - p) END)) END, 6) AS survive FROM (SELECT event_type, value / 200000 AS p FROM events) GROUP BY 1")
def agg_product_log(s, d):
    e = t(s, d, "events").select("event_type", (F.col("value") / 200000).alias("p"))
    return e.groupBy("event_type").agg(F.round(F.when(F.count_if(F.col("p") >= 1) > 0, 0.0).otherwise(F.exp(F.sum(F.when(F.col("p") < 1, F.log1p(-F.col("p")))))), 6).alias("survive"))


@query("SELECT object_id, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(row_number() OVER (ORDER BY n DESC, object_id) AS INTEGER) AS rn FROM (SELECT user_id AS object_id, count(*) AS n FROM events GROUP BY 1) WINDOW w AS (ORDER BY n DESC)")
def win_rank_ties(s, d):
    g = t(s, d, "events").groupBy(F.col("user_id").alias("object_id")).agg(F.count("*").alias("n"))
    w = Window.orderBy(F.desc("n"))  # one row per object of the report
    return g.select("object_id", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(Window.orderBy(F.desc("n"), "object_id")).alias("rn"))


@query("SELECT event_id, CAST(ntile(3) OVER (PARTITION BY user_id ORDER BY value, event_id) AS INTEGER) AS g FROM events")
def win_ntile_groups(s, d):
    return t(s, d, "events").select("event_id", F.ntile(3).over(Window.partitionBy("user_id").orderBy("value", "event_id")).alias("g"))


@query(f"SELECT b, CAST(sum(n) OVER (ORDER BY b ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM (SELECT {_BIN} AS b, count(*) AS n FROM events GROUP BY 1)")
def win_running_mass(s, d):
    g = t(s, d, "events").groupBy(F.floor(F.col("value") / 25).alias("b")).agg(F.count("*").alias("n"))  # one row per bin
    return g.select("b", F.sum("n").over(Window.orderBy("b").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))


@query("SELECT id, CAST(coalesce(count(*) OVER (PARTITION BY object_id ORDER BY a1 RANGE BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0) AS BIGINT) AS farther FROM (SELECT p_partkey AS id, p_brand AS object_id, p_size AS a1 FROM part)")
def win_range_strict(s, d):
    w = Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(1, Window.unboundedFollowing)
    return t(s, d, "part").select(F.col("p_partkey").alias("id"), F.count("*").over(w).alias("farther"))


@query("SELECT event_id, coalesce(round(value - lag(value) OVER w, 6), 0) AS change, coalesce(lead(event_id) OVER w, -1) AS following FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_readings(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(s, d, "events").select("event_id", F.coalesce(F.round(F.col("value") - F.lag("value").over(w), 6), F.lit(0.0)).alias("change"), F.coalesce(F.lead("event_id").over(w), F.lit(-1)).alias("following"))


@query("SELECT event_id, value FROM events ORDER BY value DESC, event_id LIMIT 20")
def topk_global(s, d):
    return t(s, d, "events").select("event_id", "value").orderBy(F.desc("value"), "event_id").limit(20)


@query("SELECT user_id, event_id, rn FROM (SELECT user_id, event_id, CAST(row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS INTEGER) AS rn FROM events) WHERE rn <= 3")
def topk_per_query(s, d):
    return t(s, d, "events").withColumn("rn", F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("value"), "event_id"))).where("rn <= 3").select("user_id", "event_id", "rn")


@query("SELECT p_partkey, r FROM (SELECT p_partkey, CAST(rank() OVER (PARTITION BY p_brand ORDER BY p_size DESC) AS INTEGER) AS r FROM part) WHERE r <= 2")
def topk_with_ties(s, d):
    return t(s, d, "part").withColumn("r", F.rank().over(Window.partitionBy("p_brand").orderBy(F.desc("p_size")))).where("r <= 2").select("p_partkey", "r")


@query("SELECT event_id FROM events ORDER BY value, event_id LIMIT 10 OFFSET 25")
def sort_offset(s, d):
    return t(s, d, "events").orderBy("value", "event_id").offset(25).limit(10).select("event_id")


@query("SELECT p_brand AS id FROM part WHERE p_size > 40 UNION ALL SELECT p_brand FROM part WHERE p_retailprice < 920")
def set_union_worlds(s, d):
    p = t(s, d, "part").select(F.col("p_brand").alias("id"), "p_size", "p_retailprice")
    return p.where("p_size > 40").select("id").unionByName(p.where("p_retailprice < 920").select("id"))


@query("SELECT p_brand AS id FROM part WHERE p_size > 40 INTERSECT ALL SELECT p_brand FROM part WHERE p_retailprice < 950")
def set_intersect_answers(s, d):
    p = t(s, d, "part").select(F.col("p_brand").alias("id"), "p_size", "p_retailprice")
    return p.where("p_size > 40").select("id").intersectAll(p.where("p_retailprice < 950").select("id"))


@query("SELECT p_brand AS id FROM part WHERE p_size > 40 EXCEPT ALL SELECT p_brand FROM part WHERE p_retailprice < 920")
def set_except_missed(s, d):
    p = t(s, d, "part").select(F.col("p_brand").alias("id"), "p_size", "p_retailprice")
    return p.where("p_size > 40").select("id").exceptAll(p.where("p_retailprice < 920").select("id"))


@query("SELECT event_id, round(sqrt(power(value - 35, 2) + 1), 6) AS dist, greatest(value, 50) AS g, least(value, 50) AS l, CAST(floor(least(greatest(value, 0), 499) / 50) AS INTEGER) AS bin FROM events")
def fn_math(s, d):
    v = F.col("value")
    return t(s, d, "events").select("event_id", F.round(F.sqrt(F.pow(v - 35, 2) + 1), 6).alias("dist"), F.greatest(v, F.lit(50.0)).alias("g"), F.least(v, F.lit(50.0)).alias("l"), bin_number(F.least(v, F.lit(499.0)), 0.0, 500.0, 10).alias("bin"))


@query("SELECT event_id, CAST('0x' || substr(md5(CAST(event_id AS VARCHAR) || ':7'), 1, 8) AS BIGINT) AS h, round(CAST('0x' || substr(md5(CAST(event_id AS VARCHAR) || ':7'), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE, 9) AS u FROM events")
def fn_hash_uniform(s, d):
    e = F.col("event_id")
    return t(s, d, "events").select("event_id", md5_u32(e, 7).alias("h"), F.round(uniform(e, 7), 9).alias("u"))


@query("SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, CAST(datediff('day', DATE '1995-01-01', o_orderdate) AS INTEGER) AS days FROM orders")
def fn_date(s, d):
    o = F.col("o_orderdate")
    return t(s, d, "orders").select("o_orderkey", F.year(o).alias("y"), F.trunc(o, "month").cast("string").alias("m"), F.datediff(o, F.lit("1995-01-01").cast("date")).alias("days"))


@query("SELECT doc_id, CAST(length(text) AS INTEGER) AS chars, CAST(len(string_split(text, ' ')) AS INTEGER) AS words, upper(substr(lang, 1, 1)) AS initial FROM documents")
def fn_string_features(s, d):
    return t(s, d, "documents").select("doc_id", F.length("text").alias("chars"), F.size(F.split("text", " ")).alias("words"), F.upper(F.substring("lang", 1, 1)).alias("initial"))


@query("SELECT a.vec_id, count(*) AS n FROM embeddings a JOIN embeddings b ON a.embedding[1] <= b.embedding[1] AND a.embedding[2] <= b.embedding[2] AND a.embedding[3] <= b.embedding[3] AND (a.embedding[1] < b.embedding[1] OR a.embedding[2] < b.embedding[2] OR a.embedding[3] < b.embedding[3]) GROUP BY 1")
def fn_array_dominance(s, d):
    e = t(s, d, "embeddings").select("vec_id", F.slice("embedding", 1, 3).cast("array<double>").alias("x"))
    return e.repartition("vec_id").join(e.select(F.col("x").alias("y")), dominates_arrays(F.col("x"), F.col("y"))).groupBy("vec_id").agg(F.count("*").alias("n"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json_attr(s, d):
    return t(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("SELECT attribute, CAST(lo AS DOUBLE) + 0.0::DOUBLE AS lo, CAST(hi AS DOUBLE) + 0.0::DOUBLE AS hi FROM (SELECT 'l_quantity' AS attribute, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem UNION ALL SELECT 'l_extendedprice', min(l_extendedprice), max(l_extendedprice) FROM lineitem UNION ALL SELECT 'l_discount', min(l_discount), max(l_discount) FROM lineitem)")
def fn_map_ranges(s, d):
    lim = t(s, d, "lineitem").agg(*[F.struct((F.min(c).cast("double") + F.lit(0.0)).alias("lo"), (F.max(c).cast("double") + F.lit(0.0)).alias("hi")).alias(c) for c in ("l_quantity", "l_extendedprice", "l_discount")])
    m = F.map_from_arrays(F.array(*[F.lit(c) for c in lim.columns]), F.array(*lim.columns))
    return lim.select(F.explode(m).alias("attribute", "domain")).select("attribute", "domain.lo", "domain.hi")


@query(f"WITH y AS ({_PTS}) SELECT id FROM y t WHERE NOT EXISTS (SELECT 1 FROM y s WHERE s.a1 <= t.a1 AND s.a2 <= t.a2 AND (s.a1 < t.a1 OR s.a2 < t.a2))")
def sub_exists_skyline(s, d):
    points(s, d).createOrReplaceTempView("domrank_points")
    return s.sql("SELECT id FROM domrank_points t WHERE NOT EXISTS (SELECT 1 FROM domrank_points s WHERE s.a1 <= t.a1 AND s.a2 <= t.a2 AND (s.a1 < t.a1 OR s.a2 < t.a2))")


@query(f"WITH y AS ({_PTS}) SELECT id FROM y WHERE a2 >= (SELECT min(a2) FROM (SELECT a2 FROM y ORDER BY a2 DESC LIMIT 10))")
def sub_scalar_threshold(s, d):
    points(s, d).createOrReplaceTempView("domrank_points")
    return s.sql("SELECT id FROM domrank_points WHERE a2 >= (SELECT min(a2) FROM (SELECT a2 FROM domrank_points ORDER BY a2 DESC LIMIT 10))")


@query("SELECT n_nationkey, c_custkey FROM (SELECT n_nationkey, c_custkey, row_number() OVER (PARTITION BY n_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM nation JOIN customer ON c_nationkey = n_nationkey) WHERE r <= 2")
def sub_lateral_topk(s, d):
    t(s, d, "nation").createOrReplaceTempView("domrank_nation")
    t(s, d, "customer").createOrReplaceTempView("domrank_customer")
    return s.sql("SELECT n_nationkey, c_custkey FROM domrank_nation, LATERAL (SELECT c_custkey FROM domrank_customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")


@query("SELECT user_id FROM (SELECT DISTINCT user_id FROM events) WHERE CAST('0x' || substr(md5(CAST(user_id AS VARCHAR) || ':s'), 1, 8) AS BIGINT) < 429496729")
def sample_hash(s, d):
    return t(s, d, "events").select("user_id").distinct().where(md5_u32(F.col("user_id"), "s") < 429496729)


@query(f"WITH y AS ({_PTS}) SELECT t.id, count(*) AS n FROM y t JOIN y s ON t.a1 <= s.a1 AND t.a2 <= s.a2 AND (t.a1 < s.a1 OR t.a2 < s.a2) GROUP BY 1")
def udf_sql_dominates(s, d):
    sqlfunctions.register(s)
    points(s, d).repartition("id").createOrReplaceTempView("domrank_points")
    return s.sql("SELECT t.id, count(*) AS n FROM domrank_points t JOIN domrank_points s ON dominates_2(t.a1, t.a2, s.a1, s.a2) GROUP BY t.id")


@query(_BRANDS + " SELECT CAST(row_number() OVER (ORDER BY score DESC, object_id) AS INTEGER) AS rank, object_id, score FROM b ORDER BY 1 LIMIT 5")
def udtf_topk(s, d):
    sqlfunctions.register(s)
    m = W.MAPPINGS["edt_brands_d2"]
    return sqlfunctions.sql_topk(s, W.instances(s, d, m), list(m.q), 5)


@query(f"WITH h AS (SELECT CAST(least(greatest(floor(value / (500.0 / 16)), 0), 15) AS INTEGER) AS b1, CAST(least(greatest(floor(k / (100.0 / 16)), 0), 15) AS INTEGER) AS b2, count(*) AS n FROM ({_EV}) GROUP BY 1, 2) SELECT x.b1, x.b2, CAST(sum(y.n) AS DOUBLE) AS beyond FROM h x JOIN h y ON y.b1 >= x.b1 AND y.b2 >= x.b2 GROUP BY 1, 2")
def udf_arrow_grid(s, d):
    h = t(s, d, "events").select(bin_number(F.col("value"), 0, 500, 16).alias("b1"), bin_number(k_of(), 0, 100, 16).alias("b2"))
    mass = np.zeros((16, 16))
    for r in h.groupBy("b1", "b2").count().collect():  # at most 256 rows
        mass[r.b1, r.b2] = r["count"]
    beyond = np.flip(np.flip(mass).cumsum(0).cumsum(1))
    look = sqlfunctions.grid_lookup(beyond)
    return h.distinct().select("b1", "b2", look(F.struct("b1", "b2")).alias("beyond"))


@query("SELECT user_id AS key, strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS window_start, strftime(time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S') AS window_end, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(s, d):
    return _printed(drain(s, S.counts(event_stream(s, d, 2), "user_id", "1 hour"), "complete"))


@query("SELECT user_id AS key, strftime(w, '%Y-%m-%d %H:%M:%S') AS window_start, strftime(w + INTERVAL 2 HOUR, '%Y-%m-%d %H:%M:%S') AS window_end, count(*) AS n FROM (SELECT user_id, unnest([time_bucket(INTERVAL 1 HOUR, ts), time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR]) AS w FROM events) GROUP BY ALL")
def stream_sliding(s, d):
    return _printed(drain(s, S.counts(event_stream(s, d, 2), "user_id", "2 hours", "1 hour"), "complete"))


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 3 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
i AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM g)
SELECT user_id AS key, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS window_start, strftime(max(ts) + INTERVAL 3 HOUR, '%Y-%m-%d %H:%M:%S') AS window_end, count(*) AS n FROM i GROUP BY user_id, sid""")
def stream_session(s, d):
    return _printed(drain(s, S.counts(event_stream(s, d, 2), "user_id", "3 hours", session=True), "complete"))


def _printed(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss") for c in ("window_start", "window_end")})


def event_stream(s: SparkSession, d: str, files: int = 1) -> DataFrame:
    """``events`` as a file stream."""
    path = connectors.scratch(s, "events")
    t(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).repartitionByRange(files, "ts").write.parquet(path)
    return s.readStream.schema(s.read.parquet(path).schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(s: SparkSession, df: DataFrame, mode: str = "append") -> DataFrame:
    """What a stream has written once its input is read: all it appended, or its last complete result."""
    out, work = connectors.scratch(s, "stream"), connectors.scratch(s, "stream-state")
    put = "overwrite" if mode == "complete" else "append"
    q = df.writeStream.outputMode(mode).foreachBatch(lambda b, i: b.write.mode(put).parquet(out)).option("checkpointLocation", work).trigger(availableNow=True).start()
    q.awaitTermination()
    return s.read.schema(df.schema).parquet(out)


@query()
def stream_late(s, d):
    """Closed windows of a stream: what the watermark has passed."""
    return drain(s, S.counts(event_stream(s, d, 4), "user_id", "1 day", late="1 hour"))


@query("SELECT event_id FROM events")
def stream_dedup(s, d):
    once = event_stream(s, d, 2)
    return drain(s, S.deduplicated(once.union(event_stream(s, d, 2)), late="400 days").select("event_id"))


_WEEK = "SELECT user_id AS object_id, time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS win, value AS a1, CAST(json_extract(props, '$.k') AS DOUBLE) AS a2 FROM events"


@query(f"""WITH i AS (SELECT *, 1.0::DOUBLE / count(*) OVER (PARTITION BY object_id, win) AS p, abs(a1 - 35) AS y1, abs(a2 - 50) AS y2 FROM ({_WEEK})),
pairs AS (SELECT t.win, t.object_id, sum(t.p * s.p) AS s FROM i t JOIN i s ON t.win = s.win AND t.object_id <> s.object_id AND {W.dominance_sql(2)} GROUP BY 1, 2),
scored AS (SELECT o.win, o.object_id, round(coalesce(s, 0), 6) AS score FROM (SELECT DISTINCT win, object_id FROM i) o LEFT JOIN pairs USING (win, object_id))
SELECT * FROM (SELECT strftime(win, '%Y-%m-%d') AS window_start, 0 AS query_id, CAST(row_number() OVER (PARTITION BY win ORDER BY score DESC, object_id) AS INTEGER) AS rank, object_id, score FROM scored) WHERE rank <= 3""")
def stream_window_topk(s, d):
    m = W.MAPPINGS["edt_users_d2"]
    objects = S.windowed(t(s, d, "events"), "user_id", [F.col("value"), k_of()], "7 days")
    top = S.score_window(S.as_instances(objects, 2), W.query_frame(s, [m.q]), 3)
    return top.withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd"))


@query()
def stream_last_readings(s, d):
    """Each user's last readings as instances, by arbitrary state over the stream."""
    e = event_stream(s, d, 2).select(F.col("user_id").alias("key"), "ts", "value")
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = s.conf.get(provider)
    s.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")  # arbitrary state needs it
    try:
        return drain(s, S.last_readings(e), "update")
    finally:
        s.conf.set(provider, before)


@query("SELECT CAST(1 AS INTEGER) AS dim, CAST(floor(value / 25) AS INTEGER) AS bin, round(sum(ln(0.5::DOUBLE)), 6) AS log_survive FROM events GROUP BY 2")
def stream_sketch(s, d):
    """Sketch sums kept by a stream, each event a certain half."""
    e = event_stream(s, d, 2).select(F.col("event_id").cast("string").alias("key"), F.lit(1).alias("dim"), F.floor(F.col("value") / 25).cast("int").alias("bin"), F.lit(0.5).alias("p"))
    return drain(s, S.sketch_stream(e), "complete").groupBy("dim", "bin").agg(F.round(F.sum("log_survive"), 6).alias("log_survive"))


@query()
def sink_partitioned_index(s, d):
    ix = W.mapped_index(s, d, "edt_users_d2")
    back = connectors.load_index(s, connectors.save_index(ix, connectors.scratch(s, "index")))
    return back.cells(2).select("cell", "n_groups", F.round("agg", 6).alias("agg"))


@query("SELECT s_suppkey AS object_id, CAST(4 AS BIGINT) AS n, 1.0::DOUBLE AS mass FROM supplier")
def source_regions(s, d):
    """A region of the data source for each supplier, by its number."""
    numbered = materialize(t(s, d, "supplier").select(F.col("s_suppkey").alias("key"), (F.row_number().over(Window.orderBy("s_suppkey")) - 1).cast("long").alias("object_id")), "numbered")
    connectors.register(s)
    r = s.read.format("uncertain_regions").options(objects=numbered.count(), instances=4, dims=2, skew=5).load()
    found = r.groupBy("object_id").agg(F.count("*").alias("n"), F.round(F.sum("p"), 6).alias("mass"))
    return numbered.join(found, "object_id").select(F.col("key").alias("object_id"), "n", "mass")

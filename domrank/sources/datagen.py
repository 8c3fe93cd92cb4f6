"""Generated uncertain objects around the rows of the given tables, from hashed uniforms."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.geometry import cols
from ..functions.hashing import md5_u32, uniform

DOMAIN = 100.0
FAMILIES = ("sensor_uniform", "sensor_gauss", "uniform_uniform", "uniform_gauss", "skewed_uniform", "skewed_gauss")


def _scaled(df: DataFrame, exprs: list[Column], key: Column) -> DataFrame:
    """center_id, a1..ad scaled to [0, DOMAIN] by the table's extremes."""
    raw = df.select(key.cast("string").alias("center_key"), *[e.cast("double").alias(f"r{i}") for i, e in enumerate(exprs, 1)]).dropna()
    lims = raw.agg(*[f(f"r{i}").alias(f"{n}{i}") for i in range(1, len(exprs) + 1) for n, f in (("mn", F.min), ("mx", F.max))])
    both = raw.crossJoin(F.broadcast(lims))
    span = lambda i: F.when(F.col(f"mx{i}") > F.col(f"mn{i}"), F.col(f"mx{i}") - F.col(f"mn{i}")).otherwise(1.0)
    return both.select("center_key", *[((F.col(f"r{i}") - F.col(f"mn{i}")) / span(i) * DOMAIN).alias(f"a{i}") for i in range(1, len(exprs) + 1)])


def second_of_day() -> Column:
    return (F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")).cast("double")


def centers(spark: SparkSession, sf_dir: str, family: str, d: int = 3) -> DataFrame:
    """center_key, a1..ad of a family: sensor readings, near-uniform rows, or skewed keys."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    if family.startswith("sensor"):
        k = F.get_json_object("props", "$.k").cast("double")
        return _scaled(read("events"), [F.col("value"), k, second_of_day(), F.col("user_id"), F.length("event_type")][:d], F.col("event_id"))
    if family.startswith("uniform"):
        li = read("lineitem").repartition("l_orderkey").withColumn("rid", F.xxhash64("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_shipdate"))
        attrs = [F.col("l_quantity"), F.col("l_extendedprice"), F.datediff(F.col("l_shipdate"), F.lit("1990-01-01").cast("date")), F.col("l_discount"), F.col("l_tax")]
        return _scaled(li.dropDuplicates(["rid"]), attrs[:d], F.col("rid"))
    part = read("part").select(F.col("p_partkey").cast("string").alias("center_key"))
    return part.select("center_key", *[(DOMAIN * F.pow(uniform(F.col("center_key"), f"skew{i}"), 5)).alias(f"a{i}") for i in range(1, d + 1)])


def radius(family: str, rmin: float, rmax: float, key: Column) -> Column:
    """Region radius: uniform in its range, or normal about the middle with variance a fifth of the
    range, clipped to it."""
    if family.endswith("gauss"):
        z = F.sqrt(-2 * F.log(F.greatest(uniform(key, "n1"), F.lit(1e-12)))) * F.cos(2 * math.pi * uniform(key, "n2"))
        return F.greatest(F.lit(rmin), F.least(F.lit(rmax), (rmin + rmax) / 2 + math.sqrt((rmax - rmin) / 5) * z))
    return F.lit(rmin) + (rmax - rmin) * uniform(key, "r")


def sample_region(center: DataFrame, radius_of: Column, n: int = 6) -> DataFrame:
    """Instances (object_id, inst_no, a1..ad, p) uniform in a ball of each centre's radius."""
    d = sum(c[:1] == "a" and c[1:].isdigit() for c in center.columns)
    rows = center.withColumn("radius", radius_of).withColumn("inst_no", F.explode(F.sequence(F.lit(1), F.lit(n))))
    key = F.concat_ws("/", "center_key", "inst_no")
    for i in range(1, d + 1):
        z = F.sqrt(-2 * F.log(F.greatest(uniform(key, f"g{i}"), F.lit(1e-12)))) * F.cos(2 * math.pi * uniform(key, f"h{i}"))
        rows = rows.withColumn(f"g{i}", z)
    norm = F.sqrt(sum((F.col(f"g{i}") * F.col(f"g{i}") for i in range(1, d + 1)), F.lit(0.0)))
    r = F.col("radius") * F.pow(uniform(key, "u"), 1.0 / d)
    return rows.select(F.col("center_key").alias("object_id"), "inst_no", *[(F.col(f"a{i}") + r * F.col(f"g{i}") / norm).alias(f"a{i}") for i in range(1, d + 1)], F.lit(1.0 / n).alias("p"))


def family(spark: SparkSession, sf_dir: str, name: str, rmin: float = 0.0, rmax: float = 3.0, d: int = 3, n: int = 6, share: float = 1.0) -> DataFrame:
    """Instances of one of the six experiment families; ``share`` keeps that part of the centres, by hash."""
    c = centers(spark, sf_dir, name, d)
    if share < 1:
        c = c.where(md5_u32(F.col("center_key"), "share") < int(share * 2**32))
    return sample_region(c, radius(name, rmin, rmax, F.col("center_key")), n)


def query_points(center: DataFrame, n: int = 100, salt: str = "query") -> DataFrame:
    """query_id, q1..qd: the ``n`` centres of smallest hash, so distributed like the centres."""
    d = sum(c[:1] == "a" and c[1:].isdigit() for c in center.columns)
    top = center.select(md5_u32(F.col("center_key"), salt).alias("h"), "center_key", *cols("a", d)).orderBy("h", "center_key").limit(n)
    order = Window.orderBy("h", "center_key")  # over n rows
    return top.select((F.row_number().over(order) - 1).alias("query_id"), *[F.col(f"a{i}").alias(f"q{i}") for i in range(1, d + 1)])

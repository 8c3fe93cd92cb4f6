"""Probabilistic FM sketches of the mass in attribute bins, kept as ordinary sums.

A sketch has a row of cells; an identifier falls in cell i with probability 2^-i (the last cell takes
the rest) and a cell's value is one minus the product of (1 - p) over what fell in it. The engine
stores the sum of ln(1 - p) and the number of certain entries, so that building is one aggregate and
merging is addition; ranges of bins are differences of running sums.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import md5_u32

CELLS = 20


def position(key: Column, hash_no: Column, cells: int = CELLS, hasher: str = "xxhash64") -> Column:
    """Cell of an identifier under one of a family of hash functions: one more than the leading zeros."""
    if hasher == "md5":
        h = md5_u32(key, hash_no)
        zeros = F.when(h == 0, 32).otherwise(32 - F.length(F.bin(h)))
    else:
        h = F.xxhash64(key, hash_no)
        zeros = F.when(h == 0, 64).otherwise(64 - F.length(F.bin(h)))
    return F.least(zeros + 1, F.lit(cells)).cast("int")


def bins(df: DataFrame, d: int, n: int, domain: list[tuple[float, float]], point: str = "a") -> DataFrame:
    """``df`` exploded to a row per dimension with its equal-width bin (dim, bin)."""
    each = [F.struct(F.lit(i).alias("dim"), bin_number(F.col(f"{point}{i}"), *domain[i - 1], n).alias("bin")) for i in range(1, d + 1)]
    return df.withColumn("at", F.explode(F.array(*each))).select("*", "at.dim", "at.bin").drop("at")


def bin_number(x: Column, lo: float, hi: float, n: int) -> Column:
    width = (hi - lo) / n or 1.0
    return F.least(F.greatest(F.floor((x - lo) / width), F.lit(0)), F.lit(n - 1)).cast("int")


def build(df: DataFrame, key: Column, p: Column, by: list[str], cells: int = CELLS, hashes: int = 1, hasher: str = "xxhash64") -> DataFrame:
    """Sketch rows (by..., hash_no, cell, log_survive, n_certain) of ids with probabilities."""
    rows = df.select(*by, key.cast("string").alias("key"), p.alias("p"), F.explode(F.sequence(F.lit(0), F.lit(hashes - 1))).alias("hash_no"))
    placed = rows.select(*by, "hash_no", position(F.col("key"), F.col("hash_no"), cells, hasher).alias("cell"), "p")
    return placed.groupBy(*by, "hash_no", "cell").agg(F.coalesce(F.sum(F.when(F.col("p") < 1, F.log1p(-F.col("p")))), F.lit(0.0)).alias("log_survive"), F.count_if(F.col("p") >= 1).alias("n_certain"))


def merge(sketches: DataFrame, by: list[str]) -> DataFrame:
    """Sketches with the rest of their keys merged away: right for disjoint ids, and not idempotent."""
    return sketches.groupBy(*by, "hash_no", "cell").agg(F.sum("log_survive").alias("log_survive"), F.sum("n_certain").alias("n_certain"))


def values(sketches: DataFrame) -> DataFrame:
    """The cells' probability values in place of their sums."""
    value = F.when(F.col("n_certain") > 0, 1.0).otherwise(1 - F.exp("log_survive"))
    return sketches.withColumn("value", value).drop("log_survive", "n_certain")


def estimate_array(log_survive: Column, n_certain: Column) -> Column:
    """Expected count from arrays over cells 1..M: the mean of 2 to the highest occupied cell."""
    cells = F.zip_with(log_survive, n_certain, lambda s, c: F.struct(F.when(c > 0, 1.0).otherwise(1 - F.exp(s)).alias("v")))
    numbered = F.transform(cells, lambda x, i: F.struct(x["v"].alias("v"), F.pow(F.lit(2.0), i + 1).alias("w")))
    start = F.struct(F.lit(0.0).alias("total"), F.lit(1.0).alias("free"))
    step = lambda acc, x: F.struct((acc["total"] + x["w"] * x["v"] * acc["free"]).alias("total"), (acc["free"] * (1 - x["v"])).alias("free"))
    return F.aggregate(F.reverse(numbered), start, step)["total"]


def dense(sketches: DataFrame, by: list[str], cells: int = CELLS) -> DataFrame:
    """by..., hash_no, ls, nc: each sketch as arrays over its cells."""
    at = lambda c, v: F.coalesce(F.sum(F.when(F.col("cell") == c, F.col(v))), F.lit(0).cast("double"))
    return sketches.groupBy(*by, "hash_no").agg(F.array(*[at(c, "log_survive") for c in range(1, cells + 1)]).alias("ls"), F.array(*[at(c, "n_certain") for c in range(1, cells + 1)]).alias("nc"))


def estimate(sketches: DataFrame, by: list[str], cells: int = CELLS) -> DataFrame:
    """by..., estimate: the median over hash functions."""
    e = dense(sketches, by, cells).withColumn("e", estimate_array(F.col("ls"), F.col("nc")))
    return e.groupBy(*by).agg(F.median("e").alias("estimate")) if by else e.agg(F.median("e").alias("estimate"))


def fm_distinct(df: DataFrame, column: str, cells: int = 32, hashes: int = 32) -> DataFrame:
    """Distinct count by the same sketch with certain ids; one row, ``estimate``."""
    return estimate(build(df.select(column).where(F.col(column).isNotNull()), F.col(column), F.lit(1.0), [], cells, hashes), [], cells)


def add_arrays(x: Column, y: Column, sign: int = 1) -> Column:
    return F.zip_with(x, y, lambda a, b: a + sign * b)


def cumulative(sketches: DataFrame, d: int, n: int, cells: int = CELLS) -> DataFrame:
    """dim, hash_no, bin, ls, nc: sums over bins up to each, with zeros for bin -1; d·n·hashes rows."""
    keys = sketches.select("hash_no").distinct()
    spark = sketches.sparkSession
    all_bins = reduce(DataFrame.unionByName, [spark.range(-1, n).select(F.lit(i).alias("dim"), F.col("id").cast("int").alias("bin")) for i in range(1, d + 1)])
    grid = all_bins.crossJoin(keys).crossJoin(spark.range(1, cells + 1).select(F.col("id").cast("int").alias("cell")))
    full = grid.join(sketches, ["dim", "bin", "hash_no", "cell"], "left").na.fill(0, ["log_survive", "n_certain"])
    run = Window.partitionBy("dim", "hash_no", "cell").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    summed = full.select("dim", "hash_no", "bin", "cell", F.sum("log_survive").over(run).alias("log_survive"), F.sum("n_certain").over(run).alias("n_certain"))
    return dense(summed, ["dim", "bin"], cells)

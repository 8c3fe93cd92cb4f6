"""Groups of an object's instances: equal-size runs along a Morton curve, or halves of its box."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import cols
from .model import dimensions

#: Bits per dimension of the Morton key.
BITS = 8


def page_capacity(d: int, page_bytes: int = 4096) -> int:
    """Instances that fit a page: d coordinates, a probability and an identifier of 8 bytes each."""
    return page_bytes // (8 * d + 16)


def morton_sql(names: list[str], bits: int = BITS) -> str:
    """SQL (Spark and DuckDB alike) that interleaves the bits of integer columns."""
    d = len(names)
    return " + ".join(f"(floor({n} / {float(1 << j)}) % 2) * {float(1 << (j * d + i))}" for j in range(bits) for i, n in enumerate(names))


def make_groups(instances: DataFrame, m: int | Column | None = None, method: str = "data", page_bytes: int = 4096) -> DataFrame:
    """``instances`` with ``group_no`` (from 1). ``m`` groups for each object, or as many as its pages.

    ``data``: equal-size runs of instances in Morton order of their place in the object's box.
    ``space``: the object's box halved in its first dimensions, up to ``m`` parts.
    """
    d = dimensions(instances)
    own = Window.partitionBy("object_id")
    if m is None:
        count = F.ceil(F.count("*").over(own) / page_capacity(d, page_bytes)).cast("int")
    else:
        count = m if isinstance(m, Column) else F.lit(m)
    lows = [F.min(c).over(own) for c in cols("a", d)]
    spans = [F.max(c).over(own) - F.min(c).over(own) for c in cols("a", d)]
    cells = instances
    scale = (1 << BITS) if method == "data" else 2
    for i, (lo, span) in enumerate(zip(lows, spans), 1):
        cells = cells.withColumn(f"_b{i}", F.when(span > 0, F.least(F.floor((F.col(f"a{i}") - lo) / span * scale), F.lit(scale - 1))).otherwise(0).cast("double"))
    if method == "space":
        parts = 1 if not isinstance(m, int) else m
        use = min(d, max(0, parts.bit_length() - 1))
        number = F.lit(1) if not use else sum((F.col(f"_b{i + 1}") * (1 << i) for i in range(use)), F.lit(1.0))
        return cells.withColumn("group_no", number.cast("int")).drop(*cols("_b", d))
    cells = cells.withColumn("_m", count).withColumn("_z", F.expr(morton_sql(cols("_b", d))))
    rank = F.row_number().over(own.orderBy("_z", *cols("a", d), "inst_no")) - 1
    number = F.floor(rank * F.col("_m") / F.count("*").over(own)) + 1
    return cells.withColumn("group_no", number.cast("int")).drop("_m", "_z", *cols("_b", d))


def boxes(grouped: DataFrame) -> DataFrame:
    """object_id, group_no, lo*, hi*, agg (probability mass), n_inst."""
    d = dimensions(grouped)
    return grouped.groupBy("object_id", "group_no").agg(*[F.min(f"a{i}").alias(f"lo{i}") for i in range(1, d + 1)], *[F.max(f"a{i}").alias(f"hi{i}") for i in range(1, d + 1)], F.sum("p").alias("agg"), F.count("*").alias("n_inst"))

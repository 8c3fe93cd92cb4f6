"""The aggregate pyramid: levels of cells over groups, with summed masses and bounding boxes, in
place of an aggregate R-tree; and the cumulative mass grid."""

from __future__ import annotations

import json
import math
from dataclasses import dataclass
from functools import cached_property, reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import cols
from ..plans.storage import materialize, spread
from . import tables, visit
from .grouping import boxes, make_groups, page_capacity
from .model import dimensions

#: Cells of a level up to which the level is broadcast (about 100 bytes each).
BROADCAST_CELLS = 250_000
#: Instances of a cell that are compared with points in one step.
PAGE_ROWS = 100


@dataclass
class Index:
    """Instances and groups with their leaf cell, and the cells of all levels."""

    d: int
    levels: int
    instances: DataFrame
    groups: DataFrame
    pyramid: DataFrame
    #: Whether searches bound by lookups in tables of cumulative masses, not by visits of the pyramid.
    lookups: bool = False
    #: Whether the scan search drops far objects by tables first and visits the pyramid for the others.
    screens: bool = False

    def cells(self, level: int) -> DataFrame:
        return self.pyramid.where(F.col("level") == level).drop("level")

    @cached_property
    def sizes(self) -> dict[int, int]:
        """Number of cells of each level."""
        return {r.level: r["count"] for r in self.pyramid.groupBy("level").count().collect()}  # a row per level

    @property
    def upper(self) -> int:
        """The last level that is held as arrays: the deepest of those of bounded size."""
        return max(v for v in self.sizes if all(self.sizes[u] <= BROADCAST_CELLS for u in self.sizes if u <= v))

    @cached_property
    def page_level(self) -> int:
        """The deepest level held as arrays whose cells hold ``PAGE_ROWS`` instances on average: fewer are
        not worth a step of their own when instances are compared."""
        return max((v for v in range(1, self.upper + 1) if self.n_instances >= PAGE_ROWS * self.sizes[v]), default=min(1, self.upper))

    @cached_property
    def n_instances(self) -> int:
        return self.instances.count()

    @cached_property
    def n_boxes(self) -> tuple[int, int]:
        """Numbers of groups and of their objects."""
        row = self.groups.agg(F.count("*"), F.count_distinct("object_id")).first()
        return row[0], row[1]

    @property
    def page_rows(self) -> float:
        """Instances of a cell of that level, on average."""
        return self.n_instances / self.sizes[self.page_level]

    @cached_property
    def arrays(self):
        """Broadcast arrays of the levels of bounded size."""
        table = self.pyramid.where(F.col("level") <= self.upper).toArrow()  # at most some BROADCAST_CELLS rows
        return self.pyramid.sparkSession.sparkContext.broadcast(visit.arrays(table, self.d, self.upper))

    @cached_property
    def table(self):
        """The broadcast tables of cumulative masses."""
        return self.pyramid.sparkSession.sparkContext.broadcast(tables.make(self))

    def broadcast(self, level: int, df: DataFrame) -> DataFrame:
        """``df``, a selection of the cells of a level, with a broadcast hint where the level is small."""
        return F.broadcast(df) if self.sizes.get(level, 0) <= BROADCAST_CELLS else df

    @property
    def n_objects(self) -> int:
        return self.cells(0).agg(F.sum("whole_objects")).first()[0] or 0


def split_points(groups: DataFrame, d: int, levels: int, split: str = "quantile") -> list[list[float]]:
    """Inner borders of the 2^levels bins in each dimension; a bounded number of values."""
    n = 1 << levels
    mid = lambda i: (F.col(f"lo{i}") + F.col(f"hi{i}")) / 2
    if split == "grid":
        row = groups.agg(*[x for i in range(1, d + 1) for x in (F.min(f"lo{i}"), F.max(f"hi{i}"))]).first()
        return [[] if row[2 * i] is None else [row[2 * i] + (row[2 * i + 1] - row[2 * i]) * j / n for j in range(1, n)] for i in range(d)]
    shares = [j / n for j in range(1, n)]
    row = groups.agg(*[F.percentile_approx(mid(i), shares, 2000) for i in range(1, d + 1)]).first()
    return [list(x or []) for x in row]


def with_bins(df: DataFrame, xs: list[Column], borders: list[list[float]], levels: int) -> DataFrame:
    """``df`` with the number of borders at or below each x as columns _bin1, _bin2, ...: binary searches
    over the borders, one comparison for each level."""
    if any(len(b) < (1 << levels) - 1 for b in borders):  # an empty table
        return df.withColumns({f"_bin{i}": F.lit(0).cast("long") for i in range(1, len(xs) + 1)})

    def tree(border: list[float]) -> Column:
        """The borders in the order in which a binary search meets them."""
        out = [0.0] * len(border)

        def place(node: int, lo: int, hi: int) -> None:
            if lo < hi:
                mid = (lo + hi) // 2
                out[node] = border[mid]
                place(2 * node + 1, lo, mid)
                place(2 * node + 2, mid + 1, hi)

        place(0, 0, len(border))
        return F.from_json(F.lit(json.dumps([float(x) for x in out])), "array<double>")

    dims = range(1, len(xs) + 1)
    df = df.withColumns({f"_x{i}": x for i, x in zip(dims, xs)} | {f"_t{i}": tree(b) for i, b in zip(dims, borders)} | {f"_bin{i}": F.lit(0) for i in dims})
    for _ in range(levels):
        df = df.withColumns({f"_bin{i}": 2 * F.col(f"_bin{i}") + 1 + (F.col(f"_x{i}") >= F.col(f"_t{i}")[F.col(f"_bin{i}")]).cast("int") for i in dims})
    return df.withColumns({f"_bin{i}": (F.col(f"_bin{i}") - F.lit((1 << levels) - 1)).cast("long") for i in dims}).drop(*[f"_{n}{i}" for i in dims for n in "xt"])


def interleave(bins: list[Column], bits: int) -> Column:
    """Morton number of bins, so that a parent cell is the number without its last d bits."""
    d = len(bins)
    return reduce(lambda a, b: a.bitwiseOR(b), [F.shiftleft(F.shiftright(x, j).bitwiseAND(F.lit(1)), j * d + i) for j in range(bits) for i, x in enumerate(bins)], F.lit(0).cast("long"))


def _bounding(d: int) -> list[Column]:
    return [f(f"{n}{i}").alias(f"{n}{i}") for i in range(1, d + 1) for f, n in ((F.min, "lo"), (F.max, "hi"))]


def levels_for(n: int, d: int, page_bytes: int = 4096) -> int:
    """Levels at which a leaf cell holds about a page of instances; the leaves grow with the data."""
    pages = n / page_capacity(d, page_bytes)
    return min(62 // d, max(1, math.ceil(math.log2(max(pages, 1)) / d)))


def build(instances: DataFrame, m: int | None = 3, method: str = "data", levels: int | None = None, split: str = "quantile", page_bytes: int = 4096, lookups: bool = False, screens: bool = False) -> Index:
    """Group, cut into cells and sum up, level by level; every table is written to shared storage.

    ``m`` groups for each object, or with None as many as its pages. A leaf holds about a page of
    instances, and each level halves every dimension.
    """
    d = dimensions(instances)
    grouped = materialize(make_groups(instances, m, method, page_bytes), "grouped")
    levels = levels or levels_for(grouped.count(), d, page_bytes)
    groups = boxes(grouped)
    borders = split_points(groups, d, levels, split)
    groups = with_bins(groups, [(F.col(f"lo{i}") + F.col(f"hi{i}")) / 2 for i in range(1, d + 1)], borders, levels)
    cell = interleave([F.col(f"_bin{i}") for i in range(1, d + 1)], levels)
    groups = materialize(groups.withColumn("cell", cell).drop(*[f"_bin{i}" for i in range(1, d + 1)]), "groups")
    placed = grouped.join(groups.select("object_id", "group_no", "cell"), ["object_id", "group_no"])
    placed = materialize(placed.repartitionByRange(spread(placed), "cell").sortWithinPartitions("cell"), "instances")
    leaf = materialize(groups.groupBy("cell").agg(*_bounding(d), F.sum("agg").alias("agg"), F.count("*").alias("n_groups")), "leaves")
    spans = groups.groupBy("object_id").agg(F.min("cell").alias("first"), F.max("cell").alias("last"), F.sum("agg").alias("mass"))
    ends = materialize(spans.groupBy("first", "last").agg(F.count_if(F.col("mass") >= 1 - 1e-9).alias("objects")), "spans")
    parts = []
    for level in range(levels, -1, -1):
        up = (levels - level) * d
        at = leaf.withColumn("cell", F.shiftright("cell", up)).groupBy("cell").agg(*_bounding(d), F.sum("agg").alias("agg"), F.sum("n_groups").alias("n_groups"))
        whole = ends.where(F.shiftright("first", up) == F.shiftright("last", up)).groupBy(F.shiftright("first", up).alias("cell")).agg(F.sum("objects").alias("whole_objects"))
        parts.append(at.join(whole, "cell", "left").select(F.lit(level).alias("level"), "cell", F.shiftright("cell", d).alias("parent_cell"), *[f"{n}{i}" for i in range(1, d + 1) for n in ("lo", "hi")], "agg", "n_groups", F.coalesce("whole_objects", F.lit(0)).alias("whole_objects")))
    all_levels = reduce(DataFrame.unionByName, parts)
    return Index(d, levels, placed, groups, materialize(all_levels.hint("rebalance", "level"), "pyramid", ["level"]).select(*all_levels.columns), lookups, screens)


def prefix_grid(index: Index, bins: int) -> tuple[DataFrame, list[tuple[float, float]]]:
    """Oriented cumulative masses of a grid of ``bins``^d cells and the domain of each dimension.

    For each choice of directions the row (side, b1..bd) holds the mass of all instances whose bin is
    at or beyond b in every dimension, in that direction. Its size does not follow the data.
    """
    d = index.d
    row = index.cells(0).first()
    domain = [(row[f"lo{i}"], row[f"hi{i}"]) for i in range(1, d + 1)] if row else [(0.0, 0.0)] * d
    number = [grid_bin(F.col(f"a{i}"), *domain[i - 1], bins).alias(f"b{i}") for i in range(1, d + 1)]
    mass = index.instances.select(*number, "p").groupBy(*cols("b", d)).agg(F.sum("p").alias("mass"))
    every = reduce(DataFrame.crossJoin, [index.pyramid.sparkSession.range(bins).select(F.col("id").cast("int").alias(f"b{i}")) for i in range(1, d + 1)])  # bins^d rows
    full = materialize(every.join(mass, cols("b", d), "left").select(*cols("b", d), F.coalesce("mass", F.lit(0.0)).alias("mass")), "grid")
    sides = []
    for side in range(1 << d):
        at = full
        for i in range(1, d + 1):
            along = Window.partitionBy(*[f"b{j}" for j in range(1, d + 1) if j != i]) if d > 1 else Window.partitionBy(F.lit(0))
            order = F.asc(f"b{i}") if side >> (i - 1) & 1 else F.desc(f"b{i}")
            at = at.withColumn("mass", F.sum("mass").over(along.orderBy(order).rowsBetween(Window.unboundedPreceding, 0)))
        sides.append(at.select(F.lit(side).alias("side"), *cols("b", d), "mass"))
    return materialize(reduce(DataFrame.unionByName, sides), "prefix-grid"), domain


def grid_bin(x: Column, lo: float, hi: float, bins: int) -> Column:
    """Bin of a coordinate in a grid over [lo, hi]."""
    width = (hi - lo) / bins or 1.0
    return F.least(F.greatest(F.floor((x - lo) / width), F.lit(0)), F.lit(bins - 1)).cast("int")

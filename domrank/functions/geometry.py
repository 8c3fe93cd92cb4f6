"""Dominance geometry as Column expressions.

Distances to the query turn every dominance region into comparisons of doubles. A candidate box
against a query box is reduced to four *anchors* per dimension: a target may be dominated where it
reaches ``>= r`` or ``<= l``, and surely is where it lies ``>= R`` or ``<= L``. With a precise query
both ends of the query box are the point itself, so precise and uncertain queries share one path.
"""

from __future__ import annotations

from functools import reduce
from operator import and_, or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cols(prefix: str, d: int) -> list[str]:
    """Names of a point's or box side's columns."""
    return [f"{prefix}{i}" for i in range(1, d + 1)]


def every(conditions) -> Column:
    return reduce(and_, conditions)


def some(conditions) -> Column:
    return reduce(or_, conditions)


def distances(d: int, point: str = "a", query: str = "q") -> list[Column]:
    """Distance to the query in each dimension."""
    return [F.abs(F.col(f"{point}{i}") - F.col(f"{query}{i}")) for i in range(1, d + 1)]


def to_query_space(instances: DataFrame, queries: DataFrame, d: int, out: str = "y") -> DataFrame:
    """Instances of every query with distance columns y1..yd in place of coordinates. ``queries`` is a
    small batch and is broadcast."""
    both = instances.crossJoin(F.broadcast(queries))
    keep = [c for c in instances.columns if c not in cols("a", d)]
    return both.select("query_id", *keep, *[y.alias(n) for y, n in zip(distances(d), cols(out, d))])


def dominates(xs, ys) -> Column:
    """Whether the first point is no farther everywhere and nearer somewhere (inputs: distances, or
    attribute values for static dominance)."""
    return every(x <= y for x, y in zip(xs, ys)) & some(x < y for x, y in zip(xs, ys))


def dominates_arrays(x: Column, y: Column) -> Column:
    """The same for points given as arrays."""
    return F.forall(F.zip_with(x, y, lambda a, b: a <= b), lambda ok: ok) & F.exists(F.zip_with(x, y, lambda a, b: a < b), lambda ok: ok)


def in_region(ys, corner) -> Column:
    """Membership of a point, by its distances, in the dominance region of ``corner``."""
    return dominates(corner, ys)


def mirror_corners(d: int, point: str = "a", query: str = "q") -> Column:
    """The 2^d mirror images of a point about the query, as an array of arrays."""
    corners = []
    for signs in range(1 << d):
        corners.append(F.array(*[F.col(f"{query}{i + 1}") + (F.col(f"{point}{i + 1}") - F.col(f"{query}{i + 1}")) * (-1 if signs >> i & 1 else 1) for i in range(d)]))
    return F.array(*corners)


def slabs(d: int, corner: str = "y", query: str = "q") -> Column:
    """The inverse region of a corner as intervals around the query, one for each dimension."""
    return F.array(*[F.struct(F.lit(i).alias("dim"), (F.col(f"{query}{i}") - F.col(f"{corner}{i}")).alias("lo"), (F.col(f"{query}{i}") + F.col(f"{corner}{i}")).alias("hi")) for i in range(1, d + 1)])


def box_inside(lo, corner) -> Column:
    """Whether a box whose nearest corner is ``lo`` lies in the region of ``corner``."""
    return dominates(corner, lo)


def box_touches(hi, corner) -> Column:
    """Whether a box whose farthest corner is ``hi`` reaches into the region of ``corner``."""
    return dominates(corner, hi)


def box_partial(lo, hi, corner) -> Column:
    return box_touches(hi, corner) & ~box_inside(lo, corner)


def near_far(lo: Column, hi: Column, q: Column) -> tuple[Column, Column]:
    """Least and greatest distance of [lo, hi] to q."""
    return F.greatest(lo - q, q - hi, F.lit(0.0)), F.greatest(F.abs(lo - q), F.abs(hi - q))


def box_anchors(d: int, lo: str = "lo", hi: str = "hi", ql: str = "ql", qh: str = "qh") -> list[Column]:
    """Anchors r, l, R, L in each dimension for a stored box and a query box."""
    out = []
    for i in range(1, d + 1):
        a, b, x, y = F.col(f"{lo}{i}"), F.col(f"{hi}{i}"), F.col(f"{ql}{i}"), F.col(f"{qh}{i}")
        out += [
            (x + F.greatest(a - x, x - b, F.lit(0.0))).alias(f"ur{i}"),
            (y - F.greatest(a - y, y - b, F.lit(0.0))).alias(f"ul{i}"),
            F.greatest(b, 2 * y - a).alias(f"sr{i}"),
            F.least(a, 2 * x - b).alias(f"sl{i}"),
        ]
    return out


def corner_anchors(d: int, near: str = "near", far: str = "far", q: str = "ql") -> list[Column]:
    """Anchors from the least and greatest instance distances to a precise query (tight corners)."""
    out = []
    for i in range(1, d + 1):
        q_, n, f = F.col(f"{q}{i}"), F.col(f"{near}{i}"), F.col(f"{far}{i}")
        out += [(q_ + n).alias(f"ur{i}"), (q_ - n).alias(f"ul{i}"), (q_ + f).alias(f"sr{i}"), (q_ - f).alias(f"sl{i}")]
    return out


def anchor_names(d: int) -> list[str]:
    return [f"{k}{i}" for i in range(1, d + 1) for k in ("ur", "ul", "sr", "sl")]


#: Relative slack of the box tests that searches use: a target on an anchor counts as cut, which is
#: sound under rounding, and the exact distance test decides about its instances.
SLACK = 1e-9


def padded(d: int, slack: float = SLACK) -> dict[str, Column]:
    """The anchors moved by the slack: what may be dominated starts earlier, what surely is later."""
    move = {"ur": -1, "ul": 1, "sr": 1, "sl": -1}
    return {f"{k}{i}": F.col(f"{k}{i}") + F.lit(sign * slack) * (1 + F.abs(F.col(f"{k}{i}"))) for i in range(1, d + 1) for k, sign in move.items()}


def _sides(d: int, right: str, left: str, r_side: str, l_side: str, strict: bool) -> Column:
    def beyond(i: int, strictly: bool) -> Column:
        r, l_, x, y = (F.col(f"{n}{i}") for n in (right, left, r_side, l_side))
        return (x > r) | (y < l_) if strictly else (x >= r) | (y <= l_)

    dims = range(1, d + 1)
    weak = every(beyond(i, False) for i in dims)
    return weak & some(beyond(i, True) for i in dims) if strict else weak


def may_dominate(d: int, lo: str = "c", hi: str = "e", strict: bool = False) -> Column:
    """Whether something in the target box may be dominated (upper bound). Searches pad the anchors;
    with unpadded ones ``strict`` asks for one strict comparison, as dominance does."""
    return _sides(d, "ur", "ul", hi, lo, strict)


def must_dominate(d: int, lo: str = "c", hi: str = "e", strict: bool = False) -> Column:
    """Whether all of the target box is dominated (lower bound)."""
    return _sides(d, "sr", "sl", lo, hi, strict)


def query_boxes(queries: DataFrame, d: int) -> DataFrame:
    """query_id, ql*, qh*: the box of each query, whose rows are points or instances of one query."""
    return queries.groupBy("query_id").agg(*[F.min(f"q{i}").alias(f"ql{i}") for i in range(1, d + 1)], *[F.max(f"q{i}").alias(f"qh{i}") for i in range(1, d + 1)])


def check_nesting(instances: DataFrame, groups: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """Instances whose distances leave [nearest corner, farthest corner] of their group's box (none)."""
    boxes = query_boxes(queries, d)
    j = instances.join(groups.drop("agg", "n_inst"), ["object_id", "group_no"]).crossJoin(F.broadcast(boxes))
    bad = []
    for i in range(1, d + 1):
        near, far = near_far(F.col(f"lo{i}"), F.col(f"hi{i}"), F.col(f"ql{i}"))
        y = F.abs(F.col(f"a{i}") - F.col(f"ql{i}"))
        bad.append((y < near) | (y > far))
    return j.where(some(bad)).select("query_id", "object_id", "group_no", "inst_no")

"""Box algebra as Column expressions.  A box is a struct of ``<dim>_lo, <dim>_hi`` doubles; boxes are closed."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce
from operator import and_

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Box:
    """A literal box: one (lo, hi) for each dimension."""

    sides: tuple[tuple[float, float], ...]

    def __post_init__(self):
        if any(lo > hi or lo != lo or hi != hi for lo, hi in self.sides):
            raise ValueError(f"not a box: {self.sides}")

    def column(self, dims: Sequence[str]) -> Column:
        return make(dims, [(F.lit(float(lo)), F.lit(float(hi))) for lo, hi in self.sides])


def concentric(domain: Sequence[tuple[float, float]], share: float) -> Box:
    """The box around the domain's centre that covers ``share`` of each axis."""
    return Box(tuple(((lo + hi) / 2 - (hi - lo) * share / 2, (lo + hi) / 2 + (hi - lo) * share / 2) for lo, hi in domain))


def lattice(domain: Sequence[tuple[float, float]], share: float, cells: int = 3) -> list[Box]:
    """Boxes of side ``share`` centred on a lattice of odd multiples of 1/(2 cells)."""
    spots: list[tuple] = [()]
    for lo, hi in domain:
        spots = [(*s, lo + (hi - lo) * (2 * k + 1) / (2 * cells)) for s in spots for k in range(cells)]
    return [Box(tuple((c - (hi - lo) * share / 2, c + (hi - lo) * share / 2) for c, (lo, hi) in zip(s, domain))) for s in spots]


def make(dims: Sequence[str], sides: Sequence[tuple[Column, Column]]) -> Column:
    return F.struct(*[c.cast("double").alias(f"{d}_{end}") for d, side in zip(dims, sides) for end, c in zip(("lo", "hi"), side)])


def sides(box: Column, dims: Sequence[str]) -> list[tuple[Column, Column]]:
    return [(box[f"{d}_lo"], box[f"{d}_hi"]) for d in dims]


def intersects(a: Column, b: Column, dims: Sequence[str]) -> Column:
    """Touching counts."""
    return reduce(and_, [(al <= bh) & (ah >= bl) for (al, ah), (bl, bh) in zip(sides(a, dims), sides(b, dims))])


def contains(outer: Column, inner: Column, dims: Sequence[str]) -> Column:
    return reduce(and_, [(ol <= il) & (oh >= ih) for (ol, oh), (il, ih) in zip(sides(outer, dims), sides(inner, dims))])


def _product(factors: list[Column]) -> Column:
    return reduce(lambda x, y: x * y, factors)


def _overlap(a, b) -> Column:
    return F.greatest(F.lit(0.0), F.least(a[1], b[1]) - F.greatest(a[0], b[0]))


def overlap_volume(a: Column, b: Column, dims: Sequence[str]) -> Column:
    return _product([_overlap(x, y) for x, y in zip(sides(a, dims), sides(b, dims))])


def volume(box: Column, dims: Sequence[str]) -> Column:
    return _product([hi - lo for lo, hi in sides(box, dims)])


def sigma_volume(query: Column, node: Column, dims: Sequence[str]) -> Column:
    """Share of the node's volume that the query covers; a dimension without extent counts fully when it meets the query."""
    factors = []
    for q, n in zip(sides(query, dims), sides(node, dims)):
        extent = n[1] - n[0]
        met = (q[0] <= n[1]) & (q[1] >= n[0])
        factors.append(F.when(extent == 0, F.when(met, 1.0).otherwise(0.0)).otherwise(_overlap(q, n) / F.when(extent == 0, F.lit(1.0)).otherwise(extent)))
    return _product(factors)


def mbr_agg(box: Column, dims: Sequence[str]) -> Column:
    """Aggregate: the bounding box of a group."""
    return make(dims, [(F.min(lo), F.max(hi)) for lo, hi in sides(box, dims)])


def box_union(a: Column, b: Column, dims: Sequence[str]) -> Column:
    return make(dims, [(F.least(x[0], y[0]), F.greatest(x[1], y[1])) for x, y in zip(sides(a, dims), sides(b, dims))])


def box_intersection(a: Column, b: Column, dims: Sequence[str]) -> Column:
    """Null where the boxes do not meet."""
    both = make(dims, [(F.greatest(x[0], y[0]), F.least(x[1], y[1])) for x, y in zip(sides(a, dims), sides(b, dims))])
    return F.when(intersects(a, b, dims), both)


def box_center(box: Column, dims: Sequence[str]) -> Column:
    return F.array(*[(lo + hi) / 2 for lo, hi in sides(box, dims)])


def box_margin(box: Column, dims: Sequence[str]) -> Column:
    return reduce(lambda x, y: x + y, [hi - lo for lo, hi in sides(box, dims)])


def box_expand(box: Column, by: float, dims: Sequence[str]) -> Column:
    return make(dims, [(lo - by, hi + by) for lo, hi in sides(box, dims)])


def mindist(a: Column, b: Column, dims: Sequence[str]) -> Column:
    """Least distance between two boxes (points are boxes without extent)."""
    gaps = [F.greatest(F.lit(0.0), x[0] - y[1], y[0] - x[1]) for x, y in zip(sides(a, dims), sides(b, dims))]
    return F.sqrt(reduce(lambda x, y: x + y, [g * g for g in gaps]))


def register_sql(spark: SparkSession, dims: Sequence[str] = ("x", "y", "z")) -> None:
    """box_intersects, box_contains, box_volume, box_overlap and box_sigma as SQL scalar functions, which the optimizer inlines."""
    kind = "STRUCT<" + ", ".join(f"{d}_{e}: DOUBLE" for d in dims for e in ("lo", "hi")) + ">"
    meet = " AND ".join(f"a.{d}_lo <= b.{d}_hi AND a.{d}_hi >= b.{d}_lo" for d in dims)
    hold = " AND ".join(f"a.{d}_lo <= b.{d}_lo AND a.{d}_hi >= b.{d}_hi" for d in dims)
    shared = {d: f"greatest(0D, least(a.{d}_hi, b.{d}_hi) - greatest(a.{d}_lo, b.{d}_lo))" for d in dims}
    share = " * ".join(f"CASE WHEN b.{d}_hi = b.{d}_lo THEN CASE WHEN a.{d}_lo <= b.{d}_hi AND a.{d}_hi >= b.{d}_lo THEN 1D ELSE 0D END ELSE {shared[d]} / nullif(b.{d}_hi - b.{d}_lo, 0D) END" for d in dims)
    both = f"(a {kind}, b {kind})"
    for name, args, result, body in (
        ("box_intersects", both, "BOOLEAN", meet), ("box_contains", both, "BOOLEAN", hold), ("box_overlap", both, "DOUBLE", " * ".join(shared.values())),
        ("box_sigma", both, "DOUBLE", share), ("box_volume", f"(a {kind})", "DOUBLE", " * ".join(f"(a.{d}_hi - a.{d}_lo)" for d in dims)),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{args} RETURNS {result} RETURN {body}")

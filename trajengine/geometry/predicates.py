"""Predicates of units on boxes and polygons, as plain column arithmetic.

A box is a dict of bounds by axis, {"x": (lo, hi), ...}; an axis that is missing is unbounded. Bounds may be
numbers or columns. Boxes are closed on both sides, and a point on a boundary counts as inside.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def slab(box: dict, part: bool = False) -> tuple[Column, Column]:
    """(u_in, u_out): the stretch of a unit inside a box; empty where u_in > u_out.

    With part=True only the stored stretch [u0, u1] of the unit counts.
    """
    low, high = [F.col("u0") if part else F.lit(0.0)], [F.col("u1") if part else F.lit(1.0)]
    for a, (lo, hi) in box.items():
        lo, hi = (x if isinstance(x, Column) else F.lit(x) for x in (lo, hi))
        start, delta = F.col(f"{a}0"), F.col(f"{a}1") - F.col(f"{a}0")
        enter = F.try_divide(F.when(delta > 0, lo - start).otherwise(hi - start).cast("double"), delta.cast("double"))
        leave = F.try_divide(F.when(delta > 0, hi - start).otherwise(lo - start).cast("double"), delta.cast("double"))
        still = start.between(lo, hi)
        low.append(F.when(delta != 0, enter).otherwise(F.when(still, 0.0).otherwise(2.0)))
        high.append(F.when(delta != 0, leave).otherwise(F.when(still, 1.0).otherwise(-1.0)))
    return (F.greatest(*low), F.least(*high)) if len(low) > 1 else (low[0], high[0])


def meets_box(box: dict) -> Column:
    """Whether a unit's own box meets the box: the filter before an exact test."""
    tests = []
    for a, (lo, hi) in box.items():
        tests += [F.greatest(f"{a}0", f"{a}1") >= lo, F.least(f"{a}0", f"{a}1") <= hi]
    return reduce(lambda p, q: p & q, tests, F.lit(True))


def in_box(box: dict) -> Column:
    """Whether some instant of the unit is inside the box, in all its dimensions at once."""
    u_in, u_out = slab(box)
    return meets_box(box) & (u_in <= u_out)


def trip_meets(box: dict) -> Column:
    """The box test of `&&` on the box of the whole trip."""
    tests = []
    for a, (lo, hi) in box.items():
        tests += [F.col(f"b_{a}max") >= lo, F.col(f"b_{a}min") <= hi]
    return reduce(lambda p, q: p & q, tests, F.lit(True))


def trip_within(box: dict) -> Column:
    """`<@`: the box of the whole trip lies in the box."""
    tests = []
    for a, (lo, hi) in box.items():
        tests += [F.col(f"b_{a}min") >= lo, F.col(f"b_{a}max") <= hi]
    return reduce(lambda p, q: p & q, tests, F.lit(True))


def trip_contains(box: dict) -> Column:
    """`@>`: the box of the whole trip covers the box."""
    tests = []
    for a, (lo, hi) in box.items():
        tests += [F.col(f"b_{a}min") <= lo, F.col(f"b_{a}max") >= hi]
    return reduce(lambda p, q: p & q, tests, F.lit(True))


def side(ax: Column, ay: Column, bx: Column, by: Column, px: Column, py: Column) -> Column:
    """Twice the signed area of a, b, p."""
    return (bx - ax) * (py - ay) - (by - ay) * (px - ax)


def edges(ring: Column) -> Column:
    """The edges of a ring, the last one back to the first corner."""
    return F.transform(ring, lambda p, i: F.struct(p["x"].alias("ax"), p["y"].alias("ay"), F.get(ring, (i + 1) % F.size(ring))["x"].alias("bx"), F.get(ring, (i + 1) % F.size(ring))["y"].alias("by")))


def point_in_ring(x: Column, y: Column, ring: Column | None = None, around: Column | None = None) -> Column:
    """Even-odd rule; boundary points are inside. The ring may be concave; its edges may be given instead."""

    def crosses(e: Column) -> Column:
        up = (e["ay"] > y) != (e["by"] > y)
        s = side(e["ax"], e["ay"], e["bx"], e["by"], x, y)
        return up & F.when(e["by"] > e["ay"], s > 0).otherwise(s < 0)

    def on(e: Column) -> Column:
        return (side(e["ax"], e["ay"], e["bx"], e["by"], x, y) == 0) & x.between(F.least(e["ax"], e["bx"]), F.greatest(e["ax"], e["bx"])) & y.between(F.least(e["ay"], e["by"]), F.greatest(e["ay"], e["by"]))

    around = edges(ring) if around is None else around
    return (F.size(F.filter(around, crosses)) % 2 == 1) | F.exists(around, on)


def unit_meets_ring(ring: Column | None = None, around: Column | None = None) -> Column:
    """Whether some point of a unit is in a simple polygon, by its ring or its edges: an end inside, or an edge crossed."""
    around = edges(ring) if around is None else around
    x0, y0, x1, y1 = (F.col(c) for c in ("x0", "y0", "x1", "y1"))

    def cut(e: Column) -> Column:
        a, b = side(x0, y0, x1, y1, e["ax"], e["ay"]), side(x0, y0, x1, y1, e["bx"], e["by"])
        c, d = side(e["ax"], e["ay"], e["bx"], e["by"], x0, y0), side(e["ax"], e["ay"], e["bx"], e["by"], x1, y1)
        return (F.signum(a) * F.signum(b) <= 0) & (F.signum(c) * F.signum(d) <= 0) & ((a != 0) | (b != 0) | (c != 0) | (d != 0))

    return point_in_ring(x0, y0, around=around) | point_in_ring(x1, y1, around=around) | F.exists(around, cut)


def ring_of(corners: list[tuple[float, float]]) -> Column:
    return F.array(*(F.struct(F.lit(float(x)).alias("x"), F.lit(float(y)).alias("y")) for x, y in corners))


def box_of(corners: list[tuple[float, float]]) -> dict:
    xs, ys = zip(*corners, strict=True)
    return {"x": (float(min(xs)), float(max(xs))), "y": (float(min(ys)), float(max(ys)))}

"""Stretches of units inside convex and general polygons."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.geometry.predicates import edges, meets_box, point_in_ring, side, slab


def clip_to_box(units: DataFrame, box: dict) -> DataFrame:
    """Units cut to a box, in any of space and time; cut ends get new coordinates."""
    u_in, u_out = slab(box)
    return _stretch(units.withColumn("__in", u_in).withColumn("__out", u_out).where("__in <= __out"))


def _stretch(units: DataFrame) -> DataFrame:
    axes = [a for a in ("x", "y", "z") if f"{a}0" in units.columns]
    at = lambda a, u: F.when(F.col(u) == 0, F.col(f"{a}0")).when(F.col(u) == 1, F.col(f"{a}1")).otherwise(F.col(f"{a}0") + F.col(u) * (F.col(f"{a}1") - F.col(f"{a}0")))
    when = lambda u: F.col("t0") + F.round(F.col(u) * (F.col("t1") - F.col("t0"))).cast("long")
    return units.select("trip_id", "seq", when("__in").alias("t0"), *(at(a, "__in").alias(f"{a}0") for a in axes), when("__out").alias("t1"), *(at(a, "__out").alias(f"{a}1") for a in axes))


def crossings(ring: Column) -> Column:
    """Sorted parameters in [0, 1] where a unit meets the edges of a ring, with both ends."""
    x0, y0, x1, y1 = (F.col(c) for c in ("x0", "y0", "x1", "y1"))

    def at(e: Column) -> Column:
        c, d = side(e["ax"], e["ay"], e["bx"], e["by"], x0, y0), side(e["ax"], e["ay"], e["bx"], e["by"], x1, y1)
        return F.try_divide(c, c - d)

    inner = F.filter(F.transform(edges(ring), at), lambda u: u.isNotNull() & (u > 0) & (u < 1))
    return F.array_distinct(F.array_sort(F.concat(F.array(F.lit(0.0)), inner, F.array(F.lit(1.0)))))


def _touched(ring: Column) -> Column:
    """Parameters where a unit may meet a ring in a single point: its own ends in the ring, and corners that lie on it."""
    x0, y0, x1, y1 = (F.col(c) for c in ("x0", "y0", "x1", "y1"))
    dx, dy = x1 - x0, y1 - y0

    def at(p: Column) -> Column:
        u = F.when(F.abs(dx) >= F.abs(dy), F.try_divide(p["x"] - x0, dx)).otherwise(F.try_divide(p["y"] - y0, dy))
        return F.when((side(x0, y0, x1, y1, p["x"], p["y"]) == 0) & u.between(0, 1), u)

    ends = F.array(F.when(point_in_ring(x0, y0, ring), 0.0), F.when(point_in_ring(x1, y1, ring), 1.0))
    return F.array_distinct(F.filter(F.concat(ends, F.transform(ring, at)), lambda u: u.isNotNull()))


def clip_to_ring(units: DataFrame, ring: Column) -> DataFrame:
    """Stretches of units inside a simple polygon, concave or not; where a unit only touches it, a stretch without length."""
    near = meets_box({a: (F.array_min(ring[a]), F.array_max(ring[a])) for a in "xy"})
    cut = units.where(near).withColumn("__u", crossings(ring))
    pairs = F.transform(F.sequence(F.lit(0), F.size("__u") - 2), lambda i: F.struct(F.get(F.col("__u"), i).alias("a"), F.get(F.col("__u"), i + 1).alias("b")))
    x0, y0, x1, y1 = (F.col(c) for c in ("x0", "y0", "x1", "y1"))

    def inside(p: Column) -> Column:
        u = (p["a"] + p["b"]) / 2
        x, y = x0 + u * (x1 - x0), y0 + u * (y1 - y0)

        def along(e: Column) -> Column:
            """A unit on the line of an edge stays on it, whatever the middle is rounded to."""
            on = (side(e["ax"], e["ay"], e["bx"], e["by"], x0, y0) == 0) & (side(e["ax"], e["ay"], e["bx"], e["by"], x1, y1) == 0)
            return on & x.between(F.least(e["ax"], e["bx"]), F.greatest(e["ax"], e["bx"])) & y.between(F.least(e["ay"], e["by"]), F.greatest(e["ay"], e["by"]))

        return point_in_ring(x, y, ring) | F.exists(edges(ring), along)

    cut = cut.withColumn("__in", F.filter(pairs, inside))
    # A corner's parameter by another division may differ from a crossing's in its last bits.
    apart = F.filter(_touched(ring), lambda u: ~F.exists("__in", lambda p: u.between(p["a"] - 1e-9, p["b"] + 1e-9)))
    each = cut.withColumn("__p", F.explode(F.concat("__in", F.transform(apart, lambda u: F.struct(u.alias("a"), u.alias("b"))))))
    return _stretch(each.withColumn("__in", F.col("__p.a")).withColumn("__out", F.col("__p.b")))

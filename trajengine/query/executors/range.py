"""Range queries: spatial, temporal, both; conjunctive or at the same time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.geometry import predicates as G
from trajengine.query.designator import designate
from trajengine.storage import TripTable


def range_parts(table: TripTable, geom=None, period=None, box=None, mode: str = "conjunctive") -> list[int]:
    pieces, trips = [], []
    if geom:
        pieces.append(G.box_of(geom) | ({"t": period} if period and mode == "simultaneous" else {}))
    if box and mode == "simultaneous":
        pieces.append(box | ({"t": period} if period else {}))
    elif box:
        pieces.append({a: b for a, b in box.items() if a != "t"})
        if "t" in box:
            trips.append({"t": box["t"]})
    if period and mode == "conjunctive":
        trips.append({"t": period})
    return designate(table.entry, pieces, trips)


def range_query(table: TripTable, geom: list | None = None, period: tuple[int, int] | None = None, box: dict | None = None, mode: str = "conjunctive", semantics: str = "trip") -> DataFrame:
    """(trip_id) of the trips in range.

    geom: corners of a polygon that the trip must ever meet; box: bounds by axis. mode='conjunctive': the trip meets the
    region at some time, and its box meets the period (as two separate predicates). mode='simultaneous': it is in
    the region during the period; of each unit only the stretch in the period is tested. semantics='piece' lets both predicates see single pieces, as a plan does that sends
    the query to each partition unchanged: stricter for cut trips.
    """
    if box and "t" in box and mode == "conjunctive" and period is None:
        period, box = box["t"], {a: v for a, v in box.items() if a != "t"}
    rows = table.rows(range_parts(table, geom, period, box, mode))
    test = F.lit(True)
    if geom and period and mode == "simultaneous":
        return _during(rows, geom, box, period)
    if geom:
        test = test & G.meets_box(G.box_of(geom)) & G.unit_meets_ring(G.ring_of(geom))
    if box:
        test = test & G.in_box(box | ({"t": period} if period and mode == "simultaneous" else {}))
    elif period and mode == "simultaneous" and not geom:
        test = test & G.in_box({"t": period})
    if period and mode == "conjunctive":
        if semantics == "trip":
            test = test & G.trip_meets({"t": period})
        else:
            at = lambda c, u: F.col(f"{c}0") + F.col(u) * (F.col(f"{c}1") - F.col(f"{c}0"))
            others = [c for c in rows.columns if c not in {f"{a}{e}" for a in "xyt" for e in (0, 1)}]
            own = rows.select(*others, *(at(c, "u0").alias(f"{c}0") for c in "xyt"), *(at(c, "u1").alias(f"{c}1") for c in "xyt"))
            piece = own.groupBy("part_id", "trip_id").agg(F.bool_or(test).alias("in_space"), F.min("t0").alias("a"), F.max("t1").alias("b"))
            return piece.where(F.col("in_space") & (F.col("a") <= period[1]) & (F.col("b") >= period[0])).select("trip_id").distinct()
    return rows.where(test).select("trip_id").distinct()


def _during(rows: DataFrame, geom: list, box: dict | None, period: tuple[int, int]) -> DataFrame:
    """(trip_id) of units that are in a polygon, and in a box if given, at one time of the period."""
    near = rows.where(G.meets_box(G.box_of(geom) | (box or {}) | {"t": period}))
    u_in, u_out = G.slab((box or {}) | {"t": period})
    cut = near.withColumn("__a", u_in).withColumn("__b", u_out).where("__a <= __b")
    at = lambda a, u: F.col(f"{a}0") + F.col(u) * (F.col(f"{a}1") - F.col(f"{a}0"))
    moved = cut.select("trip_id", at("x", "__a").alias("x0"), at("y", "__a").alias("y0"), at("x", "__b").alias("x1"), at("y", "__b").alias("y1"))
    # An aggregate, not a filter: a filter would be pushed below with the clipping repeated in each of its terms.
    return moved.groupBy("trip_id").agg(F.bool_or(G.unit_meets_ring(G.ring_of(geom))).alias("hit")).where("hit").select("trip_id")


def box_query(table: TripTable, box: dict, relation: str = "overlaps") -> DataFrame:
    """(trip_id) by the box of the whole trip: overlaps (&&), contains (@>) or contained (<@)."""
    test = {"overlaps": G.trip_meets, "contains": G.trip_contains, "contained": G.trip_within}[relation](box)
    return table.rows(designate(table.entry, (), [box])).where(test).select("trip_id").distinct()

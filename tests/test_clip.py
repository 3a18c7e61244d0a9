"""Clipping where units only touch a polygon."""

from conftest import units_of
from pyspark.sql import functions as F

from trajengine.geometry.clip import clip_to_ring
from trajengine.geometry.predicates import ring_of
from trajengine.temporal import ops


def lengths(spark, trips, ring):
    clipped = clip_to_ring(units_of(spark, trips), ring_of(ring)).groupBy("trip_id").agg(F.sum(ops.unit_length()).alias("n"))
    return {r.trip_id: round(r.n, 6) for r in clipped.collect()}


def test_units_that_touch_a_polygon(spark):
    square = [(10, 10), (60, 10), (60, 60), (10, 60)]
    trips = {
        1: [(0, 0, 20), (10, 10, 20), (20, 0, 25)],  # a point on the left side, from outside
        2: [(0, 0, 20), (10, 20, 0)],  # through the lower left corner
        3: [(0, 0, 10), (10, 100, 10)],  # along the lower side
        4: [(0, 0, 9), (10, 100, 9)],  # below it
        5: [(0, 60, 60)],  # an instant on a corner
        6: [(0, 0, 30), (10, 100, 30)],
        7: [(0, 60, 100), (10, 60, 60), (20, 30, 60)],
    }
    assert lengths(spark, trips, square) == {1: 0, 2: 0, 3: 50, 5: 0, 6: 50, 7: 30}
    ell = [(0, 0), (40, 0), (40, 10), (10, 10), (10, 40), (0, 40)]
    assert lengths(spark, {1: [(0, 20, 0), (10, 0, 20)], 2: [(0, 5, 15), (10, 15, 5)], 3: [(0, 30, 30), (10, 40, 10)]}, ell) == {1: 28.284271, 2: 14.142136, 3: 0}


def test_unit_on_a_slanted_side(spark):
    diamond = [(0, -30), (70, 0), (0, 30), (-70, 0)]
    on = {1: [(0, -140, 30), (10, 140, -90)]}
    assert lengths(spark, on, diamond) == {1: round((70 * 70 + 30 * 30) ** 0.5, 6)}

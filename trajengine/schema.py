"""Column names and types of the tables that the engine reads and writes."""

from __future__ import annotations

from pyspark.sql import types as T

AXES = ("x", "y", "t")
AXES_4D = ("x", "y", "z", "t")

POINTS = T.StructType([T.StructField("trip_id", T.LongType()), T.StructField("t", T.LongType()), T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType())])
UNIT = ("trip_id", "seq", "t0", "x0", "y0", "t1", "x1", "y1")
#: A stored row: a unit, the part of it [u0, u1] that its partition holds, and the box of its whole trip.
TRIP_BOX = ("b_xmin", "b_xmax", "b_ymin", "b_ymax", "b_tmin", "b_tmax")

VERTEX = T.StructType([T.StructField("t", T.LongType()), T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType()), T.StructField("z", T.DoubleType()), T.StructField("synth", T.BooleanType())])
SEQUENCE = T.StructType([T.StructField("lower_inc", T.BooleanType()), T.StructField("upper_inc", T.BooleanType()), T.StructField("pts", T.ArrayType(VERTEX))])
PACKED = T.StructType([T.StructField("interp", T.StringType()), T.StructField("seqs", T.ArrayType(SEQUENCE))])


def axes_of(columns) -> tuple[str, ...]:
    """The dimensions of a table of points or units."""
    return AXES_4D if "z" in columns or "z0" in columns else AXES

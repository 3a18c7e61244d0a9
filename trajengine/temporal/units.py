"""Unit rows: one row for each straight piece of a trip."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def normalised(points: DataFrame) -> DataFrame:
    """Points without null or NaN values, one for each trip and instant."""
    axes = [c for c in ("x", "y", "z") if c in points.columns]
    ok = F.col("trip_id").isNotNull() & F.col("t").isNotNull()
    for a in axes:
        ok = ok & F.col(a).isNotNull() & ~F.isnan(a)
    return points.where(ok).groupBy("trip_id", "t").agg(F.min(F.struct(*axes)).alias("p")).select("trip_id", "t", *(F.col(f"p.{a}").alias(a) for a in axes))


def to_units(points: DataFrame) -> DataFrame:
    """(trip_id, seq, t0, x0, y0[, z0], t1, x1, y1[, z1], degenerate).

    A trip of one point is one degenerate unit. Points must be normalised.
    """
    axes = [c for c in ("t", "x", "y", "z") if c in points.columns]
    path = Window.partitionBy("trip_id").orderBy("t")
    ahead = points.select("trip_id", F.row_number().over(path).alias("seq"), *(F.col(a).alias(f"{a}0") for a in axes), *(F.lead(a).over(path).alias(f"{a}1") for a in axes))
    alone = (F.col("seq") == 1) & F.col("t1").isNull()
    kept = ahead.where(F.col("t1").isNotNull() | alone)
    return kept.select("trip_id", "seq", *(f"{a}0" for a in axes), *(F.coalesce(f"{a}1", f"{a}0").alias(f"{a}1") for a in axes), F.col("t1").isNull().alias("degenerate"))


def trip_boxes(units: DataFrame) -> DataFrame:
    """(trip_id, b_xmin, ..., b_tmax, n_points): one row for each trip."""
    boxes = _boxes(units)
    if not set(boxes) - set(units.columns):
        return units.select("trip_id", *boxes).distinct()
    return units.groupBy("trip_id").agg(*(c.alias(n) for n, c in boxes.items()))


def _boxes(units: DataFrame) -> dict[str, Column]:
    """Aggregates over the units of a trip, by name."""
    axes = [a for a in ("x", "y", "z", "t") if f"{a}0" in units.columns]
    ends = {f"b_{a}min": F.min(F.least(f"{a}0", f"{a}1")) for a in axes} | {f"b_{a}max": F.max(F.greatest(f"{a}0", f"{a}1")) for a in axes}
    return ends | {"n_points": F.sum(F.when(F.col("degenerate"), 1).otherwise(F.when(F.col("seq") == 1, 2).otherwise(1)))}


def with_boxes(units: DataFrame) -> DataFrame:
    """units with the columns of trip_boxes. Units that are dealt by trip already, as to_units leaves them, are not dealt anew."""
    trip = Window.partitionBy("trip_id")
    return units.withColumns({n: c.over(trip) for n, c in _boxes(units).items()})


def packed(units: DataFrame) -> DataFrame:
    """(trip_id, trip): vertices of each trip as one sequence. For results, not for storage."""
    z = "z0" if "z0" in units.columns else None
    start = F.struct(F.col("t0").alias("t"), F.col("x0").alias("x"), F.col("y0").alias("y"), (F.col("z0") if z else F.lit(None).cast("double")).alias("z"), F.lit(False).alias("synth"))
    end = F.struct(F.col("t1").alias("t"), F.col("x1").alias("x"), F.col("y1").alias("y"), (F.col("z1") if z else F.lit(None).cast("double")).alias("z"), F.lit(False).alias("synth"))
    both = units.groupBy("trip_id").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list(F.array(start, end))))).alias("pts"))
    return both.select("trip_id", F.struct(F.lit("linear").alias("interp"), F.array(F.struct(F.lit(True).alias("lower_inc"), F.lit(True).alias("upper_inc"), "pts")).alias("seqs")).alias("trip"))


def vertices(units: DataFrame) -> DataFrame:
    """(trip_id, t, x, y): the observed points again."""
    first = units.where("seq = 1").select("trip_id", F.col("t0").alias("t"), F.col("x0").alias("x"), F.col("y0").alias("y"))
    rest = units.where("not degenerate").select("trip_id", F.col("t1").alias("t"), F.col("x1").alias("x"), F.col("y1").alias("y"))
    return first.unionAll(rest)

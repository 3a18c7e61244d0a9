"""Trajectory queries: ids by predicates first, then all pieces of the trips found, merged on the executors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.partition.cutter import stitched
from trajengine.storage import TripTable
from trajengine.temporal.ops import unit_speed
from trajengine.temporal.units import packed


def phase_ids(table: TripTable, ids: list[int] | None = None, ever_speed: float | None = None, per: float = 3600.0, condition=None) -> DataFrame:
    """(trip_id): the predicates hold for some piece. Reads only the columns that they need."""
    rows = table.rows() if table.cut else table.rows().where("is_home")
    if ids is not None:
        rows = rows.where(F.col("trip_id").isin(list(ids)))
    if ever_speed is not None:
        rows = rows.where(unit_speed(per) > ever_speed)
    if condition is not None:
        rows = rows.where(condition)
    return rows.select("trip_id").distinct()


def phase_fetch(table: TripTable, ids: DataFrame) -> DataFrame:
    """All units of the trips, once each. Whole trips come from their home copy, without a merge."""
    if not table.cut:
        return stitched(table.rows().where("is_home").join(ids, "trip_id", "left_semi"))
    return stitched(table.rows().join(ids, "trip_id", "left_semi"))


def trajectory_query(table: TripTable, ids: list[int] | None = None, ever_speed: float | None = None, per: float = 3600.0, condition=None) -> DataFrame:
    """(trip_id, trip): whole trips."""
    return packed(phase_fetch(table, phase_ids(table, ids, ever_speed, per, condition)))


def by_attribute(table: TripTable, attributes: DataFrame, key) -> DataFrame:
    """Units of the trips whose attributes pass: attributes has one row for each `k`; key maps trip_id to it."""
    wanted = table.locator().select("trip_id").distinct().withColumn("k", key).join(attributes, "k", "left_semi").select("trip_id")
    return phase_fetch(table, wanted)

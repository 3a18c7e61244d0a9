"""Functions around positions that need no trip."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH_RADIUS = 6_371_008.8


def bearing(dx: Column, dy: Column) -> Column:
    """Degrees clockwise from north, 0 to 360."""
    return F.pmod(F.degrees(F.atan2(dx, dy)), F.lit(360.0))


def haversine(lon0: Column, lat0: Column, lon1: Column, lat1: Column) -> Column:
    """Metres between two positions given in degrees."""
    a, b = F.radians(lat0), F.radians(lat1)
    h = F.pow(F.sin((b - a) / 2), 2) + F.cos(a) * F.cos(b) * F.pow(F.sin((F.radians(lon1) - F.radians(lon0)) / 2), 2)
    return 2 * EARTH_RADIUS * F.asin(F.least(F.lit(1.0), F.sqrt(h)))


def cell_text(x: Column, y: Column, x0: float, y0: float, size: float, levels: int) -> Column:
    """A quadtree cell as a string of base-4 digits."""
    digits = []
    for level in range(1, levels + 1):
        step = size / (1 << level)
        digits.append((F.pmod(F.floor((x - x0) / step), F.lit(2)) + 2 * F.pmod(F.floor((y - y0) / step), F.lit(2))).cast("string"))
    return F.concat(*digits)


def moving_json(trip_id: Column, pts: Column) -> Column:
    """A trip as JSON text."""
    return F.to_json(F.struct(trip_id.alias("id"), F.transform(pts, lambda p: F.array(p["t"].cast("double"), p["x"], p["y"])).alias("points")))

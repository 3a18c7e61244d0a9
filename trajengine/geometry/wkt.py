"""Polygons and points as text."""

from __future__ import annotations

import re

from pyspark.sql import Column
from pyspark.sql import functions as F

_NUMBER = r"[-+]?\d+(?:\.\d+)?(?:[eE][-+]?\d+)?"


def from_wkt(text: str) -> list[tuple[float, float]]:
    """The corners of POLYGON((x y, ...)) or POINT(x y); a closing corner is dropped."""
    kind = re.match(r"\s*(POLYGON|POINT)\s*\(", text, re.IGNORECASE)
    if not kind:
        raise ValueError(f"neither a polygon nor a point: {text[:60]}")
    inner = re.search(r"\(\s*\(?([^()]*)\)", text)
    corners = [tuple(float(v) for v in re.findall(_NUMBER, c)[:2]) for c in inner[1].split(",")]
    if any(len(c) != 2 for c in corners):
        raise ValueError(f"a corner needs two numbers: {text[:60]}")
    return corners[:-1] if len(corners) > 1 and corners[0] == corners[-1] else corners


def to_wkt(ring: Column) -> Column:
    """The text of a ring column."""
    point = lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string"))
    return F.concat(F.lit("POLYGON(("), F.concat_ws(", ", F.transform(F.concat(ring, F.slice(ring, 1, 1)), point)), F.lit("))"))

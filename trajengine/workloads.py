"""The experiment workloads: random ranges, query trips, id lists, replicated rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Shares of the extent, and how many random ranges each.
FRACTIONS = {"p0_05": 0.0005, "p3": 0.03, "p6": 0.06, "p12": 0.12, "p25": 0.25, "p50": 0.5}
RANGES = 5
KNN_GROUPS, KNN_K = (1, 5, 10, 20), (2, 10, 20, 60)
ID_COUNTS = (1, 10, 50, 100)
PORT_ROWS = (50, 200, 400, 1000)
WORKERS = (5, 10, 15, 20, 25, 30)
#: Extent that the ranges of an events carrier are drawn from: integers, so that every engine draws the same.
EXTENT = {"x": (-1000, 10000), "y": (-1000, 10000), "t": (1_704_067_200_000_000, 1_706_659_200_000_000)}


def draw(i: int, j: int) -> float:
    """The j-th pseudo-random fraction of range i."""
    return ((7919 * i + 104729 * j + 12345) % 10007) / 10007


def ranges(kind: str, fraction: float, extent: dict | None = None, n: int = RANGES) -> list[dict[str, tuple[int, int]]]:
    """n boxes of a share of the extent: 'spatial' bounds x and y, 'temporal' t, 'st' all three."""
    extent = extent or EXTENT
    axes = {"spatial": ("x", "y"), "temporal": ("t",), "st": ("x", "y", "t")}[kind]
    side = fraction ** (1 / len(axes))
    out = []
    for i in range(n):
        box = {}
        for j, a in enumerate(axes):
            lo, hi = extent[a]
            start = round(lo + draw(i + 1, j + 1) * (1 - side) * (hi - lo))
            box[a] = (start, round(start + side * (hi - lo)))
        out.append(box)
    return out


def query_trips(units: DataFrame, n: int) -> list[int]:
    """n ids with the lowest value of a fixed integer hash, among trips with some duration."""
    ids = units.where("t1 > t0").select("trip_id").distinct()
    return [r[0] for r in ids.orderBy((F.col("trip_id") * 7919 + 12345) % 10007, "trip_id").limit(n).collect()]

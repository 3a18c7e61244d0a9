"""Multidimensional tiles: cells of a 2^d-tree that hold at most a capacity of points.

A cell is split if its own count exceeds the capacity, and counts never grow downwards; so the leaves
follow from grouped counts by level, without cutting any trip. Counting takes a few levels in each
pass and goes deeper only below heavy cells. Only counts by cell reach the driver.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.frames import local_frame
from trajengine.partition import zorder
from trajengine.schema import axes_of

#: Levels counted in one pass.
STRIDE = 3


@dataclass
class Tile:
    level: int
    code: int
    n_points: int = 0
    over_capacity: bool = False
    part: int = -1

    @property
    def cell(self) -> tuple[int, int]:
        return self.level, self.code


@dataclass
class TileCatalog:
    axes: tuple[str, ...]
    extent: dict[str, tuple[float, float]]
    tiles: list[Tile]
    capacity: float
    inner: set[tuple[int, int]] = field(default_factory=set)
    rounds: list[tuple[float, int]] = field(default_factory=list)

    @property
    def d(self) -> int:
        return len(self.axes)

    @property
    def depth(self) -> int:
        return max((t.level for t in self.tiles), default=0)

    def box(self, tile: Tile) -> dict[str, tuple[float, float]]:
        cells = zorder.decode(tile.code, tile.level, self.d)
        out = {}
        for a, c in zip(self.axes, cells, strict=True):
            lo, hi = self.extent[a]
            step = (hi - lo) / (1 << tile.level)
            out[a] = (lo + c * step, hi if c + 1 == 1 << tile.level else lo + (c + 1) * step)
        return out


def survey_extent(points: DataFrame, axes: tuple[str, ...]) -> tuple[dict[str, tuple[float, float]], int]:
    """Extent and number of points; an axis without extent gets a length of 1."""
    row = points.agg(*(F.min(a).alias(f"{a}0") for a in axes), *(F.max(a).alias(f"{a}1") for a in axes), F.count(F.lit(1)).alias("n")).first()
    extent = {}
    for a in axes:
        lo, hi = float(row[f"{a}0"] or 0), float(row[f"{a}1"] or 0)
        extent[a] = (lo, hi if hi > lo else lo + 1)
    return extent, row["n"]


def cell_of(axis: str, extent: tuple[float, float], level: int) -> Column:
    """The coordinate of the cell that holds a point; the upper face belongs to the last cell."""
    lo, hi = extent
    side = 1 << level
    return F.least(F.lit(side - 1), F.greatest(F.lit(0), F.floor((F.col(axis) - lo) / (hi - lo) * side))).cast("long")


def build_tiles(points: DataFrame, m: int, capacity: float | None = None, dims: int | str = "auto", max_depth: int | None = None, capacity_unit: str = "points") -> TileCatalog:
    """Tiles of observed points (or, by capacity_unit, of trips) for m partitions.

    The default capacity is the number of points (trips) divided by m. Cells at max_depth may hold more; they are flagged.
    """
    axes = axes_of(points.columns)
    if dims != "auto":
        axes = axes if len(axes) == dims else ("x", "y", "t")
    d = len(axes)
    extent, n = survey_extent(points, axes)
    if capacity_unit == "segments":
        n = points.select("trip_id").distinct().count()
    capacity = n / m if capacity is None else capacity
    deepest = min(max_depth or zorder.MAX_LEVEL[d], zorder.MAX_LEVEL[d])
    counts: dict[tuple[int, int], int] = {(0, 0): n}
    settled, fresh = set(counts), {}
    heavy = [(0, 0)] if n > capacity and deepest else []
    while heavy:
        top = heavy[0][0]
        bottom = min(top + STRIDE, deepest)
        code = zorder.encode(bottom, *(cell_of(a, extent[a], bottom) for a in axes))
        placed = points.select("trip_id", code.alias("code"))
        if top:
            up = local_frame(points.sparkSession, [(c,) for _, c in heavy], "up long")
            placed = placed.join(F.broadcast(up), F.shiftright("code", d * (bottom - top)) == F.col("up"), "left_semi")
        for level in range(top + 1, bottom + 1) if capacity_unit == "segments" else (bottom,):
            at = F.shiftright("code", d * (bottom - level)).alias("cell")
            count = F.countDistinct("trip_id") if capacity_unit == "segments" else F.count(F.lit(1))
            for r in placed.groupBy(at).agg(count.alias("n")).collect():
                counts[level, r["cell"]] = r["n"]
        if capacity_unit != "segments":
            for level in range(bottom, top + 1, -1):  # counts of points add up
                for (_, cell), k in [x for x in counts.items() if x[0][0] == level]:
                    if (level - 1, cell >> d) not in settled:
                        fresh[level - 1, cell >> d] = fresh.get((level - 1, cell >> d), 0) + k
                counts |= fresh
                fresh.clear()
            settled |= set(counts)
        heavy = sorted(cell for cell, k in counts.items() if cell[0] == bottom and k > capacity) if bottom < deepest else []
    return leaves(axes, extent, counts, capacity, deepest)


def leaves(axes, extent, counts: dict[tuple[int, int], int], capacity: float, deepest: int) -> TileCatalog:
    """Children of cells over capacity that are not over it themselves, empty ones included."""
    d, inner, tiles, queue = len(axes), set(), [], [(0, 0)]
    while queue:
        level, code = queue.pop()
        n = counts.get((level, code), 0)
        if n > capacity and level < deepest:
            inner.add((level, code))
            queue += [(level + 1, code << d | k) for k in range(1 << d)]
        else:
            tiles.append(Tile(level, code, n, n > capacity))
    tiles.sort(key=lambda t: zorder.first_key(t.code, t.level, d))
    for i, t in enumerate(tiles):
        t.part = i
    return TileCatalog(tuple(axes), extent, tiles, capacity, inner)


def tile_frame(spark, catalog: TileCatalog) -> DataFrame:
    """The tiles as a table: as small as the catalogue."""
    rows = [(t.level, t.code, t.n_points, t.over_capacity, t.part) for t in catalog.tiles]
    return spark.createDataFrame(rows, "level int, code long, n_points long, over_capacity boolean, part_id int")

"""Stand-ins for the methods compared with: each gives units with part_id and u0, u1."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from trajengine.partition import zorder
from trajengine.partition.hierarchical import partition_hierarchical
from trajengine.partition.tiling import survey_extent
from trajengine.temporal.units import trip_boxes, vertices


def _whole(units: DataFrame) -> DataFrame:
    return units.withColumn("u0", F.lit(0.0)).withColumn("u1", F.lit(1.0))


def full_scan(units: DataFrame, w: int) -> DataFrame:
    """One partition and no pruning: what an undistributed system answers."""
    return _whole(units).withColumn("part_id", F.lit(0))


def hash_id(units: DataFrame, w: int) -> DataFrame:
    return _whole(units).withColumn("part_id", F.pmod(F.xxhash64("trip_id"), F.lit(w)).cast("int"))


def day_quadtree(units: DataFrame, w: int, extent_clip: dict | None = None) -> DataFrame:
    """Days first, a quadtree in each day. extent_clip keeps the units that lie in a smaller extent."""
    if extent_clip:
        inside = [F.col(f"{a}{e}").between(lo, hi) for a, (lo, hi) in extent_clip.items() for e in (0, 1)]
        units = units.where(reduce(lambda p, q: p & q, inside))
    boxes = trip_boxes(units.drop("n_points")) if extent_clip else None  # of what is left of the trips
    return partition_hierarchical(units, w, slices="day", placement="center", boxes=boxes)[0]


def _bands(value: Column, cuts: list[float]) -> Column:
    return sum(((value > c).cast("int") for c in cuts), F.lit(0))


def _below(axis: str):
    return lambda cut: F.col(axis) > cut


def rtree3d(units: DataFrame, w: int) -> DataFrame:
    """Sort-tile-recursive packing of the trips' boxes by x, y and t; slab borders are quantiles."""
    n = max(1, round(w ** (1 / 3)))
    boxes = trip_boxes(units)
    mid = {a: (F.col(f"b_{a}min") + F.col(f"b_{a}max")) / 2 for a in "xyt"}
    packed = boxes.select("trip_id", *(mid[a].alias(a) for a in "xyt"))
    shares = [i / n for i in range(1, n)]
    packed = packed.withColumn("s0", _bands(F.col("x"), packed.approxQuantile("x", shares, 0.002) if shares else []))
    for a, keys in (("y", ["s0"]), ("t", ["s0", "s1"])):
        cuts = packed.groupBy(*keys).agg(F.percentile_approx(a, F.array(*map(F.lit, shares)), 10000).alias("cuts")) if shares else packed.select(*keys).distinct().withColumn("cuts", F.array().cast("array<double>"))
        packed = packed.join(F.broadcast(cuts), keys).withColumn(f"s{len(keys)}", F.size(F.filter("cuts", _below(a)))).drop("cuts")
    placed = packed.select("trip_id", ((F.col("s0") * n + F.col("s1")) * n + F.col("s2")).cast("int").alias("part_id"))
    return _whole(units).join(placed, "trip_id")


def grid3d(units: DataFrame, w: int, sides: tuple[int, int, int] | None = None) -> DataFrame:
    """A uniform grid in x, y and t; single units are placed, by their middle."""
    n = max(1, round(w ** (1 / 3)))
    sides = sides or (n, n, max(1, w // (n * n)))
    extent, _ = survey_extent(vertices(units), ("x", "y", "t"))
    cells = []
    for a, side in zip(("x", "y", "t"), sides, strict=True):
        lo, hi = extent[a]
        cells.append(F.least(F.lit(side - 1), F.greatest(F.lit(0), F.floor(((F.col(f"{a}0") + F.col(f"{a}1")) / 2 - lo) / (hi - lo) * side))))
    return _whole(units).withColumn("part_id", ((cells[0] * sides[1] + cells[1]) * sides[2] + cells[2]).cast("int"))


def pivots(units: DataFrame, k: int = 2) -> DataFrame:
    """(trip_id, first, last, far): ends of each trip and the k vertices farthest from its chord."""
    points = vertices(units)
    ends = points.groupBy("trip_id").agg(F.min_by(F.struct("x", "y"), "t").alias("first"), F.max_by(F.struct("x", "y"), "t").alias("last"))
    area = F.abs((F.col("last.x") - F.col("first.x")) * (F.col("y") - F.col("first.y")) - (F.col("last.y") - F.col("first.y")) * (F.col("x") - F.col("first.x")))
    # The k farthest, one after another: k is a small constant, so no list of a trip's vertices is made.
    ranked = points.join(ends, "trip_id").withColumn("r", F.row_number().over(Window.partitionBy("trip_id").orderBy(area.desc(), "t"))).where(F.col("r") <= k)
    far = ranked.groupBy("trip_id").agg(*(F.first(c).alias(c) for c in ("first", "last")), F.array_sort(F.collect_list(F.struct("t", "x", "y"))).alias("far"))
    return far.select("trip_id", "first", "last", F.transform("far", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))).alias("far"))


def pivot_trie(units: DataFrame, w: int, k: int = 2, levels: int = 2) -> DataFrame:
    """Trips under a trie of the cells of their pivots; partitions are runs of trie prefixes."""
    extent, _ = survey_extent(vertices(units), ("x", "y"))

    def cell(p: Column) -> Column:
        at = [F.least(F.lit((1 << levels) - 1), F.greatest(F.lit(0), F.floor((p[a] - extent[a][0]) / (extent[a][1] - extent[a][0]) * (1 << levels)))) for a in "xy"]
        return F.lpad(zorder.encode(levels, *at).cast("string"), 3, "0")

    trie = pivots(units, k).select("trip_id", F.concat_ws("/", cell(F.col("first")), cell(F.col("last")), F.transform("far", cell)).alias("path"))
    cuts = trie.groupBy(F.substring("path", 1, 7).alias("prefix")).agg(F.count(F.lit(1)).alias("n"))
    total = cuts.agg(F.sum("n")).first()[0] or 1
    done, placed = 0, []
    for r in sorted(cuts.collect()):  # prefixes of two cells: bounded by 16 ** levels
        placed.append((r["prefix"], min(w - 1, int(w * (done + r["n"] / 2) / total))))
        done += r["n"]
    parts = F.broadcast(units.sparkSession.createDataFrame(placed, "prefix string, part_id int"))
    return _whole(units).join(trie.join(parts, F.substring("path", 1, 7) == F.col("prefix")).select("trip_id", "part_id"), "trip_id")


BASELINES = {"full_scan": full_scan, "hash_id": hash_id, "day_quadtree": day_quadtree, "rtree3d": rtree3d, "grid3d": grid3d, "pivot_trie": pivot_trie}
#: Methods that put single units, not whole trips, in partitions.
CUTS = {"grid3d", "tiling", "regions"}

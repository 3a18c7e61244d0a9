"""Hierarchical partitioning: equal slices of time, a quadtree in each, whole trips copied.

Only boxes of trips are looked at to plan; trips are then copied whole to every partition whose leaf they meet.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.carriers import DAY
from trajengine.frames import local_frame
from trajengine.partition import zorder
from trajengine.temporal.units import trip_boxes


@dataclass
class Leaf:
    slice: int
    level: int
    code: int
    weight: int
    part: int = -1


@dataclass
class HierarchicalPlan:
    extent: dict[str, tuple[float, float]]
    slices: int
    slice_length: float
    leaves: list[Leaf]
    inner: set[tuple[int, int, int]]


def _sliced(boxes: DataFrame, extent, slices: int, length: float) -> DataFrame:
    at = lambda c: F.least(F.lit(slices - 1), F.greatest(F.lit(0), F.floor((F.col(c) - extent["t"][0]) / length).cast("int")))
    return boxes.withColumn("slice", F.explode(F.sequence(at("b_tmin"), at("b_tmax"))))


def _centre_cell(a: str, extent, level: int):
    lo, hi = extent[a]
    side = 1 << level
    return F.least(F.lit(side - 1), F.greatest(F.lit(0), F.floor(((F.col(f"b_{a}min") + F.col(f"b_{a}max")) / 2 - lo) / (hi - lo) * side))).cast("long")


def plan_hierarchical(boxes: DataFrame, w: int, slices: int | str | None = None, leaf_capacity: float | None = None, splits_factor: int = 10, order: str = "time_space", assign: str = "runs", max_level: int = 8) -> HierarchicalPlan:
    """The slices, the leaves with their weight in points, and the partition of each leaf.

    By default there are about splits_factor * w leaves: slices for the square root of that, the rest by
    the quadtrees. slices='day' cuts at days. order='space_time' takes one quadtree for all slices.
    """
    row = boxes.agg(*(f(f"b_{a}{m}").alias(f"{a}{m}") for a in "xyt" for f, m in ((F.min, "min"), (F.max, "max"))), F.sum("n_points").alias("n")).first()
    if row["n"] is None:
        return HierarchicalPlan({a: (0.0, 1.0) for a in "xyt"}, 1, 1.0, [Leaf(0, 0, 0, 0, 0)], set())
    extent = {a: (float(row[f"{a}min"]), float(row[f"{a}max"]) if row[f"{a}max"] > row[f"{a}min"] else float(row[f"{a}min"]) + 1) for a in "xyt"}
    if slices == "day":
        start = row["tmin"] // DAY * DAY
        extent["t"] = (float(start), extent["t"][1])
        count, length = int((row["tmax"] - start) // DAY) + 1, float(DAY)
    else:
        count = slices or max(1, round((splits_factor * w) ** 0.5 / 2))
        length = (extent["t"][1] - extent["t"][0]) / count
    sliced = _sliced(boxes, extent, count, length)
    deepest = max_level
    code = zorder.encode(deepest, *(_centre_cell(a, extent, deepest) for a in "xy"))
    key = F.lit(0) if order == "space_time" else F.col("slice")
    weights = [(r["s"], r["c"], r["n"]) for r in sliced.groupBy(key.alias("s"), code.alias("c")).agg(F.sum("n_points").alias("n")).collect()]  # cells of boxes' centres
    total = sum(n for *_, n in weights)
    capacity = leaf_capacity or max(1.0, total / (splits_factor * w))
    by_cell: dict[tuple[int, int, int], int] = {}
    for s, c, n in weights:
        for level in range(deepest + 1):
            cell = s, level, c >> 2 * (deepest - level)
            by_cell[cell] = by_cell.get(cell, 0) + n
    inner, leaves = set(), []
    for s in [0] if order == "space_time" else range(count):
        queue = [(0, 0)]
        while queue:
            level, c = queue.pop()
            n = by_cell.get((s, level, c), 0)
            if n > capacity and level < deepest:
                inner.add((s, level, c))
                queue += [(level + 1, c << 2 | k) for k in range(4)]
            else:
                leaves.append(Leaf(s, level, c, n))
    if order == "space_time":
        share = {s: n / total for s, n in ((r["slice"], r["n"]) for r in sliced.groupBy("slice").agg(F.sum("n_points").alias("n")).collect())}
        leaves = [Leaf(s, x.level, x.code, round(x.weight * share.get(s, 0))) for s in range(count) for x in leaves]
        inner = {(s, level, c) for s in range(count) for _, level, c in inner}
    leaves.sort(key=lambda x: (x.slice, zorder.first_key(x.code, x.level, 2)))
    _assign(leaves, w, assign)
    return HierarchicalPlan(extent, count, length, leaves, inner)


def _assign(leaves: list[Leaf], w: int, how: str) -> None:
    """Deals each slice's leaves, in z-order, to the w partitions in runs of near-equal weight."""
    load = [0] * w
    for s in sorted({x.slice for x in leaves}):
        own = [x for x in leaves if x.slice == s]
        total, done = sum(x.weight for x in own), 0
        runs: dict[int, list[Leaf]] = {}
        for i, x in enumerate(own):
            middle = (done + x.weight / 2) / total if total else i / len(own)
            runs.setdefault(min(w - 1, int(w * middle)), []).append(x)
            done += x.weight
        taken: set[int] = set()
        for run, members in sorted(runs.items(), key=lambda r: -sum(x.weight for x in r[1])) if how == "least_loaded" else sorted(runs.items()):
            part = run if how == "runs" else min((p for p in range(w) if p not in taken), key=lambda p: (load[p], p))
            taken.add(part)
            for x in members:
                x.part = part
                load[part] += x.weight


def placements(boxes: DataFrame, plan: HierarchicalPlan, placement: str = "overlap") -> DataFrame:
    """(trip_id, part_id), once each: where the trips are copied to."""
    return _met_leaves(boxes, plan, placement).distinct()


def _met_leaves(boxes: DataFrame, plan: HierarchicalPlan, placement: str) -> DataFrame:
    """(trip_id, part_id) of each leaf that a trip meets."""
    spark = boxes.sparkSession
    now = _sliced(boxes, plan.extent, plan.slices, plan.slice_length)
    if placement == "center":
        now = now.withColumns({f"b_{a}{m}": (F.col(f"b_{a}min") + F.col(f"b_{a}max")) / 2 for a in "xy" for m in ("min", "max")})
    now = now.select("trip_id", "slice", "b_xmin", "b_xmax", "b_ymin", "b_ymax", F.lit(0).alias("level"), F.lit(0).cast("long").alias("code"), F.lit(0).cast("long").alias("cx"), F.lit(0).cast("long").alias("cy"))
    for level in range(max((x.level for x in plan.leaves), default=0)):
        split = [(s, c) for s, lv, c in plan.inner if lv == level]
        if not split:
            break
        inner = F.broadcast(local_frame(spark, split, "in_slice int, in_code long"))
        now = now.join(inner, (F.col("slice") == F.col("in_slice")) & (F.col("level") == level) & (F.col("code") == F.col("in_code")), "left")
        deeper = F.col("in_code").isNotNull()
        child = now.withColumn("__k", F.explode(F.when(deeper, F.array(*map(F.lit, range(4)))).otherwise(F.array(F.lit(-1)))))
        kx, ky = F.col("__k") % 2, F.floor(F.col("__k") / 2).cast("int")
        mid = {a: F.lit(plan.extent[a][0]) + (2 * F.col(f"c{a}") + 1) * ((plan.extent[a][1] - plan.extent[a][0]) / (1 << level + 1)) for a in "xy"}
        meets = lambda a, k: F.when(k == 0, F.col(f"b_{a}min") < mid[a]).otherwise(F.col(f"b_{a}max") >= mid[a])
        child = child.where((F.col("__k") < 0) | (meets("x", kx) & meets("y", ky)))
        now = child.select(
            "trip_id", "slice", "b_xmin", "b_xmax", "b_ymin", "b_ymax",
            F.when(deeper, level + 1).otherwise(F.col("level")).alias("level"), F.when(deeper, F.shiftleft("code", 2) + F.col("__k")).otherwise(F.col("code")).alias("code"),
            F.when(deeper, 2 * F.col("cx") + kx).otherwise(F.col("cx")).alias("cx"), F.when(deeper, 2 * F.col("cy") + ky).otherwise(F.col("cy")).alias("cy"),
        )
    leaves = F.broadcast(local_frame(spark, [(x.slice, x.level, x.code, x.part) for x in plan.leaves], "slice int, level int, code long, part_id int"))
    return now.join(leaves, ["slice", "level", "code"]).select("trip_id", "part_id")


def partition_hierarchical(units: DataFrame, w: int, placement: str = "overlap", boxes: DataFrame | None = None, **options) -> tuple[DataFrame, HierarchicalPlan]:
    """(units with part_id and is_home, the plan): whole trips, one copy of each marked as home."""
    boxes = trip_boxes(units) if boxes is None else boxes
    plan = plan_hierarchical(boxes, w, **options)
    # No more parts for a trip than there are partitions.
    where = _met_leaves(boxes, plan, placement).groupBy("trip_id").agg(F.collect_set("part_id").alias("__parts"))
    placed = units.join(where, "trip_id").withColumn("__home", F.array_min("__parts")).withColumn("part_id", F.explode("__parts"))
    return placed.select(*units.columns, "part_id", (F.col("part_id") == F.col("__home")).alias("is_home"), F.lit(0.0).alias("u0"), F.lit(1.0).alias("u1")), plan

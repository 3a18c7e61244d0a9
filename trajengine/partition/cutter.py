"""Cutting units at the faces of tiles.

A stored piece keeps its whole unit and the stretch [u0, u1] of it that lies in the tile. So cut vertices cost no
accuracy: predicates see the unit as observed, and joining pieces again gives exactly what was cut. Units
descend the tree of tiles level by level; each step halves a cell, cuts at no more than one point for each axis, and
looks cells up in a broadcast set of split cells (as small as the catalogue). Nothing is shuffled.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.frames import local_frame
from trajengine.partition.tiling import TileCatalog


def _at(axis: str, u: Column) -> Column:
    return F.col(f"{axis}0") + u * (F.col(f"{axis}1") - F.col(f"{axis}0"))


def cut_units(units: DataFrame, catalog: TileCatalog) -> DataFrame:
    """units with u0, u1 and part_id, one row for each tile that a unit runs through."""
    d, axes = catalog.d, catalog.axes
    now = units.withColumn("u0", F.lit(0.0)).withColumn("u1", F.lit(1.0)).withColumn("code", F.lit(0).cast("long")).withColumn("level", F.lit(0))
    for a in axes:
        now = now.withColumn(f"c_{a}", F.lit(0).cast("long"))
    spark = units.sparkSession
    for level in range(catalog.depth):
        split = [(c,) for lv, c in catalog.inner if lv == level]
        if not split:
            break
        inner = F.broadcast(local_frame(spark, split, "split_code long"))
        mid = {a: F.lit(catalog.extent[a][0]) + (2 * F.col(f"c_{a}") + 1) * ((catalog.extent[a][1] - catalog.extent[a][0]) / (1 << level + 1)) for a in axes}
        cuts = [F.try_divide((mid[a] - F.col(f"{a}0")).cast("double"), (F.col(f"{a}1") - F.col(f"{a}0")).cast("double")) for a in axes]
        now = now.join(inner, (F.col("level") == level) & (F.col("code") == F.col("split_code")), "left")
        deeper = F.col("split_code").isNotNull()
        inside = F.filter(F.array(*cuts), lambda u: u.isNotNull() & (u > F.col("u0")) & (u < F.col("u1")))
        # A unit with both ends on one side of each face has no cut here, and so makes no list of them.
        crosses = reduce(lambda p, q: p | q, ((F.col(f"{a}0") >= mid[a]) != (F.col(f"{a}1") >= mid[a]) for a in axes))
        now = now.withColumn("__b", F.when(deeper & crosses, F.array_distinct(F.array_sort(F.concat(F.array("u0"), inside, F.array("u1"))))))
        # A degenerate unit, or a stretch without length, is one piece by itself.
        steps = F.when(F.size("__b") > 1, F.transform(F.sequence(F.lit(1), F.size("__b") - 1), lambda i: F.struct(F.element_at("__b", i).alias("a"), F.element_at("__b", i + 1).alias("b")))).otherwise(F.array(F.struct(F.col("u0").alias("a"), F.col("u1").alias("b"))))
        now = now.withColumn("__p", F.explode(steps))
        middle = (F.col("__p.a") + F.col("__p.b")) / 2
        bits = {a: F.when(_at(a, middle) >= mid[a], 1).otherwise(0).cast("long") for a in axes}
        child = reduce(lambda p, q: p + q, (F.shiftleft(bits[a], i) for i, a in enumerate(axes)))
        now = now.select(
            *units.columns, F.col("__p.a").alias("u0"), F.col("__p.b").alias("u1"),
            F.when(deeper, F.shiftleft("code", d) + child).otherwise(F.col("code")).alias("code"),
            F.when(deeper, level + 1).otherwise(F.col("level")).alias("level"),
            *(F.when(deeper, 2 * F.col(f"c_{a}") + bits[a]).otherwise(F.col(f"c_{a}")).alias(f"c_{a}") for a in axes),
        )
    tiles = local_frame(spark, [(t.level, t.code, t.part) for t in catalog.tiles], "level int, code long, part_id int")
    return now.join(F.broadcast(tiles), ["level", "code"]).select(*units.columns, "u0", "u1", F.col("code").alias("tile_code"), F.col("level").alias("tile_level"), "part_id")


def stitched(pieces: DataFrame) -> DataFrame:
    """The units that were cut, once each."""
    stored = {"u0", "u1", "tile_code", "tile_level", "part_id", "is_home"}
    return pieces.select(*(c for c in pieces.columns if c not in stored)).dropDuplicates(["trip_id", "seq"])

"""Partitioning by polygons, such as administrative borders: pieces are cut where they cross."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.geometry.clip import crossings
from trajengine.geometry.predicates import meets_box, point_in_ring

#: Rows of regions that are broadcast; beyond them the join is by cells.
BROADCAST_REGIONS = 10_000


def partition_by_regions(units: DataFrame, regions: DataFrame) -> DataFrame:
    """units with u0, u1 and part_id: the region a piece lies in, or -1 outside all of them.

    regions: (id, ring, xmin, xmax, ymin, ymax), not overlapping.
    """
    near = meets_box({"x": (F.col("xmin"), F.col("xmax")), "y": (F.col("ymin"), F.col("ymax"))})
    side = F.broadcast(regions) if regions.limit(BROADCAST_REGIONS + 1).count() <= BROADCAST_REGIONS else regions
    cut = units.join(side.select("id", "ring", "xmin", "xmax", "ymin", "ymax"), near, "left").withColumn("__u", F.when(F.col("ring").isNotNull(), crossings(F.col("ring"))).otherwise(F.array(F.lit(0.0), F.lit(1.0))))
    stops = cut.groupBy(*units.columns).agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("__u")))).alias("__u"))
    steps = F.transform(F.sequence(F.lit(1), F.size("__u") - 1), lambda i: F.struct(F.element_at("__u", i).alias("a"), F.element_at("__u", i + 1).alias("b")))
    pieces = stops.withColumn("__p", F.explode(steps)).select(*units.columns, F.col("__p.a").alias("u0"), F.col("__p.b").alias("u1"))
    mid = (F.col("u0") + F.col("u1")) / 2
    x, y = (F.col(f"{a}0") + mid * (F.col(f"{a}1") - F.col(f"{a}0")) for a in "xy")
    inside = x.between(F.col("xmin"), F.col("xmax")) & y.between(F.col("ymin"), F.col("ymax")) & point_in_ring(x, y, F.col("ring"))
    placed = pieces.join(side.select("id", "ring", "xmin", "xmax", "ymin", "ymax"), inside, "left")
    return placed.groupBy(*pieces.columns).agg(F.coalesce(F.min("id"), F.lit(-1)).cast("int").alias("part_id"))

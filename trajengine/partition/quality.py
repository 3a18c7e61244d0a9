"""How good a partitioning is: balance, copies, extents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def report(parts: DataFrame) -> DataFrame:
    """(part_id, n_units, n_trips, share, extent_fraction) of units with part_id."""
    axes = ("x", "y", "t")
    at = lambda a, u: F.col(f"{a}0") + F.col(u) * (F.col(f"{a}1") - F.col(f"{a}0"))
    ends = [f(g(at(a, "u0"), at(a, "u1"))).alias(f"{a}{m}") for a in axes for m, f, g in (("min", F.min, F.least), ("max", F.max, F.greatest))]
    by_part = parts.groupBy("part_id").agg(F.count(F.lit(1)).alias("n_units"), F.countDistinct("trip_id").alias("n_trips"), *ends)
    whole = by_part.agg(F.sum("n_units").alias("all_units"), *(F.min(f"{a}min").alias(f"all_{a}min") for a in axes), *(F.max(f"{a}max").alias(f"all_{a}max") for a in axes))
    volume, everything = F.lit(1.0), F.lit(1.0)
    for a in axes:
        volume = volume * (F.col(f"{a}max") - F.col(f"{a}min"))
        everything = everything * (F.col(f"all_{a}max") - F.col(f"all_{a}min"))
    # One row joins every partition's row.
    joined = by_part.withColumn("__one", F.lit(1)).join(F.broadcast(whole.withColumn("__one", F.lit(1))), "__one")
    return joined.select("part_id", "n_units", "n_trips", F.round(F.col("n_units") / F.col("all_units"), 6).alias("share"), F.round(F.try_divide(volume, everything), 6).alias("extent_fraction"))


def summary(parts: DataFrame) -> DataFrame:
    """One row: partitions, max over mean units, copies of a trip, cut vertices per unit, sum of extents."""
    rows = report(parts)
    copies = parts.groupBy("trip_id").agg(F.countDistinct("part_id").alias("copies"))
    cuts = parts.groupBy("trip_id", "seq").agg(F.countDistinct("part_id").alias("p"))
    a = rows.agg(F.count(F.lit(1)).alias("n_parts"), F.round(F.max("n_units") / F.avg("n_units"), 4).alias("max_over_mean"), F.round(F.sum("extent_fraction"), 4).alias("extent_sum"))
    b = copies.agg(F.round(F.avg("copies"), 4).alias("parts_per_trip"))
    c = cuts.agg(F.round(F.avg("p"), 4).alias("parts_per_unit"))
    return a.withColumn("k", F.lit(1)).join(b.withColumn("k", F.lit(1)), "k").join(c.withColumn("k", F.lit(1)), "k").drop("k")

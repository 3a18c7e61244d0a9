"""Operators around the methods: joins, windows, groupings over trips and reference tables."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def position_asof(points: DataFrame, instants: DataFrame) -> DataFrame:
    """(trip_id, t, x, y, at): the last report at or before each instant (trip_id, at). One sort by trip, no range join."""
    both = points.select("trip_id", F.col("t").alias("k"), F.lit(0).alias("side"), F.struct("t", "x", "y").alias("p")).unionByName(instants.select("trip_id", F.col("at").alias("k"), F.lit(1).alias("side"), F.lit(None).cast("struct<t:bigint,x:double,y:double>").alias("p")))
    path = Window.partitionBy("trip_id").orderBy("k", "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last", F.last("p", ignorenulls=True).over(path)).where("side = 1").select("trip_id", F.col("k").alias("at"), "last.t", "last.x", "last.y")


def interval_join(left: DataFrame, right: DataFrame, bucket: int) -> DataFrame:
    """Pairs (l_*, r_*) of rows (id, lo, hi) whose half-open intervals overlap, by equality of buckets of time."""
    def dealt(df: DataFrame, name: str) -> DataFrame:
        return df.select(*(F.col(c).alias(f"{name}_{c}") for c in ("id", "lo", "hi"))).withColumn("k", F.explode(F.sequence(F.floor(F.col(f"{name}_lo") / bucket), F.floor((F.col(f"{name}_hi") - 1) / bucket))))

    pairs = dealt(left, "l").join(dealt(right, "r"), "k").where((F.col("l_lo") < F.col("r_hi")) & (F.col("r_lo") < F.col("l_hi")))
    return pairs.where(F.col("k") == F.floor(F.greatest("l_lo", "r_lo") / bucket)).drop("k")


def moving_speed(units: DataFrame, span: int) -> DataFrame:
    """(trip_id, seq, dist): distance travelled in units that began in the last `span` microseconds."""
    from trajengine.temporal.ops import unit_length

    recent = Window.partitionBy("trip_id").orderBy("t0").rangeBetween(-span, 0)
    return units.select("trip_id", "seq", F.sum(unit_length()).over(recent).alias("dist"))


def top_per_group(df: DataFrame, key: str, order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(key).orderBy(*order))).where(F.col("rank") <= k)


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Sums by a skewed key in two steps."""
    dealt = df.withColumn("salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts)))
    return dealt.groupBy(key, "salt").agg(F.sum(value).alias("s")).groupBy(key).agg(F.sum("s").alias(value))


#: Sites at different places that are broadcast; more are joined by a shuffle.
BROADCAST_SITES = 50_000


def nearest_sites(points: DataFrame, sites: DataFrame) -> DataFrame:
    """(id, site_id): the nearest of the sites (id, x, y) to each point (id, x, y), ties by the lower id.

    Of sites at one place the lowest id stands for all. Points meet sites by equality of grid cells, each with its eight
    neighbours. A site within one cell's width is the nearest of all; points that have none go on with cells of twice the
    width, few of them after the first rounds. Each round is written to the shared folder, so no plan holds an earlier one.
    """
    from trajengine.storage import shared_root

    spark = points.sparkSession
    folder = f"{shared_root(spark)}/trajengine/nearest-{uuid.uuid4().hex}"

    def settled(df: DataFrame, name: str) -> DataFrame:
        df.write.parquet(f"{folder}/{name}")
        return spark.read.schema(df.schema).parquet(f"{folder}/{name}")

    box = lambda df: df.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y"), F.count(F.lit(1))).first()
    spots = settled(sites.groupBy("x", "y").agg(F.min("id").alias("site_id")), "sites")
    left = settled(points.select("id", "x", "y"), "points")
    a, b = box(left), box(spots)
    if not a[4] or not b[4]:
        return points.select("id", F.lit(None).cast(sites.schema["id"].dataType).alias("site_id")).limit(0)
    span = max(max(a[1], b[1]) - min(a[0], b[0]), max(a[3], b[3]) - min(a[2], b[2]), 1e-9)
    cell = span / max(1.0, b[4] ** 0.5)
    at = lambda c, w: F.floor(F.col(c) / w)
    done = []
    while True:
        three = lambda c, w: F.explode(F.sequence(at(c, w) - 1, at(c, w) + 1))
        dealt = left.withColumn("gx", three("x", cell)).withColumn("gy", three("y", cell))
        placed = spots.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"), at("x", cell).alias("gx"), at("y", cell).alias("gy"))
        placed = F.broadcast(placed) if b[4] <= BROADCAST_SITES else placed.hint("merge")
        d2 = (F.col("sx") - F.col("x")) * (F.col("sx") - F.col("x")) + (F.col("sy") - F.col("y")) * (F.col("sy") - F.col("y"))
        best = dealt.join(placed, ["gx", "gy"], "left").groupBy("id", "x", "y").agg(F.min(F.when(F.col("site_id").isNotNull(), F.struct(d2.alias("d2"), "site_id"))).alias("best"))
        last = cell > 2 * span
        found = F.lit(True) if last else F.coalesce(F.col("best.d2") <= cell * cell, F.lit(False))
        best = settled(best.select("id", "x", "y", found.alias("found"), "best.site_id"), f"round{len(done)}")
        done.append(best.where("found").select("id", "site_id"))
        left = best.where("not found").select("id", "x", "y")
        if last or left.isEmpty():
            return reduce(DataFrame.unionByName, done)
        cell *= 2

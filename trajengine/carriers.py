"""Trips derived from ordinary tables by integer arithmetic, so that every engine gets the same points."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: 2024-01-01 in microseconds, and the lengths of a day and a week.
EPOCH_2024 = 1_704_067_200_000_000
DAY = 86_400_000_000
WEEK = 7 * DAY
#: Half-size of a street, radius of a port, and the prime that spreads ports over the plane.
STREET_HALF, PORT_RADIUS, PORT_PRIME = 500, 300, 10007


def micros(ts: str) -> Column:
    """Microseconds since 1970, whatever the session's time zone is."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', {ts})")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _walk(spark: SparkSession, sf_dir: str, skew: bool) -> DataFrame:
    """One random walk for each user, in order of time."""
    user = F.col("user_id").cast("long")
    tens = F.floor(user / 10)
    home = (lambda d: 10 * d * d * d) if skew else (lambda d: 1000 * d)
    path = Window.partitionBy("user_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    steps = read(spark, sf_dir, "events").select(
        user.alias("user_id"), micros("ts").alias("t"),
        (F.get_json_object("props", "$.k").cast("long") - 49).alias("dx"),
        (F.round(F.col("value") * 100).cast("long") % 101 - 50).alias("dy"),
        home(user % 10).alias("hx"), home(tens % 10).alias("hy"),
    )
    return steps.select("user_id", "t", (F.col("hx") + F.sum("dx").over(path)).cast("double").alias("x"), (F.col("hy") + F.sum("dy").over(path)).cast("double").alias("y"))


def _events(period: int | None, factor: int, skew: bool = False):
    def load(spark: SparkSession, sf_dir: str) -> DataFrame:
        trip = F.col("user_id") * factor + (F.floor((F.col("t") - EPOCH_2024) / period) if period else 0)
        return _walk(spark, sf_dir, skew).select(trip.cast("long").alias("trip_id"), "t", "x", "y")

    return load


def _daily(rows: DataFrame, home: bool) -> DataFrame:
    """Steps summed by trip and instant, then added up along the trip, from its home if it has one."""
    keys = ["trip_id", "t"] + (["hx", "hy"] if home else [])
    steps = rows.groupBy(*keys).agg(F.sum("dx").alias("dx"), F.sum("dy").alias("dy"))
    path = Window.partitionBy("trip_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    start = (F.col("hx"), F.col("hy")) if home else (F.lit(0), F.lit(0))
    return steps.select("trip_id", "t", *((s + F.sum(d).over(path)).cast("double").alias(n) for s, d, n in zip(start, ("dx", "dy"), ("x", "y"), strict=True)))


def li_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    supplier = F.col("l_suppkey").cast("long")
    home = (1000 * (supplier % 10), 1000 * (F.floor(supplier / 10) % 10))
    rows = read(spark, sf_dir, "lineitem").select(
        (supplier * 10000 + F.year("l_shipdate")).alias("trip_id"), micros("l_shipdate").alias("t"),
        (F.round("l_quantity").cast("long") - 25).alias("dx"), (cents % 101 - 50).alias("dy"), home[0].alias("hx"), home[1].alias("hy"),
    )
    # The walk of a supplier goes on over the years; a trip is one year of it.
    steps = rows.groupBy("trip_id", "t", "hx", "hy").agg(F.sum("dx").alias("dx"), F.sum("dy").alias("dy")).withColumn("supplier", F.floor(F.col("trip_id") / 10000))
    path = Window.partitionBy("supplier").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return steps.select("trip_id", "t", (F.col("hx") + F.sum("dx").over(path)).cast("double").alias("x"), (F.col("hy") + F.sum("dy").over(path)).cast("double").alias("y"))


def ord_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    cents = F.round(F.col("o_totalprice") * 100).cast("long")
    customer = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("trip_id"), (F.col("c_nationkey") % 5 * 2000).cast("long").alias("hx"), (F.floor(F.col("c_nationkey") / 5) * 2000).cast("long").alias("hy"))
    rows = read(spark, sf_dir, "orders").select(F.col("o_custkey").alias("trip_id"), micros("o_orderdate").alias("t"), (cents % 101 - 50).alias("dx"), (F.col("o_orderkey") % 99 - 49).alias("dy"))
    return _daily(rows.join(customer, "trip_id"), home=True).withColumn("trip_id", F.col("trip_id").cast("long"))


def em_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = lambda i: F.round(F.element_at("embedding", i).cast("double") * 1000)
    return read(spark, sf_dir, "embeddings").select(F.col("label").cast("long").alias("trip_id"), (F.col("vec_id") * 1_000_000).cast("long").alias("t"), at(1).alias("x"), at(2).alias("y"), at(3).alias("z"))


CARRIERS = {
    "ev_trip": _events(None, 1), "ev_week": _events(WEEK, 8), "ev_day": _events(DAY, 64), "ev_skew": _events(WEEK, 8, skew=True),
    "li_trip": li_trip, "ord_trip": ord_trip, "em_trip": em_trip,
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(trip_id, t, x, y[, z]) of a carrier."""
    return CARRIERS[name](spark, sf_dir)


def _ring(*corners: tuple[Column, Column]) -> Column:
    return F.array(*(F.struct(x.cast("double").alias("x"), y.cast("double").alias("y")) for x, y in corners))


def _with_box(df: DataFrame) -> DataFrame:
    """Adds the box of the ring."""
    ends = [(f"{a}{m}", getattr(F, f"array_{m}")(F.col(f"ring.{a}"))) for a in "xy" for m in ("min", "max")]
    return df.select("*", *(c.alias(n) for n, c in ends))


def streets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A rectangle, a diamond or a concave L for each nation."""
    k, h = F.col("n_nationkey"), F.lit(STREET_HALF)
    cx, cy = k % 5 * 2000 + 1000, F.floor(k / 5) * 2000 + 1000
    w, e, s, n = cx - h, cx + h, cy - h, cy + h
    shape = F.when(k % 3 == 0, _ring((w, s), (e, s), (e, n), (w, n))).when(k % 3 == 1, _ring((cx, s), (e, cy), (cx, n), (w, cy))).otherwise(_ring((w, s), (e, s), (e, cy), (cx, cy), (cx, n), (w, n)))
    kind = F.when(k % 3 == 0, "rectangle").when(k % 3 == 1, "diamond").otherwise("ell")
    return _with_box(read(spark, sf_dir, "nation").select(k.cast("int").alias("id"), kind.alias("kind"), shape.alias("ring")))


def ports(spark: SparkSession, sf_dir: str, n: int | None = None, source: str = "part") -> DataFrame:
    """A diamond for each part (or supplier), for keys below n."""
    key = {"part": "p_partkey", "supplier": "s_suppkey"}[source]
    df = read(spark, sf_dir, source).select(F.col(key).cast("long").alias("id"))
    if n is not None:
        df = df.where(F.col("id") < n)
    x, y, r = F.col("id") * 3701 % PORT_PRIME, F.col("id") * 6113 % PORT_PRIME, F.lit(PORT_RADIUS)
    return _with_box(df.select("id", x.cast("double").alias("x"), y.cast("double").alias("y"), _ring((x, y - r), (x + r, y), (x, y + r), (x - r, y)).alias("ring")))


def periods(spark: SparkSession, sf_dir: str, source: str = "region") -> DataFrame:
    """Ten days for each region, or a day for each nation, half-open."""
    key, days = {"region": ("r_regionkey", 10), "nation": ("n_nationkey", 1)}[source]
    lo = F.col(key).cast("long") * DAY + EPOCH_2024
    return read(spark, sf_dir, source).select(F.col(key).cast("int").alias("id"), lo.alias("t_lo"), (lo + days * DAY).alias("t_hi"))

"""Joins of a stored table with reference tables, and of trips with trips."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.geometry import predicates as G
from trajengine.query.designator import designate_by_reference
from trajengine.query.executors.pairs import finder
from trajengine.storage import TripTable, shared_root

#: Rows of a reference table that are broadcast; larger ones are joined by grid cells.
BROADCAST_ROWS = 50_000
#: Of trips that meet trips: ids of a class, units of a block of one cell, units of a task.
CLASS_IDS, BLOCK_UNITS, TASK_UNITS = 256, 30_000, 50_000


def _once(table: TripTable, rows: DataFrame) -> DataFrame:
    """One copy of each trip: its home partition holds all of it, and so meets whatever the trip meets. Pieces stay."""
    return rows if table.cut else rows.where("is_home")


def _near() -> Column:
    return G.meets_box({"x": (F.col("xmin"), F.col("xmax")), "y": (F.col("ymin"), F.col("ymax"))})


def _diagonals(ring: Column) -> dict[str, Column]:
    """The extents of a ring along both diagonals; with its box they make the octagon around it."""
    out = {}
    for name, along in (("s", lambda p: p["x"] + p["y"]), ("d", lambda p: p["x"] - p["y"])):
        out |= {f"__{name}min": F.array_min(F.transform(ring, along)), f"__{name}max": F.array_max(F.transform(ring, along))}
    return out


def _near_diagonally() -> Column:
    """Whether a unit may meet a ring by their extents along the diagonals; sums are rounded, so with some slack."""
    slack = 1e-9 * (sum((F.abs(c) for c in ("x0", "y0", "x1", "y1", "xmin", "xmax", "ymin", "ymax")), F.lit(0.0)))
    ends = {"s": [F.col(f"x{i}") + F.col(f"y{i}") for i in (0, 1)], "d": [F.col(f"x{i}") - F.col(f"y{i}") for i in (0, 1)]}
    tests = [(F.greatest(*e) + slack >= F.col(f"__{n}min")) & (F.least(*e) - slack <= F.col(f"__{n}max")) for n, e in ends.items()]
    return tests[0] & tests[1]


def met_regions(rows: DataFrame, regions: DataFrame) -> DataFrame:
    """(region_id, columns of rows...) of units that meet a region (id, ring, box); one row for each unit and region.

    Units and regions meet by equality of grid cells, as wide as a region is on average; regions are broadcast if they are few.
    """
    diagonals = _diagonals(F.col("ring"))
    named = regions.select(F.col("id").alias("region_id"), "xmin", "xmax", "ymin", "ymax", *(c.alias(n) for n, c in diagonals.items()), G.edges(F.col("ring")).alias("__edges"))
    side = F.greatest(F.col("xmax") - F.col("xmin"), F.col("ymax") - F.col("ymin"))
    n, mean, most, *corners = named.agg(F.count(F.lit(1)), F.avg(side), F.max(side), F.min("xmin"), F.max("xmax"), F.min("ymin"), F.max("ymax")).first()
    if not n:
        return rows.limit(0).crossJoin(named).drop("xmin", "xmax", "ymin", "ymax", "__edges", *diagonals)
    # One region that is much larger than the others makes at most some hundreds of cells.
    cell = max(mean, most / 16, 1e-9)
    at = lambda c: F.floor(c / cell)

    def cells(lo: Column, hi: Column, least: float, greatest: float) -> Column:
        """Cells from lo to hi that some region may be in; none gives no row."""
        first, last = F.greatest(at(lo), at(F.lit(least))), F.least(at(hi), at(F.lit(greatest)))
        return F.explode(F.when(first <= last, F.sequence(first, last)))

    x, y = ((F.least(f"{a}0", f"{a}1"), F.greatest(f"{a}0", f"{a}1")) for a in "xy")
    dealt = rows.withColumn("gx", cells(*x, *corners[:2])).withColumn("gy", cells(*y, *corners[2:]))
    placed = named.withColumn("gx", F.explode(F.sequence(at(F.col("xmin")), at(F.col("xmax"))))).withColumn("gy", F.explode(F.sequence(at(F.col("ymin")), at(F.col("ymax")))))
    # Of the cells that both cover, the one of the lower corner of what they share keeps the pair.
    own = (F.col("gx") == at(F.greatest(x[0], F.col("xmin")))) & (F.col("gy") == at(F.greatest(y[0], F.col("ymin"))))
    pairs = dealt.join(F.broadcast(placed) if n <= BROADCAST_ROWS else placed, ["gx", "gy"]).where(own & _near())
    # Plain comparisons leave few pairs for the exact test, whose lambdas are not compiled.
    exact = _near_diagonally() & G.unit_meets_ring(around=F.col("__edges"))
    return pairs.where(exact).drop("gx", "gy", "xmin", "xmax", "ymin", "ymax", "__edges", *diagonals)


def broadcast_join(table: TripTable, regions: DataFrame, periods: DataFrame | None = None, dedupe: str = "identity") -> DataFrame:
    """(region_id, trip_id[, period_id]): trips that ever meet a region, and whose box meets a period.

    dedupe='identity' gives one row for each trip, region and period; 'projected' one for each trip and region.
    """
    rows = _once(table, designate_by_reference(table, regions, "space"))
    met = met_regions(rows, regions).select("region_id", "trip_id", "b_tmin", "b_tmax").distinct()
    if periods is None:
        return met.select("region_id", "trip_id")
    named = F.broadcast(periods.select(F.col("id").alias("period_id"), "t_lo", "t_hi"))
    joined = met.join(named, (F.col("b_tmax") >= F.col("t_lo")) & (F.col("b_tmin") < F.col("t_hi")))
    return joined.select("region_id", "trip_id", "period_id") if dedupe == "identity" else joined.select("region_id", "trip_id").distinct()


def port_visits(table: TripTable, ports: DataFrame, period: tuple[int, int], ship: Column) -> DataFrame:
    """(region_id, n_ships): distinct ships that were in each port's area during the period."""
    rows = _once(table, designate_by_reference(table, ports, "space")).where((F.col("t1") >= period[0]) & (F.col("t0") <= period[1]))
    u_in, u_out = G.slab({"t": period})
    at = lambda a, u: F.col(f"{a}0") + F.col(u) * (F.col(f"{a}1") - F.col(f"{a}0"))
    # The stretch in the period, not the whole unit, must meet the port.
    clipped = rows.withColumn("__a", u_in).withColumn("__b", u_out).where("__a <= __b")
    moved = clipped.select("trip_id", at("x", "__a").alias("x0"), at("y", "__a").alias("y0"), at("x", "__b").alias("x1"), at("y", "__b").alias("y1"))
    return met_regions(moved, ports).groupBy("region_id").agg(F.countDistinct(ship).alias("n_ships"))


def trips_in_periods(table: TripTable, periods: DataFrame) -> DataFrame:
    """(trip_id): distinct trips whose box meets any of the periods; the first phase of fetching them."""
    named = F.broadcast(periods.select("t_lo", "t_hi"))
    return table.rows().join(named, (F.col("b_tmax") >= F.col("t_lo")) & (F.col("b_tmin") < F.col("t_hi")), "left_semi").select("trip_id").distinct()


def trip_trip_join(units: DataFrame, distance: float, cell: float, bucket: int) -> DataFrame:
    """(a, b): pairs of trips, a < b, that are ever within a distance of each other.

    Trips with the same units are one class, or some where they are many: its lowest id is joined for all of them.
    Units are dealt to cells of space and time, grown by the distance on one side; a cell is as long as nearly all trips,
    in whole buckets, and centred on multiples of its width. Python workers give each pair of a cell once, so pairs are
    neither shuffled nor grouped, unless both trips are in several cells: those are found apart and made distinct.
    """
    spark, fields = units.sparkSession, ["t0", "x0", "y0", "t1", "x1", "y1"]
    path = f"{shared_root(spark)}/trajengine/classes-{uuid.uuid4().hex}"
    ends = {f"{m}{a}": getattr(F, m)(getattr(F, g)(f"{a}0", f"{a}1")) for a in "xyt" for m, g in (("min", "least"), ("max", "greatest"))}
    paths = units.where("t1 > t0").groupBy("trip_id").agg(F.array_sort(F.collect_list(F.struct(*fields))).alias("path"), *(c.alias(n) for n, c in ends.items()))
    same = paths.groupBy("path").agg(F.array_sort(F.collect_list("trip_id")).alias("ids"), *(F.first(n).alias(n) for n in ends))
    some = F.transform(F.sequence(F.lit(0), F.floor((F.size("ids") - 1) / CLASS_IDS).cast("int")), lambda k: F.slice("ids", k * CLASS_IDS + 1, CLASS_IDS))
    found = same.withColumn("ids", F.explode(some)).select(F.col("ids")[0].alias("trip_id"), "ids", "path", *ends)
    found.write.parquet(path)
    classes = spark.read.schema(found.schema).parquet(path)
    begin, usual, total = classes.agg(F.min("mint"), F.percentile_approx(F.col("maxt") - F.col("mint"), 0.99), F.sum(F.size("path"))).first()
    # What was shuffled until here goes only when the driver collects its garbage.
    spark._jvm.System.gc()
    origin, width = (begin or 0) // bucket * bucket, bucket * -(-(usual or 1) // bucket)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-(total or 0) // TASK_UNITS))
    # A trifle more than the distance, for rounded places.
    reach = distance * (1 + 1e-6)

    def at(axis: str, end: Column) -> Column:
        return F.floor((end - origin) / width) if axis == "t" else F.floor(end / cell + 0.5)

    def cells(axis: str, low: Column, high: Column, grow: float) -> tuple[Column, Column]:
        return (at(axis, low), at(axis, high)) if axis == "t" else (at(axis, low - grow), at(axis, high + grow))

    def wide(grow: float) -> Column:
        spans = [cells(a, F.col(f"min{a}"), F.col(f"max{a}"), grow) for a in "xyt"]
        return F.array_max(F.array(*(high - low for low, high in spans))) > 0

    def dealt(rows: DataFrame) -> DataFrame:
        out, home = rows.select("trip_id", "ids", wide(0.0).alias("wide_a"), wide(reach).alias("wide_b"), F.inline("path")), F.lit(True)
        for a in "xyt":
            low, high = F.least(f"{a}0", f"{a}1"), F.greatest(f"{a}0", f"{a}1")
            out = out.withColumn(f"k{a}", F.explode(F.sequence(*cells(a, low, high, reach))))
            home = home & F.col(f"k{a}").between(*cells(a, low, high, 0.0))
        return out.withColumn("as_a", home)

    def near(rows: DataFrame, several: bool) -> DataFrame:
        # The units of a crowded cell are dealt to blocks; each block meets each.
        crowded = rows.groupBy("kx", "ky", "kt").count().where(F.col("count") > BLOCK_UNITS).withColumn("blocks", F.ceil(F.col("count") / BLOCK_UNITS)).drop("count")
        out = rows.join(F.broadcast(crowded), ["kx", "ky", "kt"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
        out = out.withColumn("own", F.pmod(F.xxhash64("trip_id"), F.col("blocks"))).withColumn("e", F.explode(F.sequence(F.lit(0).cast("long"), 2 * F.col("blocks") - 2)))
        other = F.col("e") - F.col("blocks")
        first = F.col("e") < F.col("blocks")
        out = out.withColumns({
            "ka": F.when(first, F.col("own")).otherwise(other + F.when(other >= F.col("own"), 1).otherwise(0)), "kb": F.when(first, F.col("e")).otherwise(F.col("own")),
            "as_a": F.col("as_a") & first, "as_b": ~first | (F.col("e") == F.col("own")),
        }).where("as_a or as_b").drop("own", "e", "blocks")
        keys = ["kx", "ky", "kt", "ka", "kb"]
        return out.repartition(parts, *keys).sortWithinPartitions(*keys, "trip_id", "t0").mapInArrow(finder(distance, several), "a long, b long")

    rows = dealt(classes)
    once, often = near(rows, False), near(rows.where("wide_b"), True).distinct()
    within = classes.where(F.size("ids") > 1).select(F.explode("ids").alias("a"), "ids").select("a", F.explode("ids").alias("b")).where("a < b")
    return once.unionAll(often).unionAll(within)

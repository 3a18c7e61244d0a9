"""Distributed functions over pieces of trips.

The worker is evaluated on each stored piece, the combiner is an aggregate by trip (so Spark combines
partial results where they are), and the final step is an expression on the combined value. Combiners do
not depend on the order in which pieces arrive. Where trips are whole the function is the same over all units.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.temporal import ops


@dataclass
class DistFunction:
    name: str
    worker: Callable[[], Column]
    combiner: Callable[[Column], Column]
    final: Callable[[Column], Column]
    worker_text: str = ""
    combiner_text: str = ""
    final_text: str = ""


FUNCTIONS: dict[str, DistFunction] = {}


def register(name: str, worker, combiner, final=lambda c: c, texts: tuple[str, str, str] = ("expression", "aggregate", "expression")) -> DistFunction:
    FUNCTIONS[name] = DistFunction(name, worker, combiner, final, *texts)
    return FUNCTIONS[name]


def apply(rows: DataFrame, name: str | DistFunction) -> DataFrame:
    """(trip_id, value) of a registered or given function over stored rows, each unit or piece once."""
    f = name if isinstance(name, DistFunction) else FUNCTIONS[name]
    return rows.select("trip_id", f.worker().alias("w")).groupBy("trip_id").agg(f.combiner(F.col("w")).alias("c")).select("trip_id", f.final(F.col("c")).alias("value"))


def _own(axis: str, at: str) -> Column:
    return F.col(f"{axis}0") + F.col(at) * (F.col(f"{axis}1") - F.col(f"{axis}0"))


def _span() -> Column:
    return (F.col("u1") - F.col("u0")) * (F.col("t1") - F.col("t0"))


def _weighted(axis: str) -> Column:
    mid = F.col(f"{axis}0") + (F.col("u0") + F.col("u1")) / 2 * (F.col(f"{axis}1") - F.col(f"{axis}0"))
    return F.struct((mid * _span()).alias("i"), _span().alias("d"))


def _pairs(c: Column) -> Column:
    return F.struct(F.sum(c["i"]).alias("i"), F.sum(c["d"]).alias("d"))


register("length", ops.piece_length, F.sum, texts=("length of the piece", "sum", "identity"))
register("duration", _span, F.sum, texts=("duration of the piece", "sum", "identity"))
register("mean_x", lambda: _weighted("x"), _pairs, lambda c: F.try_divide(c["i"], c["d"]), ("integral, duration", "sum, sum", "ratio"))
register("mean_y", lambda: _weighted("y"), _pairs, lambda c: F.try_divide(c["i"], c["d"]), ("integral, duration", "sum, sum", "ratio"))
register("max_speed", lambda: ops.unit_speed(3600.0), F.max, texts=("speed of the piece", "max", "identity"))
register("num_units", lambda: F.col("seq"), F.countDistinct, texts=("unit of the piece", "distinct count", "identity"))
#: Bounds are those of the stored stretches, so a piece needs no look at its neighbours.
register(
    "box",
    lambda: F.struct(*(f(_own(a, "u0"), _own(a, "u1")).alias(f"{a}{n}") for a in "xyt" for f, n in ((F.least, "min"), (F.greatest, "max")))),
    lambda c: F.struct(*(f(c[f"{a}{n}"]).alias(f"{a}{n}") for a in "xyt" for f, n in ((F.min, "min"), (F.max, "max")))),
    texts=("box of the piece", "min, max", "identity"),
)
register(
    "num_points",
    lambda: F.struct("seq", "degenerate"),
    lambda c: F.struct(F.countDistinct(c["seq"]).alias("n"), F.bool_or(c["degenerate"]).alias("alone")),
    lambda c: F.when(c["alone"], F.lit(1).cast("long")).otherwise(c["n"] + 1),
    ("unit of the piece", "distinct count", "one more than units"),
)


def position_at(t: int) -> DistFunction:
    """(x, y) at an instant, null where the trip is not defined. Pieces keep their whole unit, so all of one unit agree."""
    part = F.coalesce(F.try_divide((F.lit(t) - F.col("t0")).cast("double"), (F.col("t1") - F.col("t0")).cast("double")), F.lit(0.0))
    there = F.struct("seq", *((F.col(f"{a}0") + part * (F.col(f"{a}1") - F.col(f"{a}0"))).alias(a) for a in "xy"))
    return DistFunction("position_at", lambda: F.when(F.lit(t).between(F.col("t0"), F.col("t1")), there), F.max, lambda c: F.struct(c["x"].alias("x"), c["y"].alias("y")), "position in the piece's unit", "last unit", "its position")


def speed_compared(op: str, value: float, always: bool = False, per: float = 3600.0) -> DistFunction:
    """Whether the speed ever, or always, stands in a relation to a value."""
    return DistFunction("speed_compared", lambda: ops.COMPARE[op](ops.unit_speed(per), F.lit(value)), F.bool_and if always else F.bool_or, lambda c: c, "comparison in the piece", "and" if always else "or", "identity")


#: The example: each piece's cumulative length from 0, concatenated, sorted by start, each shifted by the end of the one before.
register(
    "cumulative_length",
    lambda: F.struct((F.col("t0") + F.col("u0") * (F.col("t1") - F.col("t0"))).alias("t0"), (F.col("t0") + F.col("u1") * (F.col("t1") - F.col("t0"))).alias("t1"), F.col("seq").alias("seq"), F.col("u0").alias("u0"), ops.piece_length().alias("v")),
    F.collect_list,
    lambda c: F.aggregate(
        F.array_sort(F.transform(c, lambda p: F.struct(p["seq"].alias("seq"), p["u0"].alias("u0"), p["t0"].alias("t0"), p["t1"].alias("t1"), p["v"].alias("v")))),
        F.struct(F.lit(0.0).alias("end"), F.array().cast("array<struct<t0:double,v0:double,t1:double,v1:double>>").alias("out")),
        lambda acc, p: F.struct((acc["end"] + p["v"]).alias("end"), F.concat(acc["out"], F.array(F.struct(p["t0"].alias("t0"), acc["end"].alias("v0"), p["t1"].alias("t1"), (acc["end"] + p["v"]).alias("v1")))).alias("out")),
        lambda acc: acc["out"],
    ),
    ("array with the piece's cumulative length", "concatenation", "sort by start, carry the end value, merge"),
)


def cumulative_length_rows(rows: DataFrame) -> DataFrame:
    """The same for trips of any length: running sums by window instead of an array for each trip."""
    from pyspark.sql.window import Window

    path = Window.partitionBy("trip_id").orderBy("seq", "u0").rowsBetween(Window.unboundedPreceding, 0)
    v1 = F.sum(ops.piece_length()).over(path)
    at = lambda u: F.col("t0") + F.col(u) * (F.col("t1") - F.col("t0"))
    return rows.select("trip_id", "seq", "u0", at("u0").alias("t0"), (v1 - ops.piece_length()).alias("v0"), at("u1").alias("t1"), v1.alias("v1"))

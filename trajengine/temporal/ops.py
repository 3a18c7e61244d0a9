"""Operations on temporal values, over unit rows or vertex rows. All are column expressions and aggregates.

A temporal float is a table (trip_id, t0, v0, t1, v1): linear between v0 and v1, or a step where they are equal.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SECOND = 1_000_000


def axes_of(units: DataFrame) -> str:
    return "xyz" if "z0" in units.columns else "xy"


def unit_length(axes: str = "xy") -> Column:
    """Distance travelled in a unit, in the plane or in space."""
    d = [F.col(f"{a}1") - F.col(f"{a}0") for a in axes]
    return F.sqrt(sum((x * x for x in d[1:]), d[0] * d[0]))


def piece_length() -> Column:
    return (F.col("u1") - F.col("u0")) * unit_length()


def unit_speed(per: float = 1.0, axes: str = "xy") -> Column:
    """Units of distance in `per` seconds; null for instants."""
    return F.try_divide(unit_length(axes) * per * SECOND, (F.col("t1") - F.col("t0")).cast("double"))


def length(units: DataFrame) -> DataFrame:
    return units.groupBy("trip_id").agg(F.sum(unit_length(axes_of(units))).alias("length"))


def speed(units: DataFrame, per: float = 1.0) -> DataFrame:
    """A step temporal float."""
    return units.where("t1 > t0").select("trip_id", "t0", unit_speed(per, axes_of(units)).alias("v0"), "t1", unit_speed(per, axes_of(units)).alias("v1"))


def cumulative_length(units: DataFrame) -> DataFrame:
    """A linear temporal float of the distance so far."""
    path = Window.partitionBy("trip_id").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    run = units.select("trip_id", "seq", "t0", "t1", F.sum(unit_length(axes_of(units))).over(path).alias("v1"), unit_length(axes_of(units)).alias("d"))
    return run.select("trip_id", "t0", (F.col("v1") - F.col("d")).alias("v0"), "t1", "v1")


COMPARE = {">": lambda a, b: a > b, "<": lambda a, b: a < b, ">=": lambda a, b: a >= b, "<=": lambda a, b: a <= b, "=": lambda a, b: a == b, "<>": lambda a, b: a != b}


def _reached(op: str, value: float) -> Column:
    """Whether a stretch from v0 to v1 ever stands in the relation to the value."""
    test = COMPARE[op]
    ends = test(F.col("v0"), F.lit(value)) | test(F.col("v1"), F.lit(value))
    return ends | F.lit(value).between(F.least("v0", "v1"), F.greatest("v0", "v1")) if op == "=" else ends


def ever(tfloat: DataFrame, op: str, value: float) -> DataFrame:
    """trip_id of those that ever compare so."""
    return tfloat.where(_reached(op, value)).select("trip_id").distinct()


def always(tfloat: DataFrame, op: str, value: float) -> DataFrame:
    """trip_id of those that always compare so: every end does, which for a linear stretch is enough but for <>."""
    test = COMPARE[op]
    both = test(F.col("v0"), F.lit(value)) & test(F.col("v1"), F.lit(value))
    if op == "<>":
        both = both & ~F.lit(value).between(F.least("v0", "v1"), F.greatest("v0", "v1"))
    return tfloat.groupBy("trip_id").agg(F.bool_and(both).alias("ok")).where("ok").select("trip_id")


def tw_avg(tfloat: DataFrame) -> DataFrame:
    """(trip_id, tw_avg): integral over duration; null without duration."""
    span = (F.col("t1") - F.col("t0")).cast("double")
    return tfloat.groupBy("trip_id").agg(F.try_divide(F.sum((F.col("v0") + F.col("v1")) / 2 * span), F.sum(span)).alias("tw_avg"))


def at_instant(units: DataFrame, t: int) -> DataFrame:
    """(trip_id, x, y) of the trips that are defined at an instant."""
    u = F.try_divide((F.lit(t) - F.col("t0")).cast("double"), (F.col("t1") - F.col("t0")).cast("double"))
    part = F.coalesce(u, F.lit(0.0))
    at = [(F.col(f"{a}0") + part * (F.col(f"{a}1") - F.col(f"{a}0"))).alias(a) for a in "xy"]
    # A vertex belongs to the unit it starts; only the last one is a unit's end.
    found = units.where((F.col("t0") <= t) & (F.col("t1") >= t)).select("trip_id", "seq", *at)
    return found.groupBy("trip_id").agg(F.max_by(F.struct("x", "y"), "seq").alias("p")).select("trip_id", "p.x", "p.y")


def clip_to_period(units: DataFrame, lo: int, hi: int) -> DataFrame:
    """Units cut to a period."""
    from trajengine.geometry.clip import clip_to_box

    return clip_to_box(units, {"t": (lo, hi)})


def clip_to_periods(units: DataFrame, periods: DataFrame) -> DataFrame:
    """Units cut to each of some periods (id, t_lo, t_hi); periods are broadcast as a reference table."""
    from trajengine.geometry.clip import clip_to_box

    near = units.join(F.broadcast(periods.select(F.col("id").alias("period_id"), "t_lo", "t_hi")), (F.col("t1") >= F.col("t_lo")) & (F.col("t0") <= F.col("t_hi")))
    return clip_to_box(near, {"t": (F.col("t_lo"), F.col("t_hi"))})


# Distance between trips.


def shared_stretches(units: DataFrame, query: DataFrame, bucket: int | None = None, by: list[str] = ()) -> DataFrame:
    """Stretches of time on which a unit and a unit of the query trip are both defined.

    (trip_id, lo, hi, p0x, p0y, dx, dy): position of the unit relative to the query at lo, and the change until hi.
    With a bucket of microseconds the join is an equality of time buckets; a pair is kept in the bucket of its start.
    Stored pieces count for their own stretch only. `by` names columns of the query that its stretches keep.
    """
    piece = "u0" in units.columns
    begin = F.col("t0") + F.col("u0") * (F.col("t1") - F.col("t0")) if piece else F.col("t0").cast("double")
    end = F.col("t0") + F.col("u1") * (F.col("t1") - F.col("t0")) if piece else F.col("t1").cast("double")
    a = units.where("t1 > t0").select("trip_id", begin.cast("double").alias("a0"), end.cast("double").alias("a1"), *(F.col(f"{c}").cast("double").alias(f"a_{c}") for c in ("t0", "t1", "x0", "y0", "x1", "y1")))
    b = query.where("t1 > t0").select(*by, *(F.col(f"{c}").cast("double").alias(f"b_{c}") for c in ("t0", "t1", "x0", "y0", "x1", "y1")))
    lo, hi = F.greatest("a0", "b_t0"), F.least("a1", "b_t1")
    if bucket:
        span = lambda p, q: F.explode(F.sequence(F.floor(F.col(p) / bucket), F.floor(F.col(q) / bucket)))
        both = a.withColumn("k", span("a0", "a1")).join(b.withColumn("kb", span("b_t0", "b_t1")), F.col("k") == F.col("kb")).where((lo < hi) & (F.floor(lo / bucket) == F.col("k")))
    else:
        both = a.join(F.broadcast(b), (F.col("a0") < F.col("b_t1")) & (F.col("b_t0") < F.col("a1")))
    both = both.withColumn("lo", lo).withColumn("hi", hi)

    def at(side: str, axis: str, t: Column) -> Column:
        p, q = F.col(f"{side}_{axis}0"), F.col(f"{side}_{axis}1")
        return p + (q - p) * ((t - F.col(f"{side}_t0")) / (F.col(f"{side}_t1") - F.col(f"{side}_t0")))

    start = {c: at("a", c, F.col("lo")) - at("b", c, F.col("lo")) for c in "xy"}
    stop = {c: at("a", c, F.col("hi")) - at("b", c, F.col("hi")) for c in "xy"}
    return both.select(*by, "trip_id", "lo", "hi", *(start[c].alias(f"p{c}") for c in "xy"), *((stop[c] - start[c]).alias(f"d{c}") for c in "xy"))


def temporal_distance(stretches: DataFrame, by: list[str] = ()) -> DataFrame:
    """A linear temporal float of the distance, with a vertex where a stretch is nearest."""
    px, py, dx, dy = (F.col(c) for c in ("px", "py", "dx", "dy"))
    turn = F.try_divide(-(px * dx + py * dy), dx * dx + dy * dy)
    dist = lambda s: F.sqrt((px + s * dx) * (px + s * dx) + (py + s * dy) * (py + s * dy))
    steps = F.when((turn > 0) & (turn < 1), F.array(F.struct(F.lit(0.0).alias("a"), turn.alias("b")), F.struct(turn.alias("a"), F.lit(1.0).alias("b")))).otherwise(F.array(F.struct(F.lit(0.0).alias("a"), F.lit(1.0).alias("b"))))
    each = stretches.withColumn("s", F.explode(steps))
    at = lambda s: F.col("lo") + s * (F.col("hi") - F.col("lo"))
    return each.select(*by, "trip_id", at(F.col("s.a")).alias("t0"), dist(F.col("s.a")).alias("v0"), at(F.col("s.b")).alias("t1"), dist(F.col("s.b")).alias("v1"))


def mean_distance(stretches: DataFrame, integration: str = "linear", by: list[str] = ()) -> DataFrame:
    """(trip_id, integral, duration): of the distance as a temporal float, or of the true distance ('exact')."""
    if integration == "linear":
        span = F.col("t1") - F.col("t0")
        return temporal_distance(stretches, by).groupBy(*by, "trip_id").agg(F.sum((F.col("v0") + F.col("v1")) / 2 * span).alias("integral"), F.sum(span).alias("duration"))
    px, py, dx, dy = (F.col(c) for c in ("px", "py", "dx", "dy"))
    a, b, c = dx * dx + dy * dy, 2 * (px * dx + py * dy), px * px + py * py
    disc = F.greatest(4 * a * c - b * b, F.lit(0.0))

    def anti(s: float) -> Column:
        f = F.sqrt(F.greatest(a * s * s + b * s + c, F.lit(0.0)))
        tail = F.when(disc > 1e-9 * (a * c + 1), F.try_divide(disc, 8 * a * F.sqrt(a)) * F.asinh(F.try_divide(2 * a * s + b, F.sqrt(disc)))).otherwise(0.0)
        return F.try_divide((2 * a * s + b) * f, 4 * a) + tail

    mean = F.when(a > 0, anti(1.0) - anti(0.0)).otherwise(F.sqrt(c))
    # Where the paths cross in one point the antiderivative has two branches.
    turn = F.try_divide(-b, 2 * a)
    straight = (disc <= 1e-9 * (a * c + 1)) & (turn > 0) & (turn < 1)
    mean = F.when(straight, F.sqrt(a) * (turn * turn + (1 - turn) * (1 - turn)) / 2).otherwise(mean)
    span = F.col("hi") - F.col("lo")
    return stretches.groupBy(*by, "trip_id").agg(F.sum(mean * span).alias("integral"), F.sum(span).alias("duration"))


def min_distance(stretches: DataFrame) -> DataFrame:
    """(trip_id, min_distance, at): the nearest approach and its first instant."""
    return temporal_distance(stretches).select("trip_id", F.least("v0", "v1").alias("d"), F.when(F.col("v0") <= F.col("v1"), F.col("t0")).otherwise(F.col("t1")).alias("t")).groupBy("trip_id").agg(F.min("d").alias("min_distance"), F.min_by("t", F.struct("d", "t")).alias("at"))


# Aggregates over time.


def t_sum(changes: DataFrame, bucket: int = 86_400_000_000) -> DataFrame:
    """(t_from, t_to, n) from (t, d): running sums of changes.

    Sums within buckets of time run side by side; each bucket starts from the sum of those before, of which there are few.
    """
    step = changes.groupBy("t").agg(F.sum("d").alias("d")).withColumn("k", F.floor(F.col("t") / bucket))
    by_bucket = step.groupBy("k").agg(F.sum("d").alias("s"), F.min("t").alias("first"))
    buckets = Window.orderBy("k")
    before = by_bucket.select("k", (F.sum("s").over(buckets.rowsBetween(Window.unboundedPreceding, 0)) - F.col("s")).alias("base"), F.lead("first").over(buckets).alias("next"))
    inner = Window.partitionBy("k").orderBy("t")
    run = step.join(F.broadcast(before), "k").select(F.col("t").alias("t_from"), F.coalesce(F.lead("t").over(inner), F.col("next")).alias("t_to"), (F.col("base") + F.sum("d").over(inner.rowsBetween(Window.unboundedPreceding, 0))).alias("n"))
    return run.where("t_to is not null")


def presence_changes(units: DataFrame) -> DataFrame:
    """(t, d): +1 where a trip begins and -1 where it ends; half-open, so that pieces add up to the trip.

    Rows must hold each trip once: the home copy, or all pieces.
    """
    if "u0" in units.columns:
        ends = units.where("t1 > t0").groupBy("trip_id", "seq").agg(F.min("t0").alias("t0"), F.max("t1").alias("t1")).groupBy("trip_id").agg(F.min("t0").alias("a"), F.max("t1").alias("b"))
    else:
        ends = units.where("t1 > t0").groupBy("trip_id").agg(F.min("t0").alias("a"), F.max("t1").alias("b"))
    return ends.select(F.explode(F.array(F.struct(F.col("a").alias("t"), F.lit(1).alias("d")), F.struct(F.col("b").alias("t"), F.lit(-1).alias("d")))).alias("e")).select("e.t", "e.d")


def t_count(units: DataFrame) -> DataFrame:
    """(t_from, t_to, n): the number of trips that are defined."""
    return t_sum(presence_changes(units))


def t_extreme(tfloat: DataFrame, bucket: int = 86_400_000_000) -> DataFrame:
    """(k, t_min, t_max, t_avg) of a temporal float of many trips, by bucket of time."""
    cut = tfloat.withColumn("k", F.explode(F.sequence(F.floor(F.col("t0") / bucket), F.floor(F.col("t1") / bucket))))
    lo, hi = F.greatest(F.col("t0"), F.col("k") * bucket), F.least(F.col("t1"), (F.col("k") + 1) * bucket)
    v = lambda t: F.col("v0") + F.coalesce(F.try_divide((t - F.col("t0")).cast("double"), (F.col("t1") - F.col("t0")).cast("double")), F.lit(0.0)) * (F.col("v1") - F.col("v0"))
    span = (hi - lo).cast("double")
    return cut.where(lo < hi).groupBy("k").agg(F.min(F.least(v(lo), v(hi))).alias("t_min"), F.max(F.greatest(v(lo), v(hi))).alias("t_max"), F.try_divide(F.sum((v(lo) + v(hi)) / 2 * span), F.sum(span)).alias("t_avg"))


def centroid(units: DataFrame) -> DataFrame:
    """(trip_id, cx, cy): the time-weighted mean position."""
    span = (F.col("t1") - F.col("t0")).cast("double")
    return units.groupBy("trip_id").agg(*(F.try_divide(F.sum((F.col(f"{a}0") + F.col(f"{a}1")) / 2 * span), F.sum(span)).alias(f"c{a}") for a in "xy"))


def accessors(units: DataFrame) -> DataFrame:
    """(trip_id, start_t, end_t, duration, num_points, start_x, start_y, end_x, end_y)."""
    first, last = F.min_by(F.struct("x0", "y0"), "seq"), F.max_by(F.struct("x1", "y1"), "seq")
    points = F.sum(F.when(F.col("degenerate"), 1).otherwise(F.when(F.col("seq") == 1, 2).otherwise(1)))
    out = units.groupBy("trip_id").agg(F.min("t0").alias("start_t"), F.max("t1").alias("end_t"), points.cast("long").alias("num_points"), first.alias("a"), last.alias("b"))
    return out.select("trip_id", "start_t", "end_t", (F.col("end_t") - F.col("start_t")).alias("duration"), "num_points", F.col("a.x0").alias("start_x"), F.col("a.y0").alias("start_y"), F.col("b.x1").alias("end_x"), F.col("b.y1").alias("end_y"))


def lift(a: DataFrame, b: DataFrame, op: str) -> DataFrame:
    """a op b (+, -, *, <, >) of two temporal floats of the same trips, on their shared time.

    Stretches are cut where a product turns or the two are equal, so a product's extremes are vertices, and a comparison is a
    step (1 or 0) that holds inside its stretch.
    """
    left = a.select("trip_id", *(F.col(c).alias(f"a_{c}") for c in ("t0", "v0", "t1", "v1")))
    right = b.select("trip_id", *(F.col(c).alias(f"b_{c}") for c in ("t0", "v0", "t1", "v1")))
    both = left.join(right, "trip_id").withColumn("t0", F.greatest("a_t0", "b_t0")).withColumn("t1", F.least("a_t1", "b_t1")).where("t0 < t1")
    v = lambda s, t: F.col(f"{s}_v0") + (F.col(t) - F.col(f"{s}_t0")) / (F.col(f"{s}_t1") - F.col(f"{s}_t0")) * (F.col(f"{s}_v1") - F.col(f"{s}_v0"))
    both = both.select("trip_id", "t0", "t1", *(v(n, t).alias(f"{n}{i}") for n in "ab" for i, t in enumerate(("t0", "t1"))))
    if op in "+-":
        do = (lambda x, y: x + y) if op == "+" else (lambda x, y: x - y)
        return both.select("trip_id", "t0", do(F.col("a0"), F.col("b0")).alias("v0"), "t1", do(F.col("a1"), F.col("b1")).alias("v1"))
    da, db = F.col("a1") - F.col("a0"), F.col("b1") - F.col("b0")
    turn = F.try_divide(-(F.col("a0") * db + F.col("b0") * da), 2 * da * db) if op == "*" else F.try_divide(F.col("b0") - F.col("a0"), da - db)
    ends = lambda p, q: F.struct(p.alias("p"), q.alias("q"))
    zero, one = F.lit(0.0), F.lit(1.0)
    each = both.withColumn("s", F.explode(F.when((turn > 0) & (turn < 1), F.array(ends(zero, turn), ends(turn, one))).otherwise(F.array(ends(zero, one)))))
    at = lambda n, u: F.col(f"{n}0") + u * (F.col(f"{n}1") - F.col(f"{n}0"))
    when = lambda u: F.col("t0") + u * (F.col("t1") - F.col("t0"))
    p, q = F.col("s.p"), F.col("s.q")
    if op == "*":
        return each.select("trip_id", when(p).alias("t0"), (at("a", p) * at("b", p)).alias("v0"), when(q).alias("t1"), (at("a", q) * at("b", q)).alias("v1"))
    # A stretch without a crossing inside: its middle decides.
    x, y = at("a", (p + q) / 2), at("b", (p + q) / 2)
    holds = ((x < y) if op == "<" else (x > y)).cast("double")
    return each.select("trip_id", when(p).alias("t0"), holds.alias("v0"), when(q).alias("t1"), holds.alias("v1"))

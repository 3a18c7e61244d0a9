"""The registered queries of the engine, each with SQL on the raw tables where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from trajengine import carriers, operators, workloads
from trajengine.carriers import DAY, EPOCH_2024
from trajengine.distfunc import registry
from trajengine.functions import bearing
from trajengine.geometry import predicates as G
from trajengine.geometry.clip import clip_to_box, clip_to_ring
from trajengine.oracles import sql as Q
from trajengine.partition import quality, zorder
from trajengine.partition.cutter import stitched
from trajengine.partition.hierarchical import plan_hierarchical, placements
from trajengine.partition.merge import merge_tiles
from trajengine.partition.regions import partition_by_regions
from trajengine.partition.tiling import build_tiles, tile_frame
from trajengine.query import planner
from trajengine.query.executors import join, knn, trajectory
from trajengine.query.executors.range import box_query, range_query
from trajengine.query.tagger import Predicate, TaggedQuery
from trajengine.storage import carrier_units, layout
from trajengine.temporal import ops
from trajengine.temporal.units import normalised, trip_boxes, vertices

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
PARTS = 36
METHODS = {"hier": "hierarchical", "tiled": "tiling", "full": "full_scan"}
#: A polygon with a notch, a period and an instant that the sample queries use.
REGION = [(500.0, 500.0), (4500.0, 500.0), (4500.0, 2500.0), (2500.0, 2500.0), (2500.0, 4500.0), (500.0, 4500.0)]
PERIOD = (EPOCH_2024 + 4 * DAY, EPOCH_2024 + 14 * DAY)
INSTANT = EPOCH_2024 + 10 * DAY + 43_200_000_000
BOX = {"x": (1000, 6000), "y": (1000, 6000), "t": PERIOD}
IDS = [8 * i + i % 4 for i in range(0, 150, 3)]
EVER_SPEED = 36.0
#: All kinds of events that the table has.
#: A value that x is compared with.
LEVEL = 4000.0
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def add(name: str, query: Callable, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def week(spark, sf_dir):
    return carrier_units(spark, sf_dir, "ev_week")


def r4(c, name: str):
    return F.round(c, 4).alias(name)


# Carriers and reference tables.

for _c in carriers.CARRIERS:
    add(f"carrier_{_c}", lambda s, d, c=_c: carriers.load(s, d, c), Q.query(_c, select=f"SELECT trip_id, t, x, y{', z' if _c == 'em_trip' else ''} FROM pts"))
add("ref_streets", lambda s, d: carriers.streets(s, d).select("id", "kind", F.size("ring").alias("corners"), "xmin", "xmax", "ymin", "ymax"),
    f"WITH {Q.STREETS} SELECT id, CASE id % 3 WHEN 0 THEN 'rectangle' WHEN 1 THEN 'diamond' ELSE 'ell' END AS kind, CAST(count(*) AS INTEGER) AS corners, min(ax) AS xmin, max(ax) AS xmax, min(ay) AS ymin, max(ay) AS ymax FROM eg GROUP BY id")
add("ref_ports", lambda s, d: carriers.ports(s, d).select("id", "x", "y", "xmin", "xmax", "ymin", "ymax"),
    f"WITH {Q.ports(1 << 62)} SELECT id, (min(ax) + max(ax)) / 2 AS x, (min(ay) + max(ay)) / 2 AS y, min(ax) AS xmin, max(ax) AS xmax, min(ay) AS ymin, max(ay) AS ymax FROM eg GROUP BY id")
add("ref_periods", lambda s, d: carriers.periods(s, d), f"SELECT CAST(r_regionkey AS INTEGER) AS id, CAST(r_regionkey AS BIGINT) * {DAY} + {EPOCH_2024} AS t_lo, CAST(r_regionkey AS BIGINT) * {DAY} + {EPOCH_2024 + 10 * DAY} AS t_hi FROM region")
add("units", lambda s, d: week(s, d), Q.query("ev_week", Q.UNITS, select="SELECT * FROM u"))
add("trip_boxes", lambda s, d: trip_boxes(week(s, d)), Q.query("ev_week", Q.BOXES, select="SELECT * FROM tb"))

# Partitioning.

EXTENT = {a: (float(lo), float(hi)) for a, (lo, hi) in workloads.EXTENT.items()}


def hier_slices(s, d):
    at = lambda c: F.floor((F.col(c) - EPOCH_2024) / (3 * DAY)).cast("int")
    return trip_boxes(week(s, d)).withColumn("slice", F.explode(F.sequence(at("b_tmin"), at("b_tmax")))).groupBy("slice").agg(F.count(F.lit(1)).alias("n_trips"), F.sum("n_points").alias("n_points"))


add("hier_slices", hier_slices, Q.query("ev_week", Q.BOXES, select=f"SELECT CAST(s AS INTEGER) AS slice, count(*) AS n_trips, CAST(sum(n_points) AS BIGINT) AS n_points FROM tb, generate_series((b_tmin - {EPOCH_2024}) // {3 * DAY}, (b_tmax - {EPOCH_2024}) // {3 * DAY}) g(s) GROUP BY s"))
add("hier_slice_copies", lambda s, d: trip_boxes(week(s, d)).select("trip_id", (F.floor((F.col("b_tmax") - EPOCH_2024) / (3 * DAY)) - F.floor((F.col("b_tmin") - EPOCH_2024) / (3 * DAY)) + 1).cast("long").alias("copies")),
    Q.query("ev_week", Q.BOXES, select=f"SELECT trip_id, (b_tmax - {EPOCH_2024}) // {3 * DAY} - (b_tmin - {EPOCH_2024}) // {3 * DAY} + 1 AS copies FROM tb"))


def hier_plan(s, d, **options):
    boxes = trip_boxes(week(s, d))
    plan = plan_hierarchical(boxes, PARTS, **options)
    where = placements(boxes, plan, options.get("placement", "overlap"))
    return where.groupBy("part_id").agg(F.count(F.lit(1)).alias("n_trips"))


add("hier_balance", hier_plan)
add("hier_balance_space_time", lambda s, d: hier_plan(s, d, order="space_time"))
add("hier_balance_day", lambda s, d: hier_plan(s, d, slices="day"))
add("hier_balance_least_loaded", lambda s, d: hier_plan(s, d, assign="least_loaded"))


def _cells(level: int) -> list[str]:
    return [Q.cell(a, *EXTENT[a], level) for a in ("x", "y", "t")]


def level_counts(s, d):
    from trajengine.partition.tiling import cell_of

    points = normalised(carriers.load(s, d, "ev_week"))
    out = None
    for level in (1, 2, 3):
        code = zorder.encode(level, *(cell_of(a, EXTENT[a], level) for a in ("x", "y", "t")))
        one = points.select(F.lit(level).alias("level"), code.alias("code"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("level", "code").agg(F.count(F.lit(1)).alias("n_points"))


add("tiles_level_counts", level_counts, Q.query("ev_week", select=" UNION ALL ".join(f"SELECT CAST({lv} AS INTEGER) AS level, CAST({Q.zcode(lv, *_cells(lv))} AS BIGINT) AS code, count(*) AS n_points FROM pts GROUP BY 2" for lv in (1, 2, 3))))
def codes(s, d):
    from trajengine.partition.tiling import cell_of

    return normalised(carriers.load(s, d, "ev_week")).select("trip_id", "t", zorder.encode(8, *(cell_of(a, EXTENT[a], 8) for a in ("x", "y", "t"))).alias("code"))


add("zorder_codes", codes, Q.query("ev_week", select=f"SELECT trip_id, t, CAST({Q.zcode(8, *[Q.cell(a, *EXTENT[a], 8) for a in ('x', 'y', 't')])} AS BIGINT) AS code FROM pts"))


def tiles(s, d, carrier="ev_week", m=PARTS, merged=False, **options):
    merge = options.pop("merge", {})
    catalog = build_tiles(normalised(carriers.load(s, d, carrier)), m, **options)
    return tile_frame(s, merge_tiles(catalog, m, **merge) if merged else catalog)


def _leaves_sql(depth: int = 6) -> str:
    """Leaves by counts of each level: children of cells over capacity that are not over it themselves."""
    ex = "ex AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, CAST(min(t) AS DOUBLE) AS t0, CAST(max(t) AS DOUBLE) AS t1, count(*) AS n FROM pts)"
    cells = [f"CAST(least({(1 << depth) - 1}, greatest(0, floor(({a} - {a}0) / ({a}1 - {a}0) * {1 << depth}))) AS BIGINT)" for a in ("x", "y", "t")]
    fine = f"fine AS (SELECT {Q.zcode(depth, *cells)} AS code, n FROM pts, ex)"
    by_level = "cnt AS (" + " UNION ALL ".join(f"SELECT {lv} AS level, code >> {3 * (depth - lv)} AS code, count(*) AS k FROM fine GROUP BY ALL" for lv in range(depth + 1)) + ")"
    heavy = f"heavy AS (SELECT level, code FROM cnt, ex WHERE k > n / {PARTS}.0)"
    child = "child AS (SELECT level + 1 AS level, (code << 3) + b AS code FROM heavy, generate_series(0, 7) g(b))"
    return Q.query("ev_week", ex, fine, by_level, heavy, child, select="SELECT CAST(c.level AS INTEGER) AS level, CAST(c.code AS BIGINT) AS code, coalesce(k, 0) AS n_points FROM child c LEFT JOIN cnt USING (level, code) WHERE NOT EXISTS (SELECT 1 FROM heavy h WHERE h.level = c.level AND h.code = c.code)")


add("tiles_leaves", lambda s, d: tiles(s, d).select("level", "code", "n_points"), _leaves_sql())
add("tiles_merge", lambda s, d: tiles(s, d, merged=True))
add("tiles_merge_per_round", lambda s, d: tiles(s, d, merged=True, merge={"increment": "per_round"}))
add("tiles_merge_early_stop", lambda s, d: tiles(s, d, merged=True, merge={"stop_inside_round": True}))
add("tiles_segments", lambda s, d: tiles(s, d, capacity_unit="segments", capacity=100.0))
add("tiles_4d", lambda s, d: tiles(s, d, "em_trip", 8))
add("tiles_skew", lambda s, d: tiles(s, d, "ev_skew", merged=True))
_lengths = Q.query("ev_week", Q.UNITS, select=f"SELECT trip_id, round(sum({Q.LENGTH}), 4) AS length FROM u GROUP BY trip_id")
add("cut_conservation", lambda s, d: layout(s, d, "ev_week", "tiling", PARTS).rows().groupBy("trip_id").agg(r4(F.sum(ops.piece_length()), "length")), _lengths)
add("stitch", lambda s, d: stitched(layout(s, d, "ev_week", "tiling", PARTS).rows()).select("trip_id", "seq", "t0", "x0", "y0", "t1", "x1", "y1", "degenerate"), ORACLES["units"])
add("region_tiling", lambda s, d: partition_by_regions(week(s, d), carriers.streets(s, d)).groupBy("trip_id").agg(r4(F.sum(ops.piece_length()), "length")), _lengths)
for _k, _m in (("hier", "hierarchical"), ("tiled", "tiling"), ("day_quadtree", "day_quadtree"), ("rtree3d", "rtree3d"), ("grid3d", "grid3d"), ("pivot_trie", "pivot_trie"), ("hash", "hash_id")):
    add(f"quality_{_k}", lambda s, d, m=_m: quality.report(layout(s, d, "ev_week", m, PARTS).rows()))
add("quality_summary", lambda s, d: quality.summary(layout(s, d, "ev_week", "tiling", PARTS).rows()))

# Range queries.

_spatial = Q.query("ev_week", Q.UNITS, Q.polygon(REGION), Q.met(), select="SELECT DISTINCT trip_id FROM met")
_temporal = Q.query("ev_week", Q.BOXES, select=f"SELECT trip_id FROM tb WHERE b_tmin <= {PERIOD[1]} AND b_tmax >= {PERIOD[0]}")
_conj = Q.query("ev_week", Q.UNITS, Q.BOXES, Q.polygon(REGION), Q.met(), select=f"SELECT DISTINCT trip_id FROM met JOIN tb USING (trip_id) WHERE b_tmin <= {PERIOD[1]} AND b_tmax >= {PERIOD[0]}")
_clip = "c AS (SELECT trip_id, seq, t0, x0 + a * (x1 - x0) AS x0, y0 + a * (y1 - y0) AS y0, x0 + b * (x1 - x0) AS x1, y0 + b * (y1 - y0) AS y1 FROM (SELECT *, {} AS a, {} AS b FROM u) WHERE a <= b)".format(*Q.slab({"t": PERIOD}))
_during = Q.query("ev_week", Q.UNITS, _clip, Q.polygon(REGION), Q.met("c"), select="SELECT DISTINCT trip_id FROM met")
_simul = Q.query("ev_week", Q.UNITS, select=f"SELECT DISTINCT trip_id FROM u WHERE {Q.in_box(BOX)}")


def on(method: str, carrier: str = "ev_week", m: int = PARTS):
    return lambda s, d: layout(s, d, carrier, METHODS.get(method, method), m)


for _v in METHODS:
    add(f"range_spatial_{_v}", lambda s, d, t=on(_v): range_query(t(s, d), geom=REGION), _spatial)
    add(f"range_temporal_{_v}", lambda s, d, t=on(_v): range_query(t(s, d), period=PERIOD), _temporal)
    add(f"range_conjunctive_{_v}", lambda s, d, t=on(_v): range_query(t(s, d), geom=REGION, period=PERIOD), _conj)
    add(f"range_simultaneous_{_v}", lambda s, d, t=on(_v): range_query(t(s, d), box=BOX, mode="simultaneous"), _simul)
    add(f"range_simultaneous_polygon_{_v}", lambda s, d, t=on(_v): range_query(t(s, d), geom=REGION, period=PERIOD, mode="simultaneous"), _during)
add("range_conjunctive_piece", lambda s, d: range_query(on("tiled")(s, d), geom=REGION, period=PERIOD, semantics="piece"))
for _b in ("day_quadtree", "rtree3d", "grid3d", "pivot_trie", "hash_id"):
    add(f"base_{_b}", lambda s, d, t=on(_b): range_query(t(s, d), box=BOX, mode="simultaneous"), _simul)
for _r, _test in (("overlaps", "b_xmax >= {x0} AND b_xmin <= {x1} AND b_ymax >= {y0} AND b_ymin <= {y1} AND b_tmax >= {t0} AND b_tmin <= {t1}"), ("contained", "b_xmin >= {x0} AND b_xmax <= {x1} AND b_ymin >= {y0} AND b_ymax <= {y1} AND b_tmin >= {t0} AND b_tmax <= {t1}"), ("contains", "b_xmin <= {x0} AND b_xmax >= {x1} AND b_ymin <= {y0} AND b_ymax >= {y1} AND b_tmin <= {t0} AND b_tmax >= {t1}")):
    _small = {"x": (3000, 3010), "y": (3000, 3010), "t": (EPOCH_2024 + 3 * DAY, EPOCH_2024 + 4 * DAY)} if _r == "contains" else BOX
    _where = _test.format(**{f"{a}{i}": _small[a][i] for a in "xyt" for i in (0, 1)})
    add(f"box_{_r}", lambda s, d, r=_r, b=_small: box_query(on("tiled")(s, d), b, r), Q.query("ev_week", Q.BOXES, select=f"SELECT trip_id FROM tb WHERE {_where}"))


def random_ranges(s, d, kind: str, fraction: float, method: str):
    out = None
    for i, box in enumerate(workloads.ranges(kind, fraction)):
        one = range_query(on(method)(s, d), box=box, mode="simultaneous").select(F.lit(i).alias("range_id"), "trip_id")
        out = one if out is None else out.unionByName(one)
    return out


def _ranges_sql(kind: str, fraction: float) -> str:
    parts = [f"SELECT DISTINCT CAST({i} AS INTEGER) AS range_id, trip_id FROM u WHERE {Q.in_box(b)}" for i, b in enumerate(workloads.ranges(kind, fraction))]
    return Q.query("ev_week", Q.UNITS, select=" UNION ALL ".join(parts))


for _kind in ("spatial", "temporal", "st"):
    for _p, _f in workloads.FRACTIONS.items():
        add(f"ranges_{_kind}_{_p}", lambda s, d, k=_kind, f=_f: random_ranges(s, d, k, f, "tiled"), _ranges_sql(_kind, _f))

# The same ranges by the other layouts; the pivot trie has no time.
for _v in ("hier", "day_quadtree", "rtree3d", "grid3d", "pivot_trie"):
    for _kind in ("spatial",) if _v == "pivot_trie" else ("spatial", "temporal", "st"):
        for _p, _f in workloads.FRACTIONS.items():
            add(f"ranges_{_kind}_{_p}_{_v}", lambda s, d, k=_kind, f=_f, v=_v: random_ranges(s, d, k, f, v), ORACLES[f"ranges_{_kind}_{_p}"])

# Joins with reference tables.

_pairs = Q.query("ev_week", Q.UNITS, Q.BOXES, Q.STREETS, Q.met(), select=f"SELECT id AS region_id, trip_id, CAST(r_regionkey AS INTEGER) AS period_id FROM met JOIN tb USING (trip_id) JOIN region ON b_tmax >= CAST(r_regionkey AS BIGINT) * {DAY} + {EPOCH_2024} AND b_tmin < CAST(r_regionkey AS BIGINT) * {DAY} + {EPOCH_2024 + 10 * DAY}")
for _v in METHODS:
    add(f"broadcast_join_{_v}", lambda s, d, t=on(_v): join.broadcast_join(t(s, d), carriers.streets(s, d), carriers.periods(s, d)), _pairs)
add("broadcast_join_projected", lambda s, d: join.broadcast_join(on("hier")(s, d), carriers.streets(s, d), carriers.periods(s, d), "projected"), f"SELECT DISTINCT region_id, trip_id FROM ({_pairs})")
_clip = "c AS (SELECT trip_id, seq, t0, x0 + a * (x1 - x0) AS x0, y0 + a * (y1 - y0) AS y0, x0 + b * (x1 - x0) AS x1, y0 + b * (y1 - y0) AS y1 FROM (SELECT *, {} AS a, {} AS b FROM u) WHERE a <= b)".format(*Q.slab({"t": PERIOD}))
for _n in workloads.PORT_ROWS:
    add(f"port_visits_n{_n}", lambda s, d, n=_n: join.port_visits(on("hier")(s, d), carriers.ports(s, d, n), PERIOD, F.floor(F.col("trip_id") / 8)),
        Q.query("ev_week", Q.UNITS, _clip, Q.ports(_n), Q.met("c"), select="SELECT id AS region_id, count(DISTINCT trip_id // 8) AS n_ships FROM met GROUP BY id"))
add("port_visits_tiled", lambda s, d: join.port_visits(on("tiled")(s, d), carriers.ports(s, d, 400), PERIOD, F.floor(F.col("trip_id") / 8)), ORACLES["port_visits_n400"])
add("ports_unvisited", lambda s, d: carriers.ports(s, d, 200).join(QUERIES["port_visits_n200"](s, d), F.col("id") == F.col("region_id"), "left_anti").select("id"), f"SELECT CAST(p_partkey AS BIGINT) AS id FROM part WHERE p_partkey < 200 AND p_partkey NOT IN (SELECT region_id FROM ({ORACLES['port_visits_n200']}))")
add("street_hit_counts", lambda s, d: carriers.streets(s, d).select("id").join(join.broadcast_join(on("tiled")(s, d), carriers.streets(s, d)), F.col("id") == F.col("region_id"), "left").groupBy("id").agg(F.count("trip_id").alias("n_trips")),
    Q.query("ev_week", Q.UNITS, Q.STREETS, Q.met(), select="SELECT CAST(n_nationkey AS INTEGER) AS id, count(met.trip_id) AS n_trips FROM nation LEFT JOIN met ON met.id = n_nationkey GROUP BY 1"))

# Trajectory queries.


def _speed_sql(condition: str) -> str:
    fast = f"t1 > t0 AND {Q.LENGTH} * 3600 * 1000000 / CAST(t1 - t0 AS DOUBLE) > {EVER_SPEED}"
    return Q.query("ev_week", Q.UNITS, f"hit AS (SELECT DISTINCT trip_id FROM u WHERE {condition} AND {fast})", select=f"SELECT trip_id, round(sum({Q.LENGTH}), 4) AS length, count(*) AS n_units FROM u JOIN hit USING (trip_id) GROUP BY trip_id")


def whole_trips(s, d, method: str, ids):
    found = trajectory.phase_ids(on(method)(s, d), ids, EVER_SPEED)
    return trajectory.phase_fetch(on(method)(s, d), found).groupBy("trip_id").agg(r4(F.sum(ops.unit_length()), "length"), F.count(F.lit(1)).alias("n_units"))


for _v in METHODS:
    add(f"trajectory_query_{_v}", lambda s, d, v=_v: whole_trips(s, d, v, IDS), _speed_sql(f"trip_id IN ({', '.join(map(str, IDS))})"))
for _n in workloads.ID_COUNTS:
    _ids = [8 * i + i % 4 for i in range(_n)]
    for _v in ("hier", "tiled"):
        add(f"trajectory_{_v}_n{_n}", lambda s, d, v=_v, i=_ids: whole_trips(s, d, v, i), _speed_sql(f"trip_id IN ({', '.join(map(str, _ids))})"))
add("trajectory_predicate_only", lambda s, d: trajectory.phase_ids(on("tiled")(s, d), None, EVER_SPEED), f"SELECT trip_id FROM ({_speed_sql('true')})")
add("trajectory_by_attr", lambda s, d: trajectory.by_attribute(on("tiled")(s, d), carriers.read(s, d, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("k")), F.floor(F.col("trip_id") / 8)).groupBy("trip_id").agg(r4(F.sum(ops.unit_length()), "length")),
    Q.query("ev_week", Q.UNITS, select=f"SELECT trip_id, round(sum({Q.LENGTH}), 4) AS length FROM u JOIN customer ON c_custkey = trip_id // 8 WHERE c_mktsegment = 'BUILDING' GROUP BY trip_id"))
add("trips_in_periods", lambda s, d: join.trips_in_periods(on("tiled")(s, d), carriers.periods(s, d, "nation")), Q.query("ev_week", Q.BOXES, select=f"SELECT DISTINCT trip_id FROM tb JOIN nation ON b_tmax >= CAST(n_nationkey AS BIGINT) * {DAY} + {EPOCH_2024} AND b_tmin < CAST(n_nationkey AS BIGINT) * {DAY} + {EPOCH_2024 + DAY}"))
add("trajectory_packed", lambda s, d: trajectory.trajectory_query(on("tiled")(s, d), IDS[:10]).select("trip_id", F.size(F.get("trip.seqs", F.lit(0))["pts"]).alias("n_points")), Q.query("ev_week", select=f"SELECT trip_id, CAST(count(*) AS INTEGER) AS n_points FROM pts WHERE trip_id IN ({', '.join(map(str, IDS[:10]))}) GROUP BY trip_id"))

# Nearest trips.

_HASH = "(trip_id * 7919 + 12345) % 10007"


def knn_group(s, d, n: int, k: int, method: str, integration: str = "linear"):
    """One query for each of n trips; ranked answers of all."""
    units, table, out = week(s, d), on(method)(s, d), None
    for i in workloads.query_trips(units, n):
        found = knn.knn_query(table, units.where(F.col("trip_id") == i), k, integration, exclude=i)
        one = knn.ranked(found).select(F.lit(i).cast("long").alias("query_id"), F.col("rank").cast("int").alias("rank"), "trip_id", r4(F.col("dist"), "dist"))
        out = one if out is None else out.unionByName(one)
    return out


def _knn_sql(n: int, k: int) -> str:
    ids = f"SELECT trip_id FROM (SELECT DISTINCT trip_id FROM u WHERE t1 > t0) ORDER BY {_HASH}, trip_id LIMIT {n}"
    return Q.query("ev_week", Q.UNITS, Q.distance(ids), select=f"SELECT * FROM (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY dist, trip_id) AS INTEGER) AS rank, trip_id, round(dist, 4) AS dist FROM md) WHERE rank <= {k}")


for _v in METHODS:
    add(f"knn_{_v}", lambda s, d, v=_v: knn_group(s, d, 1, 10, v), _knn_sql(1, 10))


def knn_groups(s, d, n: int, k: int, method: str):
    """The same for all n trips in one job."""
    units = week(s, d)
    ids = workloads.query_trips(units, n)
    queries = units.where(F.col("trip_id").isin(ids)).withColumn("query_id", F.col("trip_id"))
    return knn.knn_batch(on(method)(s, d), queries, k, 6 * 3_600_000_000).withColumn("dist", F.round("dist", 4))


for _n, _k in zip(workloads.KNN_GROUPS, workloads.KNN_K, strict=True):
    add(f"knn_g{_n}_k{_k}", lambda s, d, n=_n, k=_k: knn_groups(s, d, n, k, "hier"), _knn_sql(_n, _k))
add("knn_exact_integral", lambda s, d: knn_group(s, d, 1, 10, "tiled", "exact"))


def dtw_knn(s, d):
    units = week(s, d)
    i = workloads.query_trips(units, 1)[0]
    path = [(r.x, r.y) for r in vertices(units.where(F.col("trip_id") == i)).orderBy("t").collect()]
    return knn.knn_dtw(vertices(units.where(F.col("trip_id") != i)), path, 10).select("trip_id", r4(F.col("dist"), "dist"))


add("base_dtw_knn", dtw_knn)

# Temporal operations.

add("length", lambda s, d: ops.length(week(s, d)).select("trip_id", r4(F.col("length"), "length")), _lengths)
_speed = f"{Q.LENGTH} * 3600 * 1000000 / CAST(t1 - t0 AS DOUBLE)"
_path3 = "u3 AS (SELECT trip_id, t AS t0, lead(t) OVER w AS t1, sqrt((lead(x) OVER w - x) ** 2 + (lead(y) OVER w - y) ** 2 + (lead(z) OVER w - z) ** 2) AS d FROM pts WINDOW w AS (PARTITION BY trip_id ORDER BY t))"
add("length_3d", lambda s, d: ops.length(carrier_units(s, d, "em_trip")).select("trip_id", r4(F.col("length"), "length")), Q.query("em_trip", _path3, select="SELECT trip_id, round(coalesce(sum(d), 0), 4) AS length FROM u3 GROUP BY trip_id"))
add("speed_3d", lambda s, d: ops.speed(carrier_units(s, d, "em_trip")).groupBy("trip_id").agg(r4(F.max("v0"), "max_speed")), Q.query("em_trip", _path3, select="SELECT trip_id, round(max(d * 1000000 / CAST(t1 - t0 AS DOUBLE)), 4) AS max_speed FROM u3 WHERE t1 > t0 GROUP BY trip_id"))
add("speed_max", lambda s, d: ops.speed(week(s, d), 3600.0).groupBy("trip_id").agg(r4(F.max("v0"), "max_speed")), Q.query("ev_week", Q.UNITS, select=f"SELECT trip_id, round(max({_speed}), 4) AS max_speed FROM u WHERE t1 > t0 GROUP BY trip_id"))
add("speed_ever", lambda s, d: ops.ever(ops.speed(week(s, d), 3600.0), ">", EVER_SPEED), Q.query("ev_week", Q.UNITS, select=f"SELECT DISTINCT trip_id FROM u WHERE t1 > t0 AND {_speed} > {EVER_SPEED}"))
add("speed_always", lambda s, d: ops.always(ops.speed(week(s, d), 3600.0), "<", EVER_SPEED), Q.query("ev_week", Q.UNITS, select=f"SELECT trip_id FROM u WHERE t1 > t0 GROUP BY trip_id HAVING bool_and({_speed} < {EVER_SPEED})"))
add("tw_avg_x", lambda s, d: ops.tw_avg(week(s, d).where("t1 > t0").select("trip_id", "t0", F.col("x0").alias("v0"), "t1", F.col("x1").alias("v1"))).select("trip_id", r4(F.col("tw_avg"), "tw_avg")),
    Q.query("ev_week", Q.UNITS, select="SELECT trip_id, round(sum((x0 + x1) / 2 * (t1 - t0)) / sum(t1 - t0), 4) AS tw_avg FROM u WHERE t1 > t0 GROUP BY trip_id"))

#: Relations of x with a value between its vertices, where a straight stretch passes every value between its ends.
_BETWEEN = f"{LEVEL} BETWEEN least(x0, x1) AND greatest(x0, x1)"
_EVER = {"<": f"min(least(x0, x1)) < {LEVEL}", "<=": f"min(least(x0, x1)) <= {LEVEL}", ">": f"max(greatest(x0, x1)) > {LEVEL}", ">=": f"max(greatest(x0, x1)) >= {LEVEL}", "=": f"bool_or({_BETWEEN})", "<>": f"bool_or(x0 <> {LEVEL} OR x1 <> {LEVEL})"}
_OPPOSITE = {"<": ">=", "<=": ">", ">": "<=", ">=": "<", "=": "<>", "<>": "="}


def x_values(s, d):
    return week(s, d).where("t1 > t0").select("trip_id", "t0", F.col("x0").alias("v0"), "t1", F.col("x1").alias("v1"))


for _name, _op in {"lt": "<", "le": "<=", "gt": ">", "ge": ">=", "eq": "=", "ne": "<>"}.items():
    _having = "SELECT trip_id FROM u WHERE t1 > t0 GROUP BY trip_id HAVING {}"
    add(f"x_ever_{_name}", lambda s, d, o=_op: ops.ever(x_values(s, d), o, LEVEL), Q.query("ev_week", Q.UNITS, select=_having.format(_EVER[_op])))
    add(f"x_always_{_name}", lambda s, d, o=_op: ops.always(x_values(s, d), o, LEVEL), Q.query("ev_week", Q.UNITS, select=_having.format(f"NOT ({_EVER[_OPPOSITE[_op]]})")))


def stretches(s, d):
    units = week(s, d)
    i = workloads.query_trips(units, 1)[0]
    return ops.shared_stretches(units.where(F.col("trip_id") != i), units.where(F.col("trip_id") == i), bucket=6 * 3_600_000_000)


_one = f"SELECT trip_id FROM (SELECT DISTINCT trip_id FROM u WHERE t1 > t0) ORDER BY {_HASH}, trip_id LIMIT 1"
add("temporal_distance", lambda s, d: ops.temporal_distance(stretches(s, d)).groupBy("trip_id").agg(F.count(F.lit(1)).alias("n"), r4(F.min(F.least("v0", "v1")), "lowest"), r4(F.max(F.greatest("v0", "v1")), "highest")),
    Q.query("ev_week", Q.UNITS, Q.distance(_one), select="SELECT trip_id, count(*) AS n, round(min(least(v0, v1)), 4) AS lowest, round(max(greatest(v0, v1)), 4) AS highest FROM td GROUP BY trip_id"))
add("min_distance", lambda s, d: ops.min_distance(stretches(s, d)).select("trip_id", r4(F.col("min_distance"), "min_distance")), Q.query("ev_week", Q.UNITS, Q.distance(_one), select="SELECT trip_id, round(min(least(v0, v1)), 4) AS min_distance FROM td GROUP BY trip_id"))
_box2 = {"x": (1000, 6000), "y": (1000, 6000)}
add("clip_box", lambda s, d: clip_to_box(week(s, d), _box2).groupBy("trip_id").agg(r4(F.sum(ops.unit_length()), "length")),
    Q.query("ev_week", Q.UNITS, select="SELECT trip_id, round(sum((b - a) * {}), 4) AS length FROM (SELECT *, {} AS a, {} AS b FROM u) WHERE a <= b GROUP BY trip_id".format(Q.LENGTH, *Q.slab(_box2))))
_rect = [(1000.0, 1000.0), (6000.0, 1000.0), (6000.0, 6000.0), (1000.0, 6000.0)]
add("clip_geometry", lambda s, d: clip_to_ring(week(s, d), G.ring_of(_rect)).groupBy("trip_id").agg(r4(F.sum(ops.unit_length()), "length")), ORACLES["clip_box"])
add("clip_period", lambda s, d: ops.clip_to_period(week(s, d), *PERIOD).groupBy("trip_id").agg(F.min("t0").alias("t_lo"), F.max("t1").alias("t_hi")), Q.query("ev_week", Q.UNITS, select=f"SELECT trip_id, min(greatest(t0, {PERIOD[0]})) AS t_lo, max(least(t1, {PERIOD[1]})) AS t_hi FROM u WHERE t1 >= {PERIOD[0]} AND t0 <= {PERIOD[1]} GROUP BY trip_id"))
_at = f"SELECT trip_id, max_by(x0 + a * (x1 - x0), seq) AS x, max_by(y0 + a * (y1 - y0), seq) AS y FROM (SELECT *, CASE WHEN t1 > t0 THEN CAST({INSTANT} - t0 AS DOUBLE) / CAST(t1 - t0 AS DOUBLE) ELSE 0 END AS a FROM u WHERE {INSTANT} BETWEEN t0 AND t1) GROUP BY trip_id"
add("at_instant", lambda s, d: ops.at_instant(week(s, d), INSTANT).select("trip_id", r4(F.col("x"), "x"), r4(F.col("y"), "y")), Q.query("ev_week", Q.UNITS, select=f"SELECT trip_id, round(x, 4) AS x, round(y, 4) AS y FROM ({_at})"))


def bus_stop(s, d):
    """Trips in the region at the instant, with the length of what they travel inside it."""
    units = on("tiled")(s, d).rows().transform(stitched)
    there = ops.at_instant(units, INSTANT).where(G.point_in_ring(F.col("x"), F.col("y"), G.ring_of(_rect))).select("trip_id")
    return clip_to_ring(units.join(there, "trip_id", "left_semi"), G.ring_of(_rect)).groupBy("trip_id").agg(r4(F.sum(ops.unit_length()), "length"))


add("at_instant_in_region", bus_stop, Q.query("ev_week", Q.UNITS, f"here AS (SELECT trip_id FROM ({_at}) WHERE x BETWEEN 1000 AND 6000 AND y BETWEEN 1000 AND 6000)", select="SELECT trip_id, round(sum((b - a) * {}), 4) AS length FROM (SELECT *, {} AS a, {} AS b FROM u) WHERE a <= b AND trip_id IN (SELECT trip_id FROM here) GROUP BY trip_id".format(Q.LENGTH, *Q.slab(_box2))))
_tcount = Q.query("ev_week", Q.UNITS, "ch AS (SELECT t, sum(d) AS d FROM (SELECT min(t0) AS t, 1 AS d FROM u WHERE t1 > t0 GROUP BY trip_id UNION ALL SELECT max(t1), -1 FROM u WHERE t1 > t0 GROUP BY trip_id) GROUP BY t)", select="SELECT * FROM (SELECT t AS t_from, lead(t) OVER (ORDER BY t) AS t_to, CAST(sum(d) OVER (ORDER BY t) AS BIGINT) AS n FROM ch) WHERE t_to IS NOT NULL")
add("tcount", lambda s, d: ops.t_count(week(s, d)), _tcount)
add("tcount_tiled", lambda s, d: ops.t_count(on("tiled")(s, d).home_rows()), _tcount)
add("tcount_hier", lambda s, d: ops.t_count(on("hier")(s, d).home_rows()), _tcount)
add("t_extreme", lambda s, d: ops.t_extreme(week(s, d).where("t1 > t0").select("t0", F.col("x0").alias("v0"), "t1", F.col("x1").alias("v1"))).select(F.col("k").cast("long").alias("k"), r4(F.col("t_min"), "t_min"), r4(F.col("t_max"), "t_max"), r4(F.col("t_avg"), "t_avg")),
    Q.query("ev_week", Q.UNITS, f"e AS (SELECT k, greatest(t0, k * {DAY}) AS lo, least(t1, (k + 1) * {DAY}) AS hi, t0, t1, x0, x1 FROM u, generate_series(t0 // {DAY}, t1 // {DAY}) g(k) WHERE t1 > t0)", "w AS (SELECT k, CAST(hi - lo AS DOUBLE) AS s, x0 + CAST(lo - t0 AS DOUBLE) / CAST(t1 - t0 AS DOUBLE) * (x1 - x0) AS a, x0 + CAST(hi - t0 AS DOUBLE) / CAST(t1 - t0 AS DOUBLE) * (x1 - x0) AS b FROM e WHERE lo < hi)", select="SELECT k, round(min(least(a, b)), 4) AS t_min, round(max(greatest(a, b)), 4) AS t_max, round(sum((a + b) / 2 * s) / sum(s), 4) AS t_avg FROM w GROUP BY k"))
add("extent", lambda s, d: trip_boxes(week(s, d)).agg(*(f(f"b_{a}{m}").alias(f"{a}{m}") for a in "xyt" for f, m in ((F.min, "min"), (F.max, "max")))), Q.query("ev_week", select="SELECT min(x) AS xmin, max(x) AS xmax, min(y) AS ymin, max(y) AS ymax, min(t) AS tmin, max(t) AS tmax FROM pts"))
add("centroid", lambda s, d: ops.centroid(week(s, d).where("t1 > t0")).select("trip_id", r4(F.col("cx"), "cx"), r4(F.col("cy"), "cy")), Q.query("ev_week", Q.UNITS, select="SELECT trip_id, round(sum((x0 + x1) / 2 * (t1 - t0)) / sum(t1 - t0), 4) AS cx, round(sum((y0 + y1) / 2 * (t1 - t0)) / sum(t1 - t0), 4) AS cy FROM u WHERE t1 > t0 GROUP BY trip_id"))
add("accessors", lambda s, d: ops.accessors(week(s, d)), Q.query("ev_week", select="SELECT trip_id, min(t) AS start_t, max(t) AS end_t, max(t) - min(t) AS duration, count(*) AS num_points, min_by(x, t) AS start_x, min_by(y, t) AS start_y, max_by(x, t) AS end_x, max_by(y, t) AS end_y FROM pts GROUP BY trip_id"))


def lifted(s, d):
    u = week(s, d).where("t1 > t0")
    x, y = (u.select("trip_id", "t0", F.col(f"{a}0").alias("v0"), "t1", F.col(f"{a}1").alias("v1")) for a in "xy")
    return ops.lift(x, y, "-").groupBy("trip_id").agg(r4(F.max(F.greatest("v0", "v1")), "highest"), r4(F.min(F.least("v0", "v1")), "lowest"))


add("lift_difference", lifted, Q.query("ev_week", "tr AS (SELECT trip_id, max(x - y) AS highest, min(x - y) AS lowest, count(*) AS n FROM pts GROUP BY trip_id)", select="SELECT trip_id, round(highest, 4) AS highest, round(lowest, 4) AS lowest FROM tr WHERE n > 1"))


def lifted_by(op: str):
    def run(s, d):
        u = week(s, d).where("t1 > t0")
        x, y = (u.select("trip_id", "t0", F.col(f"{a}0").alias("v0"), "t1", F.col(f"{a}1").alias("v1")) for a in "xy")
        return ops.lift(x, y, op)

    return run


add("lift_less", lambda s, d: lifted_by("<")(s, d).groupBy("trip_id").agg(r4(F.sum(F.col("v0") * (F.col("t1") - F.col("t0"))) / ops.SECOND, "seconds")),
    Q.query("ev_week", Q.UNITS, "e AS (SELECT trip_id, x0 - y0 AS f, x1 - y1 AS g, CAST(t1 - t0 AS DOUBLE) / 1000000 AS s FROM u WHERE t1 > t0)", select="SELECT trip_id, round(sum(s * CASE WHEN f < 0 AND g < 0 OR f < 0 AND g = 0 OR f = 0 AND g < 0 THEN 1 WHEN f < 0 AND g > 0 THEN f / (f - g) WHEN f > 0 AND g < 0 THEN g / (g - f) ELSE 0 END), 4) AS seconds FROM e GROUP BY trip_id"))
add("lift_times", lambda s, d: lifted_by("*")(s, d).groupBy("trip_id").agg(r4(F.min(F.least("v0", "v1")), "lowest"), r4(F.max(F.greatest("v0", "v1")), "highest")),
    Q.query("ev_week", Q.UNITS, "e AS (SELECT trip_id, x0, y0, x1 - x0 AS dx, y1 - y0 AS dy FROM u WHERE t1 > t0)", "k AS (SELECT *, CASE WHEN dx * dy <> 0 THEN -(x0 * dy + y0 * dx) / (2 * dx * dy) ELSE 0 END AS r FROM e)", "p AS (SELECT trip_id, unnest([0.0, 1.0, least(1.0, greatest(0.0, r))]) AS s, x0, y0, dx, dy FROM k)", select="SELECT trip_id, round(min((x0 + s * dx) * (y0 + s * dy)), 4) AS lowest, round(max((x0 + s * dx) * (y0 + s * dy)), 4) AS highest FROM p GROUP BY trip_id"))
_cum = f"SELECT trip_id, seq, round(sum({Q.LENGTH}) OVER (PARTITION BY trip_id ORDER BY seq), 3) AS so_far FROM u"
add("cumulative_length", lambda s, d: registry.cumulative_length_rows(on("tiled", "ev_trip")(s, d).rows()).groupBy("trip_id", "seq").agg(F.round(F.max("v1"), 3).alias("so_far")), Q.query("ev_trip", Q.UNITS, select=_cum))
add("cumulative_length_dist", lambda s, d: registry.apply(on("tiled")(s, d).rows(), "cumulative_length").select("trip_id", r4(F.element_at("value", -1)["v1"], "length")), _lengths)
add("dist_length", lambda s, d: registry.apply(on("tiled")(s, d).rows(), "length").select("trip_id", r4(F.col("value"), "length")), _lengths)
add("dist_mean_x", lambda s, d: registry.apply(on("tiled")(s, d).rows().where("t1 > t0"), "mean_x").select("trip_id", r4(F.col("value"), "tw_avg")), ORACLES["tw_avg_x"])
add("dist_box", lambda s, d: registry.apply(on("tiled")(s, d).rows(), "box").select("trip_id", *(r4(F.col("value")[f"{a}{n}"].cast("double"), f"{a}{n}") for a in "xyt" for n in ("min", "max"))),
    Q.query("ev_week", Q.BOXES, select="SELECT trip_id, " + ", ".join(f"CAST(b_{a}{n} AS DOUBLE) AS {a}{n}" for a in "xyt" for n in ("min", "max")) + " FROM tb"))
add("dist_num_points", lambda s, d: registry.apply(on("tiled")(s, d).rows(), "num_points").withColumnRenamed("value", "n_points"), Q.query("ev_week", Q.BOXES, select="SELECT trip_id, n_points FROM tb"))
add("dist_at_instant", lambda s, d: registry.apply(on("tiled")(s, d).rows(), registry.position_at(INSTANT)).where("value.x IS NOT NULL").select("trip_id", r4(F.col("value.x"), "x"), r4(F.col("value.y"), "y")), ORACLES["at_instant"])
add("dist_speed_ever", lambda s, d: registry.apply(on("tiled")(s, d).rows(), registry.speed_compared(">", EVER_SPEED)).where("value").select("trip_id"), ORACLES["speed_ever"])
add("dist_speed_always", lambda s, d: registry.apply(on("tiled")(s, d).rows(), registry.speed_compared("<", EVER_SPEED, always=True)).where("value").select("trip_id"), ORACLES["speed_always"])
add("dist_max_speed", lambda s, d: registry.apply(on("tiled")(s, d).rows().where("t1 > t0"), "max_speed").select("trip_id", r4(F.col("value"), "max_speed")), ORACLES["speed_max"])


_uu = "p AS (SELECT a.trip_id AS a, b.trip_id AS b, greatest(a.t0, b.t0) AS lo, least(a.t1, b.t1) AS hi, a.t0 AS at0, a.t1 AS at1, a.x0 AS ax0, a.x1 AS ax1, a.y0 AS ay0, a.y1 AS ay1, b.t0 AS bt0, b.t1 AS bt1, b.x0 AS bx0, b.x1 AS bx1, b.y0 AS by0, b.y1 AS by1 FROM u a JOIN u b ON a.trip_id < b.trip_id AND a.t0 <= b.t1 AND b.t0 <= a.t1 AND a.t1 > a.t0 AND b.t1 > b.t0)"
_rel = lambda t, c: f"(a{c}0 + (a{c}1 - a{c}0) * (CAST({t} - at0 AS DOUBLE) / CAST(at1 - at0 AS DOUBLE))) - (b{c}0 + (b{c}1 - b{c}0) * (CAST({t} - bt0 AS DOUBLE) / CAST(bt1 - bt0 AS DOUBLE)))"
add("trip_trip_join", lambda s, d: join.trip_trip_join(week(s, d), 200.0, 1000.0, DAY), Q.query("ev_week", Q.UNITS, _uu, f"r AS (SELECT a, b, {_rel('lo', 'x')} AS px, {_rel('lo', 'y')} AS py, {_rel('hi', 'x')} AS ex, {_rel('hi', 'y')} AS ey FROM p)", "m AS (SELECT *, ex - px AS dx, ey - py AS dy FROM r)", "n AS (SELECT *, CASE WHEN dx * dx + dy * dy > 0 THEN greatest(0, least(1, -(px * dx + py * dy) / (dx * dx + dy * dy))) ELSE 0 END AS s FROM m)", select="SELECT DISTINCT a, b FROM n WHERE (px + s * dx) * (px + s * dx) + (py + s * dy) * (py + s * dy) <= 40000"))

# Plans.


def plan_rows(s, d):
    tiled, hier = on("tiled")(s, d), on("hier")(s, d)
    both = [Predicate("intersects", geom=REGION), Predicate("overlaps", period=PERIOD)]
    plans = [("range", planner.plan(TaggedQuery("", "range", predicates=both), tiled)), ("broadcast join", planner.plan(TaggedQuery("", "broadcast join"), hier)), ("trajectory", planner.plan(TaggedQuery("", "trajectory", needs_trip=True), tiled))]
    stats: dict = {}
    units = week(s, d)
    i = workloads.query_trips(units, 1)[0]
    knn.knn_query(hier, units.where(F.col("trip_id") == i), 2, exclude=i, stats=stats)
    nearest = planner.DistPlan("knn", "hierarchical", "whole", stats["partitions"], list(range(stats["tasks"])), [], stats["rounds"], "combine by trip, sort, limit")
    return planner.plan_stats(s, [*plans, ("knn", nearest)])


add("plan_stats", plan_rows)

# Operators around the methods.

_visits = "v AS (SELECT met.id, met.trip_id, c_nationkey, c_mktsegment FROM met JOIN customer ON c_custkey = trip_id // 8)"


def visits(s, d):
    customer = carriers.read(s, d, "customer").select(F.col("c_custkey").alias("k"), "c_nationkey", "c_mktsegment")
    return join.broadcast_join(on("tiled")(s, d), carriers.streets(s, d)).withColumn("k", F.floor(F.col("trip_id") / 8)).join(customer, "k")


for _name, _do, _sql in (("rollup", lambda v: v.rollup("region_id", "c_mktsegment"), "ROLLUP (id, c_mktsegment)"), ("cube", lambda v: v.cube("region_id", "c_mktsegment"), "CUBE (id, c_mktsegment)")):
    add(f"visits_{_name}", lambda s, d, f=_do: f(visits(s, d)).agg(F.count(F.lit(1)).alias("n")), Q.query("ev_week", Q.UNITS, Q.STREETS, Q.met(), _visits, select=f"SELECT id AS region_id, c_mktsegment, count(*) AS n FROM v GROUP BY {_sql}"))


def visits_gsets(s, d):
    visits(s, d).createOrReplaceTempView("te_visits")
    return s.sql("SELECT region_id, c_mktsegment, count(*) AS n, CAST(grouping_id() AS BIGINT) AS level FROM te_visits GROUP BY GROUPING SETS ((region_id), (c_mktsegment), ())")


add("visits_gsets", visits_gsets, Q.query("ev_week", Q.UNITS, Q.STREETS, Q.met(), _visits, select="SELECT id AS region_id, c_mktsegment, count(*) AS n, CAST(grouping(id, c_mktsegment) AS BIGINT) AS level FROM v GROUP BY GROUPING SETS ((id), (c_mktsegment), ())"))
add("event_type_pivot", lambda s, d: carriers.read(s, d, "events").groupBy("user_id").pivot("event_type", EVENT_TYPES).count().na.fill(0), "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{x}') AS {x}" for x in EVENT_TYPES) + " FROM events GROUP BY user_id")
add("position_asof", lambda s, d: operators.position_asof(normalised(carriers.load(s, d, "ev_trip")), normalised(carriers.load(s, d, "ev_trip")).select("trip_id").distinct().withColumn("at", F.lit(INSTANT))), Q.query("ev_trip", "i AS (SELECT DISTINCT trip_id, CAST(%d AS BIGINT) AS at_ FROM pts)" % INSTANT, select="SELECT i.trip_id, at_ AS at, t, x, y FROM i ASOF LEFT JOIN pts ON i.trip_id = pts.trip_id AND at_ >= t"))


def interval_pairs(s, d):
    trips = trip_boxes(week(s, d)).select(F.col("trip_id").alias("id"), F.col("b_tmin").alias("lo"), (F.col("b_tmax") + 1).alias("hi"))
    spans = carriers.periods(s, d, "nation").select("id", F.col("t_lo").alias("lo"), F.col("t_hi").alias("hi"))
    return operators.interval_join(trips, spans, DAY).select(F.col("l_id").alias("trip_id"), F.col("r_id").alias("period_id"))


add("interval_join", interval_pairs, Q.query("ev_week", Q.BOXES, select=f"SELECT trip_id, CAST(n_nationkey AS INTEGER) AS period_id FROM tb JOIN nation ON b_tmin < CAST(n_nationkey AS BIGINT) * {DAY} + {EPOCH_2024 + DAY} AND b_tmax >= CAST(n_nationkey AS BIGINT) * {DAY} + {EPOCH_2024}"))
add("moving_distance", lambda s, d: operators.moving_speed(week(s, d), DAY).select("trip_id", "seq", r4(F.col("dist"), "dist")), Q.query("ev_week", Q.UNITS, select=f"SELECT trip_id, seq, round(sum({Q.LENGTH}) OVER (PARTITION BY trip_id ORDER BY t0 RANGE BETWEEN {DAY} PRECEDING AND CURRENT ROW), 4) AS dist FROM u"))


def nearest_port(s, d):
    ends = ops.accessors(week(s, d)).select(F.col("trip_id").alias("id"), F.col("end_x").alias("x"), F.col("end_y").alias("y"))
    return operators.nearest_sites(ends, carriers.ports(s, d).select("id", "x", "y")).select(F.col("id").alias("trip_id"), F.col("site_id").alias("port_id"))


add("nearest_port_per_trip", nearest_port, Q.query("ev_week", select="SELECT trip_id, port_id FROM (SELECT e.trip_id, p_partkey AS port_id, row_number() OVER (PARTITION BY e.trip_id ORDER BY ((p_partkey * 3701) % 10007 - ex) * ((p_partkey * 3701) % 10007 - ex) + ((p_partkey * 6113) % 10007 - ey) * ((p_partkey * 6113) % 10007 - ey), p_partkey) AS r FROM (SELECT trip_id, max_by(x, t) AS ex, max_by(y, t) AS ey FROM pts GROUP BY trip_id) e, part) WHERE r = 1"))
add("longest_units", lambda s, d: operators.top_per_group(week(s, d).where("t1 > t0").select("trip_id", "seq", (F.col("t1") - F.col("t0")).alias("span")), "trip_id", [F.desc("span"), F.col("seq")], 3), Q.query("ev_week", Q.UNITS, select="SELECT * FROM (SELECT trip_id, seq, t1 - t0 AS span, CAST(row_number() OVER (PARTITION BY trip_id ORDER BY t1 - t0 DESC, seq) AS INTEGER) AS rank FROM u WHERE t1 > t0) WHERE rank <= 3"))
add("bearings", lambda s, d: week(s, d).where("t1 > t0").select("trip_id", "seq", F.round(bearing(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")), 3).alias("bearing")), Q.query("ev_week", Q.UNITS, select="SELECT trip_id, seq, round(CASE WHEN a < 0 THEN a + 360 ELSE a END, 3) AS bearing FROM (SELECT trip_id, seq, degrees(atan2(x1 - x0, y1 - y0)) AS a FROM u WHERE t1 > t0)"))
add("trips_in_both", lambda s, d: range_query(on("tiled")(s, d), geom=REGION).intersect(range_query(on("tiled")(s, d), period=PERIOD)), _conj)
add("trips_in_region_only", lambda s, d: range_query(on("tiled")(s, d), geom=REGION).exceptAll(range_query(on("tiled")(s, d), period=PERIOD)), f"{_spatial.replace('SELECT DISTINCT trip_id FROM met', 'SELECT DISTINCT trip_id FROM met EXCEPT SELECT trip_id FROM (SELECT trip_id, min(t) AS a, max(t) AS b FROM pts GROUP BY trip_id)')} WHERE a <= {PERIOD[1]} AND b >= {PERIOD[0]}")
add("attribute_map", lambda s, d: carriers.read(s, d, "events").groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m")).select("user_id", F.size("m").alias("kinds"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("n")), "SELECT user_id, CAST(count(DISTINCT event_type) AS INTEGER) AS kinds, count(*) AS n FROM events GROUP BY user_id")
add("salted_sum", lambda s, d: operators.salted_sum(carriers.read(s, d, "events").select("user_id", F.round(F.col("value") * 100).cast("long").alias("v"), "event_id"), "user_id", "v"), "SELECT user_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS v FROM events GROUP BY user_id")
add("gaps", lambda s, d: normalised(carriers.load(s, d, "ev_trip")).withColumn("gap", F.col("t") - F.lag("t").over(Window.partitionBy("trip_id").orderBy("t"))).groupBy("trip_id").agg(F.max("gap").alias("longest")), Q.query("ev_trip", select="SELECT trip_id, max(g) AS longest FROM (SELECT trip_id, t - lag(t) OVER (PARTITION BY trip_id ORDER BY t) AS g FROM pts) GROUP BY trip_id"))


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trips in a box of space and time, over tiles."""
    return range_query(layout(spark, sf_dir, "ev_week", "tiling", 8), box=BOX, mode="simultaneous")



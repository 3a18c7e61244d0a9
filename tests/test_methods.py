"""Hand-checked cases: cutting, merging, the traps of copied and cut trips, nearest trips."""

import pytest
from conftest import units_of
from pyspark.sql import functions as F

from trajengine.geometry.wkt import from_wkt
from trajengine.partition import zorder
from trajengine.partition.cutter import cut_units, stitched
from trajengine.partition.hierarchical import partition_hierarchical
from trajengine.partition.merge import merge_tiles
from trajengine.partition.tiling import Tile, TileCatalog, build_tiles
from trajengine.query.executors import knn
from trajengine.query.executors.range import box_query, range_query
from trajengine.query.sugar import desugar
from trajengine.storage import write_layout
from trajengine.temporal import ops
from trajengine.temporal.units import vertices

S = 1_000_000
A = [(0, 0, 0), (10, 10, 0), (30, 10, 10)]


def halves(extent=None):
    """Eight tiles, cut at the middle of each axis."""
    extent = extent or {"x": (0.0, 10.0), "y": (0.0, 10.0), "t": (0.0, 30.0 * S)}
    tiles = [Tile(1, c, 1, part=c) for c in range(8)]
    return TileCatalog(("x", "y", "t"), extent, tiles, 1, {(0, 0)})


def ids(df):
    return sorted(r[0] for r in df.select("trip_id").collect())


def test_length_speed_and_stitching(spark):
    units = units_of(spark, {1: A})
    assert ops.length(units).first()["length"] == 20
    assert sorted(r.v0 for r in ops.speed(units).collect()) == [0.5, 1.0]
    pieces = cut_units(units, halves())
    assert sorted(map(tuple, stitched(pieces).collect())) == sorted(map(tuple, units.collect()))
    assert pieces.agg(F.sum(ops.piece_length())).first()[0] == pytest.approx(20)
    run = sorted((r.t0, r.v0, r.v1) for r in ops.cumulative_length(units).collect())
    assert run == [(0, 0.0, 10.0), (10 * S, 10.0, 20.0)]


def test_unit_through_a_corner_has_no_empty_piece(spark):
    pieces = cut_units(units_of(spark, {1: [(0, 4, 4), (30, 6, 6)]}), halves()).collect()
    assert len(pieces) == 2 and all(p.u1 > p.u0 for p in pieces)


def test_unit_along_a_face_and_point_on_a_corner_belong_above(spark):
    along = cut_units(units_of(spark, {1: [(0, 5, 0), (1, 5, 10)]}), halves()).collect()
    assert len(along) == 2 and all(p.part_id & 1 for p in along)
    point = cut_units(units_of(spark, {1: [(0, 5, 5)]}), halves()).collect()
    assert [p.part_id & 3 for p in point] == [3]


def test_faces():
    assert zorder.contact((1, 0), (1, 1), 3) == 1
    assert zorder.contact((1, 0), (1, 3), 3) == 2
    assert zorder.contact((1, 0), (1, 7), 3) == 3
    cells = lambda *c: (2, zorder.encode_cells(c, 2))
    assert zorder.contact((1, 0), cells(2, 0, 0), 3) == 1
    assert zorder.contact((1, 0), cells(2, 2, 0), 3) == 2
    assert zorder.contact((1, 0), cells(3, 0, 0), 3) == -1


def test_merge_is_strict_and_uses_a_tile_once_a_round():
    # Four tiles in a row: x cells 0..3 at level 2.
    tiles = [Tile(2, zorder.encode_cells((c, 0, 0), 2), 4, part=i) for i, c in enumerate(range(4))]
    for test in ("zorder", "box"):
        catalog = TileCatalog(("x", "y", "t"), {"x": (0.0, 4.0), "y": (0.0, 4.0), "t": (0.0, 4.0)}, [Tile(t.level, t.code, t.n_points) for t in tiles], 6)
        merge_tiles(catalog, 2, capacity=6, increment=4, face_test=test)
        assert [t.part for t in catalog.tiles] == [0, 0, 1, 1]
        assert catalog.rounds == [(6, 4), (10, 2)]


def test_tiles_cover_and_keep_points(spark, sf):
    from trajengine.carriers import load

    points = load(spark, sf, "ev_week")
    catalog = build_tiles(points, 36)
    assert sum(t.n_points for t in catalog.tiles) == points.count()
    assert all(t.n_points <= catalog.capacity or t.over_capacity for t in catalog.tiles)
    assert sum(8.0**-t.level for t in catalog.tiles) == pytest.approx(1)
    for test in ("zorder", "box"):
        merged = merge_tiles(build_tiles(points, 8), 8, face_test=test)
        assert len({t.part for t in merged.tiles}) <= 8
        assert sum(t.n_points for t in merged.tiles) == points.count()


def test_naive_recursion_gives_the_same_leaves(spark, sf):
    from trajengine.carriers import load

    points = load(spark, sf, "ev_week")
    catalog = build_tiles(points, 36)
    rows = [(r.x, r.y, float(r.t)) for r in points.collect()]
    lows, highs = zip(*(catalog.extent[a] for a in catalog.axes), strict=True)

    def split(level, code, inside):
        if len(inside) <= catalog.capacity:
            return {(level, code): len(inside)}
        out, parts = {}, {k: [] for k in range(8)}
        for p in inside:
            cell = [min(2 ** (level + 1) - 1, int((v - lo) / (hi - lo) * 2 ** (level + 1))) for v, lo, hi in zip(p, lows, highs, strict=True)]
            parts[sum((c & 1) << i for i, c in enumerate(cell))].append(p)
        for k, x in parts.items():
            out |= split(level + 1, code << 3 | k, x)
        return out

    assert split(0, 0, rows) == {t.cell: t.n_points for t in catalog.tiles}


def test_conjunction_over_pieces(spark, tmp_path):
    table = write_layout(spark, units_of(spark, {1: [(0, 0, 0), (100, 10, 0)]}), "tiling", 8, f"file://{tmp_path}/t", capacity=1, max_depth=1)
    corner, period = [(0, -1), (2, -1), (2, 1), (0, 1)], (80 * S, 100 * S)
    assert ids(range_query(table, geom=corner, period=period)) == [1]
    assert ids(range_query(table, geom=corner, period=period, semantics="piece")) == []
    assert ids(range_query(table, box={"x": (0, 2), "y": (-1, 1), "t": period}, mode="simultaneous")) == []


def test_box_operators_see_whole_trips(spark, tmp_path):
    table = write_layout(spark, units_of(spark, {1: [(0, 0, 0), (10, 10, 0), (20, 10, 10)]}), "tiling", 4, f"file://{tmp_path}/t", capacity=1, max_depth=1)
    far = {"x": (0, 2), "y": (8, 10)}
    assert ids(box_query(table, far)) == [1]
    assert ids(range_query(table, geom=[(0, 8), (2, 8), (2, 10), (0, 10)])) == []
    assert ids(box_query(table, {"x": (0, 5), "y": (0, 1)}, "contained")) == []


def test_copies_count_once(spark):
    units = units_of(spark, {1: [(0, 0, 0), (30, 30, 0)], 2: [(0, 1, 5), (9, 2, 5)]})
    copied, _ = partition_hierarchical(units, 3, slices=3)
    assert copied.select("trip_id", "part_id").distinct().count() > 2 - 1
    home = copied.where("is_home")
    assert home.select("trip_id", "part_id").distinct().count() == 2
    assert [(r.t_from, r.t_to, r.n) for r in ops.t_count(home).orderBy("t_from").collect()] == [(0, 9 * S, 2), (9 * S, 30 * S, 1)]


def test_nearest_of_cut_trips_uses_all_pieces(spark, tmp_path):
    trips = {1: [(0, 1, 0), (40, 1, 0), (60, 99, 0), (100, 99, 0)], 2: [(0, 20, 0), (100, 20, 0)]}
    query = units_of(spark, {9: [(0, 0, 0), (100, 0, 0)]})
    for method in ("tiling", "hierarchical", "hash_id"):
        options = {"capacity": 1, "max_depth": 2} if method == "tiling" else {}
        table = write_layout(spark, units_of(spark, trips), method, 4, f"file://{tmp_path}/{method}", **options)
        found = knn.knn_query(table, query, 1).collect()
        assert [(r.trip_id, round(r.dist, 6)) for r in found] == [(2, 20.0)]
        assert [r.trip_id for r in knn.knn_query(table, query, 5).collect()] == [2, 1]


def test_exact_mean_is_between_minimum_and_linear(spark):
    units = units_of(spark, {1: [(0, -5, 3), (10, 5, 3)], 2: [(0, -5, 0), (10, 5, 0)]})
    query = units_of(spark, {9: [(0, 0, 0), (10, 0, 0)]})
    s = ops.shared_stretches(units, query)
    mean = lambda kind: {r.trip_id: r.integral / r.duration for r in ops.mean_distance(s, kind).collect()}
    linear, exact = mean("linear"), mean("exact")
    low = {r.trip_id: r.min_distance for r in ops.min_distance(s).collect()}
    n = 20000
    truth = sum(((-5 + 10 * (i + 0.5) / n) ** 2 + 9) ** 0.5 for i in range(n)) / n
    assert exact[1] == pytest.approx(truth, rel=1e-6) and exact[2] == pytest.approx(2.5)
    assert all(low[i] <= exact[i] <= linear[i] + 1e-9 for i in (1, 2))


def test_trips_without_shared_time_are_no_neighbours(spark, tmp_path):
    table = write_layout(spark, units_of(spark, {1: [(200, 0, 0), (300, 0, 0)]}), "hash_id", 2, f"file://{tmp_path}/t")
    assert knn.knn_query(table, units_of(spark, {9: [(0, 0, 0), (100, 0, 0)]}), 3).count() == 0


def test_dtw():
    a, b = [(0, 0), (1, 0), (2, 0)], [(0, 0), (2, 0)]
    assert knn.dtw(a, b) == 1 and knn.dtw(a, a) == 0


def test_boundary_points_are_inside(spark):
    from trajengine.geometry.predicates import point_in_ring, ring_of

    ell = [(0, 0), (4, 0), (4, 2), (2, 2), (2, 4), (0, 4)]
    points = spark.createDataFrame([(1.0, 1.0, True), (3.0, 3.0, False), (4.0, 1.0, True), (2.0, 3.0, True), (5.0, 0.0, False), (0.0, 0.0, True)], "x double, y double, want boolean")
    assert all(r.want == r.got for r in points.withColumn("got", point_in_ring(F.col("x"), F.col("y"), ring_of(ell))).collect())


def test_sugar_and_text():
    assert desugar("SELECT tripId FROM trips WHERE trip && period(1, 2) AND speed(trip) ?> 25") == "SELECT tripId FROM trips WHERE overlaps(trip, period(1, 2)) AND ever_gt(speed(trip), 25)"
    assert desugar("SELECT '&&' FROM t") == "SELECT '&&' FROM t"
    assert from_wkt("POLYGON((0 0, 1.5 0, 1 -2e1, 0 0))") == [(0, 0), (1.5, 0), (1, -20)]


def test_vertices_come_back(spark):
    units = units_of(spark, {1: A, 2: [(5, 1, 1)]})
    assert vertices(units).count() == 4

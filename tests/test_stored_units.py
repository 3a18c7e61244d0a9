"""Layouts read their units' source once; small tables start no Python workers."""

import random
import re

import pytest
from conftest import units_of
from pyspark.sql import functions as F

from trajengine import storage
from trajengine.frames import local_frame
from trajengine.partition.cutter import cut_units
from trajengine.partition.tiling import leaves
from trajengine.query.executors import join
from trajengine.temporal.units import trip_boxes, with_boxes


@pytest.fixture(scope="module")
def walks():
    rnd = random.Random(3)
    out = {i: [(10 * k + i, rnd.randrange(0, 900), rnd.randrange(0, 900)) for k in range(rnd.randrange(1, 9))] for i in range(60)}
    return out | {99: [(5, 400, 400)]}


@pytest.mark.parametrize("method", ["hierarchical", "tiling"])
def test_a_layout_reads_the_source_of_its_units_once(spark, walks, tmp_path, method, monkeypatch):
    times, seen, place = spark.sparkContext.accumulator(0), [], storage.partitioned

    def counted(batches):
        for b in batches:
            times.add(b.num_rows)
            yield b

    units = units_of(spark, walks)
    source = units.mapInArrow(counted, units.schema)
    monkeypatch.setattr(storage, "partitioned", lambda u, *a, **b: (seen.append(u), place(u, *a, **b))[1])
    table = storage.write_layout(spark, source, method, 6, f"file://{tmp_path}/t")
    assert times.value == units.count() and "n_points" not in table.rows().columns
    assert sorted(table.home_rows().select("trip_id", "seq").distinct().collect()) == sorted(units.select("trip_id", "seq").collect())
    # What was kept for building is gone.
    assert "n_points" in seen[0].columns and [p.name for p in tmp_path.iterdir() if p.name != "t"] == []


def test_boxes_beside_units_are_those_of_their_trips(spark, walks):
    units = units_of(spark, walks)
    boxed = with_boxes(units)
    assert boxed.count() == units.count()
    want = trip_boxes(units)
    assert sorted(trip_boxes(boxed).select(want.columns).collect()) == sorted(want.collect())


def test_small_tables_are_part_of_the_plan(spark):
    rows = [(1, 2**40, 0.5, "a"), (None, 3, 2.0, "b")]
    df = local_frame(spark, rows, "a int, b long, c double, d string")
    assert [tuple(r) for r in df.collect()] == rows and df.dtypes == [("a", "int"), ("b", "bigint"), ("c", "double"), ("d", "string")]
    assert "LocalTableScan" in df._jdf.queryExecution().executedPlan().toString()
    assert local_frame(spark, [], "a int").count() == 0


def test_octagon_leaves_out_corners_of_the_box_only(spark):
    ring = F.array(*(F.struct(F.lit(x).alias("x"), F.lit(y).alias("y")) for x, y in [(0.0, -100.0), (100.0, 0.0), (0.0, 100.0), (-100.0, 0.0)]))
    cases = [(1, 90.0, 90.0, 80.0, 99.0, False), (2, 50.0, 50.0, 60.0, 60.0, True), (3, 100.0, 0.0, 200.0, 0.0, True), (4, -90.0, 60.0, 60.0, -90.0, True), (5, -70.0, -40.0, -40.0, -70.0, False), (6, 1e9, 0.0, -1e9, 0.0, True)]
    units = spark.createDataFrame(cases, "i int, x0 double, y0 double, x1 double, y1 double, want boolean")
    beside = units.select("*", *(F.lit(v).alias(n) for n, v in (("xmin", -100.0), ("xmax", 100.0), ("ymin", -100.0), ("ymax", 100.0))), *(c.alias(n) for n, c in join._diagonals(ring).items()))
    assert [r.i for r in beside.where(join._near_diagonally() != F.col("want")).collect()] == []


def test_only_units_across_a_face_make_lists_of_cuts(spark):
    trips = {1: [(0, 0, 0), (10, 1, 1)], 2: [(0, 4, 0), (10, 4, 8)], 3: [(0, 8, 8), (10, 0, 0)], 4: [(0, 3, 4), (10, 4, 3)], 5: [(5, 4, 4)], 6: [(0, 4, 4), (10, 8, 4)], 7: [(0, 7, 7), (10, 8, 8)]}
    units = units_of(spark, trips)
    catalog = leaves(("x", "y"), {"x": (0.0, 8.0), "y": (0.0, 8.0)}, {(0, 0): 9, (1, 0): 5, (1, 3): 4}, 4, 2)
    pieces = cut_units(units, catalog)
    want = set()
    for r in units.collect():
        cuts = {0.0, 1.0}
        side = lambda v: int(v >= 4)
        ends = {"x": (r.x0, r.x1), "y": (r.y0, r.y1)}
        cuts |= {(4 - a) / (b - a) for a, b in ends.values() if a != b and 0 < (4 - a) / (b - a) < 1}
        steps = []
        for p, q in zip(sorted(cuts), sorted(cuts)[1:], strict=False):
            # Only the lower left quarter is split again, at 2.
            low = not any(side(a + (p + q) / 2 * (b - a)) for a, b in ends.values())
            steps.append(sorted({p, q} | {(2 - a) / (b - a) for a, b in ends.values() if low and a != b and p < (2 - a) / (b - a) < q}))
        want |= {(r.trip_id, r.seq, p, q) for s in steps for p, q in zip(s, s[1:], strict=False)}
    assert {(r.trip_id, r.seq, r.u0, r.u1) for r in pieces.collect()} == want and len(want) > 9
    plan = pieces._jdf.queryExecution().optimizedPlan().toString()
    assert len(re.findall(r"THEN array_distinct\(array_sort\(", plan)) == plan.count("array_distinct(array_sort(") > 0

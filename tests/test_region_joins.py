"""Joins with reference tables: by cells, copies of trips once, clipped before they meet."""

import random

import pytest
from conftest import units_of
from pyspark.sql import functions as F

from trajengine import carriers, queries
from trajengine.geometry import predicates as G
from trajengine.query.executors import join
from trajengine.storage import write_layout

S = 1_000_000


@pytest.fixture(scope="module")
def walks():
    rnd = random.Random(7)
    out = {}
    for i in range(150):
        x, y = rnd.randrange(-300, 1500), rnd.randrange(-300, 1500)
        out[i] = [(10 * k, x := x + rnd.randrange(-90, 91), y := y + rnd.randrange(-90, 91)) for k in range(12)]
    return out | {190: [(0, -9000, 50), (10, 9000, 60)], 191: [(0, 500, 500)]}


@pytest.fixture(scope="module")
def regions(spark):
    """Small diamonds, a concave ell, and a rectangle that is much larger."""
    rows = [(i, [(x, y - 90.0), (x + 90.0, y), (x, y + 90.0), (x - 90.0, y)]) for i, (x, y) in enumerate([(0.0, 0.0), (500.0, 500.0), (900.0, 130.0), (130.0, 900.0), (-200.0, 700.0)])]
    rows += [(10, [(200.0, 200.0), (420.0, 200.0), (420.0, 300.0), (300.0, 300.0), (300.0, 420.0), (200.0, 420.0)]), (11, [(-5000.0, 1000.0), (5000.0, 1000.0), (5000.0, 6000.0), (-5000.0, 6000.0)])]
    df = spark.createDataFrame([(i, [{"x": x, "y": y} for x, y in ring]) for i, ring in rows], "id int, ring array<struct<x:double,y:double>>")
    return carriers._with_box(df)


def pairs(df):
    return sorted(map(tuple, df.select("region_id", "trip_id", "seq").collect()))


def test_units_meet_regions_by_cells(spark, walks, regions, monkeypatch):
    units = units_of(spark, walks).persist()
    want = pairs(units.crossJoin(regions.withColumnRenamed("id", "region_id")).where(G.unit_meets_ring(F.col("ring"))))
    got = join.met_regions(units, regions)
    assert pairs(got) == want and {r for r, *_ in want} == {0, 1, 2, 3, 4, 10, 11}
    assert "NestedLoop" not in got._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(join, "BROADCAST_ROWS", 3)
    assert pairs(join.met_regions(units, regions)) == want
    assert join.met_regions(units, regions.limit(0)).count() == 0


@pytest.mark.parametrize("method", ["hierarchical", "tiling"])
def test_ships_in_ports_during_a_period(spark, walks, regions, tmp_path, method, monkeypatch):
    units = units_of(spark, walks).persist()
    table = write_layout(spark, units, method, 12, f"file://{tmp_path}/t")
    seen = []
    met = join.met_regions
    monkeypatch.setattr(join, "met_regions", lambda rows, r: (seen.append(rows), met(rows, r))[1])
    lo, hi = 25 * S, 67 * S
    got = {r.region_id: r.n_ships for r in join.port_visits(table, regions, (lo, hi), F.floor(F.col("trip_id") / 2)).collect()}
    at = lambda a, t: F.col(f"{a}0") + (t - F.col("t0")) / (F.col("t1") - F.col("t0")) * (F.col(f"{a}1") - F.col(f"{a}0"))
    a, b = F.greatest("t0", F.lit(lo)), F.least("t1", F.lit(hi))
    part = units.where((F.col("t1") > F.col("t0")) & (a <= b)).select("trip_id", at("x", a).alias("x0"), at("y", a).alias("y0"), at("x", b).alias("x1"), at("y", b).alias("y1"))
    want = part.crossJoin(regions).where(G.unit_meets_ring(F.col("ring"))).groupBy("id").agg(F.countDistinct(F.floor(F.col("trip_id") / 2)).alias("n"))
    assert got == {r.id: r.n for r in want.collect()} and len(got) > 4
    # What meets the ports is cut to the period already; of copied trips, one copy.
    assert seen[0].columns == ["trip_id", "x0", "y0", "x1", "y1"]
    if method == "hierarchical":
        assert table.rows().count() > table.home_rows().count() and seen[0].count() <= part.count()


def test_full_scan_is_one_partition_in_many_files(spark, walks, tmp_path):
    table = write_layout(spark, units_of(spark, walks), "full_scan", 36, f"file://{tmp_path}/t")
    assert table.entry.n_partitions == 1 and table.entry.partitions[0].n_trips == len(walks)
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        apart = write_layout(spark, units_of(spark, walks), "full_scan", 36, f"file://{tmp_path}/u")
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
    assert apart.rows().select(F.input_file_name()).distinct().count() > 1


@pytest.mark.parametrize("name", ["port_visits_n1000", "port_visits_tiled"])
def test_units_and_ports_make_no_nested_loop(spark, sf, name):
    plan = queries.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    # Only the catalogue's few rows meet the ports that way, to prune partitions.
    assert not [x for x in plan.splitlines() if "NestedLoopJoin" in x and "LeftSemi" not in x]

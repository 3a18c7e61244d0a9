"""SQL over distributed trips, explain, catalogue, plans."""

import pytest
from conftest import units_of
from pyspark.sql import functions as F

from trajengine import plans
from trajengine.carriers import DAY, EPOCH_2024
from trajengine.query.executors.range import range_query
from trajengine.session import TrajSession
from trajengine.storage import carrier_units, layout
from trajengine.temporal import ops

POLYGON = "POLYGON((500 500, 4500 500, 4500 4500, 500 4500, 500 500))"


def test_sql_is_transparent(spark, sf, tmp_path):
    te = TrajSession(spark, f"file://{tmp_path}")
    units = carrier_units(spark, sf, "ev_week")
    answers = []
    for create in (te.create_hierarchical, te.create_tiling):
        create("trips", units, 8)
        text = f"SELECT tripId FROM trips WHERE intersects(trip, '{POLYGON}') AND trip && period({EPOCH_2024 + 4 * DAY}, {EPOCH_2024 + 6 * DAY})"
        p = te.plan(text)
        assert p.kind == "range" and p.total == te.stored["trips"].entry.n_partitions and p.removed > 0
        assert "pruned" in te.explain(text)
        answers.append(sorted(r[0] for r in te.sql(text).collect()))
    direct = range_query(te.stored["trips"], geom=[(500, 500), (4500, 500), (4500, 4500), (500, 4500)], period=(EPOCH_2024 + 4 * DAY, EPOCH_2024 + 6 * DAY))
    assert answers[0] == answers[1] == sorted(r[0] for r in direct.collect()) and answers[0]
    fetch = te.plan("SELECT tripId, trip FROM trips WHERE tripId IN (1, 9)")
    assert fetch.kind == "trajectory" and fetch.phases == 2
    got = te.sql("SELECT tripId, num_points(trip) AS n FROM trips WHERE speed(trip) ?> 36").count()
    assert got > 0
    one = te.sql(f"SELECT tripId, at_timestamp(trip, {EPOCH_2024 + 5 * DAY}) AS p FROM trips").where("p IS NOT NULL")
    want = {r.trip_id: (r.x, r.y) for r in ops.at_instant(units, EPOCH_2024 + 5 * DAY).collect()}
    assert want and {r.tripId: (r.p.x, r.p.y) for r in one.collect()} == {i: pytest.approx(p) for i, p in want.items()}
    for call, op in (("ever_le", "<="), ("always_lt", "<"), ("ever_ne", "<>")):
        f = ops.ever if call.startswith("ever") else ops.always
        moving = "size(speeds(trip)) > 0"
        assert sorted(r[0] for r in te.sql(f"SELECT tripId FROM trips WHERE {call}(speed(trip), 36) AND {moving}").collect()) == sorted(r[0] for r in f(ops.speed(units, 3600.0), op, 36.0).collect())
    te.catalog.save(f"file://{tmp_path}/catalog")
    assert spark.read.parquet(f"file://{tmp_path}/catalog/predicates").count() > 3
    later = TrajSession(spark, f"file://{tmp_path}/later")
    assert later.open(f"file://{tmp_path}/catalog") == ["trips"]
    assert later.plan(text).parts == te.plan(text).parts and sorted(r[0] for r in later.sql(text).collect()) == answers[0]
    te.create_local_index("trips", "btree")
    assert sorted(r[0] for r in te.sql(text).collect()) == answers[0]


def test_pruning_reaches_the_scan(spark, sf):
    table = layout(spark, sf, "ev_week", "tiling", 8)
    df = range_query(table, box={"x": (0, 1500), "y": (0, 1500), "t": (EPOCH_2024, EPOCH_2024 + DAY)}, mode="simultaneous")
    assert any("part_id" in f for f in plans.partition_filters(df))
    assert not plans.python_nodes(df)


def test_streams_equal_batches(spark, sf, tmp_path):
    from trajengine import streaming

    events = spark.read.parquet(f"{sf}/events.parquet")
    events.orderBy("event_id").repartitionByRange(3, "event_id").write.parquet(f"file://{tmp_path}/in")
    stream = streaming.presence(streaming.event_stream(spark, f"file://{tmp_path}/in", files=10, lateness="60 days"))
    q = stream.writeStream.format("memory").queryName("presence_now").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", f"file://{tmp_path}/c").start()
    q.awaitTermination()
    batch = streaming.presence(events.withColumn("ts", F.col("ts").cast("timestamp")))
    assert sorted(map(tuple, spark.table("presence_now").collect())) == sorted(map(tuple, batch.collect()))


def test_empty_table(spark, tmp_path):
    from trajengine.storage import write_layout

    empty = units_of(spark, {1: [(0, 0, 0)]}).where("trip_id < 0")
    for method in ("hierarchical", "tiling", "hash_id"):
        table = write_layout(spark, empty, method, 4, f"file://{tmp_path}/{method}")
        assert table.entry.n_partitions == 0

"""Nearest sites where many share a place."""

import random

import pytest

from trajengine import operators


@pytest.mark.parametrize("most", [50_000, 3])
def test_nearest_of_sites_that_share_places(spark, monkeypatch, most):
    monkeypatch.setattr(operators, "BROADCAST_SITES", most)
    rnd = random.Random(5)
    places = [(float(rnd.randrange(1000)), float(rnd.randrange(1000))) for _ in range(60)]
    sites = [(i, *places[i % 60]) for i in range(900)]
    rnd.shuffle(sites)
    points = [(i, float(rnd.randrange(-50, 1050)), float(rnd.randrange(-50, 1050))) for i in range(80)] + [(99, 9000.0, -4000.0)]
    df = operators.nearest_sites(spark.createDataFrame(points, "id long, x double, y double"), spark.createDataFrame(sites, "id long, x double, y double"))
    want = {i: min(((x - sx) ** 2 + (y - sy) ** 2, k) for k, sx, sy in sites)[1] for i, x, y in points}
    assert {r.id: r.site_id for r in df.collect()} == want
    # Rounds are read back, not planned again.
    assert "Join" not in df._jdf.queryExecution().executedPlan().toString()

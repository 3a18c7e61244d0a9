import sys
from pathlib import Path

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    session = (
        SparkSession.builder.master("local[4]").appName("tests").config("spark.sql.shuffle.partitions", "4").config("spark.driver.memory", "6g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture
def sf():
    return SF


def units_of(spark, trips):
    """Unit rows of {trip_id: [(seconds, x, y), ...]}."""
    from trajengine.temporal.units import normalised, to_units

    rows = [(i, int(t * 1_000_000), float(x), float(y)) for i, pts in trips.items() for t, x, y in pts]
    return to_units(normalised(spark.createDataFrame(rows, "trip_id long, t long, x double, y double")))

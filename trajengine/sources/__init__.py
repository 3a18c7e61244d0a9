"""Position reports from files, with declared schemas; nothing is inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

REPORT = "trip_id long, t long, x double, y double"


def csv_reports(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """Rows that don't parse are left out; count them with the reader's own `columnNameOfCorruptRecord` if needed."""
    return spark.read.schema(REPORT).option("header", header).option("mode", "DROPMALFORMED").csv(path)


def json_reports(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(REPORT).json(path)


def parquet_reports(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(REPORT).parquet(path)


def generated_reports(spark: SparkSession, trips: int, points: int) -> DataFrame:
    """Walks for tests of size: integer arithmetic over a range of ids."""
    n = spark.range(trips * points)
    trip, i = F.floor(F.col("id") / points), F.col("id") % points
    return n.select(trip.alias("trip_id"), (i * 1_000_000).alias("t"), ((trip * 37 % 1000) + (i * 7919 % 101)).cast("double").alias("x"), ((trip * 91 % 1000) + (i * 104729 % 103)).cast("double").alias("y"))

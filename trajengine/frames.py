"""Small tables made on the driver."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema


def local_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """Rows of the driver as a relation of the plan: unlike rows that are pickled, no Python worker starts to read them."""
    fields = to_arrow_schema(T.StructType.fromDDL(schema))
    columns = zip(*rows, strict=True) if rows else [()] * len(fields)
    table = pa.table([pa.array(c, f.type) for c, f in zip(columns, fields, strict=True)], schema=fields)
    return spark.createDataFrame(table, schema)

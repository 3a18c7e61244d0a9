"""Run times: means of repeated runs into a sink that keeps nothing."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame


def drain(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def bench(query: Callable[[], DataFrame], runs: int = 5) -> float:
    """Mean seconds of a query, planning included."""
    took = []
    for _ in range(runs):
        began = time.time()
        drain(query())
        took.append(time.time() - began)
    return sum(took) / runs

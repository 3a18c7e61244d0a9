"""Nearest trips by time-weighted mean distance, and by dynamic time warping.

Partitions are ranked by a lower bound of the distance to the query trip. The nearest ones give a k-th distance;
every partition whose bound does not exceed it is read too, so the answer is exact. Of a cut trip all pieces count.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from trajengine.partition.cutter import stitched
from trajengine.query.designator import rank_by_bound
from trajengine.storage import TripTable
from trajengine.temporal.ops import mean_distance, shared_stretches

#: Boxes of a query trip that the driver holds for bounds, at most; together they cover all of its units.
QUERY_BOXES = 1_024


def distances(units: DataFrame, query: DataFrame, integration: str = "linear", min_overlap: float = 0.0) -> DataFrame:
    """(trip_id, dist) of trips that share time with the query."""
    sums = mean_distance(shared_stretches(units, query), integration)
    return sums.where(F.col("duration") > min_overlap).select("trip_id", F.try_divide("integral", "duration").alias("dist"))


def query_boxes(query: DataFrame) -> list[dict]:
    """Boxes of all units of the query trip, one for each bucket of the time at which they begin."""
    lo, hi = query.agg(F.min("t0"), F.max("t0")).first()
    if lo is None:
        return []
    width = (hi - lo) // QUERY_BOXES + 1
    ends = [f(g(f"{a}0", f"{a}1")).alias(f"{a}{n}") for a in "xyt" for f, g, n in ((F.min, F.least, "lo"), (F.max, F.greatest, "hi"))]
    rows = query.groupBy(F.floor((F.col("t0") - lo) / width).alias("bucket")).agg(*ends).collect()
    return [{a: (r[f"{a}lo"], r[f"{a}hi"]) for a in "xyt"} for r in rows]


def knn_query(table: TripTable, query: DataFrame, k: int, integration: str = "linear", min_overlap: float = 0.0, exclude: int | None = None, stats: dict | None = None) -> DataFrame:
    """(trip_id, dist): the k nearest, ties by id."""
    ranked = rank_by_bound(table.entry, query_boxes(query))
    tried = 0
    want = max(1, min(len(ranked), max(3, k // 8)))
    while True:
        parts = [p for _, p in ranked[:want]]
        found = _nearest(table, parts, query, k, integration, min_overlap, exclude)
        last = found.agg(F.count(F.lit(1)).alias("n"), F.max("dist").alias("d")).first()
        tried += 1
        # Readmit what may hold a nearer trip; without k trips yet, twice as many partitions.
        need = sum(1 for bound, _ in ranked if bound <= last["d"]) if last["n"] >= k else min(len(ranked), max(want * 2, 1))
        if need <= want or want >= len(ranked):
            break
        want = need
    if stats is not None:
        stats |= {"partitions": table.entry.n_partitions, "tasks": want, "rounds": tried}
    return found


def _nearest(table: TripTable, parts: list[int], query: DataFrame, k: int, integration: str, min_overlap: float, exclude: int | None) -> DataFrame:
    rows = table.rows(parts)
    if exclude is not None:
        rows = rows.where(F.col("trip_id") != exclude)
    if table.cut:
        rows = table.rows().join(rows.select("trip_id").distinct(), "trip_id", "left_semi")
    # Pieces are joined and copies of a trip count once.
    return distances(stitched(rows), query, integration, min_overlap).orderBy(F.asc_nulls_last("dist"), "trip_id").limit(k)


def knn_batch(table: TripTable, queries: DataFrame, k: int, bucket: int, integration: str = "linear") -> DataFrame:
    """(query_id, rank, trip_id, dist): the k nearest of each of many query trips, in one job.

    queries has the units of the query trips, under query_id. Units meet by buckets of time.
    """
    units = stitched(table.rows() if table.cut else table.rows().where("is_home"))
    apart = shared_stretches(units, queries, bucket, by=["query_id"]).where("query_id <> trip_id")
    sums = mean_distance(apart, integration, by=["query_id"]).where("duration > 0")
    best = Window.partitionBy("query_id").orderBy("dist", "trip_id")
    found = sums.select("query_id", "trip_id", F.try_divide("integral", "duration").alias("dist"))
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "trip_id", "dist")


def dtw(a: list, b: list, window: int | None = None) -> float:
    """Dynamic time warping of two lists of (x, y), within a band if given."""
    n, m = len(a), len(b)
    inf = float("inf")
    before = [0.0] + [inf] * m
    for i in range(1, n + 1):
        now = [inf] * (m + 1)
        lo, hi = (1, m) if window is None else (max(1, i - window), min(m, i + window))
        for j in range(lo, hi + 1):
            d = ((a[i - 1][0] - b[j - 1][0]) ** 2 + (a[i - 1][1] - b[j - 1][1]) ** 2) ** 0.5
            now[j] = d + min(before[j], before[j - 1], now[j - 1])
        before = now
    return before[m]


def knn_dtw(points: DataFrame, query: list[tuple[float, float]], k: int, window: int | None = None) -> DataFrame:
    """(trip_id, dist): nearest by DTW over observed points; a trip's points meet in one task, as the measure needs."""
    import pandas as pd

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        path = list(zip(pdf["x"], pdf["y"], strict=True))
        return pd.DataFrame({"trip_id": [pdf["trip_id"].iloc[0]], "dist": [dtw(path, query, window)]})

    return points.groupBy("trip_id").applyInPandas(one, "trip_id long, dist double").orderBy("dist", "trip_id").limit(k)


def ranked(found: DataFrame) -> DataFrame:
    """Adds the rank of each of the k."""
    return found.withColumn("rank", F.row_number().over(Window.orderBy("dist", "trip_id")))

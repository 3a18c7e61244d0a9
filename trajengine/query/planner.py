"""Distributed plans: which partitions, how many phases, what follows."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajengine.geometry.predicates import box_of
from trajengine.query.designator import designate
from trajengine.query.executors.trajectory import phase_fetch
from trajengine.query.tagger import TaggedQuery
from trajengine.storage import TripTable
from trajengine.temporal.units import packed


@dataclass
class DistPlan:
    kind: str
    method: str
    layout: str
    total: int
    parts: list[int]
    filters: list[str] = field(default_factory=list)
    phases: int = 1
    after: str = "none"

    @property
    def removed(self) -> int:
        return self.total - len(self.parts)

    @property
    def tasks(self) -> int:
        return len(self.parts)


def plan(tagged: TaggedQuery, table: TripTable) -> DistPlan:
    pieces = [box_of(p.geom) for p in tagged.predicates if p.geom]
    trips = [{"t": p.period} for p in tagged.predicates if p.period]
    parts = designate(table.entry, pieces, trips)
    out = DistPlan(tagged.kind, table.entry.method, table.entry.layout, table.entry.n_partitions, parts)
    out.filters = [f"pieces meet {b}" for b in pieces] + [f"trips meet {b}" for b in trips]
    if table.cut and tagged.needs_trip:
        out.phases, out.after = 2, "merge pieces by trip"
    elif tagged.kind == "knn":
        out.after = "combine by trip, sort, limit"
    else:
        out.after = "remove duplicates"
    return out


def trips_frame(table: TripTable, p: DistPlan) -> DataFrame:
    """(tripId, trip): the whole trips with a row in the designated partitions."""
    found = table.rows(p.parts).select("trip_id").distinct()
    return packed(phase_fetch(table, found)).select(F.col("trip_id").alias("tripId"), "trip")


def explain_text(p: DistPlan) -> str:
    lines = [f"Query class: {p.kind}", f"  Partitioning: {p.method} ({p.layout} trips)", f"  Partitions: {p.total}, pruned {p.removed}"]
    lines += [f"  Prune by: {f}" for f in p.filters]
    lines += [f"  Phases: {p.phases}", f"  Tasks: {p.tasks}", f"  Then: {p.after}"]
    return "\n".join(lines)


def plan_stats(spark: SparkSession, plans: list[tuple[str, DistPlan]]) -> DataFrame:
    rows = [(name, p.kind, p.method, p.total, p.removed, p.tasks, p.phases, p.after) for name, p in plans]
    return spark.createDataFrame(rows, "query string, kind string, method string, partitions int, removed int, tasks int, phases int, after string")

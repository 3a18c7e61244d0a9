"""A session that answers SQL over distributed trips as if they were in one place."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajengine.catalog import Catalog
from trajengine.distfunc import registry
from trajengine.geometry.wkt import from_wkt
from trajengine.query import planner
from trajengine.query.sugar import desugar
from trajengine.query.tagger import TaggedQuery, tag
from trajengine.storage import TripTable, shared_root, write_layout

_TRIP = "STRUCT<interp: STRING, seqs: ARRAY<STRUCT<lower_inc: BOOLEAN, upper_inc: BOOLEAN, pts: ARRAY<STRUCT<t: BIGINT, x: DOUBLE, y: DOUBLE, z: DOUBLE, synth: BOOLEAN>>>>>"
_RING = "ARRAY<STRUCT<x: DOUBLE, y: DOUBLE>>"
_PTS = "flatten(transform(trip.seqs, s -> s.pts))"
_SIDE = "((({b}).x - ({a}).x) * (({p}).y - ({a}).y) - (({b}).y - ({a}).y) * (({p}).x - ({a}).x))"


def _in_ring(p: str) -> str:
    """SQL for a point in a ring by the even-odd rule."""
    q = "get(ring, (i + 1) % size(ring))"
    r = "get(ring, i)"
    return f"size(filter(sequence(0, size(ring) - 1), i -> (({r}).y > ({p}).y) <> (({q}).y > ({p}).y) AND CASE WHEN ({q}).y > ({r}).y THEN {_SIDE.format(a=r, b=q, p=p)} > 0 ELSE {_SIDE.format(a=r, b=q, p=p)} < 0 END)) % 2 = 1"


def _crosses() -> str:
    a, b, r, q = "get(pts, k)", "get(pts, k + 1)", "get(ring, i)", "get(ring, (i + 1) % size(ring))"
    s = _SIDE.format
    return f"exists(sequence(0, size(ring) - 1), i -> signum({s(a=a, b=b, p=r)}) * signum({s(a=a, b=b, p=q)}) <= 0 AND signum({s(a=r, b=q, p=a)}) * signum({s(a=r, b=q, p=b)}) <= 0)"


def _body(expression: str) -> str:
    return re.sub(r"\bpts\b(?!\))", f"({_PTS})", expression)


#: Temporary SQL functions: name, arguments, result, body.
FUNCTIONS = [
    ("num_points", f"trip {_TRIP}", "INT", f"size({_PTS})"),
    ("start_time", f"trip {_TRIP}", "BIGINT", f"get({_PTS}, 0).t"),
    ("end_time", f"trip {_TRIP}", "BIGINT", f"element_at({_PTS}, -1).t"),
    ("trip_length", f"trip {_TRIP}", "DOUBLE", f"aggregate(zip_with(slice({_PTS}, 1, greatest(size({_PTS}) - 1, 0)), slice({_PTS}, 2, size({_PTS})), (a, b) -> sqrt((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y))), 0D, (s, d) -> s + coalesce(d, 0D))"),
    ("max_speed", f"trip {_TRIP}", "DOUBLE", f"array_max(zip_with(slice({_PTS}, 1, greatest(size({_PTS}) - 1, 0)), slice({_PTS}, 2, size({_PTS})), (a, b) -> try_divide(sqrt((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y)) * 3600000000D, CAST(b.t - a.t AS DOUBLE))))"),
    ("speeds", f"trip {_TRIP}", "ARRAY<DOUBLE>", f"filter(zip_with(slice({_PTS}, 1, greatest(size({_PTS}) - 1, 0)), slice({_PTS}, 2, size({_PTS})), (a, b) -> try_divide(sqrt((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y)) * 3600000000D, CAST(b.t - a.t AS DOUBLE))), s -> s IS NOT NULL)"),
    ("at_timestamp", f"trip {_TRIP}, at BIGINT", "STRUCT<x: DOUBLE, y: DOUBLE>", f"try_element_at(transform(filter(zip_with({_PTS}, slice({_PTS}, 2, size({_PTS})), (a, b) -> struct(a, coalesce(b, a) AS b)), s -> at BETWEEN s.a.t AND s.b.t), s -> named_struct('x', s.a.x + coalesce(try_divide(CAST(at - s.a.t AS DOUBLE), CAST(s.b.t - s.a.t AS DOUBLE)), 0D) * (s.b.x - s.a.x), 'y', s.a.y + coalesce(try_divide(CAST(at - s.a.t AS DOUBLE), CAST(s.b.t - s.a.t AS DOUBLE)), 0D) * (s.b.y - s.a.y))), -1)"),
    ("overlaps_period", f"trip {_TRIP}, lo BIGINT, hi BIGINT", "BOOLEAN", f"get({_PTS}, 0).t <= hi AND element_at({_PTS}, -1).t >= lo"),
    ("intersects_ring", f"trip {_TRIP}, ring {_RING}", "BOOLEAN", f"exists({_PTS}, p -> {_in_ring('p')}) OR exists(sequence(0, greatest(size({_PTS}) - 2, 0)), k -> size({_PTS}) > 1 AND {_crosses().replace('pts', _PTS)})"),
]


#: A comparison of a speed with a value, and the array function and the operator that it becomes.
_COMPARED = re.compile(r"\b(ever|always)_(gt|ge|lt|le|eq|ne)\(\s*speed\(\s*([\w.]+)\s*\)\s*,\s*([^()]*?)\)", re.IGNORECASE)
_QUANTIFIER = {"ever": "exists", "always": "forall"}
_RELATION = {"gt": ">", "ge": ">=", "lt": "<", "le": "<=", "eq": "=", "ne": "<>"}


def _ring_sql(wkt: str) -> str:
    return "array(" + ", ".join(f"named_struct('x', {float(x)}D, 'y', {float(y)}D)" for x, y in from_wkt(wkt)) + ")"


class TrajSession:
    """Stored tables, reference tables and SQL over them."""

    def __init__(self, spark: SparkSession, root: str | None = None):
        self.spark, self.catalog = spark, Catalog(spark)
        self.root = root or f"{shared_root(spark)}/trajengine/session-{id(self):x}"
        self.stored: dict[str, TripTable] = {}
        for name, arguments, result, body in FUNCTIONS:
            spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {result} RETURN {body}")

    def _create(self, name: str, units: DataFrame, method: str, m: int, **options) -> TripTable:
        table = write_layout(self.spark, units, method, m, f"{self.root}/{name}", name, **options)
        self.stored[name] = table
        self.catalog.tables[name] = table.entry
        return table

    def create_hierarchical(self, name: str, units: DataFrame, m: int = 36, **options) -> TripTable:
        return self._create(name, units, "hierarchical", m, **options)

    def create_tiling(self, name: str, units: DataFrame, m: int = 36, **options) -> TripTable:
        return self._create(name, units, "tiling", m, **options)

    def open(self, path: str) -> list[str]:
        """Takes up the tables of a catalogue that another session saved; their names."""
        known = set(self.catalog.tables)
        self.catalog.load(path)
        opened = [n for n in self.catalog.tables if n not in known]
        self.stored |= {n: TripTable(self.spark, self.catalog.tables[n]) for n in opened}
        return opened

    def create_reference_table(self, name: str, df: DataFrame) -> None:
        """A small table that joins are given a full copy of."""
        self.catalog.references[name] = df

    def create_local_index(self, name: str, kind: str) -> TripTable:
        """Writes the partitions again in the order of an index: rtree, octree or btree."""
        old = self.stored[name]
        from trajengine.storage import LOCAL_INDEX

        order = [c for c in LOCAL_INDEX[kind] if c in old.rows().columns]
        path = f"{self.root}/{name}-{kind}"
        options = {"parquet.bloom.filter.enabled#trip_id": "true"} if kind == "btree" else {}
        old.rows().repartition("part_id").sortWithinPartitions("part_id", *order).write.mode("overwrite").options(**options).partitionBy("part_id").parquet(path)
        old.entry.path, old.entry.local_index, old._schema = path, kind, None
        return old

    register_dist_function = staticmethod(registry.register)

    def _tagged(self, text: str) -> TaggedQuery:
        return tag(self.spark, desugar(text), self.stored, self.catalog.references)

    def plan(self, text: str) -> planner.DistPlan:
        tagged = self._tagged(text)
        if not tagged.tables:
            raise ValueError("the query names no stored table")
        return planner.plan(tagged, self.stored[tagged.tables[0]])

    def explain(self, text: str) -> str:
        return planner.explain_text(self.plan(text))

    def sql(self, text: str) -> DataFrame:
        """Runs SQL with intersects(trip, 'POLYGON(...)'), trip && period(lo, hi), speed(trip) ?> v and the functions above."""
        tagged = self._tagged(text)
        for name in dict.fromkeys(tagged.tables):
            table = self.stored[name]
            p = planner.plan(tagged, table) if len(set(tagged.tables)) == 1 else planner.DistPlan("range", table.entry.method, table.entry.layout, table.entry.n_partitions, [x.part_id for x in table.entry.partitions])
            planner.trips_frame(table, p).createOrReplaceTempView(name)
        for name in dict.fromkeys(tagged.references):
            F.broadcast(self.catalog.references[name]).createOrReplaceTempView(name)
        body = re.sub(r"intersects\(\s*([\w.]+)\s*,\s*'(POLYGON[^']*)'\s*\)", lambda m: f"intersects_ring({m[1]}, {_ring_sql(m[2])})", tagged.text, flags=re.IGNORECASE)
        body = re.sub(r"intersects\(\s*([\w.]+)\s*,\s*([\w.]+)\s*\)", r"intersects_ring(\1, \2)", body, flags=re.IGNORECASE)
        body = re.sub(r"overlaps\(\s*([\w.]+)\s*,\s*period\(([^()]*)\)\s*\)", r"overlaps_period(\1, \2)", body, flags=re.IGNORECASE)
        body = _COMPARED.sub(lambda m: f"{_QUANTIFIER[m[1].lower()]}(speeds({m[3]}), s -> s {_RELATION[m[2].lower()]} ({m[4]}))", body)
        return self.spark.sql(body)

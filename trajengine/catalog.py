"""The catalogue: nodes, tables, partitions, predicates and distributed functions."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession

from trajengine.frames import local_frame


@dataclass
class Partition:
    """A partition's box by its pieces, and the box of the whole trips that have a piece in it."""

    part_id: int
    piece_box: dict[str, tuple[float, float]]
    trip_box: dict[str, tuple[float, float]]
    n_units: int
    n_trips: int


@dataclass
class TableEntry:
    name: str
    key: str
    method: str
    layout: str  # whole: trips are copied; cut: trips are in pieces
    path: str
    local_index: str
    partitions: list[Partition] = field(default_factory=list)
    build_seconds: float = 0.0

    @property
    def n_partitions(self) -> int:
        return len(self.partitions)

    @property
    def extent(self) -> dict[str, tuple[float, float]]:
        return {a: (min(p.piece_box[a][0] for p in self.partitions), max(p.piece_box[a][1] for p in self.partitions)) for a in "xyt"} if self.partitions else {}


#: name, the operands, the dimensions that it prunes on, whether boxes decide it, how parts of a trip combine.
PREDICATES = [
    ("intersects", "trip, geometry", "space", "exact", "or"),
    ("overlaps", "trip, box | period | geometry | instant", "both", "box of trip", "or"),
    ("contains", "trip, box", "both", "box of trip", "combine"),
    ("contained", "trip, box", "both", "box of trip", "combine"),
    ("ever_compare", "temporal float, number", "none", "exact", "or"),
    ("always_compare", "temporal float, number", "none", "exact", "and"),
    ("at_instant", "trip, instant", "time", "exact", "or"),
]


class Catalog:
    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.tables: dict[str, TableEntry] = {}
        self.references: dict[str, DataFrame] = {}

    def nodes(self) -> DataFrame:
        conf = self.spark.sparkContext
        return self.spark.createDataFrame([(conf.master, conf.defaultParallelism)], "node string, cores int")

    def table_rows(self) -> DataFrame:
        rows = [(t.name, t.key, t.method, t.layout, t.path, t.local_index, t.n_partitions, sum(p.n_units for p in t.partitions), t.build_seconds) for t in self.tables.values()]
        return self.spark.createDataFrame(rows, "name string, key string, method string, layout string, path string, local_index string, n_partitions int, n_units long, build_seconds double")

    def partition_rows(self, name: str) -> DataFrame:
        rows = [(name, p.part_id, *(float(x) for b in (p.piece_box, p.trip_box) for a in "xyt" for x in b[a]), p.n_units, p.n_trips) for p in self.tables[name].partitions]
        columns = ", ".join(f"{k}_{a}{m} double" for k in ("piece", "trip") for a in "xyt" for m in ("min", "max"))
        return local_frame(self.spark, rows, f"table string, part_id int, {columns}, n_units long, n_trips long")

    def predicate_rows(self) -> DataFrame:
        return self.spark.createDataFrame(PREDICATES, "name string, operands string, prunes_on string, exactness string, decompose string")

    def function_rows(self) -> DataFrame:
        from trajengine.distfunc.registry import FUNCTIONS

        return self.spark.createDataFrame([(f.name, f.worker_text, f.combiner_text, f.final_text) for f in FUNCTIONS.values()], "name string, worker string, combiner string, final string")

    def save(self, path: str) -> None:
        self.table_rows().write.mode("overwrite").parquet(f"{path}/tables")
        for name in self.tables:
            self.partition_rows(name).write.mode("overwrite").parquet(f"{path}/partitions/table={name}")
        self.predicate_rows().write.mode("overwrite").parquet(f"{path}/predicates")
        self.function_rows().write.mode("overwrite").parquet(f"{path}/dist_functions")
        self.nodes().write.mode("overwrite").parquet(f"{path}/nodes")

    def load(self, path: str) -> None:
        """The tables of a saved catalogue, as a new session needs them to prune; as many rows as partitions."""
        for t in self.spark.read.parquet(f"{path}/tables").collect():
            entry = TableEntry(t["name"], t["key"], t["method"], t["layout"], t["path"], t["local_index"], build_seconds=t["build_seconds"])
            if t["n_partitions"]:
                for r in self.spark.read.parquet(f"{path}/partitions/table={t['name']}").orderBy("part_id").collect():
                    boxes = [{a: (r[f"{k}_{a}min"], r[f"{k}_{a}max"]) for a in "xyt"} for k in ("piece", "trip")]
                    entry.partitions.append(Partition(r["part_id"], *boxes, r["n_units"], r["n_trips"]))
            self.tables[entry.name] = entry

    def describe(self, name: str) -> dict:
        return asdict(self.tables[name])

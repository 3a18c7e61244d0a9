"""Layouts on disk: Parquet by part_id, sorted for skipping, with a catalogue of boxes."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trajengine import carriers
from trajengine.catalog import Partition, TableEntry
from trajengine.partition.baselines import BASELINES, CUTS
from trajengine.partition.cutter import cut_units
from trajengine.partition.hierarchical import partition_hierarchical
from trajengine.partition.merge import merge_tiles
from trajengine.partition.tiling import build_tiles
from trajengine.temporal.units import normalised, to_units, vertices, with_boxes

#: Sort order in a partition for each kind of local index.
LOCAL_INDEX = {"none": [], "rtree": ["x0", "y0", "t0"], "octree": ["tile_code", "t0"], "btree": ["trip_id", "seq"]}


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which all executors share; a folder of our own only where it is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not hasattr(shared_root, "own"):
        shared_root.own = tempfile.mkdtemp(prefix="trajengine-layouts-")
        atexit.register(shutil.rmtree, shared_root.own, ignore_errors=True)
    return f"file://{shared_root.own}"


class TripTable:
    """A stored table of trips: its entry in the catalogue and its rows."""

    def __init__(self, spark: SparkSession, entry: TableEntry):
        self.spark, self.entry = spark, entry
        self._schema = None

    def rows(self, parts: list[int] | None = None) -> DataFrame:
        """Stored rows, of some partitions only. The list becomes a partition filter of the scan."""
        reader = self.spark.read
        if self._schema is None:
            df = reader.parquet(self.entry.path)
            self._schema = df.schema
        df = reader.schema(self._schema).parquet(self.entry.path)
        if parts is None or len(parts) == self.entry.n_partitions:
            return df
        return df.where(F.col("part_id").isin(list(parts)) if parts else F.lit(False))

    @property
    def cut(self) -> bool:
        return self.entry.layout == "cut"

    def home_rows(self) -> DataFrame:
        """Every unit or piece once: copies that are not at home are left out."""
        return self.rows() if self.cut else self.rows().where("is_home")

    def locator(self) -> DataFrame:
        """(trip_id, part_id)."""
        return self.rows().select("trip_id", "part_id").distinct()


def partitioned(units: DataFrame, method: str, m: int, **options) -> DataFrame:
    """units with part_id, u0, u1, is_home, tile_code by a method's name."""
    if method == "hierarchical":
        out, _ = partition_hierarchical(units, m, **options)
    elif method == "tiling":
        merge = options.pop("merge", {})
        catalog = build_tiles(vertices(units) if "z0" not in units.columns else _vertices4(units), m, **options)
        out = cut_units(units, merge_tiles(catalog, m, **merge))
    else:
        out = BASELINES[method](units, m, **options)
    for name, default in (("is_home", F.lit(True)), ("tile_code", F.lit(0).cast("long"))):
        if name not in out.columns:
            out = out.withColumn(name, default)
    return out


def _vertices4(units: DataFrame) -> DataFrame:
    first = units.where("seq = 1").select("trip_id", *(F.col(f"{a}0").alias(a) for a in "txyz"))
    return first.unionAll(units.where("not degenerate").select("trip_id", *(F.col(f"{a}1").alias(a) for a in "txyz")))


def write_layout(spark: SparkSession, units: DataFrame, method: str, m: int, path: str, name: str = "trips", local_index: str = "octree", **options) -> TripTable:
    """Partitions, writes and registers; part_id directories, each sorted by the local index."""
    began = time.time()
    # Planning and placing read the units several times; where they come from is read once.
    boxed = with_boxes(units)
    boxed.write.mode("overwrite").parquet(f"{path}-units")
    rows = partitioned(spark.read.schema(boxed.schema).parquet(f"{path}-units"), method, m, **options).drop("n_points")
    order = [c for c in LOCAL_INDEX[local_index] if c in rows.columns]
    # A single partition is written by many tasks, as several files.
    spread = [F.pmod(F.xxhash64("trip_id"), F.lit(m))] if method == "full_scan" else []
    placed = rows.repartition("part_id", *spread).sortWithinPartitions("part_id", *order)
    placed.write.mode("overwrite").partitionBy("part_id").parquet(path)
    entry = TableEntry(name, "trip_id", method, "cut" if method in CUTS else "whole", path, local_index)
    table = TripTable(spark, entry)
    fields = [f for f in placed.schema.fields if f.name != "part_id"]
    table._schema = T.StructType([*fields, T.StructField("part_id", T.IntegerType())])
    folder = spark._jvm.org.apache.hadoop.fs.Path(f"{path}-units")
    folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)
    entry.partitions = survey_partitions(table.rows())
    entry.build_seconds = time.time() - began
    return table


def survey_partitions(rows: DataFrame) -> list[Partition]:
    """Boxes and sizes of each partition: as many rows as partitions."""
    at = lambda a, u: F.col(f"{a}0") + F.col(u) * (F.col(f"{a}1") - F.col(f"{a}0"))
    aggs = [F.count(F.lit(1)).alias("n_units"), F.countDistinct("trip_id").alias("n_trips")]
    for a in "xyt":
        aggs += [F.min(F.least(at(a, "u0"), at(a, "u1"))).alias(f"p_{a}min"), F.max(F.greatest(at(a, "u0"), at(a, "u1"))).alias(f"p_{a}max"), F.min(f"b_{a}min").alias(f"b_{a}min"), F.max(f"b_{a}max").alias(f"b_{a}max")]
    out = []
    for r in sorted(rows.groupBy("part_id").agg(*aggs).collect()):
        # A rounding error in a cut vertex must not prune it.
        slack = {a: 1e-9 * (abs(r[f"p_{a}min"]) + abs(r[f"p_{a}max"]) + 1) for a in "xyt"}
        piece = {a: (r[f"p_{a}min"] - slack[a], r[f"p_{a}max"] + slack[a]) for a in "xyt"}
        out.append(Partition(r["part_id"], piece, {a: (r[f"b_{a}min"], r[f"b_{a}max"]) for a in "xyt"}, r["n_units"], r["n_trips"]))
    return out


_BUILT: dict[tuple, TripTable] = {}


def carrier_units(spark: SparkSession, sf_dir: str, carrier: str) -> DataFrame:
    # Dealt by trip once: for the points of an instant, for the path and for the boxes.
    return to_units(normalised(carriers.load(spark, sf_dir, carrier).repartition("trip_id")))


def layout(spark: SparkSession, sf_dir: str, carrier: str, method: str, m: int = 36, **options) -> TripTable:
    """A carrier's table by a method, built once for each session."""
    key = spark.sparkContext.applicationId, sf_dir, carrier, method, m, repr(sorted(options.items()))
    if key not in _BUILT:
        path = f"{shared_root(spark)}/trajengine/layout-{carrier}-{method}-{m}-{uuid.uuid4().hex}"
        _BUILT[key] = write_layout(spark, carrier_units(spark, sf_dir, carrier), method, m, path, carrier, **options)
    return _BUILT[key]

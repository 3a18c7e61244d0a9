"""Which partitions may contribute: extents in the catalogue against the boxes of the predicates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.catalog import Partition, TableEntry
from trajengine.storage import TripTable


def _meet(a: dict, b: dict) -> bool:
    return all(a[k][0] <= hi and lo <= a[k][1] for k, (lo, hi) in b.items() if k in a)


def designate(entry: TableEntry, piece_boxes: list[dict] = (), trip_boxes: list[dict] = ()) -> list[int]:
    """Partitions whose pieces meet all of piece_boxes and whose trips' boxes meet all of trip_boxes.

    Boxes may bound space alone, time alone or both. A predicate that some instant of the trip must fulfil prunes by pieces;
    one on the box of the trip, such as &&, prunes by the boxes of whole trips, so it holds for cut trips too.
    """
    def keeps(p: Partition) -> bool:
        # Whole trips lie in a partition with all their units, so pieces prune there as well.
        return all(_meet(p.piece_box, b) for b in piece_boxes) and all(_meet(p.trip_box, b) for b in trip_boxes)

    return [p.part_id for p in entry.partitions if keeps(p)]


def designate_by_reference(table: TripTable, reference: DataFrame, on: str = "space") -> DataFrame:
    """Rows of partitions that some row of a reference table meets.

    The catalogue is filtered by the reference and joined by part_id, so partitions are pruned while the query runs.
    """
    tests = []
    if on in ("space", "both"):
        tests += [F.col("piece_xmax") >= F.col("xmin"), F.col("piece_xmin") <= F.col("xmax"), F.col("piece_ymax") >= F.col("ymin"), F.col("piece_ymin") <= F.col("ymax")]
    if on in ("time", "both"):
        tests += [F.col("trip_tmax") >= F.col("t_lo"), F.col("trip_tmin") <= F.col("t_hi")]
    from trajengine.catalog import Catalog

    catalog = Catalog(table.spark)
    catalog.tables[table.entry.name] = table.entry
    condition = tests[0]
    for t in tests[1:]:
        condition = condition & t
    wanted = catalog.partition_rows(table.entry.name).join(F.broadcast(reference), condition, "left_semi").select("part_id")
    return table.rows().join(F.broadcast(wanted), "part_id")


def gap(box: dict, q: dict) -> float:
    """The least distance between two boxes in the plane."""
    total = 0.0
    for a in "xy":
        d = max(0.0, box[a][0] - q[a][1], q[a][0] - box[a][1])
        total += d * d
    return total**0.5


def rank_by_bound(entry: TableEntry, query_units: list[dict]) -> list[tuple[float, int]]:
    """(lower bound of the distance, part_id) of partitions that share time with the query's units, nearest first."""
    out = []
    for p in entry.partitions:
        near = [gap(p.piece_box, q) for q in query_units if p.piece_box["t"][0] <= q["t"][1] and q["t"][0] <= p.piece_box["t"][1]]
        if near:
            out.append((min(near), p.part_id))
    return sorted(out)

"""Document fingerprints by a quartile bucket digest.

Each window of five bytes gives four byte triplets, each hashed to one of 256 buckets. The digest
holds, for each bucket, the quartile its count falls in, and codes of the length and of the ratios
between the quartiles. The difference of two digests sums the buckets' quartile steps (the full step
weighs double) and the steps between the codes; it is bounded, and likeness is 1 - difference /
bound, at least 0.

A null or empty text, or one under three bytes, has the digest of no triplets. Equal texts have
equal digests.

`compare_with_next` pairs each document with the next in descending id. Texts are range-partitioned
by id once; each partition compares its own neighbours, and only the first and the last text of each
partition meet again. Ids that are null come last; rows of one id are in order of their text.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import BATCH_BYTES, by_bytes, settle, squeezed, unsqueeze

BUCKETS = 256
#: Offsets of the triplets in a window (fixed values).
TRIPLETS = ((0, 1, 2), (0, 1, 3), (0, 2, 4), (0, 1, 4))
#: Differences from here on count as nothing in common.
BOUND = 600
_STEP = np.array([[0, 1, 2, 6], [1, 0, 1, 2], [2, 1, 0, 1], [6, 2, 1, 0]])


def fingerprint(text: str | None) -> str:
    """Hex digits: length code, two ratio codes, then two bits for each bucket."""
    raw = np.frombuffer((text or "").encode(), np.uint8)
    counts = np.zeros(BUCKETS, np.int64)
    if len(raw) >= 3:
        wide = raw.astype(np.uint32)
        for seed, (a, b, c) in enumerate(TRIPLETS, 1):
            n = len(wide) - c
            if n > 0:
                h = wide[a : a + n] * np.uint32(0x9E3779B1) + wide[b : b + n] * np.uint32(0x85EBCA77 + 2 * seed) + wide[c : c + n] * np.uint32(0xC2B2AE3D)
                h ^= h >> np.uint32(15)
                h *= np.uint32(0x2C1B3C6D)
                counts += np.bincount(h >> np.uint32(24), minlength=BUCKETS)
    q1, q2, q3 = np.sort(counts)[[BUCKETS // 4 - 1, BUCKETS // 2 - 1, 3 * BUCKETS // 4 - 1]]
    code = (counts > q1).astype(np.uint8) + (counts > q2) + (counts > q3)
    packed = code[0::4] | code[1::4] << 2 | code[2::4] << 4 | code[3::4] << 6
    length = min(255, int(np.log(len(raw) + 1) / np.log(1.1))) if len(raw) else 0
    ratios = (int(q1 * 100 / q3) % 16, int(q2 * 100 / q3) % 16) if q3 else (0, 0)
    return bytes([length, ratios[0] << 4 | ratios[1], *packed.tolist()]).hex()


def difference(a: str, b: str) -> int:
    """0 for equal digests; at most a fixed bound."""
    x, y = np.frombuffer(bytes.fromhex(a), np.uint8), np.frombuffer(bytes.fromhex(b), np.uint8)
    total = sum(int(_STEP[(x[2:] >> s) & 3, (y[2:] >> s) & 3].sum()) for s in (0, 2, 4, 6))
    total += min(48, abs(int(x[0]) - int(y[0])))
    for s in (0, 4):
        d = (int(x[1]) >> s & 15) - (int(y[1]) >> s & 15)
        total += min(d % 16, -d % 16)
    return total


def likeness(a: str, b: str) -> float:
    return max(0.0, 1.0 - difference(a, b) / BOUND)


def edited(text: str, following: str) -> str:
    """The text whose last half of code points the first as many of the following text replace."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _compared(doc_id, text: str, following: str, fp: str, next_fp: str) -> tuple:
    changed = edited(text, following)
    changed_fp = fingerprint(changed)
    return doc_id, len(text), hashlib.sha256(changed.encode()).hexdigest(), fp, changed_fp, likeness(fp, changed_fp), likeness(fp, next_fp)


COLUMNS = ("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next")
_TYPES = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
_SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _batch(rows: list[tuple], extra: list[tuple] = ()) -> pa.RecordBatch:
    """Rows of results; extra rows hold a place (1 first, 2 last, 3 both), the partition and a packed text."""
    part = TaskContext.get().partitionId()
    n, m = len(rows), len(extra)
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(COLUMNS)
    first = [list(c) + [None] * m for c in columns]
    first[0][n:] = [x[0] for x in extra]
    arrays = [pa.array(c, k) for c, k in zip(first, _TYPES, strict=True)]
    arrays += [pa.array([0] * n + [x[1] for x in extra], pa.int32()), pa.array([part] * (n + m), pa.int32()), pa.array([None] * n + [x[2] for x in extra], pa.binary())]
    return pa.RecordBatch.from_arrays(arrays, [*COLUMNS, "place", "part", "packed"])


def _neighbours(batches):
    before, first = None, None  # (id, text, fingerprint, packed)
    for b in by_bytes(batches, 1, BATCH_BYTES // 4):
        rows = []
        for doc_id, packed in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            text = unsqueeze(packed).decode()
            here = doc_id, text, fingerprint(text), packed
            if before is None:
                first = here
            else:
                rows.append(_compared(before[0], before[1], text, before[2], here[2]))
            before = here
        yield _batch(rows)
    if before is not None:
        ends = [(first[0], 3, first[3])] if first is before else [(first[0], 1, first[3]), (before[0], 2, before[3])]
        yield _batch([], ends)


def _across(batches):
    for b in batches:
        rows = []
        for doc_id, mine, following in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
            a, c = unsqueeze(mine).decode(), unsqueeze(following).decode()
            rows.append(_compared(doc_id, a, c, fingerprint(a), fingerprint(c)))
        columns = list(zip(*rows, strict=True)) if rows else [()] * len(COLUMNS)
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, _TYPES, strict=True)], list(COLUMNS))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint) of whole texts, without a shuffle."""

    def run(batches):
        for b in by_bytes(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([fingerprint(t) for t in b.column(1).to_pylist()], pa.string())], [b.schema.names[0], "fingerprint"])

    source = docs.select(F.col(id_col), F.col(text_col))
    return source.mapInArrow(run, f"`{id_col}` {source.schema[0].dataType.simpleString()}, fingerprint string")


def compare_with_next(docs: DataFrame) -> DataFrame:
    """COLUMNS for each row of (doc_id, text)."""
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = F.col("doc_id").desc_nulls_last()
    placed = squeezed(docs).repartitionByRange(n, order).sortWithinPartitions(order, "packed")
    found = settle(placed.mapInArrow(_neighbours, _SCHEMA + ", place int, part int, packed binary"), "fingerprints")
    ends = found.where("place > 0")
    # Partition numbers only; there are as many as partitions with rows.
    parts = sorted(r[0] for r in ends.select("part").distinct().collect())
    follows = spark.createDataFrame([(p, parts[(i + 1) % len(parts)]) for i, p in enumerate(parts)], "part int, next_part int")
    firsts = ends.where("place in (1, 3)").select(F.col("part").alias("next_part"), F.col("packed").alias("following"))
    across = ends.where("place in (2, 3)").join(follows, "part").join(firsts, "next_part").select("doc_id", "packed", "following").mapInArrow(_across, _SCHEMA)
    return found.where("place = 0").select(*COLUMNS).unionByName(across)

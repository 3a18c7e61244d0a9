"""Repeated byte strings by bucket-pointer refinement of a sparse suffix array.

Every byte that lies in a `length`-byte string which also starts earlier is found (earlier: in a
smaller doc_id, or before in the same document). Suffixes are sorted only as far as that needs:

1. Initial buckets. In each window of `length` bytes one q-gram is picked, the one with the least
   hash, leftmost. Equal windows pick equal q-grams, so only these suffixes, about 3 of 100, are put
   in buckets, by the q-gram. A bucket with one suffix needs no sorting.
2. Refinement on later offsets. A suffix stands for the run of windows that picked it; the
   identifier of that run's bytes (from its first window to the end of its last) splits the bucket.
   In each part the first suffix keeps pointing to itself; the windows of all others start earlier
   too, and that one decision is reused for their whole run.
3. Refinement to single windows. Where a bucket has several parts, their first suffixes are unrolled
   into windows, whose identifiers are bucketed once more; all but the first of each are repeats.

Suffixes travel as packed arrays, one row for each task and hash range. A task settles what repeats
inside it before it sends the rest, so a passage that is in a third of all documents sends one
suffix a task. Texts travel compressed, once for step 3 and once for the result.

Defined results: a null text is empty; texts shorter than `length` lose nothing; rows with
one id are documents in the order of their text; null ids come before all others. Of rows equal in
id and text only the first is searched: the others repeat it, and lose all of `length` bytes or more.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import BATCH_BYTES, by_bytes, mix64, settle, small_batches, unsqueeze

GRAM = 32
BASE = 0x9E3779B97F4A7C15
#: Bytes of text that are hashed at a time; a longer text is taken in pieces that overlap.
PIECE = 1 << 20
#: Suffixes that a task holds back to settle repeats among them before it sends them.
HELD = 400_000
_CODES = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))
SUFFIX = np.dtype([("bucket", "<u8"), ("part", "<u8"), ("doc", "<i8"), ("sub", "<i8"), ("from", "<i4"), ("to", "<i4")])
WINDOW = np.dtype([("bucket", "<u8"), ("doc", "<i8"), ("sub", "<i8"), ("at", "<i4")])


def _powers(n: int) -> int:
    return pow(BASE, n, 1 << 64)


def gram_hashes(raw: np.ndarray, size: int) -> np.ndarray:
    """Hash of each `size`-byte string, by doubling; two hashes of m and n bytes make one of m + n."""
    done, out, width = 0, None, 1
    step = _CODES[raw]
    left = size
    while left:
        if left & 1:
            if out is None:
                out = step
            else:
                n = min(len(out), len(step) - done)
                out = out[: max(n, 0)] * np.uint64(_powers(width)) + step[done : done + max(n, 0)]
            done += width
        left >>= 1
        if left:
            step = step[:-width] * np.uint64(_powers(width)) + step[width:]
            width *= 2
    return mix64(out)


def sliding_min(x: np.ndarray, size: int) -> np.ndarray:
    width = 1
    while 2 * width <= size:
        x = np.minimum(x[:-width], x[width:])
        width *= 2
    return np.minimum(x[: len(x) - (size - width)], x[size - width :]) if size > width else x


def suffixes(raw: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """(bucket, part, first window, last window) of the suffixes picked in one text."""
    empty = np.zeros(0, np.uint64), np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    out = []
    for at in range(0, max(len(raw) - length + 1, 0), PIECE):
        piece = raw[at : at + PIECE + length - 1]
        if len(piece) < length:
            break
        grams = gram_hashes(piece, GRAM)
        # 44 bits of the hash, then the place: the least is leftmost among equals.
        place = np.arange(len(grams), dtype=np.uint64)
        least = sliding_min((grams & ~np.uint64((1 << 20) * 2 - 1)) | place, length - GRAM + 1)
        picked = (least & np.uint64((1 << 20) * 2 - 1)).astype(np.int64)
        first = np.flatnonzero(np.diff(picked, prepend=-1))
        last = np.append(first[1:], len(picked)) - 1
        anchor = picked[first]
        # The bytes from first to last + length: their identifier from prefix hashes, with the place of the anchor.
        spans = prefix_hash(piece, first, last + length)
        part = mix64(spans ^ mix64((anchor - first).astype(np.uint64) << np.uint64(32) | (last - first).astype(np.uint64)))
        out.append((grams[anchor], part, first + at, last + at))
    return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else empty


def prefix_hash(raw: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """Hash of raw[start:stop] for each pair; spans are at most some hundred bytes."""
    width = stop - start
    out = np.zeros(len(start), np.uint64)
    at = start.copy()
    step, size = _CODES[raw], 1
    while (width >= size).any():
        use = np.flatnonzero(width & size)
        if len(use):
            out[use] = mix64(out[use] + step[at[use]] + np.uint64(size))
            at[use] += size
        if 2 * size <= len(raw):
            step = step[:-size] * np.uint64(_powers(size)) + step[size:]
        size *= 2
    return out


def _order(rows: np.ndarray, *names: str) -> np.ndarray:
    return rows[np.lexsort(tuple(rows[n] for n in reversed(names)))]


def _new_group(*columns: np.ndarray) -> np.ndarray:
    n = len(columns[0])
    out = np.ones(n, bool)
    if n > 1:
        out[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return out


def _sent(rows: np.ndarray, ranges: int) -> pa.RecordBatch:
    """Rows packed by hash range."""
    where = (rows["bucket"] % np.uint64(ranges)).astype(np.int64)
    if "to" in rows.dtype.names:  # what is settled needs no bucket any more
        where = np.where(rows["to"] < 0, rows["doc"] % ranges, where)
    order = np.argsort(where, kind="stable")
    rows, where = rows[order], where[order]
    cuts = np.flatnonzero(np.diff(where, prepend=-1)) if len(rows) else np.zeros(0, np.int64)
    parts = np.split(rows, cuts[1:]) if len(rows) else []
    # Column after column, which compresses better.
    packed = [b"".join(p[n].tobytes() for n in p.dtype.names) for p in parts]
    return pa.RecordBatch.from_arrays([pa.array(where[cuts], pa.int64()), pa.array([len(p) for p in parts], pa.int64()), pa.array(packed, pa.binary())], ["range", "n", "packed"])


def _unpacked(packed: bytes, n: int, kind: np.dtype) -> np.ndarray:
    out, at = np.empty(n, kind), 0
    for name in kind.names:
        size = n * kind[name].itemsize
        out[name] = np.frombuffer(packed[at : at + size], kind[name])
        at += size
    return out


_SENT = "range long, n long, packed binary"
_FOUND = "doc long, sub long, start int, stop int, open boolean"


def _spans(doc, sub, start, stop, is_open) -> pa.RecordBatch:
    n = len(doc)
    flags = np.full(n, is_open)
    return pa.RecordBatch.from_arrays([pa.array(np.asarray(doc), pa.int64()), pa.array(np.asarray(sub), pa.int64()), pa.array(np.asarray(start).astype(np.int32)), pa.array(np.asarray(stop).astype(np.int32)), pa.array(flags, pa.bool_())], ["doc", "sub", "start", "stop", "open"])


def _own_repeats(rows: np.ndarray) -> np.ndarray:
    """Marks in `to` (as -1 - to) the suffixes whose part has an earlier one among these rows."""
    rows = _order(rows, "bucket", "part", "doc", "sub", "from")
    again = ~_new_group(rows["bucket"], rows["part"])
    rows["to"] = np.where(again, -1 - rows["to"], rows["to"])
    return rows


def initial_buckets(docs: DataFrame, length: int, ranges: int) -> DataFrame:
    """Packed suffixes by hash range; repeats inside a task are joined to what they repeat."""

    def run(batches):
        held, size = [], 0
        for b in by_bytes(batches, 2):
            for doc, nth, text in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                raw = np.frombuffer((text or "").encode(), np.uint8)
                bucket, part, first, last = suffixes(raw, length)
                rows = np.empty(len(bucket), SUFFIX)
                rows["bucket"], rows["part"], rows["doc"], rows["sub"], rows["from"], rows["to"] = bucket, part, doc, nth, first, last
                held.append(rows)
                size += len(rows)
                if size >= HELD:
                    yield _sent(_own_repeats(np.concatenate(held)), ranges)
                    held, size = [], 0
        if size:
            yield _sent(_own_repeats(np.concatenate(held)), ranges)

    return docs.select("doc", "sub", "text").mapInArrow(run, _SENT)


def _by_range(batches, kind: np.dtype):
    """All rows of one range after another; batches come sorted by range."""
    at, held = None, []
    for b in batches:
        for r, n, packed in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
            if r != at and held:
                yield np.concatenate(held)
                held = []
            at = r
            held.append(_unpacked(packed, n, kind))
    if held:
        yield np.concatenate(held)


def _joined(doc: np.ndarray, sub: np.ndarray, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, ...]:
    """Spans of one document that meet or overlap become one; rows are in order of document and start."""
    if not len(doc):
        return doc, sub, start, stop
    fresh = np.ones(len(doc), bool)
    # Spans of equal width start in order, so their ends are in order too; unequal ones only join less here.
    fresh[1:] = (doc[1:] != doc[:-1]) | (sub[1:] != sub[:-1]) | (start[1:] > stop[:-1])
    heads = np.flatnonzero(fresh)
    return doc[heads], sub[heads], start[heads], np.maximum.reduceat(stop, heads)


def refine_suffixes(sent: DataFrame, length: int, ranges: int) -> DataFrame:
    """(doc, sub, start, stop, open): repeated bytes, or where open, windows start..stop still to be told apart."""

    def run(batches):
        for rows in _by_range(batches, SUFFIX):
            settled = rows[rows["to"] < 0]
            if len(settled):
                settled = _order(settled, "doc", "sub", "from")
                yield _spans(*_joined(settled["doc"], settled["sub"], settled["from"], length - 1 - settled["to"]), False)
            rows = _order(rows[rows["to"] >= 0], "bucket", "part", "doc", "sub", "from")
            if not len(rows):
                continue
            head = _new_group(rows["bucket"], rows["part"])
            again = rows[~head]
            if len(again):
                again = _order(again, "doc", "sub", "from")
                yield _spans(*_joined(again["doc"], again["sub"], again["from"], again["to"] + length), False)
            heads = rows[head]
            starts = np.flatnonzero(_new_group(heads["bucket"]))
            many = np.repeat(np.diff(np.append(starts, len(heads))) > 1, np.diff(np.append(starts, len(heads))))
            left = heads[many]
            if len(left):
                yield _spans(left["doc"], left["sub"], left["from"], left["to"], True)

    return sent.repartition(ranges, "range").sortWithinPartitions("range").mapInArrow(run, _FOUND)


def unroll_windows(found: DataFrame, packed: DataFrame, length: int, ranges: int) -> DataFrame:
    """Packed windows by hash range for the runs that are still open."""

    def run(batches):
        held, size = [], 0
        for b in by_bytes(batches, 2, BATCH_BYTES // 4):
            for doc, nth, data, runs in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                raw = np.frombuffer(unsqueeze(data), np.uint8)
                bounds = np.array([(r["start"], r["stop"]) for r in runs], np.int64).reshape(-1, 2)
                for lo in range(0, len(raw) - length + 1, PIECE):
                    piece = raw[lo : lo + PIECE + length - 1]
                    count = len(piece) - length + 1
                    mark = np.zeros(count + 1, np.int64)
                    np.add.at(mark, np.clip(bounds[:, 0] - lo, 0, count), 1)
                    np.add.at(mark, np.clip(bounds[:, 1] + 1 - lo, 0, count), -1)
                    at = np.flatnonzero(np.cumsum(mark)[:count] > 0)
                    if len(at):
                        rows = np.empty(len(at), WINDOW)
                        rows["bucket"], rows["doc"], rows["sub"], rows["at"] = gram_hashes(piece, length)[at], doc, nth, at + lo
                        held.append(rows)
                        size += len(rows)
                if size >= 4 * HELD:
                    yield _sent(np.concatenate(held), ranges)
                    held, size = [], 0
        if size:
            yield _sent(np.concatenate(held), ranges)

    runs = found.where("open").groupBy("doc", "sub").agg(F.collect_list(F.struct("start", "stop")).alias("runs"))
    return packed.join(runs, ["doc", "sub"]).select("doc", "sub", "packed", "runs").mapInArrow(run, _SENT)


def refine_windows(sent: DataFrame, length: int, ranges: int) -> DataFrame:
    def run(batches):
        for rows in _by_range(batches, WINDOW):
            rows = _order(rows, "bucket", "doc", "sub", "at")
            again = rows[~_new_group(rows["bucket"])]
            if len(again):
                again = _order(again, "doc", "sub", "at")
                at = again["at"].astype(np.int64)
                yield _spans(*_joined(again["doc"], again["sub"], at, at + length), False)

    return sent.repartition(ranges, "range").sortWithinPartitions("range").mapInArrow(run, _FOUND)


def union_spans(spans, size: int) -> list[tuple[int, int]]:
    """Maximal runs of bytes in any of the spans."""
    out: list[list[int]] = []
    for start, stop in sorted(spans):
        if out and start <= out[-1][1]:
            out[-1][1] = max(out[-1][1], stop)
        else:
            out.append([start, stop])
    return [(a, min(b, size)) for a, b in out]


#: Added to `sub` of rows without an id, so that they come before the rows of the least id.
NO_ID = -(1 << 62)


def ordered(docs: DataFrame) -> DataFrame:
    """(doc, sub, copies, text): each distinct row of (doc_id, text) with its place; only ids that several rows share, or null, need a sort."""
    rows = small_batches(docs).select(F.col("doc_id").cast("long").alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    shared = settle(rows.groupBy("id").agg(F.count(F.lit(1)).alias("n")).where("n > 1 or id is null").select(F.col("id").alias("shared")), "shared")
    one = F.lit(1).cast("long").alias("copies")
    if shared.isEmpty():
        return rows.select(F.col("id").alias("doc"), F.lit(0).cast("long").alias("sub"), one, "text")
    same = F.col("id").eqNullSafe(F.col("shared"))
    alone = rows.join(shared, same, "left_anti").select(F.col("id").alias("doc"), F.lit(0).cast("long").alias("sub"), one, "text")
    n = max(8, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    several = rows.join(shared, same, "left_semi").groupBy("id", "text").agg(F.count(F.lit(1)).alias("copies"))
    placed = several.repartitionByRange(n, "id", "text").sortWithinPartitions("id", "text").withColumn("at", F.monotonically_increasing_id())
    sub = F.col("at") + F.when(F.col("id").isNull(), F.lit(NO_ID)).otherwise(F.lit(0))
    # Settled, so that every later pass sees the same places.
    placed = settle(placed.select(F.coalesce("id", F.lit(-(1 << 63))).alias("doc"), sub.alias("sub"), "copies", "text"), "places")
    return alone.unionByName(placed)


def packed_texts(source: DataFrame) -> DataFrame:
    """(doc, sub, copies, packed): whole texts, compressed before they are shuffled."""

    def run(batches):
        pack = zstandard.ZstdCompressor(level=1)
        for b in by_bytes(batches, 3):
            data = [pack.compress(t.encode()) for t in b.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(3)), pa.array(data, pa.binary())], ["doc", "sub", "copies", "packed"])

    return source.mapInArrow(run, "doc long, sub long, copies long, packed binary")


#: Bytes of text whose suffixes one task sorts, at most about; suffixes take about as much room as their text.
RANGE_BYTES = 48 << 20


def hash_ranges(source: DataFrame) -> int:
    """Hash ranges, so many that the suffixes of each fit a task at any size of the input."""
    texts = source.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    least = 2 * max(8, int(source.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return max(least, -(-texts // RANGE_BYTES))


def repeated_spans(source: DataFrame, length: int = 100) -> DataFrame:
    """(doc, sub, start, stop) of repeated bytes in ordered() rows; spans of one document may overlap."""
    n = hash_ranges(source)
    found = settle(refine_suffixes(initial_buckets(source, length, n), length, n), "spans")
    windows = refine_windows(unroll_windows(found, packed_texts(source), length, n), length, n)
    return found.where("not open").unionByName(windows).select("doc", "sub", "start", "stop")


def remove_repeats(docs: DataFrame, length: int = 100) -> DataFrame:
    """(doc_id, kept binary, n_bytes, n_removed, spans) for each row of (doc_id, text)."""

    def run(batches):
        for b in by_bytes(batches, 1, BATCH_BYTES // 4):
            columns = [], [], [], []
            for data, spans, again in zip(*(b.column(i).to_pylist() for i in range(1, 4)), strict=True):
                raw = unsqueeze(data)
                gone = union_spans([(s["start"], s["stop"]) for s in spans or ()], len(raw))
                if again and len(raw) >= length:
                    gone = [(0, len(raw))]
                at, kept = 0, []
                for start, stop in gone:
                    kept.append(raw[at:start])
                    at = stop
                kept.append(raw[at:])
                columns[0].append(b"".join(kept))
                columns[1].append(len(raw))
                columns[2].append(sum(y - x for x, y in gone))
                columns[3].append([{"start": x, "stop": y} for x, y in gone])
            kinds = [pa.binary(), pa.int64(), pa.int64(), pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], ["doc_id", "kept", "n_bytes", "n_removed", "spans"])

    source = ordered(docs)
    spans = repeated_spans(source, length).groupBy("doc", "sub").agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    found = packed_texts(source).join(spans, ["doc", "sub"], "left")
    doc_id = F.when(F.col("sub") >= 0, F.col("doc")).alias("doc_id")
    # The first of equal rows, then the others.
    each = found.select(doc_id, "packed", "spans", F.explode(F.sequence(F.lit(1).cast("long"), "copies")).alias("nth")).select("doc_id", "packed", "spans", (F.col("nth") > 1).alias("again"))
    return each.mapInArrow(run, "doc_id long, kept binary, n_bytes long, n_removed long, spans array<struct<start:int,stop:int>>")


def digests(removed: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256)."""
    return removed.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))



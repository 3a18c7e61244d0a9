"""Near-duplicates by HyperMinHash.

A document's set holds its distinct word shingles, as 64-bit hashes. Each hash falls in one of
160 buckets; a bucket's register keeps the leading-zero count and ten mantissa bits of its least
hash. Registers that are empty borrow from another for banding only. Bands of five registers
propose candidates: at a similarity of 0.8 a pair shares none of the 32 bands once in 300,000 times.

1. Rows with equal sets form a class, found by a digest; its smallest id stands for it.
2. In each band's group, every class is paired with the class that meets most others in all groups, so that a text
   that many edited copies come from is what they are compared with. Pairs are estimated by their registers,
   corrected for chance collisions, and those that may reach the threshold are confirmed on full sets. The
   confirmed links give components.
3. Where a group still holds several components, its members are open. Open members are joined by prefixes of their
   sets: of two sets that reach the threshold, the rarest fifth of each (for 0.8) has a shingle in common, by any one
   order of all shingles. The order is by counts of the open members' shingles in a histogram of fixed size. So a
   template that many unlinked documents share, whose shingles are common, makes no pairs, and no pair that reaches the
   threshold is missed. Sizes and a parity sketch, whose test is never wrong about such a pair, reject most of the
   rest before full sets are compared.

Only that histogram is collected: groups are aggregated, pairs of one id or of one shingle are dealt out in
chunks, and components come from alternating star contractions over tables in the shared folder. Documents whose
similarity lies between two thirds of the way and the threshold can still meet in large numbers in step 3, as their
common shingles reach into the prefixes; those pairs are spread over tasks.

Defined results: a null text, or one without words, has an empty set and is linked with nothing;
a null id is in no component (component_id null, kept); rows of one id are one document, and if their texts
differ, the links of each of them are the id's; an empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import BATCH_BYTES, LOWER_ASCII, by_bytes, join_spread, mix64, release, settle, small_batches, squeezed, unsqueeze

BANDS, ROWS = 32, 5
REGISTERS = BANDS * ROWS
MANTISSA_BITS = 10
PARITY_WORDS = 16
#: Registers of unequal minima agree by chance about this often, times 2 ** -MANTISSA_BITS (a published constant).
CHANCE = 0.169919487159739
EMPTY = np.uint16(0xFFFF)
#: Members that share one copy of the document they are compared with.
CHUNK = 64
#: Cells of the histogram that orders shingles, as a power of two, and members of one shingle that meet in one chunk.
COUNT_BITS = 18
PREFIX_CHUNK = 256

_PROBES = np.stack([mix64(np.arange(REGISTERS, dtype=np.uint64) + np.uint64(1000 * (t + 1))) % np.uint64(REGISTERS) for t in range(12)]).astype(np.intp)


def shingle_set(raw: bytes, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's shingles; A-Z is lower-cased."""
    words = raw.translate(LOWER_ASCII).split()
    if not words:
        return np.zeros(0, np.uint64)
    ids = np.frombuffer(b"".join(map(xxhash.xxh3_64_digest, words)), ">u8").astype(np.uint64)
    size = min(width, len(ids))
    n = len(ids) - size + 1
    total = ids[:n] + np.uint64(size)
    for k in range(1, size):
        total = total * np.uint64(0x9E3779B97F4A7C15) + ids[k : k + n]
    return np.unique(mix64(total))


def registers(hashes: np.ndarray) -> np.ndarray:
    """One register for each bucket, from sorted hashes; the upper half of a hash picks the bucket."""
    out = np.full(REGISTERS, EMPTY, np.uint16)
    if not len(hashes):
        return out
    bucket = ((hashes >> np.uint64(32)) * np.uint64(REGISTERS) >> np.uint64(32)).astype(np.intp)
    fresh = mix64(hashes ^ np.uint64(0x5851F42D4C957F2D)) >> np.uint64(12)  # 52 bits, apart from those of the bucket
    starts = np.flatnonzero(np.diff(bucket, prepend=-1))
    least = np.minimum.reduceat(fresh, starts)
    length = np.frexp(least.astype(np.float64))[1]
    shift = length - 1 - MANTISSA_BITS
    low = np.where(shift >= 0, least >> np.maximum(shift, 0).astype(np.uint64), least << np.maximum(-shift, 0).astype(np.uint64))
    mantissa = low & np.uint64((1 << MANTISSA_BITS) - 1)
    out[bucket[starts]] = ((52 - length).astype(np.uint64) << np.uint64(MANTISSA_BITS) | mantissa).astype(np.uint16)
    return out


def densified(regs: np.ndarray) -> np.ndarray:
    """Registers with the empty ones filled from probed buckets."""
    full = regs != EMPTY
    if full.all() or not full.any():
        return regs
    out, missing = regs.copy(), np.flatnonzero(~full)
    for probe in _PROBES:
        at = probe[missing]
        hit = full[at]
        out[missing[hit]] = regs[at[hit]]
        missing = missing[~hit]
    if len(missing):
        have = np.flatnonzero(full)
        out[missing] = regs[have[np.searchsorted(have, missing) % len(have)]]
    return out


def band_keys(regs: np.ndarray) -> list[int]:
    rows = densified(regs).reshape(BANDS, ROWS).astype(np.uint64)
    key = np.arange(BANDS, dtype=np.uint64)
    for k in range(ROWS):
        key = key * np.uint64(0x9E3779B97F4A7C15) + rows[:, k] + np.uint64(1)
        key ^= key >> np.uint64(29)
    return mix64(key).view(np.int64).tolist()


def parity_bits(hashes: np.ndarray) -> list[int]:
    """1024 bits, each the parity of the hashes that fall on it, as 16 integers of 64 bits."""
    odd = np.bincount((hashes & np.uint64(64 * PARITY_WORDS - 1)).astype(np.intp), minlength=64 * PARITY_WORDS) & 1
    return np.packbits(odd.astype(np.uint8)).view(">u8").astype(np.uint64).view(np.int64).tolist()


def may_be_near(x: str, y: str, percent: int):
    """Column: whether sizes and parity bits of two rows, structs x and y, allow the threshold.

    Two parity sketches differ in no more bits than their sets do in elements, and sets that reach a similarity p differ in
    at most (1 - p) / (1 + p) of the sum of their sizes. So this test never rejects a pair that reaches it.
    """
    n, m = F.col(f"{x}.n"), F.col(f"{y}.n")
    apart = sum((F.bit_count(F.col(f"{x}.o{i}").bitwiseXOR(F.col(f"{y}.o{i}"))) for i in range(1, PARITY_WORDS)), F.bit_count(F.col(f"{x}.o0").bitwiseXOR(F.col(f"{y}.o0"))))
    return (100 * F.least(n, m) >= percent * F.greatest(n, m)) & ((100 + percent) * apart <= (100 - percent) * (n + m))


def estimate(a: np.ndarray, b: np.ndarray) -> tuple[float, int]:
    """Jaccard similarity corrected for chance collisions, and the registers it rests on."""
    some = (a != EMPTY) | (b != EMPTY)
    n = int(some.sum())
    same = int(((a == b) & some).sum())
    return max(0.0, (same - n * CHANCE / (1 << MANTISSA_BITS)) / max(n, 1)), n


def may_reach(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether the estimate leaves room for the threshold within six standard errors."""
    value, n = estimate(a, b)
    p = percent / 100
    return value >= p - 6 * (p * (1 - p) / max(n, 1)) ** 0.5


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """The exact test on full sets."""
    if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both > 0 and 100 * both >= percent * (len(a) + len(b) - both)


def sketches(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, n_shingles, digest, sketch, bands, parity) of each row of (doc_id, text)."""

    def run(batches):
        for b in by_bytes(batches):
            rows = []
            for text in b.column(1).to_pylist():
                s = shingle_set((text or "").encode(), width)
                if len(s):
                    regs = registers(s)
                    rows.append((len(s), xxhash.xxh3_128_digest(s.tobytes()), regs.tobytes(), band_keys(regs), parity_bits(s)))
                else:
                    rows.append((0, None, None, None, None))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 5
            kinds = [pa.int64(), pa.binary(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64())]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], ["doc_id", "n_shingles", "digest", "sketch", "bands", "parity"])

    return small_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_shingles long, digest binary, sketch binary, bands array<long>, parity array<long>")


def confirm(pairs: DataFrame, bodies: DataFrame, width: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets reach the threshold.

    bodies has (doc_id, sketch, packed). Pairs of one a are dealt to chunks; each chunk gets a once,
    and its members stream past.
    """
    counted = pairs.groupBy("a").agg(F.count(F.lit(1)).alias("n"))
    # One text may be the a of a third of all pairs.
    dealt = join_spread(pairs, counted, "a", "b").select("a", "b", F.pmod(F.xxhash64("b"), F.ceil(F.col("n") / CHUNK)).cast("int").alias("chunk"))
    roles = dealt.select(F.col("b").alias("doc_id"), "a", "chunk", F.lit(1).alias("role")).unionByName(dealt.select(F.col("a").alias("doc_id"), "a", "chunk", F.lit(0).alias("role")).distinct())

    def run(batches):
        head, regs, whole = None, None, None
        for b in by_bytes(batches, 5, BATCH_BYTES // 4):
            found: list[tuple] = []
            for doc_id, a, chunk, role, sketch, packed in zip(*(b.column(i).to_pylist() for i in range(6)), strict=True):
                mine = np.frombuffer(sketch, np.uint16)
                if role == 0:
                    head, regs, whole = (a, chunk), mine, None
                    body = packed
                elif head == (a, chunk) and may_reach(regs, mine, percent):
                    if whole is None:
                        whole = shingle_set(unsqueeze(body), width)
                    if linked(whole, shingle_set(unsqueeze(packed), width), percent):
                        found.append((a, doc_id))
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], pa.int64()) for i in (0, 1)], ["a", "b"])

    placed = roles.join(bodies, "doc_id").select("doc_id", "a", "chunk", "role", "sketch", "packed").repartition("a", "chunk").sortWithinPartitions("a", "chunk", "role", "doc_id")
    return placed.mapInArrow(run, "a long, b long")


def shingle_counts(bodies: DataFrame, width: int) -> np.ndarray:
    """How many shingles of (packed) texts fall in each of 2 ** COUNT_BITS cells."""

    def run(batches):
        cells = np.zeros(1 << COUNT_BITS, np.int64)
        for b in by_bytes(batches, 0, BATCH_BYTES // 4):
            for packed in b.column(0).to_pylist():
                np.add.at(cells, shingle_set(unsqueeze(packed), width) & np.uint64((1 << COUNT_BITS) - 1), 1)
        used = np.flatnonzero(cells)
        for at in range(0, len(used), 10_000):
            part = used[at : at + 10_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), pa.array(cells[part], pa.int64())], ["cell", "n"])

    # At most 2 ** COUNT_BITS rows of two numbers, whatever the input.
    found = bodies.select("packed").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(1 << COUNT_BITS, np.int64)
    out[found["cell"].to_numpy()] = found["n"].to_numpy()
    return out


def prefix(hashes: np.ndarray, counts: np.ndarray, percent: int) -> np.ndarray:
    """The rarest shingles of a set, so many that two sets that reach the threshold have one of them in common."""
    n = len(hashes)
    size = n - -(-percent * n // 100) + 1
    if not n or size >= n:
        return hashes
    return hashes[np.lexsort((hashes, counts[hashes & np.uint64((1 << COUNT_BITS) - 1)]))[:size]]


def open_pairs(members: DataFrame, bodies: DataFrame, sizes: DataFrame, width: int, percent: int) -> DataFrame:
    """(a, b): pairs that may reach the threshold among members (doc_id, part) of different parts; none that does is missing.

    bodies has (doc_id, packed), sizes (doc_id, n, parity).
    """
    placed = settle(bodies.join(members.hint("shuffle_hash"), "doc_id").select("doc_id", "part", "packed"), "open-bodies")
    counts = placed.sparkSession.sparkContext.broadcast(shingle_counts(placed, width))

    def run(batches):
        for b in by_bytes(batches, 2, BATCH_BYTES // 4):
            columns = [b.column(i).to_numpy(zero_copy_only=False) for i in range(2)]
            found = [prefix(shingle_set(unsqueeze(p), width), counts.value, percent) for p in b.column(2).to_pylist()]
            size = [len(x) for x in found]
            hashes = np.concatenate(found).view(np.int64) if found else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([*(pa.array(np.repeat(c, size), pa.int64()) for c in columns), pa.array(hashes, pa.int64())], ["doc_id", "part", "h"])

    rows = settle(placed.mapInArrow(run, "doc_id long, part long, h long"), "prefixes")
    release(placed)
    several = rows.groupBy("h").agg(F.count(F.lit(1)).alias("many")).where("many > 1")
    one = F.struct("doc_id", "n", *(F.get("parity", F.lit(i)).alias(f"o{i}") for i in range(PARITY_WORDS))).alias("one")
    common = join_spread(rows, several, "h", "doc_id").withColumn("chunks", F.ceil(F.col("many") / PREFIX_CHUNK).cast("int"))
    shared = settle(common.join(sizes.select("doc_id", one), "doc_id"), "shared")
    left = shared.select("h", F.pmod(F.xxhash64("doc_id"), F.col("chunks")).cast("int").alias("chunk"), F.col("one").alias("x"), F.col("part").alias("px"))
    right = shared.select(F.col("h").alias("g"), F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("slot"), F.col("one").alias("y"), F.col("part").alias("py"))
    # In the join, so that pairs that can't reach the threshold are never rows.
    near = (F.col("h") == F.col("g")) & (F.col("chunk") == F.col("slot")) & (F.col("x.doc_id") < F.col("y.doc_id")) & (F.col("px") != F.col("py")) & may_be_near("x", "y", percent)
    out = settle(left.join(right, near).select(F.col("x.doc_id").alias("a"), F.col("y.doc_id").alias("b")).distinct(), "candidates")
    release(rows)
    release(shared)
    return out


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component) for every node of (a, b), component being the smallest node reachable.

    Alternating large and small stars; each step is written to the shared folder. Every step takes
    minima by aggregation, so a node of any degree is no single task's burden.
    """
    now = settle(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    state = None
    for _ in range(rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = settle(both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct(), "edges")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        moved = large.join(least, "u")
        small = moved.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(moved.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        after = settle(small, "edges")
        seen = after.agg(F.count(F.lit(1)), F.sum(F.pmod(F.xxhash64("u", "v"), F.lit(1 << 40)))).first()
        release(now)
        release(large)
        now = after
        if tuple(seen) == state:
            break
        state = tuple(seen)
    else:
        raise RuntimeError("the components did not settle")
    out = now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select("v").distinct().select(F.col("v").alias("node"), F.col("v").alias("component")))
    out.settled_at = now.settled_at
    return out


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row of (doc_id, text)."""
    made = settle(sketches(docs, width), "sketches")
    named = made.where("doc_id is not null and digest is not null")
    classes = settle(named.groupBy("digest").agg(F.min("doc_id").alias("head")), "classes")
    heads = named.join(classes.select("digest", F.col("head").alias("doc_id")), ["digest", "doc_id"]).select("doc_id", "bands").dropDuplicates(["doc_id"])
    rows = heads.select("doc_id", F.explode("bands").alias("band"))
    groups = rows.groupBy("band").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    shared = settle(join_spread(rows, groups, "band", "doc_id"), "bands")  # (band, doc_id, size)
    fame = shared.groupBy("doc_id").agg(F.sum("size").alias("fame"))
    centres = shared.join(fame, "doc_id").groupBy("band").agg(F.max_by("doc_id", F.struct("fame", -F.col("doc_id"))).alias("a"))
    wanted = shared.select("doc_id").distinct()
    sizes = named.select("doc_id", F.col("n_shingles").alias("n"), "sketch", "parity").join(wanted.hint("shuffle_hash"), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    sizes = settle(sizes, "sizes")
    bodies = settle(squeezed(docs).join(sizes.select("doc_id", "sketch").hint("shuffle_hash"), "doc_id"), "bodies")
    stars = settle(join_spread(shared.select("band", "doc_id"), centres, "band", "doc_id").where("doc_id <> a").select(F.least("a", "doc_id").alias("p"), F.greatest("a", "doc_id").alias("q"), "a", F.col("doc_id").alias("b")).dropDuplicates(["p", "q"]), "pairs")
    links = settle(confirm(stars.select("a", "b"), bodies, width, percent), "links")
    joined = components(links)
    used = [made, classes, shared, sizes, bodies, stars, links, joined]
    # Ids of one part are in one component; a group with several parts has open members.
    placed = shared.select("band", "doc_id").join(joined.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("band", "doc_id", F.coalesce("component", "doc_id").alias("part"))
    mixed = placed.groupBy("band").agg(F.min("part").alias("lo"), F.max("part").alias("hi")).where("lo <> hi").select("band")
    members = settle(join_spread(placed, mixed, "band", "doc_id").select("doc_id", "part").distinct(), "open")
    used.append(members)
    if not members.isEmpty():
        found = open_pairs(members, bodies, sizes, width, percent)
        more = settle(found.join(stars.select(F.col("p").alias("a"), F.col("q").alias("b")), ["a", "b"], "left_anti"), "pairs")
        used += [found, more]
        if not more.isEmpty():
            links = settle(links.unionByName(confirm(more, bodies, width, percent)), "links")
            joined = components(links)
            used += [links, joined]
    # The class that a third of all rows belong to is no single task's.
    resolved = classes.join(joined.withColumnRenamed("node", "head"), "head", "left").select("digest", F.coalesce("component", "head").alias("component_id"))
    rows = made.select("doc_id", "n_shingles", "digest")
    alone = rows.where("doc_id is null or digest is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    whole = join_spread(rows.where("doc_id is not null and digest is not null"), resolved, "digest", "doc_id").select("doc_id", "n_shingles", "component_id").unionByName(alone)
    out = settle(whole.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))), "duplicates")
    for part in used:
        release(part)
    return out


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """docs without the documents that another one of their component stands for."""
    gone = near_duplicates(docs, width, percent).where("not kept").select(F.col("doc_id").alias("gone")).distinct()
    return docs.join(gone, docs["doc_id"].cast("long") == F.col("gone"), "left_anti").select(*docs.columns)

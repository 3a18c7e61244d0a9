"""What the corpus operators share: shared-folder tables, labels, hashing and packing."""

from __future__ import annotations

import atexit
import itertools
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space; words are maximal runs of anything else.
WORD_GAP = r"[\x20\x09-\x0D]+"


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share, or one of our own where none is set and all run on one machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        root = getattr(shared_root, "own", None)
        if root is None:
            folder = tempfile.mkdtemp(prefix="trajengine-")
            atexit.register(shutil.rmtree, folder, ignore_errors=True)
            root = shared_root.own = f"file://{folder}"
    return root.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/trajengine/{name}-{uuid.uuid4().hex}"


def settle(df: DataFrame, name: str, partitions: int | None = None) -> DataFrame:
    """Cuts the lineage: writes df as a table in the shared folder and reads it back."""
    spark, path = df.sparkSession, new_path(df.sparkSession, name)
    (df.coalesce(partitions) if partitions else df).write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.settled_at = path
    return out


def release(df: DataFrame) -> None:
    """Removes a table that settle() wrote and that nothing reads any more."""
    path = getattr(df, "settled_at", None)
    if path:
        jvm = df.sparkSession._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Parts that the rows of one key are dealt to in join_spread().
SALTS = 64


def join_spread(rows: DataFrame, facts: DataFrame, key: str, by: str) -> DataFrame:
    """rows joined with facts, which has one row for each key, where one key may be that of a third of all rows.

    Rows are dealt by key and a hash of `by`; only the distinct (key, part) meet facts, SALTS rows of a key at most.
    """
    dealt = rows.withColumn("__part", F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int"))
    each = dealt.select(key, "__part").distinct().join(facts, key)
    return dealt.join(each, [key, "__part"]).drop("__part")


def held_out(doc_id: Column) -> Column:
    """Rows whose checksum of the id leaves remainder 0 are never learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, bound: int, salt: int) -> DataFrame:
    """(text, label) of about `bound` labelled rows at most, none of them held out.

    The sample is cut by a hash of the id, so it is the same for every partitioning.
    Only the ids of the sample are broadcast; `bound` limits them.
    """
    known = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).where(~held_out(F.col("doc_id"))).select("doc_id", F.col(label).cast("int").alias("label"))
    total = small_batches(known).count()
    if total > bound:
        span = 1 << 30
        known = known.where(F.pmod(F.xxhash64("doc_id", F.lit(salt)), F.lit(span)) < int(span * bound / total))
    return docs.select("doc_id", "text").join(F.broadcast(known), "doc_id").select(F.coalesce("text", F.lit("")).alias("text"), "label")


#: Lower-cases A-Z only, so that UTF-8 stays intact.
LOWER_ASCII = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


#: Rows of an Arrow batch, so that a batch of texts and its copies are small on both sides.
BATCH_ROWS = 1_000


def small_batches(df: DataFrame) -> DataFrame:
    """df; the session's Arrow batches are bounded by BATCH_ROWS from here on, if they were larger."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(df.sparkSession.conf.get(name)) <= BATCH_ROWS:
        df.sparkSession.conf.set(name, str(BATCH_ROWS))
    return df


#: Bytes of text that a Python worker turns into objects at a time; one text may be longer by itself.
BATCH_BYTES = 4 << 20


def by_bytes(batches, column: int = 1, most: int = BATCH_BYTES):
    """The batches, cut so that the strings or bytes of one column stay below `most` in each."""
    for b in batches:
        if b.nbytes <= most:
            yield b
            continue
        place = np.cumsum(pc.fill_null(pc.binary_length(b.column(column)), 0).to_numpy(zero_copy_only=False)) // most
        cuts = [0, *(np.flatnonzero(np.diff(place)) + 1).tolist(), b.num_rows]
        for lo, hi in itertools.pairwise(cuts):
            yield b.slice(lo, hi - lo)


def together(batches, column: int = 1, most: int = BATCH_BYTES):
    """Small batches joined up to about `most` bytes, and large ones cut as by_bytes() does."""
    held, size = [], 0
    for b in by_bytes(batches, column, most):
        if held and size + b.nbytes > most:
            yield _joined(held)
            held, size = [], 0
        held.append(b)
        size += b.nbytes
    if held:
        yield _joined(held)


def _joined(batches: list[pa.RecordBatch]) -> pa.RecordBatch:
    return batches[0] if len(batches) == 1 else pa.concat_batches(batches)


def texts_of(column: pa.Array) -> list[str]:
    return ["" if x is None else x for x in column.to_pylist()]


def mix64(x: np.ndarray) -> np.ndarray:
    """Spreads 64-bit values (the finaliser of splitmix64)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _squeeze(batches):
    pack = zstandard.ZstdCompressor(level=1)
    for b in by_bytes(batches):
        texts = b.column("text").to_pylist()
        packed = [pack.compress(("" if t is None else t).encode()) for t in texts]
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(packed, pa.binary())], ["doc_id", "packed"])


def squeezed(docs: DataFrame) -> DataFrame:
    """(doc_id, packed): whole texts, compressed before they are shuffled."""
    return small_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_squeeze, "doc_id long, packed binary")


def unsqueeze(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)

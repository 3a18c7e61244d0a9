"""Token counts through a digest cache.

Each text has a digest of its normalised content; together with a digest of the tokenizer's
file it is the key of a stored count. Keys without a stored count are encoded once each, in
the row that the smallest id of the key names, and appended to the cache; then all rows are
joined to the cache. Only those rows move with their text.

Normalisation collapses ASCII white space where the tokenizer itself drops it, else nothing.
Defined results: a null text counts as empty (no tokens, no bytes); repeated rows keep their
rows; a null id is an id of its own.
"""

from __future__ import annotations

import hashlib
import json
import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import join_spread, new_path, settle, small_batches, texts_of, together

CACHE_SCHEMA = "digest binary, tokenizer binary, n_tokens long"
#: A worker remembers the counts of so many chunks in each of two generations.
CACHE_CHUNKS = 200_000
#: A pattern of pre-tokens, none of which holds a blank or goes from letters on to other characters but by an
#: apostrophe, and characters that are neither letters, numbers nor apostrophes (fixed values).
PROVEN_PATTERNS = {"'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}
MARKS = ".,!?;:|"
_OPEN: dict[str, "Counter"] = {}


class Counter:
    """Counts as the library of a tokenizer file gives them."""

    def __init__(self, path: str):
        self.memo: tuple[dict[str, int], dict[str, int]] = ({}, {})
        if path.endswith(".model"):
            import sentencepiece

            self.model = sentencepiece.SentencePieceProcessor(model_file=path)
            self.batch = lambda texts: [len(x) for x in self.model.encode(texts, num_threads=1)]
            self.by_chunk = self.lowers = False
        else:
            import os

            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            from tokenizers import Tokenizer

            self.model = Tokenizer.from_file(path)
            self.model.no_padding()
            self.model.no_truncation()
            encode = getattr(self.model, "encode_batch_fast", self.model.encode_batch)
            self.batch = lambda texts: [len(x.ids) for x in encode(texts, add_special_tokens=False)]
            self.by_chunk, self.lowers = drops_white_space(path), "Lowercase" in (normalizers(path) or ())

    def counts(self, texts: list[str]) -> list[int]:
        if not self.by_chunk:
            return self.batch(texts)
        cut = [t.split(" ") if "\n" not in t and "\t" not in t else t.replace("\n", " ").replace("\t", " ").split(" ") for t in texts]
        here = {"": 0}
        unknown = [c for c in set().union(*cut) if (n := self._known(c)) is None or here.__setitem__(c, n)]
        stems, parts = {}, []
        for chunk in unknown:
            # A letter before one of these marks always ends a pre-token; ASCII letters are lower-cased one by one.
            stem = chunk.rstrip(MARKS)
            if not stem or not stem.isascii() or not stem.isalpha():
                stem = chunk
            tail = chunk[len(stem) :]
            if tail and self.lowers:
                stem = stem.lower()
            parts.append((chunk, stem, tail))
            for x in (stem, tail):
                if x not in here and x not in stems and (n := self._known(x)) is not None:
                    here[x] = n
                elif x not in here:
                    stems[x] = None
        new = self.memo[0]
        for x, n in zip(stems, self.batch(list(stems)), strict=True):
            here[x] = n
            if len(x) <= 64:
                new[x] = n
        for chunk, stem, tail in parts:
            here[chunk] = n = here[stem] + here[tail]
            if len(chunk) <= 64:
                new[chunk] = n
        if len(new) >= CACHE_CHUNKS:
            self.memo = ({}, new)
        return [sum(map(here.__getitem__, chunks)) for chunks in cut]

    def _known(self, chunk: str) -> int | None:
        n = self.memo[0].get(chunk)
        if n is None and (n := self.memo[1].get(chunk)) is not None:
            self.memo[0][chunk] = n
        return n


def _spec(path: str) -> dict:
    if path.endswith(".model"):
        return {}
    with open(path, encoding="utf-8") as f:
        return json.load(f)


def normalizers(path: str) -> list[str] | None:
    """The kinds of the normalising steps of a tokenizer file if each is one of those that this module knows, else None."""
    steps = _spec(path).get("normalizer") or {"type": "Sequence", "normalizers": []}
    out = []
    for step in steps["normalizers"] if steps["type"] == "Sequence" else [steps]:
        blank = step["type"] == "Replace" and step.get("pattern") == {"Regex": "\\s+"} and step.get("content") == " "
        if not blank and step["type"] not in ("NFC", "Lowercase"):
            return None
        out.append(step["type"])
    return out


def drops_white_space(path: str) -> bool:
    """Whether counts of pieces between white space add up to the count of the text.

    So it is where every run of white space becomes one blank, the pre-token pattern is one that holds no
    blank, what does not match is removed, and no special token has one. Of any other file whole texts are encoded.
    """
    spec, steps = _spec(path), normalizers(path)
    if not spec or steps is None or "Replace" not in steps:
        return False
    split, *others = (spec.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
    proven = split.get("type") == "Split" and split.get("pattern", {}).get("Regex") in PROVEN_PATTERNS and split.get("behavior") == "Removed" and split.get("invert") is True
    plain = all(x.get("type") == "ByteLevel" and not x.get("add_prefix_space") and x.get("use_regex") is False for x in others)
    special = all(x.get("normalized") is False and not x["lstrip"] and not x["rstrip"] and not re.search(r"\s", x["content"]) for x in spec.get("added_tokens", []))
    return proven and plain and special and spec["model"].get("type") == "BPE" and not spec["model"].get("dropout")


def tokenizer_digest(path: str) -> bytes:
    with open(path, "rb") as f:
        return hashlib.sha256(f.read()).digest()


def content_digest(text: Column, collapse: bool) -> Column:
    whole = F.coalesce(text, F.lit(""))
    return F.unhex(F.sha2((F.regexp_replace(whole, "[ \t\n]+", " ") if collapse else whole).cast("binary"), 256))


def count_tokens(docs: DataFrame, path: str, cache_path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, n_tokens) for every row.

    cache_path names a Parquet table of stored counts that is read and appended to; without
    one, a new table in the shared folder is used.
    """
    spark = docs.sparkSession
    collapse, version = drops_white_space(path), tokenizer_digest(path)
    where = cache_path or new_path(spark, "token-cache")
    source = small_batches(docs).select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    keyed = settle(source.select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), content_digest(F.col("text"), collapse).alias("digest")), "digests")
    if cache_path is None or not _exists(spark, where):
        spark.createDataFrame([], CACHE_SCHEMA).write.parquet(where)
    stored = spark.read.schema(CACHE_SCHEMA).parquet(where).where(F.col("tokenizer") == F.lit(version))
    misses = keyed.groupBy("digest").agg(F.min("doc_id").alias("first_id")).join(stored, "digest", "left_anti")
    firsts = source.select("doc_id", "text", content_digest(F.col("text"), collapse).alias("digest")).join(misses.withColumnRenamed("digest", "miss").hint("shuffle_hash"), F.expr("doc_id <=> first_id and digest = miss"), "left_semi")

    def encode(batches):
        if path not in _OPEN:
            _OPEN[path] = Counter(path)
        seen: set[bytes] = set()  # rows that repeat an id meet in one task
        for b in together(batches):
            fresh = [not (d in seen or seen.add(d)) for d in b.column("digest").to_pylist()]
            b = b.filter(pa.array(fresh, pa.bool_()))
            n = _OPEN[path].counts(texts_of(b.column("text")))
            yield pa.RecordBatch.from_arrays([b.column("digest"), pa.array([version] * len(n), pa.binary()), pa.array(n, pa.int64())], ["digest", "tokenizer", "n_tokens"])

    firsts.select("digest", "text").mapInArrow(encode, CACHE_SCHEMA).write.mode("append").parquet(where)
    known = spark.read.schema(CACHE_SCHEMA).parquet(where).where(F.col("tokenizer") == F.lit(version)).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    # The text that a third of all rows have is no single task's.
    return join_spread(keyed, known, "digest", "doc_id").select(F.col("doc_id").alias(id_col), "n_bytes", "n_tokens")


def _exists(spark, path: str) -> bool:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where)

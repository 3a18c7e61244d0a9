"""Quality by compression against dictionaries of good and of bad text.

A zstandard dictionary is trained on labelled good texts and another on bad ones. Text like the good ones shrinks
more with the first; the difference of the two compressed sizes, divided by their mean, is the only evidence.
A text is compressed in blocks of bounded size, so that its own repetitions count less than the dictionary, and the
sizes are summed over the whole text. A logistic curve in the evidence, fitted on whole labelled texts outside the
dictionaries, makes it a probability.

The model learns from a bounded sample of labelled rows (`bound`). Half of them, by a hash of the text, give the
dictionaries: blocks from all over their texts, chosen by hash, so many that they come to `DICTIONARY_SAMPLE` bytes a label at
most about. Of the other half only one number for each text reaches the driver.

Defined results: a null or empty text has no evidence and gets the share of good labels; repeated rows get equal
scores; an empty table gives an empty one. If one label is missing, that share is every row's score; if there is
too little text for the library to train on, the blocks themselves are the dictionary.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import by_bytes, labelled_sample, mix64, release, settle, small_batches, texts_of

#: Labelled rows that a model learns from, at most about.
SAMPLE_ROWS = 4_000
#: Bytes of a dictionary, and bytes of the blocks that it is trained on, at most about.
DICTIONARY_BYTES = 64_000
DICTIONARY_SAMPLE = 4_000_000
BLOCK = 512
LEVEL = 3


def blocks_of(text: str) -> list[bytes]:
    raw = text.encode()
    return [raw[i : i + BLOCK] for i in range(0, len(raw), BLOCK)]


def chosen_blocks(text: str, share: float) -> list[tuple[int, bytes]]:
    """(hash, block) of about that share of a text's blocks, from all over it."""
    blocks = blocks_of(text)
    at = mix64(np.arange(len(blocks), dtype=np.uint64) + np.uint64(zlib.crc32(text.encode()) << 32))
    return [(int(at[i]), blocks[i]) for i in np.flatnonzero(at < np.uint64(min(1.0, share) * (2**64 - 2**12)))]


class CompressionClassifier:
    def __init__(self):
        self.prior, self.good, self.bad = 0.5, None, None
        #: Intercept and slope.
        self.curve: tuple[float, float] | None = None

    def fit(self, texts: list[str], labels: list[int]) -> CompressionClassifier:
        """From texts at hand: even rows build the dictionaries, odd rows the curve."""
        self.prior = (sum(labels) + 1) / (len(labels) + 2)
        rows = list(zip(texts, labels, strict=True))
        self.build({k: sorted(b for x, y in rows[::2] if y == k for b in chosen_blocks(x, 1.0)) for k in (0, 1)})
        return self.calibrate([(self.evidence(x), y) for x, y in rows[1::2] if x])

    def build(self, blocks: dict[int, list[tuple[int, bytes]]]) -> None:
        """Dictionaries from (hash, block) of each label."""
        if blocks[0] and blocks[1]:
            self.good, self.bad = (_dictionary([b for _, b in blocks[k]]) for k in (1, 0))

    def _tools(self):
        if "_open" not in self.__dict__:
            make = lambda d: zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(d), write_checksum=False, write_content_size=False, write_dict_id=False).compress
            self._open = make(self.good), make(self.bad)
        return self._open

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_open"}

    def evidence(self, text: str) -> float:
        """Normalised difference of the compressed sizes, above 0 where the good dictionary serves better."""
        if self.good is None or not text:
            return 0.0
        good, bad = self._tools()
        blocks = blocks_of(text)
        a, b = sum(len(good(x)) for x in blocks), sum(len(bad(x)) for x in blocks)
        return 2 * (b - a) / (a + b)

    def calibrate(self, rows: list[tuple[float, int]], rounds: int = 60) -> CompressionClassifier:
        """Logistic regression of the label on the evidence by Newton's method, with a small ridge."""
        y = np.array([y for _, y in rows], float)
        if self.good is None or not len(y) or y.min() == y.max():
            return self
        x = np.array([x for x, _ in rows])
        centre, scale = x.mean(), x.std() + 1e-9
        d = np.column_stack([np.ones(len(x)), (x - centre) / scale])
        beta = np.zeros(2)
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(d @ beta, -30, 30)))
            step = np.linalg.solve((d * (p * (1 - p) + 1e-6)[:, None]).T @ d + 0.5 * np.eye(2), d.T @ (y - p) - 0.5 * beta)
            beta += np.clip(step, -2, 2)
            if np.abs(step).max() < 1e-8:
                break
        self.curve = float(beta[0] - beta[1] * centre / scale), float(beta[1] / scale)
        return self

    def score(self, text: str) -> float:
        if self.curve is None or not text:
            return float(self.prior)
        z = self.curve[0] + self.curve[1] * self.evidence(text)
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def _dictionary(blocks: list[bytes]) -> bytes:
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, blocks, k=200, d=8).as_bytes()
    except zstandard.ZstdError:
        return b"".join(blocks)[:DICTIONARY_BYTES]


def learn(docs: DataFrame, labels: DataFrame, bound: int = SAMPLE_ROWS, label: str = "quality") -> CompressionClassifier:
    """Fits on rows of (doc_id, text) with a label; compressing runs on the executors."""
    teaches = (F.pmod(F.xxhash64("text", F.lit(6)), F.lit(2)) == 0).alias("teaches")
    sample = settle(labelled_sample(docs, labels, label, bound, 6).select("text", "label", teaches), "sample")
    sums = sample.groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.sum(F.when(F.col("teaches"), F.octet_length("text"))).alias("size")).collect()
    model = CompressionClassifier()
    n = {r["label"]: r["n"] for r in sums}
    model.prior = (n.get(1, 0) + 1) / (sum(n.values()) + 2)
    share = {r["label"]: DICTIONARY_SAMPLE / max(r["size"] or 0, 1) for r in sums}

    def cut(batches):
        for b in by_bytes(batches, 0):
            rows = [(y, h, block) for text, y in zip(texts_of(b.column(0)), b.column(1).to_pylist(), strict=True) for h, block in chosen_blocks(text, share[y])]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] >> 1 for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.binary())], ["label", "h", "block"])

    found: dict[int, list] = {0: [], 1: []}
    for r in sample.where("teaches").select("text", "label").mapInArrow(cut, "label int, h long, block binary").collect():
        found[r["label"]].append((r["h"], bytes(r["block"])))
    model.build({k: sorted(v) for k, v in found.items()})

    def weigh(batches):
        for b in by_bytes(batches, 0):
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array([model.evidence(t) for t in texts_of(b.column(0))], pa.float64())], ["label", "x"])

    if model.good is not None:
        rows = sample.where("not teaches and text <> ''").select("text", "label").mapInArrow(weigh, "label int, x double").collect()
        model.calibrate(sorted((r["x"], r["label"]) for r in rows))
    release(sample)
    return model


def score_documents(docs: DataFrame, model: CompressionClassifier, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) of whole texts, one pass without a shuffle."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = shipped.value
        for b in by_bytes(batches):
            out = [m.score(t) for t in texts_of(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.float64())], [b.schema.names[0], "score"])

    source = small_batches(docs).select(F.col(id_col), F.col(text_col))
    return source.mapInArrow(run, f"`{id_col}` {source.schema[0].dataType.simpleString()}, score double")

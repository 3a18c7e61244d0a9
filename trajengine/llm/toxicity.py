"""Toxicity by a factorization machine over hashed terms.

Terms are the distinct lower-cased words of a text and their first four to six letters, each
hashed to a bucket. The score is logistic in a bias, one weight for each bucket, and the
products of the buckets' factors, so that two terms together can count for more than their
sum, which additive weights cannot express.

The model learns from a bounded sample of labelled rows (`bound`, none of them held out); only
bucket numbers reach the driver. A bucket has a weight and factors if its own odds ratio, or its interaction
with another of the PAIR_TERMS most frequent buckets, stands out of chance: a term that matters only beside
another has factors too. Scoring is one pass without a shuffle. A null or empty text has no terms and gets the
score of the bias; repeated rows get equal scores; an empty table gives an empty one; without labels, or with one
label only, all scores are equal.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajengine.llm.common import by_bytes, labelled_sample, small_batches, texts_of

BUCKETS = 1 << 18
FACTORS = 4
#: Labelled rows that a model learns from, at most about.
SAMPLE_ROWS = 8_000
#: Buckets whose pairs are looked at before the fit, and the standard errors that an interaction must exceed.
PAIR_TERMS, PAIR_EVIDENCE = 400, 6.0
EDGE = ".,;:!?\"'()[]|*#$%&<>-"


def terms(text: str, buckets: int = BUCKETS) -> np.ndarray:
    """The sorted distinct buckets of a text."""
    crc, out = zlib.crc32, set()
    add = out.add
    for word in {w.strip(EDGE) for w in set(text.lower().split())}:
        raw = word.encode()
        n = len(word)
        if n:
            add(crc(raw, 7))
            if n > 4:
                add(crc(word[:4].encode(), 4))
                if n > 5:
                    add(crc(word[:5].encode(), 5))
                    if n > 6:
                        add(crc(word[:6].encode(), 6))
    found = np.fromiter(out, np.int64, len(out)) % buckets
    return np.unique(found).astype(np.int32)


def interacting(rows: list[np.ndarray], labels: np.ndarray, seen: np.ndarray, least: int) -> np.ndarray:
    """Buckets that some other makes matter: the odds ratio of one differs by whether the other is present."""
    frequent = np.flatnonzero((seen >= least) & (seen <= len(rows) - least))
    frequent = frequent[np.lexsort((frequent, -seen[frequent]))[:PAIR_TERMS]]
    place = np.full(len(seen), -1, np.int64)
    place[frequent] = np.arange(len(frequent))
    present = np.zeros((len(rows), len(frequent)), np.float32)
    order = np.argsort(labels, kind="stable")
    for i, at in enumerate(order):
        at = place[rows[at]]
        present[i, at[at >= 0]] = 1
    first = int((labels == 0).sum())
    strongest = np.zeros(len(frequent))
    for lo in range(0, len(frequent), 250):
        total = var = 0.0
        for label, sign in ((1, 1), (0, -1)):
            x = present[first:] if label else present[:first]
            both = (x[:, lo : lo + 250].T @ x).astype(np.float64)
            one, other = x[:, lo : lo + 250].sum(0)[:, None].astype(np.float64), x.sum(0)[None, :].astype(np.float64)
            cells = both + 0.5, one - both + 0.5, other - both + 0.5, len(x) - one - other + both + 0.5
            total = total + sign * (np.log(cells[0]) + np.log(cells[3]) - np.log(cells[1]) - np.log(cells[2]))
            var = var + sum(1 / c for c in cells)
        z = np.abs(total) / np.sqrt(var)
        z[np.arange(z.shape[0]), np.arange(lo, lo + z.shape[0])] = 0
        strongest[lo : lo + 250] = z.max(1, initial=0)
    return frequent[strongest >= PAIR_EVIDENCE]


class FactorizationMachine:
    """y = sigmoid(bias + sum w_i + sum_{i<j} <v_i, v_j>) over the buckets present."""

    def __init__(self, buckets: int = BUCKETS, factors: int = FACTORS):
        self.bias, self.weights = 0.0, np.zeros(buckets, np.float32)
        self.factors = np.zeros((buckets, factors), np.float32)

    def fit(self, rows: list[np.ndarray], labels, epochs: int = 14, rate: float = 0.05, least: int = 6, evidence: float = 2.5, decay: float = 1e-2, seed: int = 11) -> FactorizationMachine:
        """Adam on the log loss.

        Buckets seen in fewer than `least` rows, or whose log odds ratio is within `evidence`
        standard errors of none and that interact with no other, keep zero weight: else a long text drowns in their noise.
        """
        labels = np.asarray(labels, np.float64)
        if not len(labels) or labels.min() == labels.max():
            self.bias = 4.0 if len(labels) and labels[0] == 1 else -4.0
            return self
        seen, toxic = np.zeros(len(self.weights), np.int64), np.zeros(len(self.weights), np.int64)
        for r, y in zip(rows, labels, strict=True):  # buckets of a row are distinct
            seen[r] += 1
            toxic[r] += int(y)
        a, b = toxic + 0.5, seen - toxic + 0.5
        c, d = labels.sum() - toxic + 0.5, (1 - labels).sum() - (seen - toxic) + 0.5
        z = np.log(a * d / (b * c)) / np.sqrt(1 / a + 1 / b + 1 / c + 1 / d)
        used = np.union1d(np.flatnonzero((seen >= least) & (np.abs(z) >= evidence)), interacting(rows, labels, seen, least))
        place = np.full(len(self.weights), -1, np.int32)
        place[used] = np.arange(len(used))
        rows = [p[p >= 0] for p in (place[r] for r in rows)]
        rng = np.random.default_rng(seed)
        n, k = len(used), self.factors.shape[1]
        mean = labels.mean()
        table = np.zeros((n + 1, k + 1))  # column 0: weights; last row: bias
        table[:n, 1:] = rng.normal(0, 0.01, (n, k))
        table[n, 0] = np.log(mean / (1 - mean))
        first, second, step = np.zeros_like(table), np.zeros_like(table), 0
        for epoch in range(epochs):
            order = rng.permutation(len(rows))
            for at in range(0, len(order), 256):
                batch = order[at : at + 256]
                size = np.array([len(rows[i]) for i in batch])
                index = np.concatenate([rows[i] for i in batch]) if size.sum() else np.zeros(0, np.int64)
                owner = np.repeat(np.arange(len(batch)), size)
                part = table[index]
                total = np.stack([np.bincount(owner, part[:, c], len(batch)) for c in range(k + 1)], 1)
                squares = np.bincount(owner, (part[:, 1:] ** 2).sum(1), len(batch))
                z = table[n, 0] + total[:, 0] + 0.5 * ((total[:, 1:] ** 2).sum(1) - squares)
                error = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - labels[batch]) / len(batch)
                slope = np.empty_like(part)
                slope[:, 0] = error[owner]
                slope[:, 1:] = error[owner][:, None] * (total[owner, 1:] - part[:, 1:])
                grad = np.stack([np.bincount(index, slope[:, c], n + 1) for c in range(k + 1)], 1).astype(float)
                grad[:n] += decay * table[:n] * (1 / len(batch))
                grad[n, 0] = error.sum()
                step += 1
                first = 0.9 * first + 0.1 * grad
                second = 0.999 * second + 0.001 * grad**2
                pace = rate * (0.5 if epoch >= epochs // 2 else 1)
                table -= pace * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
        self.bias = float(table[n, 0])
        self.weights[used], self.factors[used] = table[:n, 0], table[:n, 1:]
        return self

    def score(self, row: np.ndarray) -> float:
        v = self.factors[row]
        s = v.sum(0)
        z = self.bias + float(self.weights[row].sum()) + 0.5 * float((s * s).sum() - (v * v).sum())
        return float(1 / (1 + np.exp(-min(30.0, max(-30.0, z)))))


def learn(docs: DataFrame, labels: DataFrame, bound: int = SAMPLE_ROWS, label: str = "toxic") -> FactorizationMachine:
    """Fits the machine on rows of (doc_id, text) with a label; the hashing runs on executors."""

    def hashed(batches):
        for b in by_bytes(batches, 0):
            out = [terms(t).tobytes() for t in texts_of(b.column("text"))]
            yield pa.RecordBatch.from_arrays([b.column("label"), pa.array(out, pa.binary())], ["label", "terms"])

    rows = labelled_sample(docs, labels, label, bound, 4).select("text", "label").mapInArrow(hashed, "label int, terms binary").toArrow()
    rows = sorted(zip(rows["label"].to_pylist(), rows["terms"].to_pylist(), strict=True))
    pa.default_memory_pool().release_unused()
    return FactorizationMachine().fit([np.frombuffer(x, np.int32) for _, x in rows], [y for y, _ in rows])


def score_documents(docs: DataFrame, model: FactorizationMachine, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) for each row."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        machine = shipped.value
        for b in by_bytes(batches):
            out = [machine.score(terms(t)) for t in texts_of(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.float64())], [b.schema.names[0], "score"])

    source = small_batches(docs).select(F.col(id_col), F.col(text_col))
    return source.mapInArrow(run, f"`{id_col}` {source.schema[0].dataType.simpleString()}, score double")


def keep_clean(docs: DataFrame, model: FactorizationMachine, threshold: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows of docs that score below the threshold, with all their columns."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)

    def run(batches):
        machine = shipped.value
        for b in by_bytes(batches, at):
            yield b.filter(pa.array([machine.score(terms(t)) < threshold for t in texts_of(b.column(at))], pa.bool_()))

    return small_batches(docs).mapInArrow(run, docs.schema)

"""Pairs of trips that come near each other, found cell by cell; runs in Python workers.

Rows come sorted by cell, block, trip and time. Pairs of one cell are never all held: tests go from cheap to exact over tiles of
pairs, and what is found is given away at once.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle

# Workers get this module's code with the task, wherever they were started.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: What tells one group of rows from the next.
KEYS = ("kx", "ky", "kt", "ka", "kb")
#: Pairs that are tested together, rows of a result batch, steps that a cell's time is divided into, entries of a table by step and trip.
TILE, OUT, STEPS, ENTRIES = 65_536, 500_000, 64, 2_000_000


def _ramp(n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For counts n: the index of each count, as often as it says, and 0, 1, ... within each."""
    which = np.repeat(np.arange(len(n)), n)
    return which, np.arange(len(which)) - (np.cumsum(n) - n)[which]


class Cell:
    """The trips of one cell, in order of their ids, and where they are in each step of time."""

    def __init__(self, rows: pa.Table):
        c = {n: rows[n].combine_chunks().to_numpy(zero_copy_only=False) for n in rows.column_names if n != "ids"}
        starts = np.flatnonzero(np.r_[True, c["trip_id"][1:] != c["trip_id"][:-1]])
        self.t0, self.t1 = c["t0"], c["t1"]
        self.at = {a: (c[f"{a}0"], c[f"{a}1"]) for a in "xy"}
        self.n = len(starts)
        of = np.repeat(np.arange(self.n), np.diff(np.r_[starts, len(self.t0)]))
        self.first = np.flatnonzero(np.logical_or.reduceat(c["as_a"], starts))
        self.second = np.flatnonzero(c["as_b"][starts])
        self.wide_a, self.wide_b = c["wide_a"][starts], c["wide_b"][starts]
        ids = rows["ids"].combine_chunks()
        offsets = ids.offsets.to_numpy()
        self.ids, self.ids_from, self.n_ids = ids.values.to_numpy(), offsets[starts], np.diff(offsets)[starts]
        self.most = max(np.abs(v).max() for ends in self.at.values() for v in ends)

        # Steps of about half a unit.
        begin, span = self.t0.min(), int(self.t1.max() - self.t0.min())
        wanted = int(np.clip(2 * span / (self.t1 - self.t0).mean(), 1, max(1, min(STEPS, ENTRIES // self.n))))
        step = max(1, -(-span // wanted))
        self.steps = min(wanted, span // step + 1)
        k0, k1 = (np.minimum((t - begin) // step, self.steps - 1) for t in (self.t0, self.t1))
        u, k = _ramp(k1 - k0 + 1)
        k += k0[u]
        edge = begin + step * k
        c0, c1 = np.maximum(self.t0[u], edge), np.minimum(self.t1[u], np.maximum(edge + step, self.t0[u]))
        slot = k * self.n + of[u]
        head = np.flatnonzero(np.r_[True, slot[1:] != slot[:-1]])
        table = lambda value, at, fill: self._table(value, slot[at], fill)
        self.u0, self.u1 = table(u[head], head, 0), table(u[np.r_[head[1:], len(u)] - 1] + 1, head, 0)
        there = np.flatnonzero(c0 == edge)
        self.spot, self.low, self.high = {}, {}, {}
        for a in "xy":
            p, q = self.place(a, u, c0.astype(float)), self.place(a, u, c1.astype(float))
            self.spot[a] = table(p[there], there, np.nan)
            self.low[a] = table(np.minimum.reduceat(np.minimum(p, q), head), head, np.nan)
            self.high[a] = table(np.maximum.reduceat(np.maximum(p, q), head), head, np.nan)
        self.box = {a: (np.nanmin(self.low[a], 0), np.nanmax(self.high[a], 0)) for a in "xy"}

    def _table(self, value: np.ndarray, slot: np.ndarray, fill: float) -> np.ndarray:
        out = np.full(self.steps * self.n, fill, value.dtype)
        out[slot] = value
        return out.reshape(self.steps, self.n)

    def place(self, axis: str, u: np.ndarray, t: np.ndarray) -> np.ndarray:
        """Where units u are at the times t."""
        p, q = (v[u] for v in self.at[axis])
        return p + (q - p) * ((t - self.t0[u]) / (self.t1[u] - self.t0[u]))

    def least(self, u: np.ndarray, v: np.ndarray) -> np.ndarray:
        """Least squared distance of units u and v while both are under way; NaN if they never are."""
        lo, hi = np.maximum(self.t0[u], self.t0[v]), np.minimum(self.t1[u], self.t1[v])
        lo, hi = lo.astype(float), np.where(lo <= hi, hi, np.nan)
        px, py = (self.place(a, u, lo) - self.place(a, v, lo) for a in "xy")
        dx, dy = (self.place(a, u, hi) - self.place(a, v, hi) - p for a, p in (("x", px), ("y", py)))
        d2 = dx * dx + dy * dy
        s = np.where(d2 > 0, np.clip(-(px * dx + py * dy) / np.where(d2 > 0, d2, 1), 0, 1), 0)
        s = np.where(np.isnan(d2), np.nan, s)
        return (px + s * dx) * (px + s * dx) + (py + s * dy) * (py + s * dy)

    def met(self, distance: float, wide: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Trips i < j that come within the distance. wide: those pairs of which both are in several cells, or only the others."""
        slack = 1e-9 * (distance + self.most)
        reach, sure = distance + slack, distance * (distance - slack)
        first = self.first[self.wide_a[self.first]] if wide else self.first
        done = 0
        while done < len(first):
            second = self.second[np.searchsorted(self.second, first[done], "right"):]
            i = first[done:done + max(1, TILE // max(1, len(second)))]
            done += len(i)
            may = i[:, None] < second[None, :]
            both = self.wide_a[i][:, None] & self.wide_b[second][None, :]
            may &= both if wide else ~both
            for lo, hi in self.box.values():
                may &= ((lo[i] - reach)[:, None] <= hi[second][None, :]) & ((hi[i] + reach)[:, None] >= lo[second][None, :])
            some = may.any(0)
            j, may = second[some], may[:, some]
            if not len(j):
                continue
            # An instant at which they are near proves a pair; rounding is left to the exact test.
            hit = np.zeros_like(may)
            for x, y in zip(self.spot["x"], self.spot["y"], strict=True):
                dx, dy = np.subtract.outer(x[i], x[j]), np.subtract.outer(y[i], y[j])
                dx *= dx
                dy *= dy
                dx += dy
                hit |= dx <= sure
            hit &= may
            may &= ~hit
            # Of the others, units are compared in steps in which the boxes of both are near.
            for k in range(self.steps if may.any() else 0):
                close = may.copy()
                for a in "xy":
                    close &= (self.low[a][k, i] - reach)[:, None] <= self.high[a][k, j][None, :]
                    close &= (self.high[a][k, i] + reach)[:, None] >= self.low[a][k, j][None, :]
                p, q = np.divmod(np.flatnonzero(close), len(j))
                if not len(p):
                    continue
                n, m = (self.u1[k, w] - self.u0[k, w] for w in (i[p], j[q]))
                for part in _parts(n * m):
                    r, w = _ramp((n * m)[part])
                    r += part.start
                    near = self.least(self.u0[k, i[p[r]]] + w // m[r], self.u0[k, j[q[r]]] + w % m[r]) <= distance * distance
                    hit[p[r[near]], q[r[near]]] = True
                may &= ~hit
            p, q = np.nonzero(hit)
            if len(p):
                yield i[p], j[q]

    def expanded(self, i: np.ndarray, j: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Each id of i with each id of j, the lower one first."""
        n, m = self.n_ids[i].astype(np.int64), self.n_ids[j].astype(np.int64)
        for part in _parts(n * m):
            r, w = _ramp((n * m)[part])
            r += part.start
            a, b = self.ids[self.ids_from[i[r]] + w // m[r]], self.ids[self.ids_from[j[r]] + w % m[r]]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])


def _parts(n: np.ndarray) -> Iterator[slice]:
    """Slices of n that sum to OUT at most, or have one entry."""
    total, start = np.cumsum(n), 0
    while start < len(n):
        stop = max(start + 1, int(np.searchsorted(total, OUT + (total[start - 1] if start else 0), "right")))
        yield slice(start, stop)
        start = stop


def groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of each group; those of one group follow each other, over batches too."""
    held, key = [], None
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = np.stack([batch.column(k).to_numpy() for k in KEYS])
        cuts = np.r_[0, np.flatnonzero((cols[:, 1:] != cols[:, :-1]).any(0)) + 1, batch.num_rows]
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            if held and tuple(cols[:, lo]) != key:
                yield pa.Table.from_batches(held)
                held = []
            key = tuple(cols[:, lo])
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield pa.Table.from_batches(held)


def finder(distance: float, wide: bool):
    """For mapInArrow: (a, b) from units dealt to cells."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(all="ignore"):
            for rows in groups(batches):
                cell = Cell(rows)
                for i, j in cell.met(distance, wide):
                    yield from cell.expanded(i, j)

    return run

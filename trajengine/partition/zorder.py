"""Z-order codes: the bits of cell coordinates interleaved, the first axis lowest."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Levels that a 63-bit code has room for, by number of dimensions.
MAX_LEVEL = {2: 31, 3: 20, 4: 15}


def encode(level: int, *cells: Column) -> Column:
    """The code of a cell at a level."""
    d = len(cells)
    bits = [F.shiftleft(F.shiftright(c.cast("long"), b).bitwiseAND(1), d * b + i) for b in range(level) for i, c in enumerate(cells)]
    return reduce(lambda p, q: p.bitwiseOR(q), bits, F.lit(0).cast("long"))


def encode_cells(cells: tuple[int, ...], level: int) -> int:
    d = len(cells)
    return sum((c >> b & 1) << d * b + i for b in range(level) for i, c in enumerate(cells))


def decode(code: int, level: int, d: int) -> tuple[int, ...]:
    return tuple(sum((code >> d * b + i & 1) << b for b in range(level)) for i in range(d))


def first_key(code: int, level: int, d: int) -> int:
    """The least code below this cell at the deepest level: cells in z-order whatever their level."""
    return code << d * (MAX_LEVEL[d] - level)


def contact(a: tuple[int, int], b: tuple[int, int], d: int) -> int:
    """How many axes two disjoint cells (level, code) touch in: 1 is a face, more an edge or corner, -1 a gap."""
    (la, ca), (lb, cb) = (a, b) if a[0] <= b[0] else (b, a)
    touching = 0
    for p, q in zip(decode(ca, la, d), decode(cb, lb, d), strict=True):
        span = 1 << lb - la
        if q == p * span - 1 or q == (p + 1) * span:
            touching += 1
        elif not p * span <= q < (p + 1) * span:
            return -1
    return touching

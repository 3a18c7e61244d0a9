"""Merging neighbouring tiles into at most m partitions. Works on the catalogue alone."""

from __future__ import annotations

from collections import defaultdict

from trajengine.partition import zorder
from trajengine.partition.tiling import TileCatalog


def _neighbours(catalog: TileCatalog, face_test: str) -> dict[int, set[int]]:
    """Tiles that share a face, by position in the catalogue."""
    d, tiles = catalog.d, catalog.tiles
    near: dict[int, set[int]] = defaultdict(set)
    if face_test == "box":
        boxes = [catalog.box(t) for t in tiles]
        for i in range(len(tiles)):
            for j in range(i):
                if boxes_share_face(boxes[i], boxes[j]):
                    near[i].add(j)
                    near[j].add(i)
        return near
    place = {t.cell: i for i, t in enumerate(tiles)}
    for i, t in enumerate(tiles):
        cells = zorder.decode(t.code, t.level, d)
        for axis in range(d):
            for step in (-1, 1):
                c = list(cells)
                c[axis] += step
                if not 0 <= c[axis] < 1 << t.level:
                    continue
                # The tile across this face, if it is as large or larger; smaller ones find this one.
                for up in range(t.level + 1):
                    level = t.level - up
                    cell = level, zorder.encode_cells(tuple(x >> up for x in c), level)
                    if cell in place:
                        near[i].add(place[cell])
                        near[place[cell]].add(i)
                        break
    return near


def boxes_share_face(a: dict, b: dict) -> bool:
    """Contact in exactly one axis, with some overlap in all others."""
    touching = 0
    for axis in a:
        (p, q), (r, s) = a[axis], b[axis]
        slack = 1e-9 * max(q - p, s - r)
        if abs(q - r) <= slack or abs(s - p) <= slack:
            touching += 1
        elif q < r or s < p:
            return False
    return touching == 1


def merge_tiles(catalog: TileCatalog, m: int, capacity: float | None = None, increment: float | str | None = None, face_test: str = "zorder", stop_inside_round: bool = False) -> TileCatalog:
    """Sets each tile's part.

    In a round every partition merges with at most one neighbour, scanned in z-order, if both together stay
    strictly below the capacity; between rounds the capacity grows by the mean points of a tile, taken once or,
    with increment='per_round', of each round's partitions.
    """
    near = _neighbours(catalog, face_test)
    total = sum(t.n_points for t in catalog.tiles)
    limit = catalog.capacity if capacity is None else capacity
    groups: dict[int, set[int]] = {i: {i} for i in range(len(catalog.tiles))}
    weight = {i: t.n_points for i, t in enumerate(catalog.tiles)}
    beside = {i: set(near[i]) for i in groups}
    step = total / max(len(groups), 1) if increment in (None, "per_round") else float(increment)
    catalog.rounds = []
    while len(groups) > m:
        before, used = len(groups), set()
        for g in sorted(groups):
            if g not in groups or g in used:
                continue
            for other in sorted(beside[g]):
                if other in used or weight[g] + weight[other] >= limit:
                    continue
                groups[g] |= groups.pop(other)
                weight[g] += weight.pop(other)
                for x in beside.pop(other):
                    beside[x].discard(other)
                    if x != g:
                        beside[x].add(g)
                        beside[g].add(x)
                beside[g].discard(other)
                used |= {g, other}
                break
            if stop_inside_round and len(groups) <= m:
                break
        catalog.rounds.append((limit, len(groups)))
        if increment == "per_round":
            step = total / len(groups)
        if before == len(groups) and (limit > total or step <= 0):
            if step <= 0:
                limit, step = total + 1, 1.0
                continue
            break
        limit += step
    for part, g in enumerate(sorted(groups)):
        for i in groups[g]:
            catalog.tiles[i].part = part
    return catalog

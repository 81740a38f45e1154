"""Sorted access: pairs of one feature set by falling partial score, from tiles in the order of their bounds."""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator

from pyspark.sql import functions as F

from ..functions import scoring
from ..model import RankQuery
from .index import PairIndex, Tile


def tile_bound(t: Tile, q: RankQuery) -> float:
    """No pair of the tile scores more: its corner is the least distance with the best score."""
    if q.custom is not None:
        return t.wmax
    return t.wmax * 2.0 ** (-t.dmin / q.radius(t.fset)) if q.cond == "inf" else t.wmax


def tiles(index: PairIndex, q: RankQuery, fset: int) -> list[Tile]:
    """Tiles that can hold an eligible pair, best bound first."""
    out = index.tiles(fset)
    if q.custom is None and q.cond == "rng":
        out = [t for t in out if t.dmin <= q.radius(fset)]
    elif q.custom is None and q.cond == "nn":
        out = [t for t in out if t.has_nn]
    return sorted(out, key=lambda t: (-tile_bound(t, q), t.key))


def eligible(index: PairIndex, q: RankQuery, chosen: list[Tile]):
    """(fset, obj_id, feat_id, v) of the tiles' eligible rows; the radius and the flag are pushed to the scan."""
    rows = index.read(chosen)
    if q.custom is None and q.cond == "rng":
        widest = max([q.radius(f) for f in q.fsets])
        rows = rows.where(F.col("d2") <= F.lit(int(widest**2)))
    elif q.custom is None and q.cond == "nn":
        rows = rows.where("is_nn")
    return rows.select("fset", "obj_id", "feat_id", scoring.row_score(q).alias("v")).where("v is not null")


def opened(index: PairIndex, q: RankQuery, chosen: list[Tile]) -> Iterator[tuple[int, int, float]]:
    """(obj_id, feat_id, v) of some tiles' eligible rows by falling v."""
    rows = eligible(index, q, chosen).orderBy(F.col("v").desc(), "obj_id", "feat_id")
    for r in rows.select("obj_id", "feat_id", "v").toLocalIterator():
        yield r["obj_id"], r["feat_id"], r["v"]


def best_first(queue: list[tuple[float, object]], open_: Callable[[list], Iterator[tuple[int, int, float]]], group: int = 1) -> Iterator[tuple[int, int, float]]:
    """Rows by falling v from tiles (bound, tile), best bound first. A tile is opened only when no row at hand is
    better than its bound, together with the ``group`` - 1 tiles after it."""
    heap: list[tuple] = []  # (-v, obj, feat, number of the opened group)
    streams: list[Iterator] = []

    def advance(number: int) -> None:
        row = next(streams[number], None)
        if row is not None:
            heapq.heappush(heap, (-row[2], row[0], row[1], number))

    at = 0
    while heap or at < len(queue):
        # a tile whose bound only equals the best row at hand may hold a row with a smaller id
        if at < len(queue) and (not heap or queue[at][0] >= -heap[0][0]):
            streams.append(open_([t for _, t in queue[at : at + group]]))
            at += group
            advance(len(streams) - 1)
            continue
        minus, obj, feat, number = heapq.heappop(heap)
        yield obj, feat, -minus
        advance(number)


def stream(index: PairIndex, q: RankQuery, fset: int, group: int = 4) -> Iterator[tuple[int, int, float]]:
    """(obj_id, feat_id, v) of one set by falling v, row by row: for small answers and diagnosis."""
    queue = [(tile_bound(t, q), t) for t in tiles(index, q, fset)]
    return best_first(queue, lambda chosen: opened(index, q, chosen), group)

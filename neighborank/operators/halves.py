"""Skylines of objects that lie together: they are halved again and again, and each half keeps those features that no
better one beats for its whole box, until objects and features are so few that all their pairs are looked at in one
dense block. Features come by falling score, so that what beats a pair precedes it."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa

from . import tiers

#: Pairs that are looked at in one block, as they cost about what a further halving does; objects that are not halved.
BLOCK, LEAST = 1 << 15, 16
#: Pairs of a block at most, where halving does not tell features apart.
MOST = 1 << 21


def order_of(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, list[tuple]]:
    """The objects in an order in which each half of a run lies together, and the halves: (from, to, xlo, xhi, ylo, yhi,
    whether it is halved further), each before its own halves."""
    order, nodes, stack = np.arange(len(x)), [], [(0, len(x))]
    while stack:
        a, b = stack.pop()
        own = order[a:b]
        px, py = x[own], y[own]
        box = int(px.min()), int(px.max()), int(py.min()), int(py.max())
        wide, tall = box[1] - box[0], box[3] - box[2]
        more = b - a >= 2 * LEAST and max(wide, tall) > 0
        nodes.append((a, b, *box, more))
        if more:
            middle = (b - a) // 2
            order[a:b] = own[np.argpartition(px if wide >= tall else py, middle)]
            stack += [(a + middle, b), (a, a + middle)]
    return order, nodes


def _gaps(box: tuple, fx: np.ndarray, fy: np.ndarray, metric: str) -> tuple[np.ndarray, np.ndarray]:
    """Squared distances of features from the nearest and from the farthest place of a box."""
    a, b, c, d = fx - box[0], box[1] - fx, fy - box[2], box[3] - fy
    near2 = tiers.squared(metric, np.minimum(0, np.minimum(a, b)), np.minimum(0, np.minimum(c, d)))
    return near2, tiers.squared(metric, np.maximum(a, b), np.maximum(c, d))


def unbeaten_in(box: tuple, fx: np.ndarray, fy: np.ndarray, metric: str, twins: bool) -> np.ndarray:
    """Whether no feature before it is nearer to the whole box than a feature is, with ``twins`` also none as near."""
    near2, far2 = _gaps(box, fx, fy, metric)
    keep = np.ones(len(fx), dtype=bool)
    before = np.minimum.accumulate(far2)[:-1]
    keep[1:] = near2[1:] <= before if twins else near2[1:] < before
    return keep


def _descend(nodes: list[tuple], fx: np.ndarray, fy: np.ndarray, kept, block) -> None:
    """``block(from, to, features)`` for runs of objects, in order, and the features that are left for them."""
    left = [np.arange(len(fx))]
    upto = 0
    for a, b, *box, more in nodes:
        if a < upto:  # within a run that is done
            continue
        some = left.pop()
        some = some[kept(box, fx[some], fy[some])]
        if more and (b - a) * len(some) > BLOCK:
            left += [some, some]
            continue
        upto, step = b, max(1, MOST // max(1, len(some)))
        for i in range(a, b, step):
            block(i, min(b, i + step), some)


def unbeaten(ox: np.ndarray, oy: np.ndarray, nodes: list[tuple], fx: np.ndarray, fy: np.ndarray, metric: str, twins: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(object, feature, d2), by object and rising distance, as ``tiers.unbeaten`` finds them, of objects in ``order_of``."""
    out = []

    def block(a, b, some):
        d2 = tiers.squared(metric, np.subtract.outer(fx[some], ox[a:b]), np.subtract.outer(fy[some], oy[a:b]))
        keep = np.ones(d2.shape, dtype=bool)
        before = np.minimum.accumulate(d2, axis=0)[:-1]
        keep[1:] = d2[1:] <= before if twins else d2[1:] < before
        o, f = np.nonzero(np.ascontiguousarray(keep[::-1].T))
        f = len(some) - 1 - f
        out.append((a + o, some[f], d2[f, o]))

    if len(fx):
        _descend(nodes, fx, fy, lambda box, x, y: unbeaten_in(box, x, y, metric, twins), block)
    return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 3


def nearest(ox: np.ndarray, oy: np.ndarray, fx: np.ndarray, fy: np.ndarray, metric: str) -> np.ndarray:
    """The squared distance of each object from its nearest feature."""
    out = np.zeros(len(ox), dtype=np.int64)
    if not len(ox):
        return out
    order, nodes = order_of(ox, oy)
    x, y = ox[order], oy[order]

    def kept(box, px, py):
        near2, far2 = _gaps(box, px, py, metric)
        return near2 <= far2.min()

    def block(a, b, some):
        d2 = tiers.squared(metric, np.subtract.outer(fx[some], x[a:b]), np.subtract.outer(fy[some], y[a:b]))
        out[order[a:b]] = d2.min(axis=0)

    _descend(nodes, fx, fy, kept, block)
    return out


def ranked(features: pd.DataFrame) -> dict[int, tuple[np.ndarray, ...]]:
    """(feat_id, x, y, w) of each set by falling score."""
    sets, out = features["fset"].to_numpy(), {}
    for fset in np.unique(sets):
        feat, x, y, w = (features[c].to_numpy()[sets == fset] for c in ("feat_id", "x", "y", "w"))
        order = np.lexsort((feat, -w))
        out[int(fset)] = feat[order], x[order], y[order], w[order]
    return out


def followed(first: dict[int, tuple], rest: dict[int, tuple]) -> dict[int, tuple]:
    """Sets of ``first``, each followed by what ``rest`` has of it, which comes after it."""
    return {f: tuple(np.concatenate(c) for c in zip(first[f], rest[f], strict=True)) if f in first and f in rest else first.get(f) or rest[f] for f in sorted(first.keys() | rest.keys())}


def skylines(ids: np.ndarray, ox: np.ndarray, oy: np.ndarray, sets: dict[int, tuple], metric: str = "euclid", twins: bool = False) -> tuple[np.ndarray, np.ndarray, tuple]:
    """(obj_id), the number of rows of each, and those rows (fset, feat_id, d2, w, is_nn), which come object by object,
    then by set and distance: ``tiers.skylines`` of the same features."""
    if not len(ids) or not sets:
        return ids[:0], np.zeros(0, np.int64), tuple(np.zeros(0, t) for t in (np.int32, np.int64, np.int64, float, bool))
    order, nodes = order_of(ox, oy)
    x, y, out = ox[order], oy[order], []
    for fset, (feat, fx, fy, w) in sets.items():
        o, f, d2 = unbeaten(x, y, nodes, fx, fy, metric, twins)
        first = np.diff(o, prepend=-1) != 0
        if not twins:  # of equal scores the nearest
            keep = first | (w[f] != np.roll(w[f], 1))
            o, f, d2, first = o[keep], f[keep], d2[keep], first[keep]
        out.append((o, np.full(len(o), fset, dtype=np.int32), feat[f], d2, w[f], first))
    owner, *rows = (np.concatenate(c) for c in zip(*out, strict=True))
    by = np.argsort(owner, kind="stable")  # as many rising runs as there are sets
    return ids[order], np.bincount(owner, minlength=len(ids)), tuple(c[by] for c in rows)


#: An object's rows as one row: they are flattened once the objects are in order.
HELD = "obj_id bigint, rows array<struct<fset int, feat_id bigint, d2 bigint, w double, is_nn boolean>>"


def held(ids: np.ndarray, sizes: np.ndarray, rows: tuple) -> pa.Table:
    """``skylines`` as HELD."""
    ends = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
    columns = [pa.array(c, t) for c, t in zip(rows, (pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.bool_()), strict=True)]
    return pa.table({"obj_id": pa.array(ids, pa.int64()), "rows": pa.ListArray.from_arrays(ends, pa.StructArray.from_arrays(columns, ["fset", "feat_id", "d2", "w", "is_nn"]))})

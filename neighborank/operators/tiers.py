"""Each object's skyline by a search of its own: the features come by falling score in tiers, each some times the one
before, and an object looks only at those of a tier that lie no farther than the nearest feature it has met. What is
farther is beaten, so an object looks at few features of a tier, however many there are."""

from __future__ import annotations

import numpy as np
import pandas as pd

#: Features of the first tier, how tiers grow, and pairs that are looked at in one step.
FIRST, GROWTH, STEP = 16, 4, 1 << 20
ROWS = "fset int, obj_id bigint, feat_id bigint, d2 bigint, w double, is_nn boolean"


def squared(metric: str, gx: np.ndarray, gy: np.ndarray) -> np.ndarray:
    if metric == "manhattan":
        return (np.abs(gx) + np.abs(gy)) ** 2
    if metric == "chebyshev":
        return np.maximum(np.abs(gx), np.abs(gy)) ** 2
    return gx * gx + gy * gy


def _spread(first: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The owner of each of ``sizes`` numbers that count up from ``first``, and the number."""
    ends = np.cumsum(sizes)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    return owner, np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - sizes - first, sizes)


def _steps(sizes: np.ndarray):
    """Ranges of owners that have about STEP numbers in all."""
    ends, at = np.cumsum(sizes), 0
    while at < len(sizes):
        to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + STEP, side="right")))
        yield at, to
        at = to


class Tier:
    """Some features in slices of as many by x, each slice by y."""

    def __init__(self, x: np.ndarray, y: np.ndarray, number: np.ndarray):
        slices = max(1, int((len(x) / 2) ** 0.5))
        order = np.argsort(x, kind="stable")
        own = np.arange(len(x)) * slices // len(x)
        order = order[np.lexsort((y[order], own))]
        self.x, self.y, self.number = x[order], y[order], number[order]
        ends = np.flatnonzero(np.diff(own, append=slices))
        by_x = np.sort(x)
        self.low, self.high = by_x[np.concatenate([[0], ends[:-1] + 1])], by_x[ends]
        self.y0, self.y1 = int(y.min()), int(y.max())
        self.tall = self.y1 - self.y0 + 3
        self.key = own * self.tall + (self.y - self.y0 + 1)

    def near(self, x: np.ndarray, y: np.ndarray, reach: np.ndarray):
        """(place, feature) pairs, in steps, of all features within ``reach`` of a place on both axes, and some more."""
        a = np.searchsorted(self.high, x - reach, "left")
        b = np.searchsorted(self.low, x + reach, "right")
        most = np.maximum(0, b - a)
        low, high = np.clip(y - reach, self.y0, self.y1 + 1), np.clip(y + reach, self.y0 - 1, self.y1)
        for i, j in _steps(most):
            place, part = _spread(a[i:j], most[i:j])
            place += i
            first = np.searchsorted(self.key, part * self.tall + (low[place] - self.y0 + 1), "left")
            last = np.searchsorted(self.key, part * self.tall + (high[place] - self.y0 + 1), "right")
            sizes = np.maximum(0, last - first)
            for k, m in _steps(sizes):
                owner, at = _spread(first[k:m], sizes[k:m])
                yield place[k + owner], at


def unbeaten(ox: np.ndarray, oy: np.ndarray, fx: np.ndarray, fy: np.ndarray, metric: str = "euclid", twins: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(object, feature, d2), by object and feature, of each feature that is nearer to an object than every feature
    before it, with ``twins`` also as near as those. Features come by falling score."""
    far = np.iinfo(np.int64).max
    nearest, out, at, size = np.full(len(ox), far), [], 0, FIRST
    while at < len(fx):
        to = min(len(fx), at + size)
        tier = Tier(fx[at:to], fy[at:to], np.arange(at, to))
        at, size = to, size * GROWTH
        # a place more, whatever the root is rounded to
        reach = np.where(nearest == far, 1 << 40, np.sqrt(nearest.astype(float)).astype(np.int64) + 1)
        found = []
        for o, f in tier.near(ox, oy, reach):
            d2 = squared(metric, ox[o] - tier.x[f], oy[o] - tier.y[f])
            some = d2 <= nearest[o] if twins else d2 < nearest[o]
            found.append((o[some], tier.number[f[some]], d2[some]))
        o, f, d2 = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 3
        order = np.lexsort((f, o))
        o, f, d2 = o[order], f[order], d2[order]
        # the least distance so far within each object: later objects count from lower down
        rank = np.unique(d2, return_inverse=True)[1] - o * (len(d2) + 1)
        before = np.concatenate([[far], np.minimum.accumulate(rank)[:-1]]) if len(rank) else rank
        some = rank <= before if twins else rank < before
        o, f, d2 = o[some], f[some], d2[some]
        out.append((o, f, d2))
        nearest[o] = d2  # an object's last one is its nearest
    o, f, d2 = (np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 3
    order = np.lexsort((f, o))
    return o[order], f[order], d2[order]


def skylines(objects: pd.DataFrame, features: pd.DataFrame, metric: str = "euclid", twins: bool = False) -> pd.DataFrame:
    """Skyline rows of all objects from all features, is_nn on the nearest; with ``twins`` a superset of the rows that
    are kept then, is_nn undecided."""
    out = []
    if len(objects) and len(features):
        ids, ox, oy = (objects[c].to_numpy() for c in ("obj_id", "x", "y"))
        sets = features["fset"].to_numpy()
        for fset in np.unique(sets):
            feat, fx, fy, w = (features[c].to_numpy()[sets == fset] for c in ("feat_id", "x", "y", "w"))
            order = np.lexsort((feat, -w))
            feat, fx, fy, w = feat[order], fx[order], fy[order], w[order]
            o, f, d2 = unbeaten(ox, oy, fx, fy, metric, twins)
            last = np.diff(o, append=-1) != 0
            if not twins:  # of equal scores the nearest, which comes last
                keep = last | (w[f] != np.roll(w[f], -1))
                o, f, d2, last = o[keep], f[keep], d2[keep], last[keep]
            out.append((np.full(len(o), fset), ids[o], feat[f], d2, w[f], last))
    columns = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [[]] * 6
    return pd.DataFrame(dict(zip(("fset", "obj_id", "feat_id", "d2", "w", "is_nn"), columns, strict=True)))


def survivors(near2: np.ndarray, far2: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Whether no other feature beats a feature in a region: one whose far2 lies below its near2 with at least its
    score, or at it with a better one."""
    order = np.argsort(far2, kind="stable")
    best = np.maximum.accumulate(w[order])
    below, upto = np.searchsorted(far2[order], near2, "left"), np.searchsorted(far2[order], near2, "right")
    padded = np.concatenate([[-np.inf], best])
    return (padded[below] < w) & (padded[upto] <= w)


def by_cell(objects: pd.DataFrame, features: pd.DataFrame, metric: str = "euclid", twins: bool = False) -> pd.DataFrame:
    """``skylines`` of objects that lie together, from what survives in the box of them all."""
    return skylines(objects, _surviving(objects, features, metric) if len(objects) and len(features) else features, metric, twins)


def by_regions(objects: pd.DataFrame, features: pd.DataFrame, metric: str = "euclid", twins: bool = False) -> pd.DataFrame:
    """``skylines`` of objects that have a region, from what survives in the box of any of their regions. Regions say which
    features are searched; the objects are searched at once, since a search costs more than a region's few objects do."""
    if not len(objects) or not len(features):
        return skylines(objects.iloc[:0], features.iloc[:0])
    some = _surviving(objects, features, metric)  # in the box of all the objects, so that each region goes through less
    boxes = objects.groupby("region")[["x", "y"]].agg(["min", "max"]).to_numpy()
    fx, fy, w, sets = (some[c].to_numpy() for c in ("x", "y", "w", "fset"))
    keep = np.zeros(len(some), dtype=bool)
    for fset in np.unique(sets):
        of = np.flatnonzero(sets == fset)
        x, y, v = fx[of], fy[of], w[of]
        for x0, x1, y0, y1 in boxes:
            near2 = squared(metric, np.maximum(0, np.maximum(x0 - x, x - x1)), np.maximum(0, np.maximum(y0 - y, y - y1)))
            far2 = squared(metric, np.maximum(np.abs(x0 - x), np.abs(x - x1)), np.maximum(np.abs(y0 - y), np.abs(y - y1)))
            keep[of[survivors(near2, far2, v)]] = True
    return skylines(objects, some[keep], metric, twins)


def _surviving(objects: pd.DataFrame, features: pd.DataFrame, metric: str) -> pd.DataFrame:
    sets, w = features["fset"].to_numpy(), features["w"].to_numpy()
    sides = [(objects[c].min() - features[c].to_numpy(), features[c].to_numpy() - objects[c].max()) for c in ("x", "y")]
    near2 = squared(metric, *(np.maximum(0, np.maximum(a, b)) for a, b in sides))
    far2 = squared(metric, *(np.maximum(np.abs(a), np.abs(b)) for a, b in sides))
    keep = np.zeros(len(w), dtype=bool)
    for fset in np.unique(sets):
        of = np.flatnonzero(sets == fset)
        keep[of] = survivors(near2[of], far2[of], w[of])
    return features[keep]

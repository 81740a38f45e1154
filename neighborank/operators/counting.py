"""How many pairs lie within a radius, counted without forming the pairs that surely do."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geo
from . import materialize

#: Strips of features across the widest radius; objects that are swept at once.
STRIPS, SWEPT = 24, 4096


def _strip(ox: np.ndarray, oy: np.ndarray, fx: np.ndarray, fy: np.ndarray, top: int, bottom: int, r2: int) -> int:
    """Pairs within the radius of objects and one strip of features (top <= y <= bottom), which come by x. Between
    the chords at its nearer and its farther edge pairs are tested, within the shorter chord they are counted."""
    near = np.maximum(0, np.maximum(top - oy, oy - bottom))
    some = near * near <= r2
    ox, oy, near = ox[some], oy[some], near[some]
    far = np.maximum(np.abs(oy - top), np.abs(oy - bottom))
    # a place more or less, whatever the root is rounded to
    wide = np.sqrt((r2 - near * near).astype(float)).astype(np.int64) + 1
    sure = np.sqrt(np.maximum(0, r2 - far * far).astype(float)).astype(np.int64) - 1
    a, d = np.searchsorted(fx, ox - wide, "left"), np.searchsorted(fx, ox + wide, "right")
    b, c = np.searchsorted(fx, ox - sure, "left"), np.searchsorted(fx, ox + sure, "right")
    none = (far * far > r2) | (sure < 0)
    b, c = np.where(none, d, b), np.where(none, d, c)
    found = int((c - b).sum())
    for first, last in ((a, b), (c, d)):
        sizes = last - first
        ends = np.cumsum(sizes)
        if len(ends) and ends[-1]:
            at = np.arange(ends[-1]) - np.repeat(ends - sizes, sizes) + np.repeat(first, sizes)
            gx, gy = np.repeat(ox, sizes) - fx[at], np.repeat(oy, sizes) - fy[at]
            found += int(np.count_nonzero(gx * gx + gy * gy <= r2))
    return found


def _count(objects: pd.DataFrame, features: pd.DataFrame, radii: list[float]) -> pd.DataFrame:
    rows = []
    if len(objects) and len(features):
        objects = objects.sort_values("x")
        ox, oy = objects["x"].to_numpy(), objects["y"].to_numpy()
        for fset, some in features.groupby("fset"):
            for i, r in enumerate(radii):
                height = max(1, int(2 * r) // STRIPS)
                y0 = some["y"].min()
                by_strip = some.assign(s=(some["y"] - y0) // height).sort_values(["s", "x"])
                total = 0
                for _, strip in by_strip.groupby("s"):
                    fx, fy = strip["x"].to_numpy(), strip["y"].to_numpy()
                    top, bottom = int(fy.min()), int(fy.max())
                    for at in range(0, len(ox), SWEPT):
                        total += _strip(ox[at : at + SWEPT], oy[at : at + SWEPT], fx, fy, top, bottom, int(r**2))
                rows.append((int(fset), i, total))
    return pd.DataFrame(rows, columns=["fset", "i", "n"])


def pairs_within(objects: DataFrame, features: DataFrame, radii: list[float], space: geo.Space = geo.PLANE) -> DataFrame:
    """(fset, i, n_pairs): the number of pairs within radii[i] of each set that has any; Euclidean distances. Objects go
    cell by cell, the features within the widest radius of a cell with them."""
    widest = max(radii)
    level = max(0, min(8, space.bits - max(1, int(max(1.0, widest)).bit_length())))
    reach = int(widest) // space.width(level) + 1
    cx, cy = space.axes(F.col("x"), F.col("y"), level)
    o = objects.select("x", "y", cx.alias("cx"), cy.alias("cy"))
    t = features.select("fset", "x", "y", F.explode(materialize.covering(F.col("x"), F.col("y"), level, reach, space=space)).alias("c")).select("fset", "x", "y", "c.cx", "c.cy")
    width = space.width(level)
    lows = (F.col("cx") * width + space.x0, F.col("cy") * width + space.y0)
    gap = [F.greatest(F.lit(0).cast("long"), low - F.col(a), F.col(a) - low - (width - 1)) for a, low in zip(("x", "y"), lows, strict=True)]
    t = t.where(space.both(*gap).cast("double") <= float(widest) ** 2)
    of = [float(r) for r in radii]
    rows = o.groupBy("cx", "cy").cogroup(t.groupBy("cx", "cy")).applyInPandas(lambda a, b: _count(a, b, of), "fset int, i int, n bigint")
    return rows.groupBy("fset", "i").agg(F.sum("n").alias("n_pairs")).where("n_pairs > 0")

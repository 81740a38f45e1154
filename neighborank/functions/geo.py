"""Distances, box distances and cells, as Column expressions over exact integers where they can be."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

METRICS = ("euclid", "manhattan", "chebyshev", "haversine")
EARTH_KM = 6371.0088
#: The default space: places lie in [0, 2**BITS) on both axes.
BITS = 20


def square(c: Column) -> Column:
    return c * c


def d2(x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    """Squared Euclidean distance, exact for integer places."""
    return square(x1 - x2) + square(y1 - y2)


def distance(metric: str, x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    """Distance by one of METRICS; haversine takes degrees (longitude, latitude) and gives kilometres."""
    if metric == "euclid":
        return F.sqrt(d2(x1, y1, x2, y2).cast("double"))
    if metric == "manhattan":
        return (F.abs(x1 - x2) + F.abs(y1 - y2)).cast("double")
    if metric == "chebyshev":
        return F.greatest(F.abs(x1 - x2), F.abs(y1 - y2)).cast("double")
    if metric == "haversine":
        half = square(F.sin(F.radians(y2 - y1) / 2)) + F.cos(F.radians(y1)) * F.cos(F.radians(y2)) * square(F.sin(F.radians(x2 - x1) / 2))
        return F.lit(2 * EARTH_KM) * F.asin(F.sqrt(F.least(F.lit(1.0), half)))
    raise ValueError(f"unknown metric {metric}")


@dataclass(frozen=True)
class Space:
    """How places are measured and cut into cells. Places lie in [x0, x0 + 2**bits) on the x axis, likewise on
    the y axis; a level-l cell is 2**(bits - l) wide. Squared distances are exact integers for all metrics but
    haversine, whose places are micro-degrees and whose distances are metres, squared and rounded."""

    metric: str = "euclid"
    x0: int = 0
    y0: int = 0
    bits: int = BITS

    def __post_init__(self):
        if self.metric not in METRICS:
            raise ValueError(f"unknown metric {self.metric}")

    @classmethod
    def of(cls, *tables: DataFrame, metric: str = "euclid") -> Space:
        """A space that all places of ``tables`` (x, y) lie in: the default one if it does."""
        bounds = [F.min("x"), F.min("y"), F.max("x"), F.max("y")]
        found = [r for r in (t.agg(*bounds).first() for t in tables) if r[0] is not None]
        if not found:
            return cls(metric)
        x0, y0 = min(r[0] for r in found), min(r[1] for r in found)
        x1, y1 = max(r[2] for r in found), max(r[3] for r in found)
        if min(x0, y0) >= 0 and max(x1, y1) < 1 << BITS:
            return cls(metric)
        bits = max(BITS, int(max(x1 - x0, y1 - y0)).bit_length())
        if bits > 31:
            raise ValueError("places span more than 2**31, so that squared distances would overflow")
        return cls(metric, int(x0), int(y0), bits)

    @property
    def boxed(self) -> bool:
        """Whether cells bound distances."""
        return self.metric != "haversine"

    def width(self, level: int) -> int:
        return 1 << (self.bits - level)

    def axes(self, x: Column, y: Column, level: int) -> tuple[Column, Column]:
        return tuple(F.shiftright(c.cast("long") - F.lit(o).cast("long"), self.bits - level) for c, o in ((x, self.x0), (y, self.y0)))

    def cell(self, x: Column, y: Column, level: int) -> Column:
        """Z-order code of the level's cell: the bits of both axes interleaved, so a parent is code >> 2."""
        (cx, cy), code = self.axes(x, y, level), F.lit(0).cast("long")
        for bit in range(level):
            code = code + F.shiftleft(F.shiftright(cx, bit).bitwiseAND(F.lit(1).cast("long")), 2 * bit + 1) + F.shiftleft(F.shiftright(cy, bit).bitwiseAND(F.lit(1).cast("long")), 2 * bit)
        return code

    def both(self, gx: Column, gy: Column) -> Column:
        """Squared distance from the gaps on both axes, none negative."""
        if self.metric == "manhattan":
            return square(gx + gy)
        if self.metric == "chebyshev":
            return square(F.greatest(gx, gy))
        if self.metric == "haversine":
            raise ValueError("cells do not bound haversine distances")
        return square(gx) + square(gy)

    def d2(self, x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
        if self.metric == "haversine":
            return F.round(square(distance("haversine", *(c / 1e6 for c in (x1, y1, x2, y2))) * 1000)).cast("long")
        return self.both(F.abs(x1 - x2), F.abs(y1 - y2))

    def min_d2(self, x: Column, y: Column, box: str = "") -> Column:
        """Squared distance from a place to the nearest place of a box (columns xlo, ylo, xhi, yhi)."""
        xlo, ylo, xhi, yhi = (F.col(box + c) for c in ("xlo", "ylo", "xhi", "yhi"))
        zero = F.lit(0).cast("long")
        return self.both(F.greatest(zero, xlo - x, x - xhi), F.greatest(zero, ylo - y, y - yhi))

    def max_d2(self, x: Column, y: Column, box: str = "") -> Column:
        """Squared distance from a place to the farthest place of a box."""
        xlo, ylo, xhi, yhi = (F.col(box + c) for c in ("xlo", "ylo", "xhi", "yhi"))
        return self.both(F.greatest(F.abs(x - xlo), F.abs(x - xhi)), F.greatest(F.abs(y - ylo), F.abs(y - yhi)))

    def box_min_d2(self, a: str, b: str) -> Column:
        """Squared distance between the nearest places of two boxes whose columns start with ``a`` and ``b``."""

        def gap(axis: str) -> Column:
            return F.greatest(F.lit(0).cast("long"), F.col(f"{a}{axis}lo") - F.col(f"{b}{axis}hi"), F.col(f"{b}{axis}lo") - F.col(f"{a}{axis}hi"))

        return self.both(gap("x"), gap("y"))

    def box_max_d2(self, a: str, b: str) -> Column:
        def reach(axis: str) -> Column:
            return F.greatest(F.abs(F.col(f"{a}{axis}lo") - F.col(f"{b}{axis}hi")), F.abs(F.col(f"{b}{axis}lo") - F.col(f"{a}{axis}hi")))

        return self.both(reach("x"), reach("y"))


#: Euclidean distance over the square that the given tables' places lie in.
PLANE = Space()


def parent(code: Column, levels: int = 1) -> Column:
    return F.shiftright(code, 2 * levels)

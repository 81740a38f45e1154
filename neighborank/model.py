"""Schemas, the ranking query, and checks at the boundary."""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OBJECTS = "obj_id bigint, x bigint, y bigint"
FEATURES = "fset int, feat_id bigint, x bigint, y bigint, w double"
PAIRS = "fset int, obj_id bigint, feat_id bigint, d2 bigint, d double, w double, is_nn boolean"
ANSWERS = "rank int, obj_id bigint, score double"

CONDITIONS = ("rng", "nn", "inf")
AGGREGATES = ("sum", "max", "min", "wsum")
#: Scores that agree to so many decimals tie; ties go to the smaller object id.
TIE_DECIMALS = 9


class NotSupported(ValueError):
    """A method was asked for a condition it has no version for."""


@dataclass(frozen=True)
class RankQuery:
    """The k objects of the best total score. ``cond`` is rng (best feature within r), nn (the nearest
    feature's score, the best one among equally near) or inf (score halved every r of distance).

    ``radii`` overrides r for single feature sets. ``custom`` is a Column function of (d, w) that never rises
    with d nor falls with w; it must be declared so by ``monotone``. ``where`` filters objects. ``metric`` is that
    of the distances, as in the index that answers."""

    k: int = 10
    cond: str = "rng"
    r: float = 100_000
    fsets: tuple[int, ...] = (1, 2)
    agg: str = "sum"
    weights: Mapping[int, float] = field(default_factory=dict)
    radii: Mapping[int, float] = field(default_factory=dict)
    fill_zero: bool = True
    custom: Callable[[Column, Column], Column] | None = None
    monotone: bool = False
    where: Column | None = None
    metric: str = "euclid"

    def __post_init__(self):
        if self.k < 1:
            raise ValueError("k is at least 1")
        if self.cond not in CONDITIONS and self.custom is None:
            raise ValueError(f"unknown condition {self.cond}")
        if self.agg not in AGGREGATES:
            raise ValueError(f"unknown aggregate {self.agg}")
        if not self.fsets or len(set(self.fsets)) != len(self.fsets):
            raise ValueError("feature sets are named once each")
        for r in (self.r, *self.radii.values()):
            if r < 0 or (self.cond == "inf" and r <= 0):
                raise ValueError("the radius is positive for inf, not negative for rng")
        if self.agg == "wsum" and any(self.weights.get(f, 1.0) < 0 for f in self.fsets):
            raise ValueError("weights are not negative, else the total is not monotone")
        if self.custom is not None and not self.monotone:
            raise ValueError("a custom condition must be declared monotone to be answered from the skyline")

    def radius(self, fset: int) -> float:
        return float(self.radii.get(fset, self.r))

    def but(self, **changes) -> RankQuery:
        return replace(self, **changes)


def validate_objects(df: DataFrame) -> DataFrame:
    """Objects with the declared types; a null id or place fails the job instead of vanishing."""
    ok = F.col("obj_id").isNotNull() & F.col("x").isNotNull() & F.col("y").isNotNull()
    return df.withColumn("x", F.when(F.assert_true(ok, F.lit("object without id or place")).isNull(), F.col("x")))


def validate_features(df: DataFrame) -> DataFrame:
    ok = F.col("feat_id").isNotNull() & F.col("x").isNotNull() & F.col("y").isNotNull() & F.col("w").isNotNull() & F.col("w").between(0.0, 1.0)
    return df.withColumn("w", F.when(F.assert_true(ok, F.lit("feature without place, or score not in [0, 1]")).isNull(), F.col("w")))


def normalize_scores(df: DataFrame, low: float, high: float, column: str = "w") -> DataFrame:
    """Scores from [low, high] to [0, 1]; a score outside fails the job."""
    if not high > low:
        raise ValueError("the upper end exceeds the lower")
    w = (F.col(column) - F.lit(float(low))) / F.lit(float(high - low))
    return validate_features(df.withColumn(column, w))

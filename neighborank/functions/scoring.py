"""Partial scores, totals, and the definition that every method must equal."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import TIE_DECIMALS, RankQuery
from ..operators import allpairs, plane
from . import geo


def squared_radius(q: RankQuery) -> Column:
    """The squared radius of a row's feature set."""
    out = F.lit(float(q.r) ** 2)
    for fset, r in q.radii.items():
        out = F.when(F.col("fset") == fset, F.lit(float(r) ** 2)).otherwise(out)
    return out


def radius_of(q: RankQuery) -> Column:
    out = F.lit(float(q.r))
    for fset, r in q.radii.items():
        out = F.when(F.col("fset") == fset, F.lit(float(r))).otherwise(out)
    return out


def range_score(d2: Column, w: Column, r2: Column) -> Column:
    """Best score within the radius (aggregate); null if none is."""
    return F.max(F.when(d2.cast("double") <= r2, w))


def nn_score(d2: Column, w: Column) -> Column:
    """Score of the nearest feature, the best one if several are equally near (aggregate)."""
    return F.max(F.struct((-d2).alias("nearness"), w.alias("w")))["w"]


def influence(d: Column, w: Column, r: Column) -> Column:
    return w * F.pow(F.lit(2.0), -d / r)


def influence_score(d: Column, w: Column, r: Column) -> Column:
    return F.max(influence(d, w, r))


def partial(q: RankQuery) -> Column:
    """The aggregate of one object's rows of one feature set (columns d2, d, w)."""
    d2, d, w = F.col("d2"), F.col("d"), F.col("w")
    if q.custom is not None:
        return F.max(q.custom(d, w))
    return {"rng": lambda: range_score(d2, w, squared_radius(q)), "nn": lambda: nn_score(d2, w), "inf": lambda: influence_score(d, w, radius_of(q))}[q.cond]()


def row_score(q: RankQuery) -> Column:
    """What a single pair row can contribute, null if it is out of range or not a nearest one."""
    d2, d, w = F.col("d2"), F.col("d"), F.col("w")
    if q.custom is not None:
        return q.custom(d, w)
    if q.cond == "rng":
        return F.when(d2.cast("double") <= squared_radius(q), w)
    return F.when(F.col("is_nn"), w) if q.cond == "nn" else influence(d, w, radius_of(q))


def weight_of(q: RankQuery) -> Column:
    out = F.lit(1.0)
    for fset in q.fsets:
        out = F.when(F.col("fset") == fset, F.lit(float(q.weights.get(fset, 1.0)))).otherwise(out)
    return out


def combine(q: RankQuery) -> Column:
    """Total of an object's partial scores, one row (fset, v) a set with an eligible feature (aggregate). A
    set without one counts as 0, which only matters to min."""
    v = F.col("v")
    if q.agg == "sum":
        return F.sum(v)
    if q.agg == "wsum":
        return F.sum(v * weight_of(q))
    if q.agg == "max":
        return F.max(v)
    return F.when(F.count(v) < len(q.fsets), F.lit(0.0)).otherwise(F.min(v))


def combine_columns(q: RankQuery, parts: dict[int, Column]) -> Column:
    """Total from one column a feature set."""
    cols = [parts[f] for f in q.fsets]
    if q.agg in ("sum", "wsum"):
        out = F.lit(0.0)
        for f, c in zip(q.fsets, cols, strict=True):
            out = out + (c * F.lit(float(q.weights.get(f, 1.0))) if q.agg == "wsum" else c)
        return out
    if len(cols) == 1:
        return cols[0]
    return F.greatest(*cols) if q.agg == "max" else F.least(*cols)


def combine_numbers(q: RankQuery, parts: dict[int, float]) -> float:
    values = [parts[f] for f in q.fsets]
    if q.agg == "wsum":
        return sum(v * float(q.weights.get(f, 1.0)) for f, v in zip(q.fsets, values, strict=True))
    return {"sum": sum, "max": max, "min": min}[q.agg](values)


def total_scores(partials: DataFrame, q: RankQuery) -> DataFrame:
    """(obj_id, score) from (obj_id, fset, v)."""
    return partials.where("v is not null").groupBy("obj_id").agg(combine(q).alias("score"))


def top(scores: DataFrame, k: int) -> DataFrame:
    """(rank, obj_id, score) of the k best. The order is by score rounded to TIE_DECIMALS, then id; k rows
    are what the last stage holds."""
    best = scores.select("obj_id", "score").orderBy(F.round("score", TIE_DECIMALS).desc(), F.col("obj_id").asc()).limit(k)
    rows = best.agg(F.collect_list(F.struct(F.round("score", TIE_DECIMALS).alias("s"), "obj_id", "score")).alias("r"))
    ordered = F.array_sort("r", lambda a, b: F.when(a["s"] > b["s"], -1).when(a["s"] < b["s"], 1).when(a["obj_id"] < b["obj_id"], -1).when(a["obj_id"] > b["obj_id"], 1).otherwise(0))
    return rows.select(F.posexplode(ordered).alias("i", "t")).select((F.col("i") + 1).alias("rank"), F.col("t.obj_id").alias("obj_id"), F.col("t.score").alias("score"))


def with_zeros(scores: DataFrame, objects: DataFrame, q: RankQuery) -> DataFrame:
    """Objects without any eligible feature score 0. No more than k of them can be among the answers, so the
    k smallest ids without a score are enough."""
    if not q.fill_zero:
        return scores
    scored = scores.select("obj_id")
    rest = objects.select("obj_id").join(scored, "obj_id", "left_anti").orderBy("obj_id").limit(q.k)
    return scores.select("obj_id", "score").unionByName(rest.select("obj_id", F.lit(0.0).alias("score")))


def answers(scores: DataFrame, objects: DataFrame, q: RankQuery) -> DataFrame:
    """(rank, obj_id, score) of the k best of ``scores`` and of the objects that have none and score 0. Those come after
    all that score more, so they are looked for, and ``scores`` evaluated again, only where fewer than k do."""
    best = top(scores, q.k)
    if not q.fill_zero:
        return best
    rows = best.collect()
    if len(rows) < q.k or round(min(r["score"] for r in rows), TIE_DECIMALS) <= 0:
        return top(with_zeros(scores, objects, q), q.k)
    return scores.sparkSession.createDataFrame(rows, best.schema)


def restrict(objects: DataFrame, q: RankQuery) -> DataFrame:
    return objects if q.where is None else objects.where(q.where)


def brute_force(objects: DataFrame, features: DataFrame, q: RankQuery) -> DataFrame:
    """The definition, over all pairs of an object and a feature. Euclidean ones are scored in dense blocks, from
    which an object's deciding pairs come; a custom condition or another metric takes the pairs as rows."""
    objects = restrict(objects, q)
    wanted = features.where(F.col("fset").isin(*q.fsets))
    if q.custom is None and q.metric == "euclid":
        pairs = allpairs.reduced(objects, wanted, q.cond, {f: q.radius(f) for f in q.fsets})
    else:
        pairs = plane.pairs(objects.select("obj_id", "x", "y"), wanted, geo.Space(q.metric))
    partials = pairs.groupBy("obj_id", "fset").agg(partial(q).alias("v"))
    return answers(total_scores(partials, q), objects, q)

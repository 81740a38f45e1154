"""The plane of pairs (distance, feature score) and each object's skyline in it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geo
from . import allpairs


def with_distance(df: DataFrame, space: geo.Space = geo.PLANE) -> DataFrame:
    d2 = space.d2(F.col("o.x"), F.col("o.y"), F.col("t.x"), F.col("t.y"))
    return df.select("t.fset", "o.obj_id", "t.feat_id", d2.alias("d2"), F.sqrt(d2.cast("double")).alias("d"), "t.w")


def pairs(objects: DataFrame, features: DataFrame, space: geo.Space = geo.PLANE) -> DataFrame:
    """All pairs. Only the definition and the exhaustive build use it."""
    return with_distance(objects.alias("o").crossJoin(features.alias("t")), space)


def pairs_of(objects: DataFrame, features: DataFrame, ids: DataFrame, space: geo.Space = geo.PLANE) -> DataFrame:
    """All pairs of the objects whose obj_id is in ``ids``."""
    return pairs(objects.join(ids.select("obj_id").distinct(), "obj_id", "left_semi"), features, space)


def dominates(a: str, b: str) -> Column:
    """Row ``a`` is at least as near and as good as ``b``, and strictly so in one of the two."""
    ad, aw, bd, bw = F.col(f"{a}.d2"), F.col(f"{a}.w"), F.col(f"{b}.d2"), F.col(f"{b}.w")
    return (ad <= bd) & (aw >= bw) & ((ad < bd) | (aw > bw))


def pair_skyline(rows: DataFrame, ties: str = "collapse") -> DataFrame:
    """Undominated rows of each object and set, with is_nn on the nearest. Going outwards, a pair stays if its
    score exceeds all nearer ones. Exact twins all stay with ``keep``; ``collapse`` leaves the least feature id."""
    mapping = ["fset", "obj_id"]
    if ties == "collapse":
        order = Window.partitionBy(*mapping).orderBy(F.col("d2"), F.col("w").desc(), F.col("feat_id"))
        best = F.max("w").over(order.rowsBetween(Window.unboundedPreceding, -1))
        marked = rows.withColumns({"__best": best, "is_nn": F.row_number().over(order) == 1})
        return marked.where("__best is null or w > __best").drop("__best")
    if ties != "keep":
        raise ValueError("ties are kept or collapsed")
    outward = Window.partitionBy(*mapping).orderBy("d2")
    nearer = F.max("w").over(outward.rangeBetween(Window.unboundedPreceding, -1))
    level = F.max("w").over(outward.rangeBetween(0, 0))
    marked = rows.withColumns({"__best": nearer, "__level": level, "is_nn": F.rank().over(outward) == 1})
    return marked.where("w = __level and (__best is null or w > __best)").drop("__best", "__level")


def pair_skyline_naive(rows: DataFrame) -> DataFrame:
    """By definition: no row of the same object and set dominates it (twins stay)."""
    a, b = rows.alias("a"), rows.alias("b")
    same = (F.col("a.fset") == F.col("b.fset")) & (F.col("a.obj_id") == F.col("b.obj_id"))
    return b.join(a, same & dominates("a", "b"), "left_anti")


def skyline_all(objects: DataFrame, features: DataFrame, ties: str = "collapse", space: geo.Space = geo.PLANE) -> DataFrame:
    """The skyline of all pairs: of Euclidean ones, dense blocks leave out what a pair of the same block beats."""
    if space.metric != "euclid":
        return pair_skyline(pairs(objects, features, space), ties)
    done = allpairs.skyline(objects, features) if ties == "collapse" else None
    if done is not None:
        return done
    return pair_skyline(allpairs.reduced(objects, features, "twins" if ties == "keep" else "skyline"), ties)


def flag_nn(rows: DataFrame) -> DataFrame:
    """is_nn anew: the least distance of each object and set."""
    order = Window.partitionBy("fset", "obj_id").orderBy(F.col("d2"), F.col("w").desc(), F.col("feat_id"))
    return rows.drop("is_nn").withColumn("is_nn", F.row_number().over(order) == 1)


def skyline_agg(d2: str = "d2", w: str = "w", feat: str = "feat_id") -> Column:
    """The skyline as an aggregate: an array of (d2, w, feat_id), nearest first."""
    rows = F.array_sort(F.collect_list(F.struct(F.col(d2).alias("d2"), (-F.col(w)).alias("minus"), F.col(feat).alias("feat_id"))))

    def step(acc, x):
        last = F.element_at(acc, -1)
        better = (F.size(acc) == 0) | (F.when(F.size(acc) > 0, -x["minus"] > last["w"]).otherwise(True))
        return F.when(better, F.array_append(acc, F.struct(x["d2"].alias("d2"), (-x["minus"]).alias("w"), x["feat_id"].alias("feat_id")))).otherwise(acc)

    return F.reduce(rows, F.array().cast("array<struct<d2:bigint,w:double,feat_id:bigint>>"), step)


def nested(rows: DataFrame) -> DataFrame:
    """(obj_id, sets): the skyline of each object as a map from feature set to its array."""
    one = rows.groupBy("obj_id", "fset").agg(skyline_agg().alias("pairs"))
    return one.groupBy("obj_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("fset", "pairs")))).alias("sets"))


def range_from_steps(array: Column, r2: float) -> Column:
    """The skyline is the step function from radius to range score; its value is the last step within r."""
    return F.try_element_at(F.filter(array, lambda s: s["d2"].cast("double") <= F.lit(float(r2))), F.lit(-1))["w"]

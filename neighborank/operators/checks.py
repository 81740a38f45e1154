"""The guarantees of the pair skyline, as checks that return the rows that break them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import scoring
from ..model import RankQuery


def sufficient(all_pairs: DataFrame, skyline: DataFrame, q: RankQuery) -> DataFrame:
    """Partial scores that differ between all pairs and the skyline: none."""
    def scores(rows: DataFrame) -> DataFrame:
        got = rows.groupBy("obj_id", "fset").agg(F.round(scoring.partial(q), 9).alias("v"))
        return got.where("v is not null")

    a, b = scores(all_pairs), scores(skyline)
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def minimal(skyline: DataFrame) -> DataFrame:
    """Rows that do not raise the step function, so that they could go: none with collapsed ties."""
    outward = Window.partitionBy("fset", "obj_id").orderBy("d2", F.col("w").desc(), "feat_id")
    return skyline.withColumn("__before", F.lag("w").over(outward)).where("w <= __before").drop("__before")


def superset(skyline: DataFrame, placed: DataFrame, region_rows: DataFrame) -> DataFrame:
    """Skyline rows whose feature is missing from its object's region survivors: none."""
    rows = skyline.join(placed.select("obj_id", "region"), "obj_id")
    return rows.join(region_rows.select("fset", "region", "feat_id"), ["fset", "region", "feat_id"], "left_anti")


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Equal as multisets."""
    columns = a.columns
    b = b.select(*columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()

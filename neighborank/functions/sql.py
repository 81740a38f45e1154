"""Functions for SQL users: influence as a SQL function, the skyline as a table function, and aggregates of
one's own as a pandas function. None is on the main path."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType="fset int, obj_id bigint, feat_id bigint, d2 bigint, w double, is_nn boolean")
class SkylineTable:
    """skyline_table(TABLE(pairs) PARTITION BY (fset, obj_id) ORDER BY d2, w DESC, feat_id)."""

    def __init__(self):
        self.best = None

    def eval(self, row) -> Iterator[tuple]:
        if self.best is None or row["w"] > self.best:
            first, self.best = self.best is None, row["w"]
            yield row["fset"], row["obj_id"], row["feat_id"], row["d2"], row["w"], first


def root_mean_square(v: pd.Series) -> float:
    """An example of a monotone aggregate over an object's partial scores."""
    return float((v.astype(float) ** 2).mean() ** 0.5)


def register(spark: SparkSession) -> None:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION influence(d DOUBLE, w DOUBLE, r DOUBLE) RETURNS DOUBLE RETURN w * pow(2.0D, -d / r)")
    spark.udtf.register("skyline_table", SkylineTable)
    spark.udf.register("root_mean_square", pandas_udf(root_mean_square, "double"))


def views(pairs: DataFrame, name: str = "pairs") -> None:
    pairs.createOrReplaceTempView(name)

"""Points from files and rows, with the declared schema and nothing inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..model import FEATURES, OBJECTS, validate_features, validate_objects


def _read(spark: SparkSession, path: str, schema: str, kind: str) -> DataFrame:
    if kind not in ("parquet", "csv", "json"):
        raise ValueError(f"unknown format {kind}")
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def read_objects(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    return validate_objects(_read(spark, path, OBJECTS, kind))


def read_features(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    return validate_features(_read(spark, path, FEATURES, kind))


def objects_of(spark: SparkSession, rows) -> DataFrame:
    return validate_objects(spark.createDataFrame(rows, OBJECTS))


def features_of(spark: SparkSession, rows) -> DataFrame:
    return validate_features(spark.createDataFrame(rows, FEATURES))

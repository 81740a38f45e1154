"""The stored index as a data source, and the counts of what a build examines."""

import pytest
from pyspark.sql import functions as F

from neighborank.model import PAIRS
from neighborank.operators import cost, index, materialize
from neighborank.plans import registry
from neighborank.scratch import path
from neighborank.sources import derive, pairindex

COLUMNS = ["fset", "obj_id", "feat_id", "d2", "d", "w", "is_nn"]


@pytest.fixture(scope="module")
def places(spark, data):
    return derive.objects(spark, data, "customer", "un").cache(), derive.features(spark, data, ("supplier", "part"), "un").cache()


@pytest.fixture(scope="module")
def stored(spark, places):
    pairindex.register(spark)
    return index.write(materialize.build(*places), path(spark, "source-index"))


def rows(df):
    return sorted(map(tuple, df.select(*COLUMNS).collect()))


def test_source_gives_the_rows_of_the_index(spark, stored):
    got = spark.read.format("pairindex").load(stored.path)
    assert got.schema == spark.createDataFrame([], PAIRS).schema
    assert rows(got) == rows(stored.by_object)


@pytest.mark.parametrize("options,kept", [
    ({"fsets": "2"}, "fset = 2"),
    ({"within": 60_000}, "d <= 60000"),
    ({"at_least": 0.19}, "w >= 0.19"),
    ({"fsets": "1,2", "within": 90_000, "at_least": 0.19}, "d <= 90000 and w >= 0.19"),
    ({"fsets": "9"}, "false"),
])
def test_options_choose_rows(spark, stored, options, kept):
    assert rows(spark.read.format("pairindex").options(**options).load(stored.path)) == rows(stored.by_object.where(kept))


def test_options_choose_tiles(stored):
    whole = pairindex.PairIndexReader({"path": stored.path}).partitions()
    some = pairindex.PairIndexReader({"path": stored.path, "at_least": "0.19"}).partitions()
    assert 0 < len(some) < len(whole)


def test_versions_and_refusals(spark, places, stored):
    at = path(spark, "source-versions")
    index.write(stored.by_object.where("fset = 1").select(*COLUMNS), at, max_radius=50_000)
    index.write(stored.by_object.where("fset = 2").select(*COLUMNS), at, max_radius=50_000)
    read = spark.read.format("pairindex")
    assert [r[0] for r in read.load(at).select("fset").distinct().collect()] == [2]
    assert [r[0] for r in spark.read.format("pairindex").option("version", 1).load(at).select("fset").distinct().collect()] == [1]
    with pytest.raises(ValueError, match="within 50000"):
        pairindex.PairIndexReader({"path": at, "within": "60000"}).partitions()
    with pytest.raises(FileNotFoundError):
        pairindex.PairIndexReader({"path": f"{at}-none"}).partitions()


def test_build_work(places, stored):
    objects, features = places
    work = {r["fset"]: r for r in cost.build_work(objects, features).collect()}
    kept = {r["fset"]: r["count"] for r in stored.by_object.groupBy("fset").count().collect()}
    for r in features.groupBy("fset").agg(F.count("*").alias("m")).collect():
        got = work[r["fset"]]
        assert got["all_pairs"] == objects.count() * r["m"]
        assert got["kept"] == kept[r["fset"]]
        assert got["kept"] <= got["tested"] < got["all_pairs"]
        assert got["survivors"] <= got["tested"]


def test_registered_queries(spark, data):
    queries = registry.queries()
    by_index, through_source = (queries[n](spark, data).collect() for n in ("pair_skyline_region", "pairindex_source"))
    assert sorted(map(tuple, by_index)) == sorted(map(tuple, through_source))
    assert {"pairindex_source"} <= set(registry.oracle_sql())
    assert queries["build_work"](spark, data).count() == 2


def test_manifest_is_read_off_the_tiles(spark, stored, monkeypatch):
    seen, made = [], index.manifest_of
    monkeypatch.setattr(index, "manifest_of", lambda df: seen.append(df.inputFiles()) or made(df))
    ix = index.write(stored.by_object.select(*COLUMNS), path(spark, "manifest-index"))
    assert all("/tiles/" in f for f in seen[0]) and ix.manifest == stored.manifest


def test_rows_that_are_together_are_stored_without_a_shuffle_and_a_distance(spark, places, stored):
    pairs = materialize.build(*places).cache()
    ix = index.write(pairs, path(spark, "lean-index"), together=True)
    assert ix.by_object.select(F.input_file_name()).distinct().count() == pairs.select(F.spark_partition_id()).distinct().count()
    for part in ("objects", "tiles"):
        assert "d" not in spark.read.parquet(f"{ix.path}/{part}/version={ix.version}").columns
    assert rows(ix.rows) == rows(ix.by_object) == rows(stored.rows) == rows(spark.read.format("pairindex").load(ix.path))

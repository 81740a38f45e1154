"""Builds that search by tiers: the skyline of all pairs, no pairs as rows, few features looked at."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from neighborank.functions import geo
from neighborank.operators import materialize, plane, regions, tiers
from tests.test_at_size import NESTED, plan_of, spread, tied


def rows(df):
    return sorted(map(tuple, df.select("fset", "obj_id", "feat_id", "d2", "w", "is_nn").collect()))


def same_as_all_pairs(spark, monkeypatch, strategy, grouping="grid", ties="collapse", metric="euclid"):
    monkeypatch.setattr(materialize, "BEST", 50)
    monkeypatch.setattr(materialize, "CELL_OBJECTS", 60)
    for o, t in (spread(spark, 400, 900), tied(spark, 200, 600, 40_000)):
        got = materialize.build(o, t, strategy, grouping, ties, metric=metric)
        plan = plan_of(got)
        assert "MapCoGroups" in plan or "CoGroupedMap" in plan or "FlatMapCoGroupsInPandas" in plan
        assert not any(name in plan for name in NESTED)
        assert rows(got) == rows(plane.pair_skyline(plane.pairs(o, t, geo.Space(metric)), ties))


@pytest.mark.parametrize("ties", ["collapse", "keep"])
def test_objects_search_on_their_own(spark, monkeypatch, ties):
    same_as_all_pairs(spark, monkeypatch, "per_object", ties=ties)


@pytest.mark.parametrize("ties", ["collapse", "keep"])
def test_cells_of_objects_are_searched_in_a_task(spark, monkeypatch, ties):
    same_as_all_pairs(spark, monkeypatch, "region", ties=ties)


@pytest.mark.parametrize("metric", ["manhattan", "chebyshev"])
def test_other_metrics_are_searched_too(spark, monkeypatch, metric):
    same_as_all_pairs(spark, monkeypatch, "region", metric=metric)


def test_quadtree_regions_are_searched_in_a_task(spark, monkeypatch):
    same_as_all_pairs(spark, monkeypatch, "region", "quadtree")


def test_an_object_looks_at_few_features(monkeypatch):
    rng, seen = np.random.default_rng(3), []
    t = pd.DataFrame({"fset": 1, "feat_id": np.arange(200_000), "x": rng.integers(0, 1_000_003, 200_000), "y": rng.integers(0, 1_000_003, 200_000), "w": rng.random(200_000)})
    o = t[["x", "y"]].iloc[:500].assign(obj_id=np.arange(500))
    squared = tiers.squared
    monkeypatch.setattr(tiers, "squared", lambda metric, gx, gy: seen.append(len(gx)) or squared(metric, gx, gy))
    found = tiers.skylines(o, t)
    assert sum(seen) < 500 * 400 and found.groupby("obj_id")["w"].max().eq(t["w"].max()).all()


def test_an_empty_side_gives_no_rows(spark):
    o, t = spread(spark, 20, 30)
    for a, b in ((o.where("obj_id < 0"), t), (o, t.where("feat_id < 0"))):
        for strategy in ("region", "per_object"):
            assert materialize.build(a, b, strategy).count() == 0


def test_functions_travel_by_value():
    from pyspark import cloudpickle

    for f in (tiers.skylines, tiers.by_cell, tiers.by_regions):
        assert cloudpickle.loads(cloudpickle.dumps(f)) is not f


def test_regions_of_a_task_are_searched_at_once(monkeypatch):
    rng = np.random.default_rng(3)
    o = pd.DataFrame({"obj_id": np.arange(300), "x": rng.integers(0, 1000, 300), "y": rng.integers(0, 1000, 300)})
    o["region"] = o["x"] // 100
    t = pd.DataFrame({"fset": 1 + np.arange(500) % 2, "feat_id": np.arange(500), "x": rng.integers(0, 1000, 500), "y": rng.integers(0, 1000, 500), "w": rng.integers(0, 90, 500) / 90})
    want, calls, search = tiers.skylines(o, t), [], tiers.skylines
    monkeypatch.setattr(tiers, "skylines", lambda *a: calls.append(len(a[0])) or search(*a))
    got = tiers.by_regions(o, t)
    assert calls == [300] and got.reset_index(drop=True).equals(want.reset_index(drop=True))


def test_quadtree_repeats_no_cell_for_every_level(spark, monkeypatch):
    monkeypatch.setattr(regions, "TOP_LEVEL", 3)
    o = spark.range(400).select(F.col("id").alias("obj_id"), (F.col("id") * F.col("id") * 2731 % 1_000_003).alias("x"), (F.col("id") * 7919 % 30_011).alias("y"))
    o = o.unionByName(spark.range(400, 440).select(F.col("id").alias("obj_id"), F.lit(5).cast("long").alias("x"), F.lit(999_999).cast("long").alias("y")))
    got = regions.quadtree(o, 16)
    assert "Generate" not in got._jdf.queryExecution().executedPlan().toString()
    cells = {r["obj_id"]: r["c"] for r in o.select("obj_id", geo.PLANE.cell(F.col("x"), F.col("y"), 14).alias("c")).collect()}
    want = {}
    for obj, c in cells.items():
        sizes = ((lv, c >> 2 * (14 - lv)) for lv in range(15))
        lv, cell = next((lv, cell) for lv, cell in sizes if lv == 14 or sum(x >> 2 * (14 - lv) == cell for x in cells.values()) <= 16)
        want[obj] = cell * 16 + lv
    assert {r["obj_id"]: r["region"] for r in got.collect()} == want

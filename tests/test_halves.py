"""Builds that halve the objects of a cell, and the edges of tiles from counts."""

import glob

import numpy as np
import pandas as pd
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from neighborank.operators import halves, index, materialize, plane, tiers
from neighborank.scratch import CLEANUP, brief_shuffles, path
from tests.test_at_size import plan_of, spread

COLUMNS = ["fset", "obj_id", "feat_id", "d2", "w", "is_nn"]


def drawn(seed, objects, features, span, scores):
    rng = np.random.default_rng(seed)
    o = pd.DataFrame({"obj_id": rng.permutation(objects), "x": rng.integers(0, span, objects), "y": rng.integers(0, span, objects)})
    t = pd.DataFrame({"fset": 1 + np.arange(features) % 2, "feat_id": rng.permutation(features), "x": rng.integers(0, span, features), "y": rng.integers(0, span, features), "w": rng.integers(0, scores, features) / scores})
    return o, t


def by_halves(o, t, metric="euclid", twins=False):
    ids, sizes, rows = halves.skylines(*(o[c].to_numpy() for c in ("obj_id", "x", "y")), halves.ranked(t), metric, twins)
    return pd.DataFrame(dict(zip(("fset", "feat_id", "d2", "w", "is_nn"), rows, strict=True)) | {"obj_id": np.repeat(ids, sizes)})[COLUMNS]


def ordered(rows):
    return rows[COLUMNS].sort_values(COLUMNS[:3]).reset_index(drop=True).astype({"fset": "int64"})


@pytest.mark.parametrize("metric", ["euclid", "manhattan", "chebyshev"])
@pytest.mark.parametrize("twins", [False, True])
def test_halved_objects_find_what_the_tiers_find(metric, twins):
    for given in ((1, 700, 3000, 1_000_003, 900), (2, 300, 2000, 60, 3), (3, 400, 50, 1, 7)):
        o, t = drawn(*given)
        got, want = (ordered(r) for r in (by_halves(o, t, metric, twins), tiers.skylines(o, t, metric, twins)))
        assert got[COLUMNS[: 5 + (not twins)]].equals(want[COLUMNS[: 5 + (not twins)]])


def test_the_nearest_feature_of_each_object():
    o, t = drawn(4, 500, 2000, 1_000_003, 9)
    x, y, fx, fy = (c.to_numpy() for c in (o["x"], o["y"], t["x"], t["y"]))
    want = (np.subtract.outer(x, fx) ** 2 + np.subtract.outer(y, fy) ** 2).min(axis=1)
    assert (halves.nearest(x, y, fx, fy, "euclid") == want).all()


def test_objects_that_lie_together_look_at_few_features(monkeypatch):
    o, t = drawn(5, 2000, 200_000, 1_000_003, 1000)
    o[["x", "y"]] //= 50
    seen, squared = [], tiers.squared
    monkeypatch.setattr(tiers, "squared", lambda metric, gx, gy: seen.append(np.size(gx)) or squared(metric, gx, gy))
    by_halves(o, t)
    assert sum(seen) < 2000 * 2 * 400


def test_an_index_is_written_from_objects_in_order_without_a_sort_of_their_pairs(spark):
    o, t = spread(spark, 400, 900)
    pairs = materialize.build(o, t)
    plan = plan_of(pairs)
    assert plan.index("Generate") < plan.index("Sort") < plan.index("FlatMapCoGroupsInArrow")
    ix = index.write(pairs, path(spark, "ordered-index"), together=True, ordered=True)
    some = glob.glob(f"{ix.path.removeprefix('file://')}/objects/version=1/*.parquet")
    for file in some:
        rows = pq.read_table(file, partitioning=None).to_pandas()
        assert rows.equals(rows.sort_values(["obj_id", "fset", "d2"], kind="stable"))
    want = plane.pair_skyline(plane.pairs(o, t), "collapse")
    assert some and sorted(ix.rows.select(COLUMNS).collect()) == sorted(want.select(COLUMNS).collect())


def test_edges_cut_crowded_and_tied_values_into_like_parts(spark):
    v = F.col("id").cast("double")
    crowded = spark.range(20_000).select(F.lit(1).cast("long").alias("s"), F.when(F.col("id") < 19_000, v * 1e-12).otherwise(v).alias("v"))
    tied = spark.range(9_000).select(F.lit(2).cast("long").alias("s"), (F.col("id") % 3).cast("double").alias("v"))
    edges = index.cuts(crowded.unionByName(tied), "s", "v", {1: 8, 2: 8}, {1: (0.0, 19_999.0), 2: (0.0, 2.0)})
    sizes = np.bincount(np.searchsorted(edges[1], np.where(np.arange(20_000) < 19_000, np.arange(20_000) * 1e-12, np.arange(20_000)), "left"))
    assert len(edges[1]) == 7 and sizes.max() < 1.3 * 2500 and sizes.min() > 0.7 * 2500
    assert edges[2] == [0.0, 1.0]


def test_tiles_are_dealt_in_portions(spark, monkeypatch):
    o, t = spread(spark, 400, 900)
    pairs = materialize.build(o, t)
    whole = index.write(pairs, path(spark, "whole-index"), together=True, ordered=True)
    turns, write_tiles = [], index._write_tiles
    monkeypatch.setattr(index, "_write_tiles", lambda *a: turns.append(a[0].count()) or write_tiles(*a))
    monkeypatch.setattr(index, "PORTION", 1)
    parted = index.write(pairs, path(spark, "parted-index"), together=True, ordered=True)
    assert 2 <= len(turns) <= 8 and max(turns) < 0.6 * sum(turns)
    assert parted.manifest == whole.manifest
    assert sorted(parted.rows.collect()) == sorted(whole.rows.collect())


def test_a_shuffle_goes_when_its_action_ends(spark):
    before = spark.conf.get(CLEANUP, "false")
    with brief_shuffles(spark):
        assert spark.conf.get(CLEANUP) == "true"
        assert spark.range(1000).groupBy(F.col("id") % 7).count().count() == 7
    assert spark.conf.get(CLEANUP) == before

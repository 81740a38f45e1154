"""Plans and results that keep their size on large tables."""

import threading

import pytest
from pyspark.sql import functions as F

from neighborank.functions import geo, scoring
from neighborank.model import RankQuery
from neighborank.operators import allpairs, baselines, counting, groups, materialize, plane, query
from neighborank.plans import grids, registry

NESTED = ("CartesianProduct", "BroadcastNestedLoopJoin")


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def tied(spark, n, m, step=1, shift=0):
    """Objects and two sets of features with many equal places, distances and scores."""
    o = spark.range(n).select(F.col("id").alias("obj_id"), (F.col("id") * 7919 % 23 * step + shift).alias("x"), (F.col("id") * 104729 % 19 * step).alias("y"))
    t = spark.range(m).select(
        F.when(F.col("id") % 9 == 0, 1).otherwise(2).alias("fset"), F.col("id").alias("feat_id"), (F.col("id") * 6007 % 23 * step + shift).alias("x"),
        (F.col("id") * 15013 % 19 * step).alias("y"), (F.col("id") * 31 % 12 / 11.0).alias("w"),
    )
    return o, t


def plain(objects, features, q):
    """The definition over pairs as rows."""
    partials = plane.pairs(objects, features).groupBy("obj_id", "fset").agg(scoring.partial(q).alias("v"))
    return scoring.top(scoring.with_zeros(scoring.total_scores(partials, q), objects, q), q.k)


def answers(df):
    return [(r["rank"], r["obj_id"], round(r["score"], 9)) for r in df.orderBy("rank").collect()]


def dense_blocks(spark, cond):
    for step, shift in ((1, 0), (1 << 22, -5)):
        o, t = tied(spark, 700, 2500, step, shift)
        q = RankQuery(k=50, cond=cond, r=3 * step)
        got = scoring.brute_force(o, t, q)
        assert not any(name in plan_of(got) for name in NESTED)
        assert answers(got) == answers(plain(o, t, q))


def test_brute_force_inf_makes_no_pair_rows(spark):
    dense_blocks(spark, "inf")


def test_brute_force_nn_makes_no_pair_rows(spark):
    dense_blocks(spark, "nn")


def test_brute_force_range_makes_no_pair_rows(spark):
    dense_blocks(spark, "rng")


def test_range_blocks_end_a_row_at_its_first_hit(spark, monkeypatch):
    o, t = (df.toPandas() for df in tied(spark, 64, 30_000))
    seen, d2 = [], allpairs.Tiles.d2
    monkeypatch.setattr(allpairs.Tiles, "d2", lambda self, left, at: seen.append(len(left)) or d2(self, left, at))
    found = allpairs.block(o, t, "rng", {1: 50.0, 2: 50.0})
    assert len(found) == 128 and len(seen) == 2


@pytest.mark.parametrize("ties", ["collapse", "keep"])
def test_exhaustive_skyline_makes_no_pair_rows(spark, ties, monkeypatch):
    monkeypatch.setattr(allpairs, "BLOCK_FEATURES", 900)
    o, t = tied(spark, 300, 2500)
    got = materialize.exhaustive(o, t, ties)
    assert not any(name in plan_of(got) for name in NESTED)
    want = plane.pair_skyline(plane.pairs(o, t, geo.PLANE), ties)
    assert sorted(map(tuple, got.select(*want.columns).collect())) == sorted(map(tuple, want.collect()))


def spread(spark, n=3000, m=4000):
    """Objects and features over the whole default space, some in one dense spot."""
    def axis(a, b):
        return F.when(F.col("id") % 3 == 0, F.col("id") * a % 3001 + 400_000).otherwise(F.col("id") * F.col("id") * b % 1_000_003)

    o = spark.range(n).select(F.col("id").alias("obj_id"), axis(7919, 15_485).alias("x"), axis(104_729, 611_953).alias("y"))
    t = spark.range(m).select(F.when(F.col("id") % 9 == 0, 1).otherwise(2).alias("fset"), F.col("id").alias("feat_id"), axis(6007, 350_377).alias("x"), axis(15_013, 86_028).alias("y"), (F.col("id") * 31 % 997 / 996.0).alias("w"))
    return o, t


def grouped(spark, monkeypatch, method, cond, radii=(40_000, 150_000)):
    def never(*_, **__):
        raise AssertionError("objects paired with all features around them")

    monkeypatch.setattr(materialize, "ring_pairs", never)
    for o, t in (spread(spark), tied(spark, 500, 2000)):
        for r in radii[: 1 if cond == "nn" else None]:
            q = RankQuery(k=40, cond=cond, r=r)
            assert answers(baselines.run(method, o, t, q)) == answers(plain(o, t, q))


def test_grouped_probe_range_pairs_what_counts_for_a_group(spark, monkeypatch):
    grouped(spark, monkeypatch, "grouped_probe", "rng")


def test_grouped_probe_inf_pairs_what_counts_for_a_group(spark, monkeypatch):
    grouped(spark, monkeypatch, "grouped_probe", "inf")


def test_grouped_probe_nn_pairs_what_counts_for_a_group(spark, monkeypatch):
    grouped(spark, monkeypatch, "grouped_probe", "nn")


def test_object_bound_nn_pairs_what_counts_for_a_group(spark, monkeypatch):
    grouped(spark, monkeypatch, "object_bound", "nn")


def test_object_bound_range_pairs_what_counts_for_a_group(spark, monkeypatch):
    grouped(spark, monkeypatch, "object_bound", "rng")


@pytest.mark.parametrize("r", [0, 7.5, 25_000, 100_000])
def test_counts_form_no_pairs(spark, monkeypatch, r):
    for o, t in (spread(spark, 800, 900), tied(spark, 300, 400)):
        near = baselines.near_pairs(o, t, r).groupBy("fset").count()
        want = {x["fset"]: x["count"] for x in near.collect()}
        got = counting.pairs_within(o, t, [r])
        assert "SortMergeJoin" not in plan_of(got) and not any(name in plan_of(got) for name in NESTED)
        assert {x["fset"]: x["n_pairs"] for x in got.collect()} == want


def test_several_radii_are_counted_in_one_pass(spark):
    o, t = spread(spark, 800, 900)
    both = {(x["fset"], x["i"]): x["n_pairs"] for x in counting.pairs_within(o, t, (25_000, 100_000)).collect()}
    for i, r in enumerate((25_000, 100_000)):
        one = {x["fset"]: x["n_pairs"] for x in counting.pairs_within(o, t, [r]).collect()}
        assert one == {f: n for (f, j), n in both.items() if j == i}


def test_feature_combo_range_pairs_what_counts_for_a_group(spark, monkeypatch):
    grouped(spark, monkeypatch, "feature_combo", "rng", radii=(150_000,))


@pytest.mark.parametrize("kind", ["rng", "nn", "inf"])
def test_all_pairs_write_no_feature_for_each_group_of_objects(spark, kind, monkeypatch):
    o, t = tied(spark, 700, 2500)
    got = allpairs.reduced(o, t, kind, {1: 3.0, 2: 3.0})
    assert "FlatMapCoGroups" not in plan_of(got) and plan_of(got).count("Exchange") == 1  # the objects
    monkeypatch.setattr(allpairs, "BLOCK_FEATURES", 900)
    assert "FlatMapCoGroups" not in plan_of(allpairs.reduced(o, t, kind, {1: 3.0, 2: 3.0}))


def test_exhaustive_skyline_of_one_block_is_done_where_it_is_found(spark):
    o, t = tied(spark, 300, 2500)
    got = materialize.exhaustive(o, t)
    assert "Window" not in plan_of(got) and plan_of(got).count("Exchange") == 1
    want = plane.pair_skyline(plane.pairs(o, t, geo.PLANE))
    assert sorted(map(tuple, got.select(*want.columns).collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("cond", ["rng", "nn", "inf"])
def test_groups_meet_the_other_features_where_the_best_do_not_settle(spark, monkeypatch, cond):
    monkeypatch.setattr(groups, "BEST", 40)
    monkeypatch.setattr(groups, "CELL_OBJECTS", 100)
    for (o, t), r in ((spread(spark, 900, 1500), 20_000), (tied(spark, 300, 900, 1 << 22, -5), 1 << 22)):
        q = RankQuery(k=60, cond=cond, r=r, agg="min")
        assert answers(baselines.run("grouped_probe", o, t, q)) == answers(plain(o, t, q))


@pytest.mark.parametrize(("metric", "cond"), [("manhattan", "inf"), ("chebyshev", "nn"), ("manhattan", "rng")])
def test_groups_look_as_far_as_the_metric_asks(spark, monkeypatch, metric, cond):
    monkeypatch.setattr(groups, "BEST", 40)
    o, t = spread(spark, 500, 900)
    q = RankQuery(k=60, cond=cond, r=30_000, metric=metric)
    assert answers(baselines.run("grouped_probe", o, t, q)) == answers(scoring.brute_force(o, t, q))


def test_groups_form_no_pairs_as_rows(spark):
    o, t = spread(spark)
    q = RankQuery(r=40_000)
    plan = plan_of(groups.partial_scores(o, t, q, geo.PLANE))
    assert "Join" not in plan and "CartesianProduct" not in plan and "Aggregate" not in plan


@pytest.mark.parametrize("name", ["aggregates", "radius_range"])
def test_grid_answers_do_not_wait_for_each_other(spark, data, monkeypatch, name):
    both = threading.Barrier(2, timeout=30)

    def fake(*_, **__):
        both.wait()
        return spark.createDataFrame([(1, 7, 0.5)], "rank int, obj_id bigint, score double")

    monkeypatch.setattr(query, "run", fake)
    monkeypatch.setattr(baselines, "run", fake)
    got = registry.grid(name)(spark, data).collect()
    want = [(label, method) for label, _, _, methods in grids.points(name) for method in methods]
    assert [(r["point"], r["method"]) for r in got] == want


@pytest.mark.parametrize("method", ["brute_force", "object_bound", "feature_combo"])
def test_answers_that_all_score_look_for_no_zeros(spark, monkeypatch, method):
    o, t = tied(spark, 300, 900)
    q = RankQuery(k=20, r=3)
    want = answers(plain(o, t, q))

    def never(*_, **__):
        raise AssertionError("scores evaluated again")

    monkeypatch.setattr(scoring, "with_zeros", never)
    assert answers(baselines.run(method, o, t, q)) == want


def test_answers_are_filled_with_zeros_where_fewer_score(spark):
    o, t = tied(spark, 300, 900)
    for agg, t in (("sum", t.where("feat_id < 3")), ("min", t.where("fset = 1"))):
        q = RankQuery(k=280, r=1, agg=agg)
        assert answers(scoring.brute_force(o, t, q)) == answers(plain(o, t, q))

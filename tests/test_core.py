"""Worked examples, guarantees, stop rules, ties and agreement of all methods."""

import math
import random

import pytest
from pyspark.sql import functions as F

from neighborank.functions import scoring
from neighborank.functions import sql as sql_functions
from neighborank.model import NotSupported, RankQuery, normalize_scores
from neighborank.operators import baselines, checks, cost, index, maintain, materialize, plane, query, regions
from neighborank.plans import registry
from neighborank.scratch import path
from neighborank.sources import derive, points
from neighborank.streaming import rescoring

PAIRS = "fset int, obj_id bigint, feat_id bigint, d2 bigint, d double, w double"


def pair_frame(spark, rows):
    return spark.createDataFrame([(f, o, t, int(round(d * d * 100)), d, w) for f, o, t, d, w in rows], PAIRS)


@pytest.fixture(scope="module")
def example(spark):
    """One object with four features of one set and three of another, at the distances of the worked example."""
    one = [(1.4, 0.2), (2.2, 0.7), (4.2, 0.4), (4.5, 0.9)]
    two = [(2.2, 0.8), (4.2, 0.6), (4.5, 0.2)]
    rows = [(f, 1, i, d, w) for f, s in ((1, one), (2, two)) for i, (d, w) in enumerate(s)]
    return pair_frame(spark, rows).cache()


@pytest.mark.parametrize("cond,r,expected", [("rng", 30, 1.5), ("nn", 1, 1.0), ("inf", 1.7, 0.6117)])
def test_worked_scores(example, cond, r, expected):
    q = RankQuery(cond=cond, r=r, k=1)
    got = scoring.total_scores(example.groupBy("obj_id", "fset").agg(scoring.partial(q).alias("v")), q).first()["score"]
    assert got == pytest.approx(expected, abs=6e-3)


def test_skyline_of_example(example):
    got = {(r["fset"], r["d"], r["w"]) for r in plane.pair_skyline(example).collect()}
    assert got == {(1, 1.4, 0.2), (1, 2.2, 0.7), (1, 4.5, 0.9), (2, 2.2, 0.8)}


def test_merge_trace_of_the_three_object_city():
    """Two pulls leave the bound at 1.7 and so does the third; the fourth settles object 2 with 1.2."""
    trace = query.Trace(detailed=True)
    streams = {1: iter([(3, 0, 0.8), (2, 1, 0.6)]), 2: iter([(1, 2, 0.9), (2, 3, 0.6)])}
    first = next(query.merge_rows(streams, RankQuery(k=1, r=2), trace))
    assert first == (2, pytest.approx(1.2))
    bounds = {h["pulls"]: h["bound"] for h in trace.history}
    assert bounds[2] == pytest.approx(1.7) and bounds[3] == pytest.approx(1.7)


def test_unseen_objects_bound_the_leader():
    """A lone candidate must not be reported while an unseen object may beat it."""
    streams = {1: iter([(1, 0, 0.5), (2, 1, 0.4)]), 2: iter([(2, 2, 0.9)])}
    assert [o for o, _ in query.merge_rows(streams, RankQuery(k=2))] == [2, 1]


def test_reported_objects_do_not_return():
    streams = {1: iter([(1, 0, 0.9), (1, 5, 0.8), (2, 1, 0.1)])}
    assert [o for o, _ in query.merge_rows(streams, RankQuery(k=2, fsets=(1,)))] == [1, 2]
    assert query.single_set(iter([(1, 0, 0.9), (1, 5, 0.8), (2, 1, 0.1)]), 2) == [(1, 0.9), (2, 0.1)]


def random_points(spark, seed, n=25, m=40, sets=(1, 2), grid=12):
    """Few places and few scores, so that everything ties."""
    rng = random.Random(seed)
    step = 60_000
    o = points.objects_of(spark, [(i, rng.randrange(grid) * step, rng.randrange(grid) * step) for i in range(n)])
    f = points.features_of(spark, [(s, i, rng.randrange(grid) * step, rng.randrange(grid) * step, rng.randrange(5) / 4) for s in sets for i in range(m)])
    return o.cache(), f.cache()


@pytest.fixture(scope="module")
def tied(spark):
    return random_points(spark, 1)


@pytest.mark.parametrize("ties", ["keep", "collapse"])
def test_skyline_is_sufficient_and_minimal(tied, ties):
    o, f = tied
    rows = plane.pairs(o, f).cache()
    sky = plane.pair_skyline(rows, ties).cache()
    for cond in ("rng", "nn", "inf"):
        assert checks.sufficient(rows, sky, RankQuery(cond=cond, r=150_000)).isEmpty()
    if ties == "collapse":
        assert checks.minimal(sky).isEmpty()
    else:
        assert checks.same_rows(sky.drop("is_nn"), plane.pair_skyline_naive(rows))


def test_twins(spark):
    rows = pair_frame(spark, [(1, 1, 1, 2.0, 0.5), (1, 1, 2, 2.0, 0.5)])
    assert plane.pair_skyline(rows, "keep").count() == 2
    assert [r["feat_id"] for r in plane.pair_skyline(rows).collect()] == [1]


def test_nested_skyline_and_step_function(tied):
    o, f = tied
    rows = plane.pairs(o, f)
    nested = plane.nested(rows)
    got = {r["obj_id"]: r["v"] for r in nested.select("obj_id", plane.range_from_steps(F.col("sets")[1], 150_000**2).alias("v")).collect()}
    want = {r["obj_id"]: r["v"] for r in rows.where("fset = 1").groupBy("obj_id").agg(F.max(F.when(F.col("d2") <= 150_000**2, F.col("w"))).alias("v")).collect()}
    assert got == want


@pytest.mark.parametrize("strategy,grouping", [("per_object", "grid"), ("region", "grid"), ("region", "quadtree"), ("region", "strtile"), ("region", "kmeans")])
def test_builds_agree(tied, strategy, grouping):
    o, f = tied
    want = materialize.build(o, f, "exhaustive")
    assert checks.same_rows(want, materialize.build(o, f, strategy, grouping, target=6))


def test_region_survivors_cover_skylines(tied):
    o, f = tied
    placed = regions.assign(o, "grid", level=2)
    assert checks.superset(materialize.build(o, f, "exhaustive"), placed, regions.hierarchy(o, f, 2)).isEmpty()


def answers(df):
    return [(r["rank"], r["obj_id"], round(r["score"], 9)) for r in df.orderBy("rank").collect()]


@pytest.fixture(scope="module")
def stored(spark, tied):
    o, f = tied
    return index.write(materialize.build(o, f, "exhaustive"), path(spark, "test-index"))


@pytest.mark.parametrize("cond", ["rng", "inf", "nn"])
@pytest.mark.parametrize("agg", ["sum", "min"])
def test_methods_agree(tied, stored, cond, agg):
    o, f = tied
    q = RankQuery(k=7, cond=cond, r=130_000, agg=agg)
    want = answers(scoring.brute_force(o, f, q))
    assert answers(query.scan_index(stored, q, o)) == want
    assert answers(query.ranked_merge(stored, q, o, first_wave=2, few=3)) == want
    assert answers(query.ranked_merge_exact(stored, q, o)) == want


@pytest.mark.parametrize("name", list(baselines.METHODS))
def test_baselines_agree_or_refuse(tied, name):
    o, f = tied
    for cond in ("rng", "nn", "inf"):
        q = RankQuery(k=6, cond=cond, r=130_000)
        if cond in baselines.SUPPORT[name]:
            assert answers(baselines.run(name, o, f, q)) == answers(scoring.brute_force(o, f, q))
        else:
            with pytest.raises(NotSupported):
                baselines.run(name, o, f, q)


def test_zero_fill_and_empty_sets(spark, stored, tied):
    o, f = tied
    q = RankQuery(k=30, r=0)
    assert answers(query.scan_index(stored, q, o)) == answers(scoring.brute_force(o, f, q))
    none = f.limit(0)
    assert answers(scoring.brute_force(o, none, RankQuery(k=2))) == [(1, 0, 0.0), (2, 1, 0.0)]
    assert answers(scoring.brute_force(o.limit(0), f, RankQuery(k=2))) == []


def test_batch_equals_single_queries(spark, stored, tied):
    o, f = tied
    asked = [RankQuery(k=30, r=0), RankQuery(k=30, r=60_000, agg="min"), RankQuery(k=4, r=100_000, agg="wsum", weights={1: 2.0, 2: 0.5}), RankQuery(k=3, cond="nn", r=1, agg="max"), RankQuery(k=30, r=0, agg="wsum")]
    rows = [(i, q.k, q.cond, q.r, list(q.fsets), q.agg, dict(q.weights)) for i, q in enumerate(asked)]
    queries = spark.createDataFrame(rows, "query_id int, k int, cond string, r bigint, fsets array<int>, agg string, weights map<int,double>")
    got = query.batch(stored, queries, o).cache()
    for i, q in enumerate(asked):
        assert answers(got.where(F.col("query_id") == i)) == answers(query.scan_index(stored, q, o)) == answers(scoring.brute_force(o, f, q))
    with pytest.raises(ValueError, match="weights"):
        query.batch(stored, queries.drop("weights"), o)
    with pytest.raises(ValueError, match="aggregate"):
        query.batch(stored, queries.withColumn("agg", F.lit("median")), o)


def test_capped_index_refuses_larger_radii(spark, tied):
    o, f = tied
    ix = index.write(materialize.build(o, f, "exhaustive", max_radius=100_000), path(spark, "capped"), max_radius=100_000)
    assert answers(query.scan_index(ix, RankQuery(k=3, r=90_000), o)) == answers(scoring.brute_force(o, f, RankQuery(k=3, r=90_000)))
    with pytest.raises(ValueError, match="within"):
        query.scan_index(ix, RankQuery(r=200_000), o)


def test_inputs_are_refused(spark):
    with pytest.raises(ValueError):
        RankQuery(k=0)
    with pytest.raises(ValueError):
        RankQuery(cond="inf", r=0)
    with pytest.raises(ValueError):
        RankQuery(custom=lambda d, w: w)
    with pytest.raises(Exception, match="not in"):
        points.features_of(spark, [(1, 1, 0, 0, 1.5)]).collect()
    assert normalize_scores(spark.createDataFrame([(1, 1, 0, 0, 5.0)], "fset int, feat_id bigint, x bigint, y bigint, w double"), 0, 10).first()["w"] == 0.5


def rebuilt(o, f):
    return materialize.build(o, f, "exhaustive")


@pytest.mark.parametrize("seed", [3, 4])
def test_maintenance_equals_rebuild(spark, seed):
    o, f = random_points(spark, seed, n=12, m=14, grid=6)
    pairs = rebuilt(o, f).cache()
    rng = random.Random(seed)
    changes = spark.createDataFrame([(s, i, rng.randrange(5) / 4) for s in (1, 2) for i in rng.sample(range(14), 4)], "fset int, feat_id bigint, w double")
    assert checks.same_rows(maintain.rescore(pairs, o, f, changes), rebuilt(o, maintain.rescored(f, changes)))
    up = f.where("feat_id % 3 = 0").select("fset", "feat_id", F.least(F.lit(1.0), F.col("w") + 0.25).alias("w"))
    assert checks.same_rows(maintain.rescore(pairs, o, f, up), rebuilt(o, maintain.rescored(f, up)))
    gone = f.where("feat_id % 5 = 1")
    left = f.where("feat_id % 5 <> 1")
    assert checks.same_rows(maintain.drop_features(pairs, o, f, gone), rebuilt(o, left))
    for nn in ("reverse", "flags"):
        got = maintain.add_features(rebuilt(o, left), o, left, gone, nn=nn)
        assert checks.same_rows(got, pairs)


def test_rescore_stream_keeps_batches_and_hidden_scores(spark, tmp_path):
    o = points.objects_of(spark, [(1, 0, 0), (2, 1000, 0)])
    f = points.features_of(spark, [(1, 1, 10, 0, 0.5), (1, 2, 20, 0, 0.9), (1, 3, 30, 0, 0.3)])
    at, source, mark = path(spark, "rescored"), str(tmp_path / "updates"), str(tmp_path / "mark")
    for _ in range(4):  # other writers' versions come first
        index.write(rebuilt(o, f), at)
    schema, now = "fset int, feat_id bigint, w double, ts timestamp", f

    def arrive(rows):
        nonlocal now
        df = spark.createDataFrame(rows, schema.replace("timestamp", "string")).withColumn("ts", F.to_timestamp("ts"))
        df.coalesce(1).write.mode("append").parquet(source)
        now = maintain.rescored(now, df).cache()
        rescoring.rescore_stream(rescoring.source(spark, source, df.schema), at, o, f, mark).awaitTermination()
        assert checks.same_rows(index.open_index(spark, at).rows.select(*maintain.PAIR_COLUMNS), rebuilt(o, now))

    arrive([(1, 2, 0.1, "2020-01-01 00:00:00")])  # object 1 holds it no more
    arrive([(1, 3, 0.05, "2020-01-01 00:01:00")])
    index.write(index.open_index(spark, at).rows.select(*maintain.PAIR_COLUMNS), at)
    arrive([(1, 1, 0.01, "2020-01-01 00:02:00")])  # 2 comes back with its new score
    assert len(index.stream_state(spark, at)["applied"]) == 1
    assert index.latest(spark, at) == 8


def test_zero_scored_neighbour_returns_after_delete(spark):
    o = points.objects_of(spark, [(1, 0, 0)])
    f = points.features_of(spark, [(1, 1, 10, 0, 0.0), (1, 2, 20, 0, 0.0), (1, 3, 30, 0, 0.5)])
    got = maintain.drop_features(rebuilt(o, f), o, f, f.where("feat_id = 1"))
    assert [(r["feat_id"], r["is_nn"]) for r in got.orderBy("d2").collect()] == [(2, True), (3, False)]


def test_estimates():
    assert cost.pairs_estimate(10, 10, 0.1) / 100 == pytest.approx(0.248, abs=1e-3)
    assert cost.pairs_unit_square(10, 10, 0.1) / 100 == pytest.approx(0.0288, abs=1e-4)
    assert cost.expected_skyline(100) == pytest.approx(5.19, abs=0.01)
    assert cost.q_error(2, 1) == 2 and math.isinf(cost.q_error(0, 1))


def test_golden_numbers(spark, data):
    o, f = derive.objects(spark, data), derive.features(spark, data)
    assert [tuple(r) for r in o.where("obj_id < 3").select("x", "y").orderBy("obj_id").collect()] == [(986862, 96620), (695765, 199679), (652418, 760308)]
    sizes = {r["fset"]: r["count"] for r in materialize.build(o, f).groupBy("fset").count().collect()}
    assert sizes == {1: 430, 2: 844}


def test_flagship_plan_and_answer(spark, data):
    got = registry.queries()["range_topk"](spark, data)
    assert [(r["obj_id"], r["score"]) for r in got.orderBy("rank").collect()][:3] == [(2, 0.830563), (139, 0.830563), (95, 0.780563)]
    plan = got._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "PythonUDF" not in plan and "PushedFilters: [IsNotNull(d2), LessThanOrEqual(d2" in plan


def test_sql_functions(spark, tied):
    o, f = tied
    sql_functions.register(spark)
    rows = plane.pairs(o, f)
    sql_functions.views(rows, "pairs_view")
    assert spark.sql("SELECT influence(10.0D, 0.8D, 10.0D) AS v").first()["v"] == pytest.approx(0.4)
    got = spark.sql("SELECT * FROM skyline_table(TABLE(pairs_view) PARTITION BY (fset, obj_id) ORDER BY (d2, w DESC, feat_id))")
    want = plane.pair_skyline(rows).select("fset", "obj_id", "feat_id", "d2", "w", "is_nn")
    assert checks.same_rows(want, got)

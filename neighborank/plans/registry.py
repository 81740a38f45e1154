"""Queries over the given tables for every method, and the same by definition in SQL."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import geo, scoring
from ..model import RankQuery
from ..operators import access, baselines, cost, counting, index, maintain, materialize, plane, query, regions
from ..scratch import brief_shuffles, cut, path
from ..sources import derive, pairindex
from ..streaming import rescoring
from . import definition as sql
from . import grids

EVENT_SETS = (3, 4, 5, 6, 7)
Q = RankQuery()
_built: dict[tuple, index.PairIndex] = {}


def places(spark, d, sets=("supplier", "part"), mode="un", table="customer"):
    return derive.objects(spark, d, table, mode), derive.features(spark, d, sets, mode)


def indexed(spark: SparkSession, d: str, sets=("supplier", "part"), mode: str = "un", table: str = "customer", every: int = 1, metric: str = "euclid") -> index.PairIndex:
    """The pair index of these tables, built once a session."""
    key = (spark.sparkContext.applicationId, d, tuple(sets), mode, table, every, metric)
    if key not in _built:
        o, f = derive.objects(spark, d, table, mode), derive.features(spark, d, sets, mode, every=every)
        _built[key] = index.write(materialize.build(o, f, metric=metric), path(spark, "pair-index"), metric=metric, together=True, ordered=True)
    return _built[key]


def answer(df: DataFrame) -> DataFrame:
    return df.select(F.col("rank").cast("long").alias("rank"), "obj_id", F.round("score", 6).alias("score"))


def pair_rows(df: DataFrame) -> DataFrame:
    return df.select("fset", "obj_id", "feat_id", "d2", F.round("w", 6).alias("w"), "is_nn")


def by_scan(q: RankQuery, sets=("supplier", "part"), mode="un") -> Callable:
    return lambda spark, d: answer(query.scan_index(indexed(spark, d, sets, mode), q, derive.objects(spark, d, "customer", mode)))


def by_metric(q: RankQuery) -> Callable:
    return lambda spark, d: answer(query.ranked_merge(indexed(spark, d, metric=q.metric), q, derive.objects(spark, d)))


def by_merge(q: RankQuery, **options) -> Callable:
    return lambda spark, d: answer(query.ranked_merge(indexed(spark, d), q, derive.objects(spark, d), **options))


def by_baseline(name: str, q: RankQuery) -> Callable:
    return lambda spark, d: answer(baselines.run(name, *places(spark, d), q))


def points(mode: str) -> Callable:
    def run(spark, d):
        o, f = places(spark, d, ("embeddings",), "rl", "embeddings") if mode == "rl" else places(spark, d, mode=mode)
        return o.select(F.lit(0).alias("fset"), F.col("obj_id").alias("id"), "x", "y", F.lit(0.0).alias("w")).unionByName(f.select("fset", F.col("feat_id").alias("id"), "x", "y", F.round("w", 6).alias("w")))

    return run


def built(strategy: str, **options) -> Callable:
    return lambda spark, d: pair_rows(materialize.build(*places(spark, d), strategy, **options))


def batch(spark, d):
    rows = [(1, 5, "rng", 100_000, [1, 2], "sum"), (2, 5, "nn", 1, [1, 2], "sum"), (3, 5, "inf", 100_000, [2], "sum"), (4, 5, "rng", 50_000, [1, 2], "max")]
    queries = spark.createDataFrame(rows, "query_id int, k int, cond string, r bigint, fsets array<int>, agg string")
    return query.batch(indexed(spark, d), queries, derive.objects(spark, d)).select("query_id", F.col("rank").cast("long").alias("rank"), "obj_id", F.round("score", 6).alias("score"))


def skyline_size(spark, d):
    return cost.index_size(indexed(spark, d).rows).select("fset", "objects", "rows", F.round("mean_rows", 6).alias("mean_rows"))


def pairs_in_range(spark, d):
    o, f = places(spark, d)
    return counting.pairs_within(o, f, [100_000]).select("fset", "n_pairs")


def pairs_estimate(spark, d):
    """Pairs within a radius: as stated, by the law of the unit square, counted, and the q-errors of both."""
    o, f = places(spark, d)
    n = o.count()
    sizes = {r["fset"]: r["count"] for r in f.groupBy("fset").count().collect()}
    rows, radii = [], (25_000, 100_000)
    counted = counting.pairs_within(o, f, radii).collect()
    for i, r in enumerate(radii):
        actual = {x["fset"]: x["n_pairs"] for x in counted if x["i"] == i}
        for fset, m in sizes.items():
            stated, law, got = cost.pairs_estimate(n, m, r / 1e6), cost.pairs_unit_square(n, m, r / 1e6), actual.get(fset, 0)
            rows.append((fset, r, round(stated, 3), round(law, 3), got, round(cost.q_error(stated, got), 6), round(cost.q_error(law, got), 6)))
    return spark.createDataFrame(rows, "fset int, r bigint, stated double, unit_square double, actual bigint, q_stated double, q_unit_square double")


def merge_cost(spark, d):
    """Whether the merges pull fewer rows and read fewer pages than a scan of what is eligible, all reads counted."""
    ix, o, rows = indexed(spark, d), derive.objects(spark, d), []
    for cond in ("rng", "inf", "nn"):
        q = Q.but(cond=cond)
        chosen = [t for f in q.fsets for t in access.tiles(ix, q, f)]
        eligible = access.eligible(ix, q, chosen).count()
        one, two = query.Trace(), query.Trace()
        query.ranked_merge_exact(ix, q, o, trace=one)
        query.ranked_merge(ix, q, o, trace=two)
        rows.append((cond, eligible, one.pulls < eligible, two.pages < sum(t.pages for t in chosen)))
    return spark.createDataFrame(rows, "cond string, eligible bigint, fewer_pulls boolean, fewer_pages boolean")


def access_bound(spark, d):
    """Pairs that sorted access takes, against those within the radius and their stated estimate."""
    o, f = places(spark, d)
    ix, n, m, rows, radii = indexed(spark, d), o.count(), f.count(), [], (50_000, 100_000)
    counted = counting.pairs_within(o, f, radii).collect()
    for i, r in enumerate(radii):
        trace = query.Trace()
        query.ranked_merge_exact(ix, Q.but(r=r), o, trace=trace)
        near = sum(x["n_pairs"] for x in counted if x["i"] == i)
        rows.append((r, near, trace.pulls <= near, trace.pulls <= cost.pairs_estimate(n, m, r / 1e6)))
    return spark.createDataFrame(rows, "r bigint, in_range bigint, within_range boolean, within_estimate boolean")


def _swap(p, o, f):
    """Two neighbours in the score order of the first set."""
    order = Window.partitionBy("fset").orderBy("w", "feat_id")
    two = {r["rn"]: r["feat_id"] for r in f.where("fset = 1").withColumn("rn", F.row_number().over(order)).where("rn in (50, 51)").collect()}
    return maintain.swap(p, o, f, 1, two[50], two[51]) if len(two) == 2 else p


def _mixed(p, o, f):
    """One batch of drops, moves, rescores and new features, and drops and moves of objects, outdated ones before."""
    none = "cast(null as bigint)"

    def feats(op: str, rest: int, x: str, w: str, id_: str = "feat_id", second: int = 1) -> DataFrame:
        return f.where(f"feat_id % 10 = {rest}").selectExpr(f"'{op}' as op", "fset", f"{id_} as id", f"{x} as x", "y", f"{w} as w", f"timestamp_seconds({second}) as ts")

    ups = feats("drop", 3, "x", "w").unionByName(feats("move", 4, "(x + 77777) % 1000003", "w"))
    ups = ups.unionByName(feats("rescore", 5, "x", "w * 0.5D")).unionByName(feats("rescore", 6, "x", "least(1.0D, w + 0.25D)"))
    ups = ups.unionByName(feats("add", 7, "(x + 33333) % 1000003", "w", "feat_id + 1000000")).unionByName(feats("rescore", 5, "x", "0.9D", second=0))
    null = "cast(null as double) as w"
    ups = ups.unionByName(o.where("obj_id % 11 = 5").selectExpr("'drop' as op", "0 as fset", "obj_id as id", f"{none} as x", f"{none} as y", null, "timestamp_seconds(1) as ts"))
    ups = ups.unionByName(o.where("obj_id % 7 = 2").selectExpr("'move' as op", "0 as fset", "obj_id as id", "(x + 50000) % 1000003 as x", "y", null, "timestamp_seconds(2) as ts"))
    return maintain.apply(p, o, f, ups)[0]


def _committed(p, o, f):
    spark = p.sparkSession
    first = index.write(p, path(spark, "committed"))
    maintain.commit(maintain.rescore(p, o, f, _scores(f, UP)), first)
    return index.open_index(spark, first.path).rows.select(*maintain.PAIR_COLUMNS)


def maintenance_work(spark, d):
    """What each kind of update does to the stored pairs."""
    o, f = places(spark, d)
    pairs, out = cut(indexed(spark, d).rows.select(*maintain.PAIR_COLUMNS), "stored-pairs"), None
    for kind in ("rescore_raise", "rescore_lower", "insert_feature", "delete_feature"):
        one = maintain.work(pairs, MAINTAINED[kind](pairs, o, f)).select(F.lit(kind).alias("kind"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def through_source(spark, d):
    """The stored index read through the data source."""
    pairindex.register(spark)
    return pair_rows(spark.read.format("pairindex").load(indexed(spark, d).path))


def region_boxes(spark, d):
    o = derive.objects(spark, d).withColumn("cell", geo.PLANE.cell(F.col("x"), F.col("y"), 3))
    return regions.boxes(o)


def region_skyline_grid(spark, d):
    o, f = places(spark, d)
    return regions.hierarchy(o, f, 3).select("fset", "region", "feat_id")


def maintained(change: Callable) -> Callable:
    def run(spark, d):
        o, f = places(spark, d)
        pairs = cut(indexed(spark, d).rows.select(*maintain.PAIR_COLUMNS), "stored-pairs")
        return pair_rows(change(pairs, o, f))

    return run


def _scores(f: DataFrame, w: str) -> DataFrame:
    return f.where("feat_id % 10 = 3").select("fset", "feat_id", F.expr(w).alias("w"))


#: New scores as SQL expressions: columns cannot be made before there is a session.
UP, DOWN, TIE = "least(1.0D, w + 0.25D)", "w * 0.5D", "round(w, 1)"


def _shifted(rows: DataFrame, by: int) -> DataFrame:
    return rows.withColumn("x", (F.col("x") + by) % 1_000_003)


MAINTAINED = {
    "rescore_raise": lambda p, o, f: maintain.rescore(p, o, f, _scores(f, UP)),
    "rescore_lower": lambda p, o, f: maintain.rescore(p, o, f, _scores(f, DOWN)),
    "rescore_tie": lambda p, o, f: maintain.rescore(p, o, f, _scores(f, TIE)),
    "insert_object": lambda p, o, f: maintain.add_objects(maintain.drop_objects(p, o.where("obj_id % 7 = 2")), o.where("obj_id % 7 = 2"), f),
    "delete_object": lambda p, o, f: maintain.drop_objects(p, o.where("obj_id % 7 = 2")),
    "move_object": lambda p, o, f: maintain.move_objects(p, _shifted(o.where("obj_id % 7 = 2").select("obj_id", "x", "y"), 50_000), f),
    "insert_feature": lambda p, o, f: maintain.add_features(p, o, f, _shifted(f.where("feat_id % 10 = 3"), 77_777).withColumn("feat_id", F.col("feat_id") + 1_000_000)),
    "insert_feature_flags": lambda p, o, f: maintain.add_features(p, o, f, _shifted(f.where("feat_id % 10 = 3"), 77_777).withColumn("feat_id", F.col("feat_id") + 1_000_000), nn="flags"),
    "refresh_scores": lambda p, o, f: maintain.refresh(p, f.select("fset", "feat_id", (F.col("w") * 0.5).alias("w"))),
    "swap_scores": _swap,
    "mixed_batch": _mixed,
    "committed_version": _committed,
    "delete_feature": lambda p, o, f: maintain.drop_features(p, o, f, f.where("feat_id % 10 = 3")),
    "move_feature": lambda p, o, f: maintain.move_features(p, o, f, _shifted(f.where("feat_id % 10 = 3"), 77_777)),
}


def event_updates(spark, d) -> DataFrame:
    n = spark.read.parquet(f"{d}/supplier.parquet").count()
    events = spark.read.parquet(f"{d}/events.parquet")
    return events.select(F.lit("rescore").alias("op"), F.lit(1).alias("fset"), (F.col("user_id").cast("long") % n).alias("id"), F.lit(None).cast("bigint").alias("x"), F.lit(None).cast("bigint").alias("y"), derive.event_score(F.col("value")).alias("w"), "ts")


def latest_update(spark, d):
    return maintain.latest(event_updates(spark, d)).select("fset", "id", F.round("w", 6).alias("w"))


def _events(spark, d):
    return spark.read.parquet(f"{d}/events.parquet").select("event_id", "ts", "user_id", "event_type", "value")


def as_of_score(spark, d):
    """Each purchase with the score its user's last earlier view had: an as-of join in one window."""
    e = _events(spark, d).where("event_type in ('view', 'purchase')")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "view", F.round(derive.event_score(F.col("value")), 6)), ignorenulls=True).over(order)
    return e.withColumn("score_then", seen).where("event_type = 'purchase'").select("event_id", "score_then")


def sliding_counts(spark, d):
    return rescoring.sliding(_events(spark, d)).groupBy("event_type").agg(F.count("*").alias("windows"), F.sum("n").alias("n"), F.sum("cents").alias("cents"))


def tumbling_counts(spark, d):
    got = rescoring.tumbling(_events(spark, d))
    return got.groupBy("event_type", "user_id").agg(F.count("*").alias("hours"), F.sum(F.round(F.col("last.value") * 100).cast("long")).alias("cents"))


def session_counts(spark, d):
    return rescoring.sessions(_events(spark, d)).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


def wave_counters(spark, d):
    rows = []
    for cond in ("rng", "inf", "nn"):
        t = query.Trace()
        query.ranked_merge(indexed(spark, d), Q.but(cond=cond), derive.objects(spark, d), trace=t)
        rows.append((cond, t.waves, t.tiles, t.rows, t.pages))
    return spark.createDataFrame(rows, "cond string, waves int, tiles int, n_rows bigint, pages bigint")


def cost_rollup(spark, d):
    rows, (o, f) = [], places(spark, d)
    ix, n, m = indexed(spark, d), o.count(), f.count()
    for cond in ("rng", "nn"):
        for k in (1, 10, 50):
            ix.reads.clear()
            took = cost.timed(lambda c=cond, k=k: query.scan_index(ix, Q.but(cond=c, k=k), o).collect())
            got = cost.io(ix, cost.buffer_for(n, m))
            rows.append(("scan", cond, k, took["mean_s"], got["tiles"], got["rows"]))
    return cost.report(spark.createDataFrame(rows, "method string, cond string, k int, seconds double, tiles bigint, rows bigint"))


#: Answers of a grid that are worked on at a time: most of their jobs are too small for all cores.
AT_A_TIME = 4


def grid(name: str) -> Callable:
    """Answers of every method on the points of an experiment grid; indexes are built first, one by one."""

    def run(spark, d):
        asked = []
        for label, data, q, methods in grids.points(name):
            o = derive.objects(spark, d, data.table, data.mode)
            f = derive.features(spark, d, data.sets, data.mode, every=data.every)
            for method in methods:
                if method in query.METHODS:
                    ix = indexed(spark, d, data.sets, data.mode, data.table, data.every)
                    _ = ix.manifest, ix.rows, ix.by_object
                    asked.append((label, method, query.run, (ix, q, o, method)))
                else:
                    asked.append((label, method, baselines.run, (method, o, f, q)))

        def rows_of(one):
            label, method, call, given = one
            return [(label, method, r["rank"], r["obj_id"], r["score"]) for r in answer(call(*given)).collect()]

        with brief_shuffles(spark), ThreadPoolExecutor(AT_A_TIME) as pool:
            rows = [r for some in pool.map(rows_of, asked) for r in some]
        return spark.createDataFrame(rows, "point string, method string, rank bigint, obj_id bigint, score double")

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    inf, nn = Q.but(cond="inf"), Q.but(cond="nn")
    out = {f"points_{m}": points(m) for m in ("un", "cn", "rl")}
    out |= {
        "brute_force_range": lambda s, d: answer(scoring.brute_force(*places(s, d), Q)),
        "brute_force_inf": lambda s, d: answer(scoring.brute_force(*places(s, d), inf)), "brute_force_nn": lambda s, d: answer(scoring.brute_force(*places(s, d), nn)),
        "manhattan_topk": by_metric(Q.but(metric="manhattan")), "chebyshev_topk": by_metric(inf.but(metric="chebyshev")),
        "merge_cost": merge_cost, "access_bound": access_bound, "maintenance_work": maintenance_work,
        "range_topk": by_scan(Q), "nn_topk": by_scan(nn), "inf_topk": by_scan(inf), "range_topk_cn": by_scan(Q, mode="cn"),
        "agg_max_topk": by_scan(Q.but(agg="max")), "agg_min_topk": by_scan(Q.but(agg="min")), "weighted_topk": by_scan(Q.but(agg="wsum", weights={1: 2.0, 2: 0.5})),
        "single_set_topk": by_scan(Q.but(fsets=(2,))), "five_sets_topk": by_scan(Q.but(fsets=EVENT_SETS), derive.EVENT_TYPES), "zero_fill_topk": by_scan(Q.but(r=2_000, k=100)),
        "filtered_objects_topk": lambda s, d: by_scan(Q.but(where=F.col("segment") == "BUILDING"))(s, d), "radii_topk": by_scan(Q.but(radii={1: 50_000, 2: 150_000})),
        "batch_queries": batch,
        "pair_skyline_exhaustive": built("exhaustive"), "pair_skyline_per_object": built("per_object"), "pair_skyline_region": built("region"), "pair_skyline_quadtree": built("region", grouping="quadtree"),
        "nn_flags": lambda s, d: pair_rows(plane.flag_nn(indexed(s, d).rows.drop("is_nn")).where("is_nn")),
        "skyline_size": skyline_size, "pairs_in_range": pairs_in_range, "pairs_estimate": pairs_estimate, "region_boxes": region_boxes, "region_skyline_grid": region_skyline_grid,
        "scan_topk": by_scan(Q.but(k=50)), "merge_range_topk": by_merge(Q), "merge_inf_topk": by_merge(inf), "merge_nn_topk": by_merge(nn), "merge_exact_topk": lambda s, d: answer(query.ranked_merge_exact(indexed(s, d), Q, derive.objects(s, d))),
        "latest_update": latest_update, "update_windows_tumbling": tumbling_counts, "update_windows_sliding": sliding_counts, "update_windows_session": session_counts, "as_of_score": as_of_score,
        "cost_rollup": cost_rollup, "wave_counters": wave_counters, "pairindex_source": through_source, "build_work": lambda s, d: cost.build_work(*places(s, d)),
    }
    for name, conditions in baselines.SUPPORT.items():
        out |= {f"{name}_{'range' if c == 'rng' else c}": by_baseline(name, Q.but(cond=c)) for c in conditions}
    out |= {f"grid_{name}": grid(name) for name in grids.POINTS}
    return out | {name: maintained(change) for name, change in MAINTAINED.items()}


def oracle_sql() -> dict[str, str]:
    inf, nn = Q.but(cond="inf"), Q.but(cond="nn")
    out = {f"points_{m}": sql.points(m) for m in ("un", "cn", "rl")}
    out |= {
        "brute_force_inf": sql.topk(inf), "brute_force_nn": sql.topk(nn), "manhattan_topk": sql.topk(Q.but(metric="manhattan")), "chebyshev_topk": sql.topk(inf.but(metric="chebyshev")),
        "merge_cost": sql.merge_cost(), "access_bound": sql.access_bound(),
        "refresh_scores": sql.skyline(edit="w * 0.5::DOUBLE"), "swap_scores": sql.skyline(features=sql.swapped()), "mixed_batch": sql.mixed(),
        "committed_version": sql.skyline(edit="CASE WHEN feat_id % 10 = 3 THEN least(1.0::DOUBLE, w + 0.25::DOUBLE) ELSE w END"),
        "insert_feature_flags": sql.skyline(features="SELECT * FROM f0 UNION ALL SELECT fset, feat_id + 1000000, (x + 77777) % 1000003, y, w FROM f0 WHERE feat_id % 10 = 3"),
        "brute_force_range": sql.topk(Q), "range_topk": sql.topk(Q), "nn_topk": sql.topk(nn), "inf_topk": sql.topk(inf), "range_topk_cn": sql.topk(Q, mode="cn"),
        "agg_max_topk": sql.topk(Q.but(agg="max")), "agg_min_topk": sql.topk(Q.but(agg="min")), "weighted_topk": sql.topk(Q.but(agg="wsum", weights={1: 2.0, 2: 0.5})),
        "single_set_topk": sql.topk(Q.but(fsets=(2,))), "five_sets_topk": sql.topk(Q.but(fsets=EVENT_SETS), sets=derive.EVENT_TYPES), "zero_fill_topk": sql.topk(Q.but(r=2_000, k=100)),
        "filtered_objects_topk": sql.topk(Q, where="c_mktsegment = 'BUILDING'"), "radii_topk": sql.topk(Q.but(radii={1: 50_000, 2: 150_000})), "batch_queries": sql.batch(),
        **{f"pair_skyline_{n}": sql.skyline() for n in ("exhaustive", "per_object", "region", "quadtree")},
        "pairindex_source": sql.skyline(), "nn_flags": sql.skyline("AND is_nn"), "skyline_size": sql.skyline_size(), "pairs_in_range": sql.pairs_in_range(), "pairs_estimate": sql.pairs_estimate(), "region_boxes": sql.region_boxes(), "region_skyline_grid": sql.region_skyline(),
        "scan_topk": sql.topk(Q.but(k=50)), "merge_range_topk": sql.topk(Q), "merge_inf_topk": sql.topk(inf), "merge_nn_topk": sql.topk(nn), "merge_exact_topk": sql.topk(Q),
        "latest_update": sql.LATEST, "update_windows_tumbling": sql.TUMBLING, "update_windows_sliding": sql.SLIDING, "update_windows_session": sql.SESSIONS, "as_of_score": sql.AS_OF,
        "rescore_raise": sql.skyline(edit="CASE WHEN feat_id % 10 = 3 THEN least(1.0::DOUBLE, w + 0.25::DOUBLE) ELSE w END"),
        "rescore_lower": sql.skyline(edit="CASE WHEN feat_id % 10 = 3 THEN w * 0.5::DOUBLE ELSE w END"),
        "rescore_tie": sql.skyline(edit="CASE WHEN feat_id % 10 = 3 THEN round(w, 1) ELSE w END"),
        "insert_object": sql.skyline(), "delete_object": sql.skyline("AND obj_id % 7 <> 2"), "move_object": sql.skyline(move_objects=True),
        "delete_feature": sql.skyline(features="SELECT * FROM f0 WHERE feat_id % 10 <> 3"),
        "insert_feature": sql.skyline(features="SELECT * FROM f0 UNION ALL SELECT fset, feat_id + 1000000, (x + 77777) % 1000003, y, w FROM f0 WHERE feat_id % 10 = 3"),
        "move_feature": sql.skyline(features="SELECT fset, feat_id, CASE WHEN feat_id % 10 = 3 THEN (x + 77777) % 1000003 ELSE x END AS x, y, w FROM f0"),
    }
    for name, conditions in baselines.SUPPORT.items():
        out |= {f"{name}_{'range' if c == 'rng' else c}": sql.topk(Q.but(cond=c)) for c in conditions}
    return out | {f"grid_{name}": grids.definition(name) for name in grids.POINTS}



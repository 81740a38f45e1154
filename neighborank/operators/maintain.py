"""Keeping pair rows current while objects and features change.

Every operation takes the stored pairs with the tables they came from and returns the new pairs. Objects an
operation cannot touch keep their rows; the others are rebuilt, or merged with the changed pair where a raise
makes that enough. Updates are (op, fset, id, x, y, w, ts) rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geo
from ..scratch import cut
from . import index as pair_index
from . import materialize, plane

PAIR_COLUMNS = ("fset", "obj_id", "feat_id", "d2", "d", "w", "is_nn")
UPDATES = "op string, fset int, id bigint, x bigint, y bigint, w double, ts timestamp"


def _rows(df: DataFrame) -> DataFrame:
    return df.select(*PAIR_COLUMNS)


def _pairs(objects: DataFrame, features: DataFrame) -> DataFrame:
    return plane.pairs(objects.select("obj_id", "x", "y"), features)


def latest(updates: DataFrame) -> DataFrame:
    """The last update of each (fset, id) by time; equal times fall to the greater operation and score."""
    last = F.max(F.struct("ts", "op", "w", "x", "y")).alias("u")
    return updates.groupBy("fset", "id").agg(last).select("u.op", "fset", "id", "u.x", "u.y", "u.w", "u.ts")


# objects


def add_objects(pairs: DataFrame, new: DataFrame, features: DataFrame, ties: str = "collapse", strategy: str = "region") -> DataFrame:
    """Skylines of the new objects only."""
    return _rows(pairs).unionByName(_rows(materialize.build(new, features, strategy, ties=ties)))


def drop_objects(pairs: DataFrame, ids: DataFrame) -> DataFrame:
    return _rows(pairs).join(ids.select("obj_id"), "obj_id", "left_anti").select(*PAIR_COLUMNS)


def move_objects(pairs: DataFrame, moved: DataFrame, features: DataFrame, ties: str = "collapse") -> DataFrame:
    return add_objects(drop_objects(pairs, moved), moved, features, ties)


# features


def rescored(features: DataFrame, changes: DataFrame) -> DataFrame:
    """``features`` with the scores of ``changes`` (fset, feat_id, w)."""
    new = changes.select("fset", "feat_id", F.col("w").alias("__w"))
    return features.join(new, ["fset", "feat_id"], "left").withColumn("w", F.coalesce("__w", "w")).select(*features.columns)


#: Slices of the score domain in which neighbours in score order are looked for.
SCORE_SLICES = 1024


def _slice(w) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit(SCORE_SLICES), F.floor(w * SCORE_SLICES))).cast("int")


def classify(features: DataFrame, changes: DataFrame) -> DataFrame:
    """Each change with its old score and kind: none if no other feature of the set lies from the old score
    to the new, both included, so that the order stays; else raise or lower. Whole slices of scores between
    the two are settled by counts, a row a set; only distinct scores in the slices of both ends are joined."""
    old = features.select("fset", "feat_id", F.col("w").alias("w_old"))
    moved = changes.select("fset", "feat_id", F.col("w").alias("w_new")).join(old, ["fset", "feat_id"])
    moved = moved.withColumns({"lo": F.least("w_old", "w_new"), "hi": F.greatest("w_old", "w_new")})
    scores = features.groupBy("fset", "w").agg(F.count("*").alias("n")).withColumn("slice", _slice(F.col("w")))
    held = scores.groupBy("fset").agg(F.collect_set("slice").alias("held"))  # SCORE_SLICES at most
    ends = moved.withColumn("slice", F.explode(F.array_distinct(F.array(_slice(F.col("lo")), _slice(F.col("hi"))))))
    own = F.when(F.col("s.w") == F.col("e.w_old"), 1).otherwise(0)
    on = (F.col("e.fset") == F.col("s.fset")) & (F.col("e.slice") == F.col("s.slice")) & F.col("s.w").between(F.col("e.lo"), F.col("e.hi")) & (F.col("s.n") > own)
    at_ends = ends.alias("e").join(scores.alias("s"), on, "left_semi").select("fset", "feat_id").distinct().withColumn("passes", F.lit(True))
    inside = F.exists("held", lambda x: (x > _slice(F.col("lo"))) & (x < _slice(F.col("hi"))))
    both = moved.join(F.broadcast(held), "fset", "left").join(at_ends, ["fset", "feat_id"], "left")
    passes = F.coalesce("passes", inside, F.lit(False))
    kind = F.when(~passes | (F.col("w_old") == F.col("w_new")), "none").when(F.col("w_new") > F.col("w_old"), "raise").otherwise("lower")
    return both.select("fset", "feat_id", "w_old", "w_new", kind.alias("kind"))


def refresh(pairs: DataFrame, changes: DataFrame) -> DataFrame:
    """New scores on the rows of changed features; membership stays."""
    new = changes.select("fset", "feat_id", F.col("w").alias("__w"))
    return _rows(pairs).join(new, ["fset", "feat_id"], "left").withColumn("w", F.coalesce("__w", "w")).select(*PAIR_COLUMNS)


def rescore(pairs: DataFrame, objects: DataFrame, features: DataFrame, changes: DataFrame, ties: str = "collapse") -> DataFrame:
    """Any set of score changes. ``features`` holds the old scores. Where the order stays only values are
    written; if all others are raises they are merged into the old skylines; else touched objects are rebuilt."""
    kinds = classify(features, changes)
    count = {r["kind"]: r["count"] for r in kinds.groupBy("kind").count().collect()}
    if set(count) <= {"none"}:
        return refresh(pairs, changes)
    if set(count) <= {"none", "raise"}:
        return raise_scores(pairs, objects, features, changes, ties)
    return lower_scores(pairs, objects, features, changes, ties)


def holders(pairs: DataFrame, key: DataFrame) -> DataFrame:
    """(fset, obj_id) with a stored pair of the features ``key`` (fset, feat_id)."""
    return pairs.join(key.select("fset", "feat_id"), ["fset", "feat_id"], "left_semi").select("fset", "obj_id").distinct()


def entering(pairs: DataFrame, objects: DataFrame, some: DataFrame, ties: str = "collapse") -> DataFrame:
    """Pairs with the features ``some`` that no stored pair beats. What enters an object's skyline is in its
    skyline among ``some`` alone, which is built by regions: no object meets a feature that another of them
    beats for its region, and there is no join on the set alone."""
    built = materialize.build(objects, some, "region", ties=ties).drop("is_nn")
    same = (F.col("a.fset") == F.col("b.fset")) & (F.col("a.obj_id") == F.col("b.obj_id"))
    return built.alias("b").join(_rows(pairs).alias("a"), same & plane.dominates("a", "b"), "left_anti")


def merged(pairs: DataFrame, extra: DataFrame, touched: DataFrame, ties: str) -> DataFrame:
    """``pairs`` where the touched (fset, obj_id) have the skyline of their rows and ``extra``."""
    mine = _rows(pairs).join(touched, ["fset", "obj_id"], "left_semi").select(*PAIR_COLUMNS).drop("is_nn").unionByName(extra).distinct()
    again = plane.pair_skyline(mine, ties)
    return _rows(pairs.join(touched, ["fset", "obj_id"], "left_anti")).unionByName(_rows(again))


def touched_by(pairs: DataFrame, objects: DataFrame, features: DataFrame, changes: DataFrame, ties: str = "collapse") -> DataFrame:
    """(fset, obj_id) whose skyline a set of score changes may alter: holders of a changed feature, and objects
    that a raised one enters. ``features`` holds the old scores."""
    raised = rescored(features, changes).join(classify(features, changes).where("kind = 'raise'").select("fset", "feat_id"), ["fset", "feat_id"], "left_semi")
    found = entering(refresh(pairs, changes), objects, raised, ties).select("fset", "obj_id")
    return cut(holders(pairs, changes).unionByName(found).distinct(), "touched")


def raise_scores(pairs: DataFrame, objects: DataFrame, features: DataFrame, changes: DataFrame, ties: str = "collapse") -> DataFrame:
    """A raise brings no beaten pair back, so each touched object's skyline is that of its old rows and the
    raised pairs; other features are not scanned."""
    fresh = refresh(pairs, changes)
    raised = rescored(features, changes).join(changes.select("fset", "feat_id"), ["fset", "feat_id"], "left_semi")
    extra = cut(entering(fresh, objects, raised, ties), "entering")
    touched = holders(pairs, changes).unionByName(extra.select("fset", "obj_id")).distinct()
    return merged(fresh, extra, touched, ties)


def rebuild(pairs: DataFrame, objects: DataFrame, features: DataFrame, touched: DataFrame, ties: str = "collapse") -> DataFrame:
    """Rows of the touched (fset, obj_id) anew from ``features``; a touched object is rebuilt in its touched
    sets only."""
    ids = touched.select("obj_id").distinct()
    built = materialize.build(objects.join(ids, "obj_id", "left_semi"), features, "region", ties=ties)
    again = built.join(touched, ["fset", "obj_id"], "left_semi")
    return _rows(pairs.join(touched, ["fset", "obj_id"], "left_anti")).unionByName(_rows(again))


def lower_scores(pairs: DataFrame, objects: DataFrame, features: DataFrame, changes: DataFrame, ties: str = "collapse") -> DataFrame:
    """Lowering touches the objects that hold the feature: what it used to beat may come back. Raises in the
    same batch add theirs."""
    touched = touched_by(pairs, objects, features, changes, ties)
    return rebuild(refresh(pairs, changes), objects, rescored(features, changes), touched, ties)


def swap(pairs: DataFrame, objects: DataFrame, features: DataFrame, fset: int, rising: int, falling: int, ties: str = "collapse") -> DataFrame:
    """The basic step: two features next to each other in score order exchange scores. Objects that hold one
    of the two are tested again, nobody else is touched."""
    scores = {r["feat_id"]: r["w"] for r in features.where((F.col("fset") == fset) & F.col("feat_id").isin(rising, falling)).collect()}
    spark = pairs.sparkSession
    changes = spark.createDataFrame([(fset, rising, scores[falling]), (fset, falling, scores[rising])], "fset int, feat_id bigint, w double")
    touched = pairs.where((F.col("fset") == fset) & F.col("feat_id").isin(rising, falling)).select("fset", "obj_id").distinct()
    return rebuild(refresh(pairs, changes), objects, rescored(features, changes), touched, ties)


def rescore_chain(pairs: DataFrame, objects: DataFrame, features: DataFrame, fset: int, feat_id: int, w: float, ties: str = "collapse") -> DataFrame:
    """One rescore as a chain of steps, each to the next score on the way; the reference for tests. Leaving or
    reaching a tie touches all that share the score."""
    rows = {r["feat_id"]: r["w"] for r in features.where(F.col("fset") == fset).select("feat_id", "w").collect()}
    old = rows[feat_id]
    way = sorted({v for f, v in rows.items() if f != feat_id and min(old, w) <= v <= max(old, w)} | {w}, reverse=w < old)
    way = [v for v in way if v != old]
    spark = pairs.sparkSession
    for v in way:
        change = spark.createDataFrame([(fset, feat_id, float(v))], "fset int, feat_id bigint, w double")
        near = [f for f, u in rows.items() if min(rows[feat_id], v) <= u <= max(rows[feat_id], v)]
        touched = pairs.where((F.col("fset") == fset) & F.col("feat_id").isin(*near)).select("fset", "obj_id").distinct()
        pairs = rebuild(refresh(pairs, change), objects, rescored(features, change), touched, ties)
        features = rescored(features, change)
        rows[feat_id] = v
    return pairs


def drop_features(pairs: DataFrame, objects: DataFrame, features: DataFrame, gone: DataFrame, ties: str = "collapse") -> DataFrame:
    """Holders of a deleted feature are rebuilt without it. (Going through score 0 would lose pairs of other
    features at 0 that it hid.)"""
    key = gone.select("fset", "feat_id")
    touched = pairs.join(key, ["fset", "feat_id"], "left_semi").select("fset", "obj_id").distinct()
    left = features.join(key, ["fset", "feat_id"], "left_anti").select(*features.columns)
    kept = _rows(pairs).join(key, ["fset", "feat_id"], "left_anti").select(*PAIR_COLUMNS)
    return rebuild(kept, objects, left, touched, ties)


def reverse_nearest(pairs: DataFrame, objects: DataFrame, new: DataFrame) -> DataFrame:
    """(fset, obj_id, feat_id, d2): objects for which a new feature is nearer than their flagged neighbour. Each
    object looks at the few cells that its neighbour's distance covers, on the grid whose cells are about as wide;
    new features are placed on every grid."""
    space = geo.Space.of(objects, new)
    levels = 10
    flagged = pairs.where("is_nn").select("fset", "obj_id", F.col("d2").alias("nn2"), F.col("d").alias("nnd"))
    sets = F.broadcast(new.select("fset").distinct())
    rows = objects.select("obj_id", "x", "y").crossJoin(sets).join(flagged, ["fset", "obj_id"], "left")
    fit = F.floor(F.lit(float(space.bits)) - F.log2(F.greatest(F.lit(1.0), F.col("nnd"))))
    rows = rows.withColumn("level", F.coalesce(F.greatest(F.lit(0), F.least(F.lit(levels), fit)), F.lit(0)).cast("int"))

    def axes(level):
        return (F.expr(f"shiftright({c} - {o}L, {space.bits} - {level})") for c, o in (("x", space.x0), ("y", space.y0)))

    cx, cy = axes("level")
    around = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (-1, 0, 1) for b in (-1, 0, 1)])
    o = rows.withColumns({"cx": cx, "cy": cy}).withColumn("s", F.explode(around)).withColumns({"cx": F.col("cx") + F.col("s.a"), "cy": F.col("cy") + F.col("s.b")})
    t = new.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    tx, ty = axes("level")
    t = t.withColumns({"cx": tx, "cy": ty})
    on = [F.col(f"o.{c}") == F.col(f"t.{c}") for c in ("fset", "level", "cx", "cy")]
    d2 = space.d2(F.col("o.x"), F.col("o.y"), F.col("t.x"), F.col("t.y"))
    near = o.alias("o").join(t.alias("t"), on).select("t.fset", "o.obj_id", "t.feat_id", d2.alias("d2"), "o.nn2")
    return near.where("nn2 is null or d2 < nn2").drop("nn2")


def nearest_by_flags(pairs: DataFrame, objects: DataFrame, new: DataFrame) -> DataFrame:
    """The same objects from the flagged rows: with all scores equal, an object's skyline among the new features is
    the nearest of them, to compare with its flagged neighbour. (One row an object and set.)"""
    alone = materialize.build(objects, new.withColumn("w", F.lit(0.0)), "region").select("fset", "obj_id", "feat_id", "d2")
    flagged = pairs.where("is_nn").select("fset", "obj_id", F.col("d2").alias("nn2"))
    return alone.join(flagged, ["fset", "obj_id"], "left").where("nn2 is null or d2 < nn2").drop("nn2")


NEAREST = {"reverse": reverse_nearest, "flags": nearest_by_flags}


def add_features(pairs: DataFrame, objects: DataFrame, features: DataFrame, new: DataFrame, nn: str = "reverse", ties: str = "collapse") -> DataFrame:
    """New features enter below every score, where only objects that have them nearest can hold them, and are then
    raised to their scores. ``nn`` tells how the first are found: as the new features' reverse nearest neighbours,
    or by the flagged rows."""
    if nn not in NEAREST:
        raise ValueError("nn is reverse or flags")
    nearer = NEAREST[nn](pairs, objects, new).select("fset", "obj_id")
    extra = cut(entering(pairs, objects, new, ties), "entering")
    touched = nearer.unionByName(extra.select("fset", "obj_id")).distinct()
    return merged(pairs, extra, touched, ties)


def move_features(pairs: DataFrame, objects: DataFrame, features: DataFrame, moved: DataFrame, ties: str = "collapse") -> DataFrame:
    left = features.join(moved.select("fset", "feat_id"), ["fset", "feat_id"], "left_anti").select(*features.columns)
    return add_features(drop_features(pairs, objects, features, moved, ties), objects, left, moved, ties=ties)


def apply(pairs: DataFrame, objects: DataFrame, features: DataFrame, updates: DataFrame, ties: str = "collapse") -> tuple[DataFrame, DataFrame, DataFrame]:
    """A batch of mixed updates, the last of each id: (pairs, objects, features) after it. Operations are
    add, drop, move and rescore for features (fset > 0) and add, drop and move for objects (fset = 0)."""
    last = cut(latest(updates), "latest-updates")

    def of(op: str, objects_: bool) -> DataFrame:
        return last.where((F.col("op") == op) & ((F.col("fset") == 0) if objects_ else (F.col("fset") > 0)))

    o = {op: of(op, True).select(F.col("id").alias("obj_id"), "x", "y") for op in ("add", "drop", "move")}
    f = {op: of(op, False).select("fset", F.col("id").alias("feat_id"), "x", "y", "w") for op in ("add", "drop", "move", "rescore")}
    base = objects.select("obj_id", "x", "y")
    gone = o["drop"].unionByName(o["move"]).select("obj_id")
    arriving = cut(o["add"].unionByName(o["move"]), "arriving")
    kept = cut(base.join(gone, "obj_id", "left_anti"), "kept-objects")
    new_objects = kept.unionByName(arriving)
    key = f["drop"].unionByName(f["move"]).select("fset", "feat_id")
    left = cut(features.join(key, ["fset", "feat_id"], "left_anti").select("fset", "feat_id", "x", "y", "w"), "left-features")
    scores = f["rescore"].select("fset", "feat_id", "w")
    moved = f["move"].join(features.select("fset", "feat_id", F.col("w").alias("__w")), ["fset", "feat_id"], "left").withColumn("w", F.coalesce("w", "__w"))
    entering_ = cut(f["add"].unionByName(moved.select("fset", "feat_id", "x", "y", "w")), "entering-features")
    # each step starts from a table, so that none is evaluated by all after it
    pairs = cut(drop_objects(pairs, gone), "without-objects")
    pairs = cut(drop_features(pairs, kept, features, key, ties), "without-features")
    pairs = cut(rescore(pairs, kept, left, scores, ties), "rescored-pairs")
    left = cut(rescored(left, scores), "rescored-features")
    pairs = cut(add_features(pairs, kept, left, entering_, ties=ties), "with-features")
    new_features = left.unionByName(entering_)
    if not arriving.isEmpty():
        pairs = add_objects(pairs, arriving, new_features, ties)
    return pairs, new_objects, new_features


def commit(pairs: DataFrame, index: pair_index.PairIndex) -> pair_index.PairIndex:
    """The pairs as the next version; readers of the old one are not disturbed."""
    _ = index.manifest
    return pair_index.write(pairs, index.path, index.max_radius, metric=index.metric)


def work(before: DataFrame, after: DataFrame) -> DataFrame:
    """What an operation did, a row a set: objects whose rows changed, pairs that left, that came, and that stay
    with another score."""
    key = ["fset", "obj_id", "feat_id"]
    old = before.select(*key, F.col("w").alias("w_old"))
    new = after.select(*key, F.col("w").alias("w_new"))
    both = old.join(new, key, "full").where(~F.col("w_old").eqNullSafe(F.col("w_new")))
    left, came = F.col("w_new").isNull(), F.col("w_old").isNull()
    counts = {"left": left, "came": came, "rescored": ~left & ~came}
    return both.groupBy("fset").agg(F.count_distinct("obj_id").alias("objects"), *[F.count_if(c).alias(n) for n, c in counts.items()])


def feature_rank(features: DataFrame) -> DataFrame:
    """Score order of each set, ties sharing a rank."""
    from pyspark.sql import Window

    return features.withColumn("rank", F.dense_rank().over(Window.partitionBy("fset").orderBy(F.col("w").desc())))

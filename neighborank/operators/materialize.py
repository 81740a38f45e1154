"""Three ways to build the pair skyline: all pairs, object by object, and by regions."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import geo
from ..model import NotSupported
from ..scratch import cut
from . import allpairs, groups, halves, plane, regions, tiers

STRATEGIES = ("region", "exhaustive", "per_object")
#: Best features of a set that every task has; objects and features that give a cell; the finest level of cells.
BEST, CELL_OBJECTS, CELL_FEATURES, MOST_CELLS = 1 << 16, 1 << 14, 1 << 16, 6
#: Objects of a task, whose rows it sorts without spilling them; fewer where else not every core has a task of FEW.
TASK_OBJECTS, FEW = 1 << 16, 1 << 10


def exhaustive(objects: DataFrame, features: DataFrame, ties: str = "collapse", space: geo.Space = geo.PLANE) -> DataFrame:
    return plane.skyline_all(objects, features, ties, space)


def gridded(objects: DataFrame, features: DataFrame, target: int, space: geo.Space) -> tuple[DataFrame, DataFrame]:
    """The objects with the grid cell each lies in, and the survivors of every cell."""
    level = regions.fit_level(objects.count(), target)
    return objects.withColumn("region", space.cell(F.col("x"), F.col("y"), level)), regions.hierarchy(objects, features, level, space)


def best_features(features: DataFrame, most: int) -> dict[int, tuple[pd.DataFrame, bool]]:
    """The ``most`` best features of each set, for every task, and whether the set has others."""
    sets = [r["fset"] for r in features.select("fset").distinct().collect()]
    kept = ["fset", "feat_id", "x", "y", "w"]
    out = {}
    for f in sorted(sets):
        rows = features.where(F.col("fset") == f).select(kept).orderBy(F.col("w").desc(), "feat_id").limit(most + 1).toArrow().to_pandas()
        out[f] = rows.iloc[:most], len(rows) > most
    return out


def tasks_for(n: int, spark: SparkSession) -> int:
    return max(1, -(-n // TASK_OBJECTS), min(2 * spark.sparkContext.defaultParallelism, -(-n // FEW)))


def around_cells(celled: DataFrame, features: DataFrame, best: dict[int, tuple[pd.DataFrame, bool]], space: geo.Space, tasks: int) -> DataFrame:
    """(cell, fset, feat_id, x, y, w) of the features beside ``best`` that no best one beats for a whole cell: those as
    near to the box of its objects as the farthest that any of them lies from its nearest best feature."""
    tops, metric, nearest = {f: rows[["x", "y"]] for f, (rows, more) in best.items() if more}, space.metric, halves.nearest
    rest = F.lit(False)
    for f, (rows, more) in best.items():
        if more:
            w, feat = float(rows["w"].iloc[-1]), int(rows["feat_id"].iloc[-1])
            rest = rest | ((F.col("fset") == f) & ((F.col("w") < w) | ((F.col("w") == w) & (F.col("feat_id") > feat))))
    spark = celled.sparkSession
    if not tops:
        return spark.createDataFrame([], "cell bigint, fset int, feat_id bigint, x bigint, y bigint, w double")

    def farthest(batches):
        for batch in batches:
            x, y = batch["x"].to_numpy(), batch["y"].to_numpy()
            for f, rows in tops.items():
                near = batch[["cell"]].assign(fset=f, d2=nearest(x, y, rows["x"].to_numpy(), rows["y"].to_numpy(), metric))
                yield near.groupby(["cell", "fset"], as_index=False)["d2"].max()

    # sorted, so that a batch has few cells, whose objects lie together
    dealt = celled.select("cell", "x", "y").repartition(tasks, "cell").sortWithinPartitions("cell")
    reach = dealt.mapInPandas(farthest, "cell bigint, fset int, d2 bigint").groupBy("cell", "fset").agg(F.max("d2").alias("reach"))
    box = regions.boxes(celled).drop("n").select("cell", *[F.col(c).alias(f"r_{c}") for c in ("xlo", "ylo", "xhi", "yhi")])
    # a row a cell and set, bounded by the grid
    cells = cut(reach.join(box, "cell"), "cell-reach")
    wanted = features.where(rest)
    summaries = regions.feature_cells(wanted, groups.CELL_LEVEL, space).select("fset", "fcell", *[F.col(c).alias(f"c_{c}") for c in ("xlo", "ylo", "xhi", "yhi")])
    links = cut(summaries.join(F.broadcast(cells), "fset").where(space.box_min_d2("r_", "c_") <= F.col("reach")).drop(*[f"c_{c}" for c in ("xlo", "ylo", "xhi", "yhi")]), "cell-links")
    placed = wanted.withColumn("fcell", space.cell(F.col("x"), F.col("y"), groups.CELL_LEVEL))
    rows = placed.join(F.broadcast(links), ["fset", "fcell"]).where(space.min_d2(F.col("x"), F.col("y"), "r_") <= F.col("reach"))
    return rows.select("cell", "fset", "feat_id", "x", "y", "w")


def by_region(objects: DataFrame, features: DataFrame, ties: str = "collapse", grouping: str = "grid", target: int = 32, space: geo.Space = geo.PLANE) -> DataFrame:
    """The objects of a grid cell go to one task with the features that may count in it, and search them there, half
    by half; those of a grouping region by region, from what survives in each. Pairs never become rows of a shuffle. Of a
    grid the rows of an object come together, and the objects of a partition in order."""
    objects = objects.select("obj_id", "x", "y")
    n = objects.count()
    around = min(MOST_CELLS, max(regions.fit_level(n, CELL_OBJECTS // 4), regions.fit_level(features.count(), CELL_FEATURES)))
    # a grid's regions as small as ``target`` tell no more features apart than the search itself does
    placed = objects if grouping == "grid" else cut(regions.assign(objects, grouping, target, space=space).select("obj_id", "x", "y", "region"), "regions")
    celled = placed.withColumn("cell", space.cell(F.col("x"), F.col("y"), around))
    best, tasks = best_features(features, BEST), tasks_for(n, objects.sparkSession)
    found = around_cells(celled, features, best, space, tasks)
    # a cell of very many objects goes to several tasks
    parts = cut(celled.groupBy("cell").agg(F.ceil(F.count("*") / CELL_OBJECTS).cast("int").alias("parts")), "cell-parts")
    o = celled.join(F.broadcast(parts), "cell").withColumn("part", F.pmod(F.xxhash64("obj_id"), F.col("parts")).cast("int"))
    t = found.join(F.broadcast(parts), "cell").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    o, t = o.select("cell", "part", *placed.columns), t.select("cell", "part", "fset", "feat_id", "x", "y", "w")
    o, t = (side.repartition(tasks, "cell", "part").groupBy("cell", "part") for side in (o, t))
    metric, twins, tops = space.metric, ties == "keep", [rows for rows, _ in best.values()]
    if grouping == "grid":
        first, search, ranked, followed, held = (halves.ranked(pd.concat(tops)) if tops else {}), halves.skylines, halves.ranked, halves.followed, halves.held

        def halved(a: pa.Table, b: pa.Table) -> pa.Table:
            ids, x, y = (a[c].to_numpy() for c in ("obj_id", "x", "y"))
            return held(*search(ids, x, y, followed(first, ranked(b.to_pandas())), metric, twins))

        rows = o.cogroup(t).applyInArrow(halved, halves.HELD).sortWithinPartitions("obj_id").select("obj_id", F.inline("rows"))
    else:
        search = tiers.by_regions

        def work(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
            return search(a, pd.concat([*tops, b[["fset", "feat_id", "x", "y", "w"]]], ignore_index=True), metric, twins)

        rows = o.cogroup(t).applyInPandas(work, tiers.ROWS)
    rows = rows.withColumn("d", F.sqrt(F.col("d2").cast("double")))
    return plane.pair_skyline(rows.drop("is_nn"), ties) if twins else rows


def covering(x, y, level: int, reach: int, inner: int = -1, space: geo.Space = geo.PLANE):
    """Array of (cx, cy) of the cells within ``reach`` cells, without those within ``inner``."""
    last = F.lit((1 << level) - 1).cast("long")
    cx, cy = space.axes(x, y, level)
    zero = F.lit(0).cast("long")
    xs = F.sequence(F.greatest(zero, cx - reach), F.least(last, cx + reach))
    ys = F.sequence(F.greatest(zero, cy - reach), F.least(last, cy + reach))
    cells = F.flatten(F.transform(xs, lambda a: F.transform(ys, lambda b: F.struct(a.alias("cx"), b.alias("cy")))))
    return F.filter(cells, lambda c: F.greatest(F.abs(c["cx"] - cx), F.abs(c["cy"] - cy)) > inner)


def ring_pairs(objects: DataFrame, features: DataFrame, level: int, reach: int, inner: int, space: geo.Space = geo.PLANE) -> DataFrame:
    """Pairs of each object with the features of the cells in a square ring around its own: an equi-join."""
    o = objects.withColumn("c", F.explode(covering(F.col("x"), F.col("y"), level, reach, inner, space))).select(*objects.columns, "c.cx", "c.cy")
    tx, ty = space.axes(F.col("x"), F.col("y"), level)
    t = features.withColumns({"cx": tx, "cy": ty})
    on = (F.col("o.cx") == F.col("t.cx")) & (F.col("o.cy") == F.col("t.cy"))
    if "fset" in objects.columns:
        on = on & (F.col("o.fset") == F.col("t.fset"))
    return plane.with_distance(o.alias("o").join(t.alias("t"), on), space)


def rings(objects: DataFrame, features: DataFrame, value: Column, finished: Callable, level: int, space: geo.Space = geo.PLANE) -> DataFrame:
    """(obj_id, fset, value): the greatest ``value`` (a Column of d2, d, w, fset) of each object and set, from
    rings of cells that widen until ``finished`` holds: a Column of (value so far, wmax, sure2), the set's best
    score and the least squared distance of all that is unvisited. Reach doubles, so there are as many rounds as
    levels; only the best value is carried on, nothing is read twice."""
    best_of = features.groupBy("fset").agg(F.max("w").alias("wmax"))
    active = objects.select("obj_id", "x", "y").crossJoin(F.broadcast(best_of)).select("obj_id", "x", "y", "fset", "wmax")
    state, inner, reach, done = None, -1, 1, None
    while True:
        new = ring_pairs(active.select("obj_id", "x", "y", "fset"), features, level, reach, inner, space).groupBy("obj_id", "fset").agg(F.max(value).alias("value"))
        left = active.join(new, ["obj_id", "fset"], "left")
        if state is not None:
            before = state.select("obj_id", "fset", F.col("value").alias("__before"))
            left = left.join(before, ["obj_id", "fset"], "left").withColumn("value", F.greatest("value", "__before")).drop("__before")
        last = reach >= (1 << level)
        sure2 = F.lit(float(reach * space.width(level)) ** 2)
        ends = F.lit(True) if last else F.coalesce(finished(F.col("value"), F.col("wmax"), sure2), F.lit(False))
        state = cut(left.withColumn("__ends", ends), "ring")
        over = state.where("__ends and value is not null").select("obj_id", "fset", "value")
        done = over if done is None else done.unionByName(over)
        state = state.where("not __ends").drop("__ends")
        if last or state.isEmpty():
            return done
        active = state.drop("value")
        inner, reach = reach, reach * 2


def per_object(objects: DataFrame, features: DataFrame, ties: str = "collapse", space: geo.Space = geo.PLANE) -> DataFrame:
    """Each object searches the features on its own, from the best scores down, never farther than it has met one."""
    rows = allpairs.searched(objects, features, space.metric, ties == "keep")
    return plane.pair_skyline(rows, ties)


def build(objects: DataFrame, features: DataFrame, strategy: str = "region", grouping: str = "grid", ties: str = "collapse", max_radius: float | None = None, target: int = 32, metric: str = "euclid") -> DataFrame:
    """Pair rows (fset, obj_id, feat_id, d2, d, w, is_nn). With ``max_radius`` only pairs within it and the
    nearest ones are kept; queries beyond it are refused by the index. Cells follow where the places are."""
    if strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {strategy}")
    if strategy == "exhaustive":
        out = exhaustive(objects, features, ties, geo.Space(metric))
    else:
        space = geo.Space.of(objects, features, metric=metric)
        if not space.boxed:
            raise NotSupported(f"cells do not bound {metric} distances; build exhaustively")
        out = by_region(objects, features, ties, grouping, target, space) if strategy == "region" else per_object(objects, features, ties, space=space)
    out = out.select("fset", "obj_id", "feat_id", "d2", "d", "w", "is_nn")
    return out if max_radius is None else out.where((F.col("d2") <= float(max_radius) ** 2) | F.col("is_nn"))

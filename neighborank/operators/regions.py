"""Regions of objects, and the features that no other feature beats for a whole region.

A feature is dominated in a region if another one is, for every place of the region's box, at least as near
and at least as good, strictly so in one. Its survivors are a superset of what any object inside needs.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.ml.clustering import KMeans
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geo
from ..scratch import cut

GROUPINGS = ("grid", "quadtree", "strtile", "kmeans")
#: Levels of the coarse grids whose summaries are broadcast: at most 4**level cells.
REGION_LEVEL, FEATURE_LEVEL = 3, 5
#: The level down to which the driver has a quadtree's counts, at most 4**TOP_LEVEL.
TOP_LEVEL = 6


def boxes(objects: DataFrame, key: str = "cell") -> DataFrame:
    return objects.groupBy(key).agg(F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"), F.count("*").alias("n"))


def assign(objects: DataFrame, how: str = "grid", target: int = 32, level: int | None = None, space: geo.Space = geo.PLANE) -> DataFrame:
    """``objects`` with a region (long). grid: the level that gives about ``target`` objects a cell. quadtree:
    cells are split until they hold at most ``target``. strtile: equal slices by x, then by y. kmeans: clusters."""
    if how not in GROUPINGS:
        raise ValueError(f"unknown grouping {how}")
    n = objects.count()
    if how == "grid":
        level = fit_level(n, target) if level is None else level
        return objects.withColumn("region", space.cell(F.col("x"), F.col("y"), level))
    if how == "quadtree":
        return quadtree(objects, target, space=space)
    if how == "kmeans":
        rows = VectorAssembler(inputCols=["x", "y"], outputCol="__v").transform(objects)
        model = KMeans(k=max(2, int((n / target) ** 0.5)), seed=7, featuresCol="__v", predictionCol="__p", maxIter=8).fit(rows)
        # about the root of as many clusters as regions, each then cut by cells: the model grows with that root
        level = fit_level(n, target)
        fine = space.cell(F.col("x"), F.col("y"), level)
        return model.transform(rows).withColumn("region", F.xxhash64(F.col("__p"), fine)).drop("__v", "__p")
    # slices by quantiles of x, then by quantiles of y within each: the edges are few and found by one sketch
    slices = max(1, round((n / target) ** 0.5))
    xs = sorted(set(objects.stat.approxQuantile("x", [i / slices for i in range(1, slices)], 0.001))) if slices > 1 else []
    column = _bin(F.col("x"), xs)
    ys = objects.withColumn("__s", column).groupBy("__s").agg(F.percentile_approx("y", F.array(*[F.lit(i / slices) for i in range(1, slices)]) if slices > 1 else F.array(F.lit(0.5))).alias("__ys"))
    tiled = objects.withColumn("__s", column).join(F.broadcast(ys), "__s")
    row = F.size(F.filter("__ys", lambda e: e < F.col("y")))
    return tiled.withColumn("region", F.col("__s").cast("long") * (slices + 1) + row.cast("long")).drop("__s", "__ys")


def _bin(c, edges):
    return F.size(F.filter(F.array(*[F.lit(float(e)) for e in edges]), lambda e: e < c)) if edges else F.lit(0)


def fit_level(n: int, target: int, most: int = 12) -> int:
    level = 0
    while level < most and n > target * 4**level:
        level += 1
    return level


def quadtree(objects: DataFrame, target: int, most: int = 14, space: geo.Space = geo.PLANE) -> DataFrame:
    """Each object takes the smallest level whose cell holds at most ``target`` objects. The driver has the counts of the
    levels down to TOP_LEVEL; below, the finest cells of a top cell, 4**(most - TOP_LEVEL) at most, go to one task."""
    top = min(TOP_LEVEL, most)
    fine, below = space.cell(F.col("x"), F.col("y"), most), 2 * (most - top)
    placed = objects.withColumn("__fine", fine)
    own = {r["c"]: r["count"] for r in placed.groupBy(F.shiftright("__fine", below).alias("c")).count().collect()}
    # a top cell's level and cell, if it or one above it is small enough
    sums, small = dict(own), {}
    for level in range(top, -1, -1):
        small |= {c: (level, c >> 2 * (top - level)) for c in own if sums[c >> 2 * (top - level)] <= target}
        up: dict[int, int] = {}
        for c, n in sums.items():
            up[c >> 2] = up.get(c >> 2, 0) + n
        sums = up

    def split(counts: pd.DataFrame) -> pd.DataFrame:
        counts = counts.sort_values("__fine")
        cells, n = counts["__fine"].to_numpy(), counts["n"].to_numpy()
        level, cell = small.get(int(cells[0]) >> below, (0, 0))
        region = np.full(len(cells), cell * 16 + level if int(cells[0]) >> below in small else -1)
        for lv in range(top + 1, most + 1):
            if not (region < 0).any():
                break
            at = cells >> 2 * (most - lv)
            starts = np.flatnonzero(np.diff(at, prepend=-1))
            total = np.repeat(np.add.reduceat(n, starts), np.diff(starts, append=len(at)))
            region = np.where((region < 0) & ((total <= target) | (lv == most)), at * 16 + lv, region)
        if most == top:
            region = np.where(region < 0, cells * 16 + most, region)
        return pd.DataFrame({"__fine": cells, "region": region})

    counts = placed.groupBy("__fine").agg(F.count("*").alias("n"))
    found = counts.groupBy(F.shiftright("__fine", below)).applyInPandas(split, "__fine bigint, region bigint")
    return placed.join(found, "__fine").drop("__fine")


def region_skyline(candidates: DataFrame) -> DataFrame:
    """Undominated rows of ``candidates`` (fset, region, feat_id, w, near2, far2 and others). A row is
    dominated by one whose far2 lies below its near2 with at least its score, or at it with a better score:
    two running maxima over one sort, of scores that enter at far2 and are probed at near2."""
    names = [c for c in candidates.columns if c not in ("fset", "region", "w")]
    row = F.struct(*names)
    probe = candidates.select("fset", "region", F.col("near2").alias("__key"), F.col("w").alias("__probe"), F.lit(None).cast("double").alias("__enter"), row.alias("__row"))
    enter = candidates.select("fset", "region", F.col("far2").alias("__key"), F.lit(None).cast("double").alias("__probe"), F.col("w").alias("__enter"), F.lit(None).cast(candidates.select(row.alias("r")).schema["r"].dataType).alias("__row"))
    return _unbeaten(probe.unionByName(enter), ["fset", "region"]).select(*candidates.columns)


def _unbeaten(rows: DataFrame, keys: list[str]) -> DataFrame:
    outward = Window.partitionBy(*keys).orderBy("__key")
    below = F.max("__enter").over(outward.rangeBetween(Window.unboundedPreceding, -1))
    upto = F.max("__enter").over(outward.rangeBetween(Window.unboundedPreceding, 0))
    both = rows.withColumns({"__below": below, "__upto": upto}).where("__probe is not null")
    beaten = F.coalesce(F.col("__below") >= F.col("__probe"), F.lit(False)) | F.coalesce(F.col("__upto") > F.col("__probe"), F.lit(False))
    return both.where(~beaten).select("fset", "region", "__row.*", F.col("__probe").alias("w"))


def feature_cells(features: DataFrame, level: int = FEATURE_LEVEL, space: geo.Space = geo.PLANE) -> DataFrame:
    """Summary of each set's grid cells: box, best score, count and the place of a best feature. At most
    4**level rows a set."""
    cell = space.cell(F.col("x"), F.col("y"), level)
    best = F.max(F.struct("w", "x", "y"))
    out = features.groupBy("fset", cell.alias("fcell")).agg(F.min("x").alias("xlo"), F.min("y").alias("ylo"), F.max("x").alias("xhi"), F.max("y").alias("yhi"), F.count("*").alias("n"), best.alias("b"))
    return out.select("fset", "fcell", "xlo", "ylo", "xhi", "yhi", "n", F.col("b.w").alias("wmax"), F.col("b.x").alias("px"), F.col("b.y").alias("py"))


def prune_cells(region_boxes: DataFrame, cells: DataFrame, space: geo.Space = geo.PLANE) -> DataFrame:
    """(fset, region, fcell) that may hold a survivor. Both inputs are summaries of bounded size, so their
    product is too: at most 4**REGION_LEVEL regions times 4**FEATURE_LEVEL cells a set."""
    r = region_boxes.select("region", *[F.col(c).alias(f"r_{c}") for c in ("xlo", "ylo", "xhi", "yhi")])
    c = cells.select("fset", "fcell", "wmax", "px", "py", *[F.col(k).alias(f"c_{k}") for k in ("xlo", "ylo", "xhi", "yhi")])
    both = c.crossJoin(F.broadcast(r))
    near = space.box_min_d2("r_", "c_")
    far = space.max_d2(F.col("px"), F.col("py"), "r_")
    # a cell stands for features as near as its box and as good as its best; it is beaten by best features only
    rows = both.select("fset", "region", "fcell", near.alias("near2"), far.alias("far2"), F.col("wmax").alias("w"))
    outward = Window.partitionBy("fset", "region").orderBy("__key")
    probe = rows.select("fset", "region", "fcell", F.col("near2").alias("__key"), F.col("w").alias("__probe"), F.lit(None).cast("double").alias("__enter"))
    enter = rows.select("fset", "region", "fcell", F.col("far2").alias("__key"), F.lit(None).cast("double").alias("__probe"), F.col("w").alias("__enter"))
    below = F.max("__enter").over(outward.rangeBetween(Window.unboundedPreceding, -1))
    return probe.unionByName(enter).withColumn("__below", below).where("__probe is not null and (__below is null or __below < __probe)").select("fset", "region", "fcell")


def near_far(joined: DataFrame, keep: list[str], space: geo.Space = geo.PLANE) -> DataFrame:
    x, y = F.col("x"), F.col("y")
    return joined.select(*keep, space.min_d2(x, y).alias("near2"), space.max_d2(x, y).alias("far2"))


#: Distance bands of a region for the running maximum in two phases.
BANDS = 32


def banded_skyline(candidates: DataFrame, space: geo.Space = geo.PLANE) -> DataFrame:
    """``region_skyline`` where a region may have very many candidates: no window holds a whole region. The best
    score that enters in each distance band and the running maximum over the few bands come first; what scores
    no more than the bands before is settled by that, in no order, and so is what lies nearer than any entry.
    Only the rest is sorted, band by band."""
    width = float(2 ** (space.bits + 1)) / BANDS

    def band(c):
        return F.least(F.lit(BANDS - 1), F.floor(F.sqrt(c.cast("double")) / width)).cast("int")

    rows = candidates.withColumns({"__near": band(F.col("near2")), "__far": band(F.col("far2"))})
    entries = rows.groupBy("fset", "region", F.col("__far").alias("__b")).agg(F.max("w").alias("__w"), F.min("far2").alias("__first"))
    own = entries.groupBy("fset", "region").agg(F.map_from_entries(F.collect_list(F.struct("__b", "__w"))).alias("__best"), F.min("__first").alias("__first"))  # BANDS entries a region at most
    below = F.expr(f"transform(sequence(0, {BANDS - 1}), b -> array_max(map_values(map_filter(__best, (k, v) -> k < b))))")
    summary = cut(own.select("fset", "region", "__first", below.alias("__below")), "region-bands")
    marked = rows.join(summary, ["fset", "region"])
    near_best, far_best = F.get("__below", F.col("__near")), F.get("__below", F.col("__far"))
    marked = marked.withColumns({
        "__open": F.col("near2") < F.col("__first"),
        "__lost": F.coalesce((near_best >= F.col("w")) & (F.col("near2") >= F.col("__first")), F.lit(False)),
        "__enters": F.coalesce(far_best < F.col("w"), F.lit(True)),
    }).drop("__below", "__first")
    marked = cut(marked, "region-marked")
    safe = marked.where("__open").select(*candidates.columns)
    names = [c for c in candidates.columns if c not in ("fset", "region", "w")]
    row = F.struct(*names)
    probe = marked.where("not __open and not __lost").select("fset", "region", F.col("__near").alias("__b"), F.col("near2").alias("__key"), F.col("w").alias("__probe"), F.lit(None).cast("double").alias("__enter"), row.alias("__row"))
    enter = marked.where("__enters").select("fset", "region", F.col("__far").alias("__b"), F.col("far2").alias("__key"), F.lit(None).cast("double").alias("__probe"), F.col("w").alias("__enter"), F.lit(None).cast(candidates.select(row.alias("r")).schema["r"].dataType).alias("__row"))
    return safe.unionByName(_unbeaten(probe.unionByName(enter), ["fset", "region", "__b"]).select(*candidates.columns))


def hierarchy(objects: DataFrame, features: DataFrame, level: int, space: geo.Space = geo.PLANE) -> DataFrame:
    """(fset, region, feat_id, x, y, w) of the survivors of every level-``level`` cell that holds objects.
    Coarse regions come first, from cell summaries; a child's survivors are among its parent's, since its box
    lies inside, so each further level filters the one before by an equi-join on the parent."""
    keep = ["fset", "region", "feat_id", "x", "y", "w"]
    start = min(level, REGION_LEVEL)
    placed = objects.withColumn("__cell", space.cell(F.col("x"), F.col("y"), level))
    finest = cut(boxes(placed, "__cell").drop("n"), "region-boxes")

    def boxes_at(lv: int) -> DataFrame:
        up = finest.withColumn("region", geo.parent(F.col("__cell"), level - lv))
        return up.groupBy("region").agg(F.min("xlo").alias("xlo"), F.min("ylo").alias("ylo"), F.max("xhi").alias("xhi"), F.max("yhi").alias("yhi"))

    box = boxes_at(start)
    links = prune_cells(box, feature_cells(features, space=space), space)
    celled = features.withColumn("fcell", space.cell(F.col("x"), F.col("y"), FEATURE_LEVEL))
    # links and boxes of the first level are bounded by the grids
    rows = celled.join(F.broadcast(links), ["fset", "fcell"]).join(F.broadcast(box), "region")
    found = banded_skyline(near_far(rows, keep, space), space).drop("near2", "far2")
    for lv in range(start + 1, level + 1):
        child = boxes_at(lv).withColumn("__parent", geo.parent(F.col("region")))
        above = found.withColumnRenamed("region", "__parent")
        found = region_skyline(near_far(above.join(child, "__parent"), keep, space)).drop("near2", "far2")
        if (lv - start) % 3 == 0:
            found = cut(found, "region-level")
    return found


def flat(objects_with_region: DataFrame, features: DataFrame, space: geo.Space = geo.PLANE) -> DataFrame:
    """Survivors of each region of a grouping that is no hierarchy; its boxes go through the coarse grid's
    survivors first."""
    placed = objects_with_region.withColumn("__coarse", space.cell(F.col("x"), F.col("y"), REGION_LEVEL))
    coarse = hierarchy(objects_with_region, features, REGION_LEVEL, space).withColumnRenamed("region", "__coarse")
    box = boxes(placed, "region").drop("n")
    touched = placed.select("region", "__coarse").distinct()
    # a region's features are those that survive in any coarse cell it has objects in
    rows = coarse.join(touched, "__coarse").drop("__coarse").distinct().join(box, "region")
    return region_skyline(near_far(rows, ["fset", "region", "feat_id", "x", "y", "w"], space)).drop("near2", "far2")

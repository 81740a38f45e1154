"""Scores of objects group by group, from the features alone.

A group is objects that lie together and go to one task. Every task is given the best features of each set, and its
objects look at them in tiers, each some times the one before: an object looks only as far as a feature can still change
its score, and leaves off once none can. Objects that the best features do not settle meet the others too, those that
lie as near to their cell as any of them still looks. No pairs become rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geo, scoring
from ..model import RankQuery
from ..scratch import cut
from . import regions, tiers

#: Levels of the groups that are dealt, parts of each, and the level of the feature cells; both bounded by the grid.
GROUP_LEVEL, PARTS, CELL_LEVEL = 4, 16, 6
#: Best features of a set that every task is given; objects that are done at once; open objects that give a cell, and
#: the finest level of those cells.
BEST, AT_ONCE, CELL_OBJECTS, MOST_CELLS = 1 << 16, 1 << 16, 1 << 14, 6
#: A reach that nothing exceeds.
ANY = 1 << 40
FOUND = "obj_id bigint, fset int, x bigint, y bigint, d2 bigint, w double, reach double"


def distinct_places(features: DataFrame) -> DataFrame:
    """Features of one place and set as one, with the best of their scores."""
    return features.groupBy("fset", "x", "y").agg(F.max("w").alias("w"))


class Given:
    """Features of one set in the order they are looked at, in tiers that are made when first asked for: by falling
    score, for nearest features in no order."""

    def __init__(self, rows: pd.DataFrame, cond: str):
        x, y, w = rows["x"].to_numpy(), rows["y"].to_numpy(), rows["w"].to_numpy()
        order = np.random.default_rng(len(w)).permutation(len(w)) if cond == "nn" else np.lexsort((y, x, -w))
        self.x, self.y, self.w = x[order], y[order], w[order]
        self.made: list[tuple[int, tiers.Tier]] = []

    def tiers(self):
        at, size = 0, tiers.FIRST
        for i in range(len(self.w)):
            if at >= len(self.w):
                return
            to = min(len(self.w), at + size)
            if i == len(self.made):
                self.made.append((at, tiers.Tier(self.x[at:to], self.y[at:to], np.arange(at, to))))
            yield self.made[i]
            at, size = to, size * tiers.GROWTH


def _greatest(owner: np.ndarray, *keys: np.ndarray) -> np.ndarray:
    """The first row of each owner that has its greatest first key, of those the greatest second one; owners rise."""
    rows = np.arange(len(owner))
    for key in keys:
        own, of = owner[rows], key[rows]
        starts = np.flatnonzero(np.diff(own, prepend=-1))
        if not len(starts):
            return rows
        most = np.maximum.reduceat(of, starts)
        rows = rows[of == np.repeat(most, np.diff(starts, append=len(own)))]
    return rows[np.diff(owner[rows], prepend=-1) != 0]


def within(ox: np.ndarray, oy: np.ndarray, given: Given, r: float, metric: str) -> tuple[np.ndarray, np.ndarray]:
    """The best feature within the radius (-1: none) and its d2."""
    at, dist, left = np.full(len(ox), -1), np.zeros(len(ox), dtype=np.int64), np.arange(len(ox))
    for _, tier in given.tiers():
        if not len(left):
            break
        x, y, hit = ox[left], oy[left], np.full(len(left), len(given.w))
        for o, f in tier.near(x, y, np.full(len(left), int(r) + 1)):
            some = tiers.squared(metric, x[o] - tier.x[f], y[o] - tier.y[f]).astype(float) <= float(r) ** 2
            np.minimum.at(hit, o[some], tier.number[f[some]])
        got = hit < len(given.w)
        at[left[got]] = hit[got]
        left = left[~got]
    some = np.flatnonzero(at >= 0)
    dist[some] = tiers.squared(metric, ox[some] - given.x[at[some]], oy[some] - given.y[at[some]])
    return at, dist


def value_of(d2: np.ndarray, w: np.ndarray, r: float) -> np.ndarray:
    return w * 2.0 ** (-np.sqrt(d2.astype(float)) / r)


def reach_of(v: np.ndarray, w: float, r: float) -> np.ndarray:
    """How far a feature of score ``w`` may lie to have more influence than ``v``, a place more."""
    out = np.full(len(v), float(ANY))
    some = v > 0
    out[some] = np.maximum(0.0, np.floor(r * np.log2(w / v[some]))) + 1 if w > 0 else 0.0
    return np.minimum(out, ANY)


def strongest(ox: np.ndarray, oy: np.ndarray, given: Given, r: float, metric: str, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The feature of more influence than ``start`` and all others (-1: none) and its d2."""
    at, dist, v = np.full(len(ox), -1), np.zeros(len(ox), dtype=np.int64), start.copy()
    for first, tier in given.tiers():
        left = np.flatnonzero(v < given.w[first])
        if not len(left):
            break
        x, y = ox[left], oy[left]
        for o, f in tier.near(x, y, reach_of(v[left], given.w[first], r).astype(np.int64)):
            d2 = tiers.squared(metric, x[o] - tier.x[f], y[o] - tier.y[f])
            number = tier.number[f]
            value = value_of(d2, given.w[number], r)
            some = np.flatnonzero(value > v[left[o]])
            rows = some[_greatest(o[some], value[some])]
            own = left[o[rows]]
            at[own], dist[own], v[own] = number[rows], d2[rows], value[rows]
    return at, dist


def nearest(ox: np.ndarray, oy: np.ndarray, given: Given, metric: str, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nearest feature no farther than ``start`` (d2), the best of equally near ones (-1: none), and its d2."""
    at, dist = np.full(len(ox), -1), start.copy()
    for _, tier in given.tiers():
        reach = np.where(dist == np.iinfo(np.int64).max, ANY, np.sqrt(dist.astype(float)).astype(np.int64) + 1)
        for o, f in tier.near(ox, oy, reach):
            d2 = tiers.squared(metric, ox[o] - tier.x[f], oy[o] - tier.y[f])
            number = tier.number[f]
            some = np.flatnonzero(d2 <= dist[o])
            rows = some[_greatest(o[some], -d2[some], given.w[number[some]])]
            own = o[rows]
            better = (d2[rows] < dist[own]) | (at[own] < 0) | (given.w[number[rows]] > given.w[at[own]])
            at[own[better]], dist[own[better]] = number[rows[better]], d2[rows[better]]
    return at, dist


def best_of(features: DataFrame, fsets: tuple[int, ...]) -> dict[int, tuple[pd.DataFrame, bool]]:
    """The BEST best features (x, y, w) of each set, for every task, and whether the set has others."""
    out = {}
    for f in fsets:
        rows = features.where(F.col("fset") == f).select("x", "y", "w").orderBy(F.col("w").desc(), "x", "y").limit(BEST + 1).toArrow().to_pandas()
        out[f] = rows.iloc[:BEST], len(rows) > BEST
    return out


def _others(best: dict[int, tuple[pd.DataFrame, bool]], fsets: tuple[int, ...]) -> Column:
    """Whether a feature is none of the best ones."""
    out = F.lit(False)
    for f in fsets:
        rows, more = best[f]
        if more:
            x, y, w = int(rows["x"].iloc[-1]), int(rows["y"].iloc[-1]), float(rows["w"].iloc[-1])
            after = (F.col("x") > x) | ((F.col("x") == x) & (F.col("y") > y))
            out = out | ((F.col("fset") == f) & ((F.col("w") < w) | ((F.col("w") == w) & after)))
    return out


def _settled(objects: DataFrame, best: dict[int, tuple[pd.DataFrame, bool]], q: RankQuery, space: geo.Space) -> DataFrame:
    """FOUND rows from the best features: d2 below 0 where there is none, reach below 0 where others do not count."""
    cond, metric, radii = q.cond, space.metric, {f: q.radius(f) for f in q.fsets}
    some = {f: best[f] for f in q.fsets}

    def one(fset: int, given: Given, more: bool, ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> pd.DataFrame:
        r = radii[fset]
        reach = np.full(len(x), -1.0)
        if cond == "rng":
            at, d2 = within(x, y, given, r, metric)
            reach[at < 0] = int(r) + 1.0
        elif cond == "inf":
            at, d2 = strongest(x, y, given, r, metric, np.full(len(x), -1.0))
            v, last = value_of(d2, given.w[at], r), given.w[-1]
            reach[v < last] = reach_of(v[v < last], last, r)
        else:
            at, d2 = nearest(x, y, given, metric, np.full(len(x), np.iinfo(np.int64).max))
            reach = np.floor(np.sqrt(d2.astype(float))) + 1
        none = at < 0
        rows = pd.DataFrame({"obj_id": ids, "fset": fset, "x": x, "y": y, "d2": np.where(none, -1, d2), "w": np.where(none, 0.0, given.w[at]), "reach": reach if more else -1.0})
        return rows[~none | (rows["reach"].to_numpy() >= 0)]

    def run(batches):
        givens = {f: (Given(rows, cond), more) for f, (rows, more) in some.items() if len(rows)}

        def work(held):
            ids, x, y = (np.concatenate([b[c].to_numpy() for b in held]) for c in ("obj_id", "x", "y"))
            order = np.lexsort((y, x // max(1, int(np.ptp(x)) // 64)))
            for f, (given, more) in givens.items():
                yield one(f, given, more, ids[order], x[order], y[order])

        held, size = [], 0
        for batch in batches:
            held.append(batch)
            size += len(batch)
            if size >= AT_ONCE:
                yield from work(held)
                held, size = [], 0
        if held:
            yield from work(held)

    spark = objects.sparkSession
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * spark.sparkContext.defaultParallelism)
    dealt = objects.select("obj_id", "x", "y").repartition(tasks, space.cell(F.col("x"), F.col("y"), GROUP_LEVEL), F.pmod(F.xxhash64("obj_id"), F.lit(PARTS)))
    return dealt.mapInPandas(run, FOUND)


def _further(open_: DataFrame, features: DataFrame, others: Column, q: RankQuery, space: geo.Space) -> DataFrame:
    """FOUND rows of the open objects from the other features, cell by cell."""
    cond, metric, radii = q.cond, space.metric, {f: q.radius(f) for f in q.fsets}
    corners = ("xlo", "ylo", "xhi", "yhi")
    level = min(MOST_CELLS, regions.fit_level(open_.count(), CELL_OBJECTS))
    celled = open_.withColumn("cell", space.cell(F.col("x"), F.col("y"), level))
    # a row a cell and set, bounded by the grid
    box = celled.groupBy("cell", "fset").agg(
        F.min("x").alias("r_xlo"), F.min("y").alias("r_ylo"), F.max("x").alias("r_xhi"), F.max("y").alias("r_yhi"),
        F.max("reach").alias("far"), F.ceil(F.count("*") / CELL_OBJECTS).cast("int").alias("parts"),
    )
    cells = cut(box, "open-cells")
    wanted = features.where(others)
    summaries = regions.feature_cells(wanted, CELL_LEVEL, space).select("fset", "fcell", *[F.col(c).alias(f"c_{c}") for c in corners])
    square = F.col("far") * F.col("far")
    links = cut(summaries.join(F.broadcast(cells), "fset").where(space.box_min_d2("r_", "c_").cast("double") <= square).drop(*[f"c_{c}" for c in corners]), "open-links")
    placed = wanted.withColumn("fcell", space.cell(F.col("x"), F.col("y"), CELL_LEVEL))
    near = placed.join(links, ["fset", "fcell"]).where(space.min_d2(F.col("x"), F.col("y"), "r_").cast("double") <= square)
    # a cell of very many objects goes to several tasks
    t = near.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select("cell", "fset", "part", "x", "y", "w")
    o = celled.join(F.broadcast(cells.select("cell", "fset", "parts")), ["cell", "fset"]).withColumn("part", F.pmod(F.xxhash64("obj_id"), F.col("parts")).cast("int")).drop("parts")

    def work(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({c.split()[0]: [] for c in FOUND.split(", ")})
        fset, given = int(a["fset"].iloc[0]), Given(b, cond)
        x, y = a["x"].to_numpy(), a["y"].to_numpy()
        if cond == "rng":
            at, d2 = within(x, y, given, radii[fset], metric)
        elif cond == "inf":
            at, d2 = strongest(x, y, given, radii[fset], metric, value_of(a["d2"].to_numpy(), a["w"].to_numpy(), radii[fset]))
        else:
            at, d2 = nearest(x, y, given, metric, a["d2"].to_numpy())
        rows = a[["obj_id", "fset", "x", "y"]].assign(d2=d2, w=given.w[at], reach=-1.0)
        return rows[at >= 0]

    keys = ("cell", "fset", "part")
    return o.groupBy(*keys).cogroup(t.groupBy(*keys)).applyInPandas(work, FOUND)


def partial_scores(objects: DataFrame, features: DataFrame, q: RankQuery, space: geo.Space, best: dict[int, tuple[pd.DataFrame, bool]] | None = None) -> DataFrame:
    """(obj_id, fset, v) of every object and set that has an eligible feature. ``best`` is ``best_of`` the features."""
    best = best_of(features, q.fsets) if best is None else best
    found, further = _settled(objects, best, q, space), None
    if any(best[f][1] for f in q.fsets):
        found = cut(found, "group-found")
        open_ = found.where("reach >= 0")
        if not open_.isEmpty():
            further = _further(open_, features, _others(best, q.fsets), q, space)
    d = F.sqrt(F.col("d2").cast("double"))
    if further is None:
        value = scoring.influence(d, F.col("w"), scoring.radius_of(q)) if q.cond == "inf" else F.col("w")
        return found.where("d2 >= 0").select("obj_id", "fset", value.alias("v"))
    rows = found.where("d2 >= 0").unionByName(further).withColumn("d", d)
    return rows.groupBy("obj_id", "fset").agg(scoring.partial(q).alias("v"))

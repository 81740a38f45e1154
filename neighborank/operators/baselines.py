"""Methods that use no pair index: they look at features around objects while the query runs.

grouped_probe scores every object, a cell of objects at a time. object_bound bounds cells of objects and opens
them by falling bound. lean_object_bound bounds from feature-cell summaries alone and gives up objects set by
set. feature_combo goes through combinations of feature cells by falling best score.
"""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geo, scoring
from ..model import TIE_DECIMALS, NotSupported, RankQuery
from ..scratch import cut
from . import groups, materialize, regions

CELL_LEVEL = 4
SUPPORT = {
    "grouped_probe": ("rng", "nn", "inf"),
    "object_bound": ("rng", "nn", "inf"),
    "lean_object_bound": ("rng", "inf"),
    "feature_combo": ("rng",),
}


def _checked(name: str, q: RankQuery) -> None:
    if q.custom is not None or q.cond not in SUPPORT[name]:
        raise NotSupported(f"{name} has no version for {q.cond}")


def near_pairs(objects: DataFrame, features: DataFrame, radius: float, space: geo.Space = geo.PLANE) -> DataFrame:
    """Pairs within ``radius``: an equi-join on cells about as wide as it, then the exact test."""
    level = max(0, min(10, space.bits - max(1, int(max(1.0, radius)).bit_length())))
    reach = int(radius) // space.width(level) + 1
    rows = materialize.ring_pairs(objects.select("obj_id", "x", "y"), features, level, reach, -1, space)
    return rows.where(F.col("d2").cast("double") <= F.lit(float(radius) ** 2))


def space_of(objects: DataFrame, features: DataFrame, q: RankQuery) -> geo.Space:
    space = geo.Space.of(objects, features, metric=q.metric)
    if not space.boxed:
        raise NotSupported(f"cells do not bound {q.metric} distances")
    return space


def features_of(features: DataFrame, q: RankQuery) -> DataFrame:
    """The query's features as a table, which every wave reads: a row a set and place, with the best score there."""
    return cut(groups.distinct_places(features.where(F.col("fset").isin(*q.fsets))), "query-features")


def exact_scores(objects: DataFrame, features: DataFrame, q: RankQuery, space: geo.Space, best: dict | None = None) -> DataFrame:
    """Total scores of ``objects`` (obj_id, x, y) from ``features_of``, group by group; waves share the ``best`` of them."""
    return scoring.total_scores(groups.partial_scores(objects, features, q, space, best), q)


def grouped_probe(objects: DataFrame, features: DataFrame, q: RankQuery, counters: dict | None = None) -> DataFrame:
    """Every object is scored, so the work does not depend on k."""
    _checked("grouped_probe", q)
    objects = scoring.restrict(objects, q)
    if counters is not None:
        counters["objects"] = objects.count()
    return scoring.answers(exact_scores(objects, features_of(features, q), q, space_of(objects, features, q)), objects, q)


def _cells(objects: DataFrame, level: int, space: geo.Space) -> tuple[DataFrame, DataFrame]:
    placed = objects.withColumn("cell", space.cell(F.col("x"), F.col("y"), level))
    return placed, regions.boxes(placed).select("cell", *[F.col(c).alias(f"o_{c}") for c in ("xlo", "ylo", "xhi", "yhi")], "n")


def _feature_boxes(features: DataFrame, level: int, space: geo.Space) -> DataFrame:
    return regions.feature_cells(features, level, space).select("fset", "fcell", "wmax", *[F.col(c).alias(f"f_{c}") for c in ("xlo", "ylo", "xhi", "yhi")])


def cell_bounds(boxes: DataFrame, summaries: DataFrame, q: RankQuery, space: geo.Space = geo.PLANE) -> DataFrame:
    """(cell, fset, ub, n): no object of the cell has a higher partial score. Both sides are summaries of at
    most 4**level cells, so their product is bounded."""
    both = summaries.crossJoin(F.broadcast(boxes))
    near2, far2 = space.box_min_d2("o_", "f_").cast("double"), space.box_max_d2("o_", "f_").cast("double")
    if q.cond == "rng":
        ub = F.max(F.when(near2 <= scoring.squared_radius(q), F.col("wmax")))
    elif q.cond == "inf":
        ub = F.max(scoring.influence(F.sqrt(near2), F.col("wmax"), scoring.radius_of(q)))
    else:
        reach = both.groupBy("cell", "fset").agg(F.min(far2).alias("reach"))  # some feature is surely no farther
        both = both.join(reach, ["cell", "fset"])
        ub = F.max(F.when(near2 <= F.col("reach"), F.col("wmax")))
    return both.groupBy("cell", "n", "fset").agg(F.coalesce(ub, F.lit(0.0)).alias("ub"))


def cell_totals(bounds: DataFrame, q: RankQuery) -> list[tuple[int, float, int]]:
    """(cell, bound, objects) best bound first; a row a cell, bounded by the grid."""
    per = bounds.groupBy("cell", "n").agg(*[F.coalesce(F.max(F.when(F.col("fset") == f, F.col("ub"))), F.lit(0.0)).alias(f"u{f}") for f in q.fsets])
    total = scoring.combine_columns(q, {f: F.col(f"u{f}") for f in q.fsets})
    rows = per.select("cell", "n", F.round(total, TIE_DECIMALS).alias("ub")).collect()
    return sorted(((r["cell"], r["ub"], r["n"]) for r in rows), key=lambda r: (-r[1], r[0]))


def _kth(scores: DataFrame, k: int) -> float | None:
    best = scores.orderBy(F.round("score", TIE_DECIMALS).desc(), "obj_id").limit(k).collect()
    return round(best[-1]["score"], TIE_DECIMALS) if len(best) == k else None


def _visit(objects: DataFrame, features: DataFrame, q: RankQuery, level: int, counters: dict | None, lean: bool) -> DataFrame:
    space = space_of(objects, features, q)
    placed, boxes = _cells(objects, level, space)
    placed, wanted = cut(placed, "bound-objects"), features_of(features, q)
    summaries = cut(_feature_boxes(wanted, level, space), "bound-summaries")
    queue = cell_totals(cell_bounds(boxes, summaries, q, space), q)
    best = groups.best_of(wanted, q.fsets)
    scores, kth, at, size, opened = None, None, 0, 16, 0
    while at < len(queue):
        wave = queue[at : at + size]
        at, size = at + len(wave), size * 4
        chosen = placed.where(F.col("cell").isin(*[c for c, _, _ in wave]))
        opened += sum(n for _, _, n in wave)
        new = _lean_scores(chosen, wanted, summaries, q, kth, space, best) if lean else exact_scores(chosen.select("obj_id", "x", "y"), wanted, q, space, best)
        scores = cut(new if scores is None else scores.unionByName(new), "bound-scores")
        kth = _kth(scores, q.k)
        if kth is not None and at < len(queue) and kth > queue[at][1]:
            break
    if counters is not None:
        counters |= {"objects": opened, "cells": at}
    if scores is None:
        scores = objects.select("obj_id", F.lit(0.0).alias("score")).limit(0)
    return scoring.answers(scores, objects, q)


def object_bound(objects: DataFrame, features: DataFrame, q: RankQuery, counters: dict | None = None, level: int = CELL_LEVEL) -> DataFrame:
    _checked("object_bound", q)
    return _visit(scoring.restrict(objects, q), features, q, level, counters, False)


def _lean_scores(chosen: DataFrame, features: DataFrame, summaries: DataFrame, q: RankQuery, kth: float | None, space: geo.Space, best: dict | None = None) -> DataFrame:
    """Scores set by set; after each set, objects whose known partials and remaining bounds (from summaries)
    cannot reach the k-th score are given up. Bounds are of small cells of objects first, and by object only
    for the summaries that can count in its cell."""
    state = chosen.select("obj_id", "x", "y")
    if kth is not None:
        fine = space.cell(F.col("x"), F.col("y"), CELL_LEVEL + 2)
        boxes = regions.boxes(chosen.withColumn("cell", fine)).select("cell", *[F.col(c).alias(f"o_{c}") for c in ("xlo", "ylo", "xhi", "yhi")], "n")
        per = cell_bounds(boxes, summaries, q, space).groupBy("cell").pivot("fset", list(q.fsets)).agg(F.max("ub"))
        bounds = per.select("cell", *[F.coalesce(F.col(str(f)), F.lit(0.0)).alias(f"p{f}") for f in q.fsets])
        state = state.withColumn("cell", fine).join(bounds, "cell").drop("cell")
    else:
        state = state.withColumns({f"p{f}": F.lit(float("inf")) for f in q.fsets})
    for f in q.fsets:
        if kth is not None:
            upper = scoring.combine_columns(q, {g: F.col(f"p{g}") for g in q.fsets})
            state = state.where(F.round(upper, TIE_DECIMALS) >= kth)
        one = q.but(fsets=(f,), agg="sum", where=None, radii={f: q.radius(f)})
        got = exact_scores(state.select("obj_id", "x", "y"), features.where(F.col("fset") == f), one, space, best)
        state = state.drop(f"p{f}").join(got.select("obj_id", F.col("score").alias(f"p{f}")), "obj_id", "left").withColumn(f"p{f}", F.coalesce(f"p{f}", F.lit(0.0)))
        state = cut(state, "lean-state")
    return state.select("obj_id", scoring.combine_columns(q, {f: F.col(f"p{f}") for f in q.fsets}).alias("score"))


def lean_object_bound(objects: DataFrame, features: DataFrame, q: RankQuery, counters: dict | None = None, level: int = CELL_LEVEL) -> DataFrame:
    _checked("lean_object_bound", q)
    return _visit(scoring.restrict(objects, q), features, q, level, counters, True)


#: Combinations of a wave at most; the driver holds no more of them.
MOST_COMBOS = 2048


def combos(summaries: dict[int, list[tuple]], q: RankQuery, low: float, high: float):
    """(bound, cells) of the combinations of one cell a set, or none of it, whose bound lies in [low, high), cells
    pairwise within twice the radius. Rows are (fcell, wmax, xlo, ylo, xhi, yhi). A walk set by set that leaves a
    branch once even the best cells of the sets to come do not reach ``low``: it holds one combination at a time."""
    lists = [sorted(summaries.get(f, []), key=lambda c: (-c[1], c[0])) + [None] for f in q.fsets]
    best = {f: (cells[0][1] if cells[0] else 0.0) for f, cells in zip(q.fsets, lists, strict=True)}

    def close(i: int, j: int, a, b) -> bool:
        if a is None or b is None:
            return True
        gx, gy = max(0, a[2] - b[4], b[2] - a[4]), max(0, a[3] - b[5], b[3] - a[5])
        d2 = {"euclid": gx * gx + gy * gy, "manhattan": (gx + gy) ** 2, "chebyshev": max(gx, gy) ** 2}[q.metric]
        return d2 <= (q.radius(q.fsets[i]) + q.radius(q.fsets[j])) ** 2

    def walk(i: int, cells: list, parts: dict[int, float]):
        if i == len(lists):
            bound = scoring.combine_numbers(q, parts)
            if low <= bound < high:
                yield bound, list(cells)
            return
        for cell in lists[i]:
            parts[q.fsets[i]] = cell[1] if cell else 0.0
            if scoring.combine_numbers(q, parts) < low:
                break  # cells come by falling score, so the rest of the list reaches no more
            if all(close(j, i, cells[j], cell) for j in range(i)):
                yield from walk(i + 1, [*cells, cell], dict(parts))

    yield from walk(0, [], dict(best))


def _near_combos(objects: DataFrame, wave: list, q: RankQuery, space: geo.Space, level: int) -> DataFrame:
    """Objects within the radius of all cells of a combination: an equi-join on the grid cells that the reach of
    its first cell covers, then the exact tests."""
    names = [f"{c}{i}" for i in range(len(q.fsets)) for c in ("xlo", "ylo", "xhi", "yhi")]
    rows = []
    for _, cells in wave:
        i = next(i for i, c in enumerate(cells) if c)
        r = int(q.radius(q.fsets[i])) + 1
        at = [(cells[i][2] - r - space.x0, cells[i][4] + r - space.x0), (cells[i][3] - r - space.y0, cells[i][5] + r - space.y0)]
        (ax, bx), (ay, by) = ((max(0, a) // space.width(level), min((1 << level) - 1, max(0, b) // space.width(level))) for a, b in at)
        rows.append((ax, bx, ay, by, *itertools.chain.from_iterable(c[2:] if c else (None,) * 4 for c in cells)))
    spans = "ax bigint, bx bigint, ay bigint, by bigint, "
    boxes = objects.sparkSession.createDataFrame(rows, spans + ", ".join(f"{n} bigint" for n in names))
    boxes = boxes.withColumn("cx", F.explode(F.sequence("ax", "bx"))).withColumn("cy", F.explode(F.sequence("ay", "by")))
    near = F.lit(True)
    for i, f in enumerate(q.fsets):
        zero = F.lit(0).cast("long")
        gx = F.greatest(zero, F.col(f"xlo{i}") - F.col("o.x"), F.col("o.x") - F.col(f"xhi{i}"))
        gy = F.greatest(zero, F.col(f"ylo{i}") - F.col("o.y"), F.col("o.y") - F.col(f"yhi{i}"))
        near = near & (F.col(f"xlo{i}").isNull() | (space.both(gx, gy).cast("double") <= q.radius(f) ** 2))
    cx, cy = space.axes(F.col("x"), F.col("y"), level)
    o = objects.select("obj_id", "x", "y").withColumns({"cx": cx, "cy": cy})
    on = (F.col("o.cx") == F.col("b.cx")) & (F.col("o.cy") == F.col("b.cy")) & near
    return o.alias("o").join(F.broadcast(boxes).alias("b"), on, "left_semi").select("obj_id", "x", "y")


def feature_combo(objects: DataFrame, features: DataFrame, q: RankQuery, counters: dict | None = None, level: int = 3) -> DataFrame:
    """Combinations of feature cells in slices of falling bound; objects near all cells of one are scored, until no
    further combination can do better. A wave holds at most MOST_COMBOS of them."""
    _checked("feature_combo", q)
    objects = scoring.restrict(objects, q)
    wanted = features_of(features, q)
    space = space_of(objects, wanted, q)
    rows = regions.feature_cells(wanted, level, space).collect()  # a row a cell and set, bounded by the grid
    by_set: dict[int, list[tuple]] = {}
    for r in rows:
        by_set.setdefault(r["fset"], []).append((r["fcell"], r["wmax"], r["xlo"], r["ylo"], r["xhi"], r["yhi"]))
    top = scoring.combine_numbers(q, {f: max((c[1] for c in by_set.get(f, [])), default=0.0) for f in q.fsets})
    best = groups.best_of(wanted, q.fsets)
    scores, kth, made, high, step = None, None, 0, float("inf"), 0.05
    tie = 10.0**-TIE_DECIMALS
    while True:
        # objects whose best combination has no cells score 0 and are left to the zero fill
        low = max(tie, top * (1 - step), kth - tie if kth is not None else tie)
        walk = combos(by_set, q, low, high)
        while wave := list(itertools.islice(walk, MOST_COMBOS)):
            made += len(wave)
            chosen = _near_combos(objects, wave, q, space, level + 2)
            if scores is not None:
                chosen = chosen.join(scores.select("obj_id"), "obj_id", "left_anti")
            chosen = cut(chosen, "combo-objects")
            new = exact_scores(chosen, wanted, q, space, best)
            new = chosen.select("obj_id").join(new, "obj_id", "left").select("obj_id", F.coalesce("score", F.lit(0.0)).alias("score"))
            scores = cut(new if scores is None else scores.unionByName(new), "combo-scores")
        kth = _kth(scores, q.k) if scores is not None else None
        if low <= tie or (kth is not None and low <= kth - tie):
            break
        high, step = low, 2 * step
    if counters is not None:
        counters |= {"combos": made, "objects": 0 if scores is None else scores.count()}
    if scores is None:
        scores = objects.select("obj_id", F.lit(0.0).alias("score")).limit(0)
    if not q.fill_zero:
        scores = scores.where("score > 0")
    return scoring.answers(scores, objects, q)


METHODS = {"grouped_probe": grouped_probe, "object_bound": object_bound, "lean_object_bound": lean_object_bound, "feature_combo": feature_combo}


def run(name: str, objects: DataFrame, features: DataFrame, q: RankQuery, **options) -> DataFrame:
    if name == "brute_force":
        return scoring.brute_force(objects, features, q)
    if name not in METHODS:
        raise ValueError(f"unknown baseline {name}")
    return METHODS[name](objects, features, q, **options)

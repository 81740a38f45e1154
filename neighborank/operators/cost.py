"""Cost and accuracy measures: index size, tile and page reads, pulls, and closed-form estimates."""

from __future__ import annotations

import math
import time
from collections import OrderedDict
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geo
from ..scratch import cut
from . import materialize, plane
from .index import PAGE_BYTES, ROW_BYTES, PairIndex


def pairs_estimate(n: int, m: int, r: float) -> float:
    """Pairs within r (unit square) if the raw distance had a chi-square(1) density, as stated in the text."""
    return n * m * math.erf(math.sqrt(r / 2))


def pairs_unit_square(n: int, m: int, r: float) -> float:
    """The exact expectation for uniform places in the unit square, r at most 1."""
    return n * m * (math.pi * r**2 - 8 * r**3 / 3 + r**4 / 2)


def expected_skyline(m: int, distinct_scores: int | None = None) -> float:
    """Expected pairs of an object's skyline if distance and score are independent: a harmonic number."""
    n = min(m, distinct_scores or m)
    return sum(1 / i for i in range(1, n + 1)) if n < 10**6 else math.log(n) + 0.5772156649


def q_error(estimate: float, actual: float) -> float:
    if estimate <= 0 or actual <= 0:
        return math.inf
    return max(estimate / actual, actual / estimate)


def index_size(pairs: DataFrame) -> DataFrame:
    """Per set: objects, rows, mean rows an object, bytes and pages."""
    per = pairs.groupBy("fset").agg(F.countDistinct("obj_id").alias("objects"), F.count("*").alias("rows"))
    return per.withColumns({"mean_rows": F.col("rows") / F.col("objects"), "bytes": F.col("rows") * ROW_BYTES, "pages": F.ceil(F.col("rows") * ROW_BYTES / PAGE_BYTES)})


def build_work(objects: DataFrame, features: DataFrame, target: int = 32) -> DataFrame:
    """What a build by regions examines, per set: all pairs there are, features that survive (once a region), pairs
    tested for an object's skyline, and pairs kept."""
    objects = objects.select("obj_id", "x", "y")
    space = geo.Space.of(objects, features)
    placed, found = materialize.gridded(objects, features, target, space)
    found = cut(found, "survivors")
    sizes = placed.groupBy("region").agg(F.count("*").alias("__o"))
    lists = found.groupBy("fset", "region").agg(F.count("*").alias("__f"))
    tested = lists.join(sizes, "region").groupBy("fset").agg(F.sum("__f").alias("survivors"), F.sum(F.col("__o") * F.col("__f")).alias("tested"))
    both = placed.alias("o").join(found.alias("t"), F.col("o.region") == F.col("t.region"))
    kept = plane.pair_skyline(plane.with_distance(both, space)).groupBy("fset").agg(F.count("*").alias("kept"))
    n = objects.count()
    whole = features.groupBy("fset").agg((F.count("*") * F.lit(n)).alias("all_pairs"))
    return whole.join(tested, "fset", "left").join(kept, "fset", "left").select("fset", "all_pairs", "survivors", "tested", "kept")


def io(index: PairIndex, buffer_pages: int = 0) -> dict[str, int]:
    """Tiles, rows, bytes and simulated 4 KB pages of the index's reads so far, with an optional LRU buffer."""
    by_key = {t.key: t for t in index.manifest}
    kept: OrderedDict = OrderedDict()
    out = {"tiles": 0, "rows": 0, "bytes": 0, "pages": 0}
    for key in index.reads:
        t = by_key[key]
        out["tiles"] += 1
        out["rows"] += t.n
        out["bytes"] += t.bytes
        for page in range(t.pages):
            if (key, page) in kept:
                kept.move_to_end((key, page))
                continue
            out["pages"] += 1
            kept[key, page] = True
            while len(kept) > buffer_pages:
                kept.popitem(last=False)
    return out


def buffer_for(objects: int, features: int, share: float = 0.002) -> int:
    return max(1, int((objects + features) * share))


def timed(action: Callable[[], object], repeats: int = 1) -> dict[str, float]:
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        action()
        took.append(time.perf_counter() - began)
    return {"mean_s": sum(took) / len(took), "median_s": sorted(took)[len(took) // 2]}


def report(rows: DataFrame) -> DataFrame:
    """Rollup of measured runs (method, cond, k, seconds, tiles, rows) with subtotals."""
    return rows.rollup("method", "cond", "k").agg(F.avg("seconds").alias("mean_s"), F.sum("tiles").alias("tiles"), F.sum("rows").alias("rows"))

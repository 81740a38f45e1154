"""The experiment grids on the given tables, each method on each point.

    python -m neighborank.plans.workloads SF_DIR [WORKLOAD ...] [--repeats N]

prints one JSON line a run. A repetition shifts the hashes of places, so data and index are made anew.
"""

from __future__ import annotations

import argparse
import json
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import RankQuery
from ..operators import baselines, cost, index, maintain, materialize, plane, query
from ..scratch import cut, path
from ..sources import derive

BASE = RankQuery()
KS = (1, 5, 10, 20, 50, 100)
RADII = (5_000, 10_000, 25_000, 50_000, 100_000, 200_000)
OURS = ("scan", "merge")

RUNS = "workload string, dataset string, method string, cond string, agg string, c int, k int, r double, n bigint, m bigint, rep int, seconds double, tiles bigint, pages bigint, n_rows bigint, agrees boolean"
BUILDS = "workload string, dataset string, method string, n bigint, m bigint, rep int, seconds double, n_rows bigint, expected double"


@dataclass(frozen=True)
class Data:
    """One set-up of objects and feature sets."""

    mode: str = "cn"
    table: str = "customer"
    sets: tuple[str, ...] = ("supplier", "part")
    every: int = 1

    def load(self, spark: SparkSession, sf_dir: str, rep: int) -> tuple[DataFrame, DataFrame]:
        o = derive.objects(spark, sf_dir, self.table, self.mode, rep)
        return o, derive.features(spark, sf_dir, self.sets, self.mode, rep, self.every)

    @property
    def fsets(self) -> tuple[int, ...]:
        return tuple(derive.SETS[s] for s in self.sets)

    @property
    def label(self) -> str:
        return f"{self.mode}/{self.table}/{'+'.join(self.sets)}" + (f"/{self.every}" if self.every > 1 else "")


#: The embeddings carry a single set of places, so the given non-uniform set has one feature set.
GIVEN = Data("rl", "embeddings", ("embeddings",))


def _by_count(cond: str) -> list[tuple[Data, RankQuery]]:
    data = [Data(sets=derive.EVENT_TYPES[:c]) for c in range(1, len(derive.EVENT_TYPES) + 1)]
    return [(d, BASE.but(cond=cond, fsets=d.fsets)) for d in data]


def _by_k(data: Data, cond: str) -> list[tuple[Data, RankQuery]]:
    return [(data, BASE.but(cond=cond, k=k, fsets=data.fsets)) for k in KS]


def ranking_grids() -> dict[str, list[tuple[Data, RankQuery]]]:
    default = Data()
    return {
        "k_range": [p for d in (Data("un"), default, GIVEN) for p in _by_k(d, "rng")],
        "sets_range": _by_count("rng"),
        "radius_range": [(default, BASE.but(r=r)) for r in RADII],
        "feature_count_range": [(Data(every=j), BASE) for j in (1, 2, 4, 8)],
        "object_count_range": [(Data(table=t), BASE) for t in ("customer", "orders", "lineitem")],
        "influence": _by_count("inf") + _by_k(default, "inf"),
        "nearest": _by_count("nn") + _by_k(default, "nn"),
        "score_shape": [(d, BASE.but(fsets=d.fsets)) for d in (Data(sets=("part",)), Data(sets=("view",)))],
        "aggregates": [(default, BASE.but(agg=a)) for a in ("sum", "max", "min")],
        "tied_scores": [(d, BASE.but(fsets=d.fsets)) for d in (Data(sets=("labels",)), Data(sets=("part", "labels")))],
    }


def _ids(rows) -> list[tuple[int, float]]:
    return [(r["obj_id"], round(r["score"], 6)) for r in rows]


def measure(workload: str, data: Data, queries: list[RankQuery], spark: SparkSession, sf_dir: str, rep: int) -> Iterator[tuple]:
    """All methods that have a version for the condition, on one set-up. ``agrees``: the answer is that of the
    grouped probe, which scores every object without the index."""
    o, f = (cut(x, "workload") for x in data.load(spark, sf_dir, rep))
    n, m = o.count(), f.count()
    ix = index.write(materialize.build(o, f), path(spark, "workload-index"))
    for q in queries:
        truth = None
        for method in ["grouped_probe", *[b for b in baselines.SUPPORT if b != "grouped_probe" and q.cond in baselines.SUPPORT[b]], *OURS]:
            got: list = []
            ix.reads.clear()

            trace = query.Trace()

            def act(method=method, q=q, got=got, trace=trace):
                more = {"trace": trace} if method == "merge" else {}
                df = query.run(ix, q, o, method, **more) if method in OURS else baselines.run(method, o, f, q)
                got.extend(df.collect())

            took = cost.timed(act)
            if method == "merge":  # tiles and look-ups
                io = {"tiles": trace.tiles, "pages": trace.pages, "rows": trace.rows}
            else:
                io = cost.io(ix, cost.buffer_for(n, m)) if method in OURS else dict.fromkeys(("tiles", "pages", "rows"))
            found = _ids(sorted(got, key=lambda r: r["rank"]))
            truth = found if truth is None else truth
            yield workload, data.label, method, q.cond, q.agg, len(q.fsets), q.k, float(q.r), n, m, rep, took["mean_s"], io["tiles"], io["pages"], io["rows"], found == truth


def rankings(spark: SparkSession, sf_dir: str, names=None, repeats: int = 1) -> DataFrame:
    """Measured runs of the named grids (all by default). Rows are bounded by grid points, not by data."""
    rows: list[tuple] = []
    for name, points in ranking_grids().items():
        if names is not None and name not in names:
            continue
        for data in dict.fromkeys(d for d, _ in points):
            queries = [q for d, q in points if d == data]
            for rep in range(repeats):
                rows += measure(name, data, queries, spark, sf_dir, rep)
    return spark.createDataFrame(rows, RUNS)


def _timed_rows(df: DataFrame) -> tuple[float, int]:
    got: list[int] = []
    took = cost.timed(lambda: got.append(df.count()))
    return took["mean_s"], got[0]


def builds(spark: SparkSession, sf_dir: str, repeats: int = 1) -> DataFrame:
    """Materialization by each strategy and region size, skyline size over the feature count, pairs in range
    against their estimates, and maintenance of growing shares against a fresh build. ``expected`` is the
    closed form where there is one."""
    rows: list[tuple] = []
    for rep in range(repeats):
        data = Data("un")
        o, f = (cut(x, "workload") for x in data.load(spark, sf_dir, rep))
        n, m = o.count(), f.count()

        def add(workload, method, df, expected=None, label=data.label, m=m, n=n, rep=rep):
            seconds, count = _timed_rows(df)
            rows.append((workload, label, method, n, m, rep, seconds, count, expected))

        for strategy in ("exhaustive", "per_object", "region"):
            add("materialization", strategy, materialize.build(o, f, strategy))
        for target in (4, 32, 256, 2048):
            add("materialization", f"region of {target}", materialize.build(o, f, "region", target=target))
        for grouping in ("quadtree", "strtile", "kmeans"):
            add("materialization", f"region by {grouping}", materialize.build(o, f, "region", grouping=grouping))
        for every in (1, 2, 4, 8):
            part = Data("un", sets=("part",), every=every)
            some = part.load(spark, sf_dir, rep)[1]
            count = some.count()
            distinct = some.select("w").distinct().count()
            add("skyline_size", "region", materialize.build(o, some), n * cost.expected_skyline(count, distinct), part.label, count)
        for r in RADII:
            near = baselines.near_pairs(o, f, r)
            for law in (cost.pairs_estimate, cost.pairs_unit_square):
                add("pairs_in_range", f"{law.__name__} r={r}", near, law(n, m, r / 1e6))
        stored = cut(materialize.build(o, f).select(*maintain.PAIR_COLUMNS), "stored-pairs")
        for percent in (1, 5):
            changed = f.where(F.pmod(F.xxhash64("fset", "feat_id"), F.lit(100)) < percent)
            for kind, w in (("raise", "least(1.0D, w + 0.25D)"), ("lower", "w * 0.5D")):
                changes = changed.select("fset", "feat_id", F.expr(w).alias("w"))
                fresh = plane.skyline_all(o, maintain.rescored(f, changes), "collapse").count()
                add("maintenance", f"{kind} {percent}%", maintain.rescore(stored, o, f, changes), float(fresh))
            add("maintenance", f"delete {percent}%", maintain.drop_features(stored, o, f, changed))
    return spark.createDataFrame(rows, BUILDS)


def summary(runs: DataFrame) -> DataFrame:
    """Mean cost of each method over each grid, with subtotals."""
    cells = runs.rollup("workload", "cond", "method")
    return cells.agg(F.avg("seconds").alias("mean_s"), F.avg("pages").alias("mean_pages"), F.min("agrees").alias("agrees"), F.count("*").alias("runs"))


def main() -> None:
    ask = argparse.ArgumentParser(description="Run the experiment grids.")
    ask.add_argument("sf_dir")
    ask.add_argument("workloads", nargs="*", help=f"of {', '.join(ranking_grids())}, builds; all by default")
    ask.add_argument("--repeats", type=int, default=1, help="repetitions with data and index rebuilt")
    got = ask.parse_args()
    unknown = set(got.workloads) - {*ranking_grids(), "builds"}
    if unknown:
        ask.error(f"unknown workloads: {', '.join(sorted(unknown))}")
    spark = SparkSession.builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    names = [w for w in got.workloads if w != "builds"] if got.workloads else None
    if names is None or names:
        for row in rankings(spark, got.sf_dir, names, got.repeats).collect():
            print(json.dumps(row.asDict()))
    if not got.workloads or "builds" in got.workloads:
        for row in builds(spark, got.sf_dir, got.repeats).collect():
            print(json.dumps(row.asDict()))
    spark.stop()


if __name__ == "__main__":
    main()

"""Answers from the pair index: one scan, a merge of tiles in waves, or a merge of rows.

The merge keeps, for each object seen, the best partial score of each set so far. A partial not yet seen, or
one that an unread tile might raise, is bounded by the best unread tile of its set. It ends when the k-th
lower bound is strictly above every other upper bound, that of wholly unseen objects included. Once the objects
that may still win are so few that looking them up in the copy by object reads less than further tiles would,
they are looked up.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import scoring
from ..model import TIE_DECIMALS, NotSupported, RankQuery
from ..scratch import cut
from . import access
from .index import PairIndex, Tile

POLICIES = ("round_robin", "highest_bound", "cheapest")
#: Survivors that a keyed look-up completes at most.
FEW = 1_000
SCAN_ROWS = 5_000_000


@dataclass
class Trace:
    """What an answer cost."""

    waves: int = 0
    tiles: int = 0
    rows: int = 0
    pages: int = 0
    pulls: int = 0
    lookups: int = 0  # objects looked up; their rows and pages are in rows and pages
    detailed: bool = False  # rows: note the bound after each pull
    history: list[dict] = field(default_factory=list)


def scan_scores(index: PairIndex, q: RankQuery, objects: DataFrame | None = None) -> DataFrame:
    index.admit(q)
    chosen = [t for f in q.fsets for t in access.tiles(index, q, f)]
    rows = access.eligible(index, q, chosen)
    if objects is not None:
        rows = rows.join(objects.select("obj_id"), "obj_id", "left_semi")
    return scoring.total_scores(rows.groupBy("obj_id", "fset").agg(F.max("v").alias("v")), q)


def scan_index(index: PairIndex, q: RankQuery, objects: DataFrame) -> DataFrame:
    """All eligible rows of the index in one plan."""
    allowed = None if q.where is None else scoring.restrict(objects, q)
    return scoring.answers(scan_scores(index, q, allowed), scoring.restrict(objects, q), q)


def next_wave(waiting: dict[int, list[Tile]], q: RankQuery, size: int, policy: str) -> list[Tile]:
    """Take ``size`` tiles off the sets' queues."""
    if policy not in POLICIES:
        raise ValueError(f"unknown policy {policy}")
    out: list[Tile] = []
    turn = sorted(waiting)
    while len(out) < size and any(waiting.values()):
        if policy == "round_robin":
            fset = next(f for f in turn if waiting[f])
            turn = [f for f in turn if f != fset] + [fset]
        elif policy == "highest_bound":
            fset = max((f for f in waiting if waiting[f]), key=lambda f: (access.tile_bound(waiting[f][0], q), -f))
        else:
            fset = min((f for f in waiting if waiting[f]), key=lambda f: (waiting[f][0].bytes, f))
        out.append(waiting[fset].pop(0))
    return out


def look_up(index: PairIndex, q: RankQuery, ids: list[int], trace: Trace | None = None) -> DataFrame:
    """(obj_id, score) of a bounded number of objects, from the copy by object."""
    rows = index.pairs_of(ids).where(F.col("fset").isin(*q.fsets))
    if trace is not None:
        got = rows.agg(F.count("*").alias("n"), F.count_distinct("page").alias("pages")).first()
        trace.lookups += len(ids)
        trace.rows += got["n"]
        trace.pages += got["pages"]
    parts = rows.select("obj_id", "fset", scoring.row_score(q).alias("v")).where("v is not null")
    return scoring.total_scores(parts.groupBy("obj_id", "fset").agg(F.max("v").alias("v")), q)


def ranked_merge(index: PairIndex, q: RankQuery, objects: DataFrame, policy: str = "highest_bound", first_wave: int = 8, growth: float = 1.5, few: int = FEW, trace: Trace | None = None) -> DataFrame:
    """Waves of tiles, each ``growth`` times the one before, until the answer is sure."""
    index.admit(q)
    allowed = None if q.where is None else scoring.restrict(objects, q).select("obj_id")
    waiting = {f: access.tiles(index, q, f) for f in q.fsets}
    state, size, found = None, float(first_wave), None
    names = {f: f"p{f}" for f in q.fsets}
    while any(waiting.values()):
        wave = next_wave(waiting, q, int(size), policy)
        size *= growth
        rows = access.eligible(index, q, wave)
        if allowed is not None:
            rows = rows.join(allowed, "obj_id", "left_semi")
        new = rows.groupBy("obj_id").agg(*[F.max(F.when(F.col("fset") == f, F.col("v"))).alias(c) for f, c in names.items()])
        if state is not None:
            new = state.unionByName(new).groupBy("obj_id").agg(*[F.max(c).alias(c) for c in names.values()])
        unread = {f: access.tile_bound(waiting[f][0], q) if waiting[f] else 0.0 for f in q.fsets}
        lower = scoring.combine_columns(q, {f: F.coalesce(F.col(c), F.lit(0.0)) for f, c in names.items()})
        upper = scoring.combine_columns(q, {f: F.greatest(F.coalesce(F.col(c), F.lit(0.0)), F.lit(unread[f])) for f, c in names.items()})
        bounded = cut(new.withColumns({"lb": F.round(lower, TIE_DECIMALS), "ub": F.round(upper, TIE_DECIMALS)}), "merge-state")
        best = bounded.orderBy(F.col("lb").desc(), "obj_id").limit(q.k).select("lb").collect()
        unseen = round(scoring.combine_numbers(q, unread), TIE_DECIMALS)
        kth = best[-1]["lb"] if len(best) == q.k else None
        if trace is not None:
            trace.waves += 1
            trace.tiles += len(wave)
            trace.rows += sum(t.n for t in wave)
            trace.pages += sum(t.pages for t in wave)
            trace.history.append({"wave": trace.waves, "tiles": len(wave), "kth": kth, "unseen": unseen})
        if kth is None:
            state = bounded.drop("lb", "ub")
            continue
        survivors = bounded.where(F.col("ub") >= kth)
        state = survivors.drop("lb", "ub")
        if kth > unseen and any(waiting.values()):
            # an object costs a page or so; the next wave costs its tiles
            coming = sum(t.pages for t in next_wave({f: list(w) for f, w in waiting.items()}, q, int(size), policy))
            most = min(few, max(coming, 2 * q.k))
            ids = [r["obj_id"] for r in survivors.select("obj_id").limit(most + 1).collect()]
            if len(ids) <= most:
                found = look_up(index, q, sorted(ids), trace)
                break
    objects = scoring.restrict(objects, q)
    if found is None:
        empty = objects.select("obj_id", F.lit(0.0).alias("score")).limit(0)
        found = empty if state is None else scoring.total_scores(_long(state, names), q)
    return scoring.answers(found, objects, q)


def _long(state: DataFrame, names: dict[int, str]) -> DataFrame:
    each = F.array(*[F.struct(F.lit(f).alias("fset"), F.col(c).alias("v")) for f, c in names.items()])
    return state.select("obj_id", F.explode(each).alias("p")).select("obj_id", "p.fset", "p.v").where("v is not null")


def merge_rows(streams: dict[int, Iterator[tuple[int, int, float]]], q: RankQuery, trace: Trace | None = None, policy: str = "round_robin") -> Iterator[tuple[int, float]]:
    """(obj_id, score so far) in final order from sorted streams of (obj_id, feat_id, v): one pull a step. An
    object is reported once no other, seen or not, can come before it: by a higher score, or by an equal one and
    a smaller id. An unseen object may have any id."""
    trace = trace if trace is not None else Trace()
    top_of = dict.fromkeys(streams, float("inf"))
    parts: dict[int, dict[int, float]] = {}
    reported: set[int] = set()
    leaders: list[tuple[float, int]] = []  # (-score so far, object), with outdated entries of lower scores
    turn = list(streams)
    none = dict.fromkeys(q.fsets, 0.0)

    def total(p: dict[int, float], open_: dict[int, float]) -> float:
        return round(scoring.combine_numbers(q, {f: p.get(f, open_[f]) for f in q.fsets}), TIE_DECIMALS)

    while True:
        live = [f for f in turn if top_of[f] > 0]
        if live:
            fset = live[0] if policy == "round_robin" else max(live, key=lambda f: top_of[f])
            turn = [f for f in turn if f != fset] + [fset]
            row = next(streams[fset], None)
            if row is None:
                top_of[fset] = 0.0  # exhausted: nothing eligible is left
            else:
                trace.pulls += 1
                obj, _, v = row
                top_of[fset] = v
                if obj not in reported and fset not in parts.setdefault(obj, {}):
                    parts[obj][fset] = v
                    heapq.heappush(leaders, (-total(parts[obj], none), obj))
        while parts:
            while leaders[0][1] in reported or -leaders[0][0] != total(parts[leaders[0][1]], none):
                heapq.heappop(leaders)
            low, leader = -leaders[0][0], leaders[0][1]
            unseen = total({}, top_of)
            exact = not any(top_of[f] for f in q.fsets)
            others = ((total(p, top_of), o) for o, p in parts.items() if o != leader)
            if trace.detailed:
                others = list(others)
                trace.history.append({"pulls": trace.pulls, "leader": leader, "low": low, "bound": max([unseen, *(high for high, _ in others)])})
            # the other candidates are gone through only once no unseen object is in the way
            if not exact and (low <= unseen or any(high > low or (high == low and o < leader) for high, o in others)):
                break
            reported.add(leader)
            parts.pop(leader)
            yield leader, low
        if not parts and not any(top_of.values()):
            return


def ranked_merge_exact(index: PairIndex, q: RankQuery, objects: DataFrame, trace: Trace | None = None, policy: str = "round_robin") -> DataFrame:
    """The row-by-row merge; winners' scores are completed from the index."""
    index.admit(q)
    if q.where is not None:
        raise NotSupported("rows are merged before objects are filtered; take the merge of tiles")
    found = []
    for obj, _ in merge_rows({f: access.stream(index, q, f) for f in q.fsets}, q, trace, policy):
        found.append(obj)
        if len(found) == q.k:
            break
    scores = look_up(index, q, sorted(found), trace)
    return scoring.answers(scores, scoring.restrict(objects, q), q)


def stream(index: PairIndex, q: RankQuery) -> Iterator[tuple[int, float]]:
    """Answers one by one, the first before the rest is known; scores are lower bounds until completed."""
    index.admit(q)
    for n, row in enumerate(merge_rows({f: access.stream(index, q, f) for f in q.fsets}, q), 1):
        yield row
        if n == q.k:
            return


def single_set(rows: Iterator[tuple[int, int, float]], k: int) -> list[tuple[int, float]]:
    """With one set the first k distinct objects are the answer."""
    out: dict[int, float] = {}
    for obj, _, v in rows:
        out.setdefault(obj, v)
        if len(out) == k:
            break
    return list(out.items())


def batch(index: PairIndex, queries: DataFrame, objects: DataFrame | None = None) -> DataFrame:
    """(query_id, rank, obj_id, score) of many queries (query_id, k, cond, r, fsets, agg, and for wsum weights, a
    map by set) in one scan. The queries are broadcast, so their number is checked. With ``objects`` answers of
    fewer than k objects are completed by zeros, as those of single queries are."""
    asked = queries.limit(10_001).collect()
    if len(asked) > 10_000:
        raise ValueError("at most 10,000 queries a batch; split them")
    weighted = "weights" in queries.columns
    if not weighted and any(a["agg"] == "wsum" for a in asked):
        raise ValueError("wsum needs a column of weights")
    _ = index.manifest
    for a in asked:
        index.admit(RankQuery(k=a["k"], cond=a["cond"], r=a["r"], fsets=tuple(a["fsets"]), agg=a["agg"], weights=(weighted and a["weights"]) or {}, metric=index.metric))
    weight = F.coalesce(F.element_at("weights", F.col("fset")).cast("double"), F.lit(1.0)) if weighted else F.lit(1.0)
    each = queries.withColumn("fset", F.explode("fsets")).withColumn("n_sets", F.size("fsets")).withColumn("weight", weight).drop("weights")
    wanted = {t.key: t for a in asked for f in a["fsets"] for t in access.tiles(index, RankQuery(k=a["k"], cond=a["cond"], r=a["r"], fsets=tuple(a["fsets"]), metric=index.metric), f)}
    rows = index.read(list(wanted.values())).join(F.broadcast(each), "fset")
    d2, d, w, r = F.col("d2").cast("double"), F.col("d"), F.col("w"), F.col("r").cast("double")
    v = F.when(F.col("cond") == "rng", F.when(d2 <= r * r, w)).when(F.col("cond") == "nn", F.when(F.col("is_nn"), w)).otherwise(scoring.influence(d, w, r))
    partials = rows.withColumn("v", v).where("v is not null").groupBy("query_id", "k", "agg", "n_sets", "obj_id", "fset", "weight").agg(F.max("v").alias("v"))
    lowest = F.when(F.count("v") < F.col("n_sets"), F.lit(0.0)).otherwise(F.min("v"))
    totals = partials.groupBy("query_id", "k", "agg", "n_sets", "obj_id").agg(F.sum("v").alias("s"), F.max("v").alias("m"), lowest.alias("l"), F.sum(F.col("v") * F.col("weight")).alias("ws"))
    score = F.when(F.col("agg") == "sum", F.col("s")).when(F.col("agg") == "wsum", F.col("ws")).when(F.col("agg") == "max", F.col("m")).otherwise(F.col("l"))
    order = Window.partitionBy("query_id").orderBy(F.round("score", TIE_DECIMALS).desc(), "obj_id")
    scored = totals.select("query_id", "k", "obj_id", score.alias("score"))
    if objects is not None and asked:
        # zeros count only where fewer than k objects score more, so they are among the first 2k ids
        first = objects.select("obj_id").orderBy("obj_id").limit(2 * max(a["k"] for a in asked))
        zeros = first.crossJoin(F.broadcast(queries.select("query_id", "k"))).select("query_id", "k", "obj_id", F.lit(0.0).alias("score"))
        scored = scored.unionByName(zeros).groupBy("query_id", "k", "obj_id").agg(F.max("score").alias("score"))
    # the k best of each of many parts first, so that no query sorts all its objects in one task
    part = Window.partitionBy("query_id", F.pmod(F.xxhash64("obj_id"), F.lit(64))).orderBy(F.round("score", TIE_DECIMALS).desc(), "obj_id")
    near = scored.withColumn("rank", F.row_number().over(part)).where("rank <= k").drop("rank")
    ranked = near.withColumn("rank", F.row_number().over(order)).where("rank <= k")
    return ranked.select("query_id", "rank", "obj_id", "score")


def plan(index: PairIndex, q: RankQuery) -> str:
    """scan if the eligible tiles hold few rows, or the corner bounds tell little apart; else merge."""
    chosen = [t for f in q.fsets for t in access.tiles(index, q, f)]
    rows = sum(t.n for t in chosen)
    if rows <= SCAN_ROWS:
        return "scan"
    best = {f: max((access.tile_bound(t, q) for t in chosen if t.fset == f), default=0.0) for f in q.fsets}
    strong = sum(t.n for t in chosen if access.tile_bound(t, q) >= 0.5 * best[t.fset])
    return "scan" if strong > rows / 2 else "merge"


METHODS = ("auto", "scan", "merge", "merge_exact")


def run(index: PairIndex, q: RankQuery, objects: DataFrame, method: str = "auto", **options) -> DataFrame:
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    if method == "auto":
        method = plan(index, q)
    return {"scan": scan_index, "merge": ranked_merge, "merge_exact": ranked_merge_exact}[method](index, q, objects, **options)


def best_of(scores: list[tuple[int, float]], k: int) -> list[tuple[int, float]]:
    return heapq.nsmallest(k, scores, key=lambda x: (-round(x[1], TIE_DECIMALS), x[0]))

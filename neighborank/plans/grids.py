"""The experiment grids as queries: each point with the methods that answer it, and its definition in SQL.

Scan and merge answer every point; the comparison methods answer the last point of the lines in COMPARED. (Each of
them has a query of its own for every condition it supports; ``workloads`` runs all methods on all points.)
"""

from __future__ import annotations

from ..model import RankQuery
from ..operators import baselines
from ..sources import derive
from . import definition as sql
from . import workloads
from .workloads import Data

OURS = ("scan", "merge")
ALL_SETS = Data("un", sets=derive.EVENT_TYPES)
BASE = RankQuery()
KS = (1, 10, 100)


def _counts(cond: str) -> list[tuple[Data, RankQuery]]:
    """The first c of five sets: one index holds them all."""
    return [(ALL_SETS, BASE.but(cond=cond, fsets=ALL_SETS.fsets[:c])) for c in range(1, 6)]


def _ks(data: Data, cond: str) -> list[tuple[Data, RankQuery]]:
    return [(data, BASE.but(cond=cond, k=k, fsets=data.fsets)) for k in KS]


#: Lines of points; along a line one parameter moves.
POINTS: dict[str, list[list[tuple[Data, RankQuery]]]] = {
    "k_range": [_ks(d, "rng") for d in (Data("un"), Data(), workloads.GIVEN)],
    "sets_range": [_counts("rng")],
    "radius_range": [[(Data(), BASE.but(r=r)) for r in workloads.RADII]],
    "feature_count_range": [[(Data(every=j), BASE) for j in (1, 8)]],
    "object_count_range": [[(Data(table=t), BASE) for t in ("customer", "orders")]],
    "influence": [_counts("inf"), _ks(Data(), "inf")],
    "nearest": [_counts("nn"), _ks(Data(), "nn")],
    "score_shape": [[(Data(), BASE.but(fsets=(2,)))], [(ALL_SETS, BASE.but(fsets=(7,)))]],
    "aggregates": [[(Data(), BASE.but(agg=a)) for a in ("sum", "max", "min")]],
    "tied_scores": [[(Data("un", sets=("labels",)), BASE.but(fsets=(8,)))]],
}


COMPARED = ("radius_range", "aggregates")


def points(name: str) -> list[tuple[str, Data, RankQuery, tuple[str, ...]]]:
    """(label, data, query, methods) of a grid's points."""
    out = []
    for line in POINTS[name]:
        for i, (data, q) in enumerate(line):
            others = tuple(b for b, conditions in baselines.SUPPORT.items() if q.cond in conditions) if name in COMPARED and i == len(line) - 1 else ()
            out.append((f"{data.label} {q.cond} {q.agg} c={len(q.fsets)} k={q.k} r={q.r:g}", data, q, OURS + others))
    return out


def definition(name: str) -> str:
    rows = []
    for label, data, q, methods in points(name):
        own = sql.orders(data.mode) if data.table == "orders" else None
        mode = data.mode
        some = f"SELECT * FROM f0 WHERE feat_id % {data.every} = 0"
        rows.append((label, sql.topk(q, data.sets, mode, change=some, own=own), list(methods)))
    return sql.grid(rows)

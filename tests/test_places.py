"""Places anywhere, other metrics, best-first tiles and the ways of finding reverse neighbours."""

import pytest
from pyspark.sql import functions as F

from neighborank.functions import geo, scoring
from neighborank.model import NotSupported, RankQuery
from neighborank.operators import access, baselines, checks, maintain, materialize, query
from neighborank.sources import points


@pytest.fixture(scope="module")
def far(spark):
    """Places on both sides of the default square's edges."""
    o = points.objects_of(spark, [(1, -500, -500), (2, 2_000_000, 2_000_000), (3, 700_000, -90_000)])
    f = points.features_of(spark, [(1, 1, -490, -500, 0.9), (1, 2, 2_000_010, 2_000_000, 0.8), (1, 3, 710_000, -80_000, 0.3), (1, 4, 0, 0, 0.5)])
    return o.cache(), f.cache()


@pytest.mark.parametrize("metric", ["euclid", "manhattan", "chebyshev"])
def test_places_outside_the_default_square(far, metric):
    o, f = far
    want = materialize.build(o, f, "exhaustive", metric=metric)
    assert checks.same_rows(want, materialize.build(o, f, "region", metric=metric))
    q = RankQuery(k=3, r=15_000, fsets=(1,), metric=metric)
    rows = [tuple(r) for r in scoring.brute_force(o, f, q).orderBy("rank").collect()]
    assert [r[1] for r in rows] == [1, 2, 3]
    assert [tuple(r) for r in baselines.run("grouped_probe", o, f, q).orderBy("rank").collect()] == rows


def test_haversine_is_refused_by_cells(far):
    with pytest.raises(NotSupported):
        materialize.build(*far, "region", metric="haversine")
    assert geo.Space("haversine").boxed is False


def test_tiles_are_opened_only_when_their_bound_leads():
    tiles = {"a": [(1, 1, 0.9), (2, 2, 0.4)], "b": [(3, 3, 0.6)], "c": [(4, 4, 0.2)]}
    opened = []

    def open_(chosen):
        opened.extend(chosen)
        return iter(tiles[chosen[0]])

    rows = access.best_first([(0.9, "a"), (0.7, "b"), (0.3, "c")], open_)
    assert next(rows) == (1, 1, 0.9) and opened == ["a"]
    assert next(rows) == (3, 3, 0.6) and opened == ["a", "b"]
    assert [r[2] for r in rows] == [0.4, 0.2] and opened == ["a", "b", "c"]


def test_resolved_ties_go_to_the_smaller_id_and_stop():
    trace = query.Trace()
    rows = [(i, i, 0.5) for i in (3, 1, 2)] + [(i, i, 0.1) for i in range(10, 30)]
    got = query.merge_rows({1: iter(rows)}, RankQuery(k=3, fsets=(1,)), trace)
    assert [next(got)[0] for _ in range(3)] == [1, 2, 3] and trace.pulls == 4


def test_both_ways_to_reverse_neighbours_agree(far):
    o, f = far
    pairs = materialize.build(o, f, "exhaustive").cache()
    new = f.withColumns({"feat_id": F.col("feat_id") + 100, "x": F.col("x") - 5})
    one, two = (maintain.NEAREST[n](pairs, o, new).select("fset", "obj_id").distinct() for n in ("reverse", "flags"))
    assert checks.same_rows(one, two) and not one.isEmpty()

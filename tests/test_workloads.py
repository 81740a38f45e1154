"""The experiment grids run, and all methods agree on their points."""

import pytest
from pyspark.sql import functions as F

from neighborank.operators import baselines
from neighborank.plans import workloads


@pytest.mark.parametrize("grid", ["radius_range", "aggregates"])
def test_methods_agree(spark, data, grid):
    runs = workloads.rankings(spark, data, [grid]).cache()
    assert runs.where("not agrees").count() == 0
    points = len(workloads.ranking_grids()[grid])
    assert runs.count() == points * (len(baselines.SUPPORT) + len(workloads.OURS))
    total = workloads.summary(runs).where("workload is null").first()
    assert total["agrees"] and total["runs"] == runs.count()


def test_every_grid_names_known_sets():
    for points in workloads.ranking_grids().values():
        assert points
        for data, q in points:
            assert set(q.fsets) <= set(data.fsets)


def test_builds_give_one_skyline(spark, data):
    rows = workloads.builds(spark, data).cache()
    assert rows.where("workload = 'materialization'").select("n_rows").distinct().count() == 1
    assert rows.where("workload = 'maintenance' and method not like 'delete%' and n_rows <> expected").count() == 0
    near = rows.where("workload = 'pairs_in_range' and method like '%unit_square r=100000'")
    assert near.where(F.abs(F.col("n_rows") / F.col("expected") - 1) > 0.25).count() == 0

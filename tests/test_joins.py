"""Joins of scans whose size Spark cannot know send no side to the driver."""

import pytest

from rawsieve import catalog
from tests.conftest import SMALL


@pytest.mark.parametrize("name", ["join_rawboth", "w_th19_flag"])
def test_no_broadcast(spark, name, monkeypatch):
    from rawsieve.operators import engine

    monkeypatch.setattr(engine, "SMALL", 0)  # the form of large inputs
    plan = catalog.queries()[name](spark, SMALL)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan and "MapInArrow" in plan

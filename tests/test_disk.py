"""Queries on the feed: what they leave in the scratch folder takes room like their tables, not like the feed's lines."""

import os

import pytest

from rawsieve import catalog
from rawsieve.sources import encode
from rawsieve.streaming import scan
from tests.conftest import SMALL

ON_FEED = [
    "w_mb3", "st_batch", "w_mb3_rare", "w_mb4", "w_res", "x_files", "x_global", "x_partition", "x_recalibrate", "x_trace", "w_mb1", "w_mb2",
]


@pytest.mark.parametrize("name", ON_FEED)
def test_disk(spark, tmp_path, monkeypatch, name):
    """In a scratch folder of its own, so that the query writes what it needs itself."""
    for module in (encode, scan):
        monkeypatch.setattr(module, "scratch", lambda _, label: f"{tmp_path}/{label}")
    monkeypatch.setattr(encode, "_MADE", {})
    catalog.queries()[name](spark, SMALL).collect()
    written = [f"{at}/{x}" for at, _, names in os.walk(tmp_path) for x in names if x.startswith("part-")]
    tables = sum(os.path.getsize(f"{SMALL}/{t}.parquet") for t in ("documents", "events"))
    assert written and sum(map(os.path.getsize, written)) < 4 * tables

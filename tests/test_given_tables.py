"""Queries that took made-up rows, or planned from what the driver read, follow the given table."""

import duckdb
import pytest

from rawsieve import catalog
from rawsieve.plans.sampling import draw
from rawsieve.sources import encode
from tests.conftest import SMALL

LIKE = {"f_guards": "guarded", "c_validity": "matching", "c_enumerate": "matching", "c_space": "tokens"}


@pytest.mark.parametrize("name", sorted(LIKE))
def test_follows_documents(spark, tmp_path, name):
    """Half of the documents give other figures, and those of the SQL."""
    duckdb.sql(f"COPY (SELECT * FROM '{SMALL}/documents.parquet' WHERE doc_id % 8 > 3) TO '{tmp_path}/documents.parquet'")
    whole, half = (catalog.queries()[name](spark, d).collect() for d in (SMALL, str(tmp_path)))
    assert sum(r[LIKE[name]] for r in half) < sum(r[LIKE[name]] for r in whole)
    c = duckdb.connect()
    c.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet'")
    got = c.execute(catalog.oracle_sql()[name])
    names = [d[0] for d in got.description]
    assert sorted(map(tuple, got.fetchall())) == sorted(tuple(r[n] for n in names) for r in half)


def test_spread(spark):
    """About as many records as asked for, of all the input, picked by a job."""
    path = encode.raw(spark, SMALL, "events")
    lines = {r["value"].encode() for r in spark.read.text(path).collect()}
    some = draw(spark, path, 200, "spread")
    assert set(some) <= lines and 140 < len(some) < 260 and len(set(some)) == len(some)
    assert len(draw(spark, path, 5000, "spread")) == len(lines)

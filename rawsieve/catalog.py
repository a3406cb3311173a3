"""The queries and oracles that the driver runs."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import methods, workloads
from .operators import relational
from .operators.engine import raw_scan
from .plans.predicates import P
from .sources import encode


def flagship(spark, sf_dir):
    pred = P.eq("event_type", "purchase") & P.eq("user_id", 8)
    rows = raw_scan(spark, encode.raw(spark, sf_dir, "events"), "json", pred, encode.EVENTS, columns=["event_id", "user_id", "event_type"])
    return rows.agg(F.count("*").alias("n"))


def queries():
    return {"flagship": flagship} | workloads.WORKLOADS | methods.QUERIES | relational.QUERIES


def oracle_sql():
    return {"flagship": "SELECT count(*) AS n FROM events WHERE event_type = 'purchase' AND user_id = 8"} | workloads.ORACLES | methods.ORACLES | relational.ORACLES

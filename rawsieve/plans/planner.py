"""From a predicate and a sample of records to the chosen cascade."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rawfilters import Options, cap, clause_filters
from .bitmatrix import Joined, fill
from .cascade import PARSE, depth, filters_of
from .cost import NS_PER_BYTE, Choice, Costs, choose, measured, passing
from .predicates import Pred, to_dnf


def depth_bound(clauses: int, options: Options) -> int | None:
    return max(clauses, 4) if options.depth == -1 else options.depth


_PARSER_NS: dict[tuple, tuple[float, float]] = {}
PARSE_NS, READ_NS, WARM_NS = 7.0, 4.0, 150_000_000
READER = 0.9  #: Spark's reader of whole files against from_json on lines at hand, a byte; from a probe


def parser_ns(spark: SparkSession, records: list[bytes], schema) -> tuple[float, float]:
    """Nanoseconds a byte of Spark's JSON parser with ``schema``, timed once a session and schema on sampled records.

    The records stand in a local relation, whose projections Spark evaluates while it
    plans, so the parser itself is timed and no job runs. The second value is for the whole
    input read by Spark's own reader.
    """
    import pyarrow as pa

    from ..operators.parse import JSON_OPTIONS

    key = (spark.sparkContext.applicationId, schema.json())
    if key not in _PARSER_NS:
        some = records[:60]
        df = spark.createDataFrame(pa.table({"raw": pa.array([r.decode(errors="replace") for r in some], pa.string())}))
        size = sum(map(len, some)) or 1
        took, spent = {}, 0
        # the first runs are interpreted code: the least of what fits into a short time counts
        while spent < WARM_NS:
            for name, column in (("parsed", F.from_json("raw", schema, JSON_OPTIONS)), ("copied", F.col("raw"))):
                plan = df.select(column.alias("c"))._jdf.queryExecution()
                t = time.perf_counter_ns()
                plan.optimizedPlan()
                t = time.perf_counter_ns() - t
                took[name], spent = min(took.get(name, t), t), spent + t
        ns = max(1.0, (took["parsed"] - took["copied"]) / size)
        _PARSER_NS[key] = ns, READER * ns
    return _PARSER_NS[key]


def plan_cascade(records: list[bytes], pred: Pred, fmt: str = "json", options: Options = Options(), parse: tuple[float, float] | None = None, form: str = "buffer") -> Choice:
    """Decompose, cap, measure, enumerate, choose. A predicate that cannot be searched parses every record.

    ``parse``: nanoseconds a byte of the parser behind the filters, and of one that reads everything.
    """
    t0 = time.perf_counter()
    dnf = to_dnf(pred, options.clause_cap)
    if dnf is None or not records:
        return Choice(PARSE, 1.0, 0.0, clauses=len(dnf or ()), times={"compile_s": time.perf_counter() - t0}, records=records)
    all_filters = clause_filters(dnf, fmt, options)
    owners = cap(all_filters, options.cap, options.seed)
    t1 = time.perf_counter()
    sample = Joined(records)
    matrix = fill(sample, owners)
    if options.costs == "measured":
        own, whole = parse or ((0.0, READ_NS) if fmt == "text" else (PARSE_NS, PARSE_NS))
        costs = measured(sample, owners, matrix, own, whole, form)
        if fmt != "json":
            costs = replace(costs, marks=0.0)
    else:
        mean = sum(map(len, records)) / len(records)
        costs = replace(Costs.analytic(owners, mean, 0.0 if fmt == "text" else PARSE_NS), marks=NS_PER_BYTE["substring"] * mean if fmt == "json" else 0.0)
    t2 = time.perf_counter()
    out = choose(matrix, costs, owners, len(dnf), depth_bound(len(dnf), options), options.overlap, options.joint, records)
    out.times = {"compile_s": t1 - t0, "filters_s": t2 - t1, "parser_s": 0.0, "scoring_s": time.perf_counter() - t2, "total_s": time.perf_counter() - t0}
    out.records = records
    return out


def explain_cascade(spark: SparkSession, choice: Choice) -> DataFrame:
    """One row for each filter of the chosen cascade, and the totals on every row."""
    rows = [(i, f.kind, f.label(), float(choice.matrix.pr(f)) if choice.matrix else None, float(choice.costs.filters[f]) if choice.costs else None)
            for i, f in enumerate(filters_of(choice.cascade))]
    df = spark.createDataFrame(rows, "place int, kind string, needle string, passes double, cost_ns double")
    return df.select("*", F.lit(choice.describe()).alias("cascade"), F.lit(float(choice.est_pass)).alias("est_pass"),
                     F.lit(float(choice.est_cost)).alias("est_cost_ns"), F.lit(depth(choice.cascade)).alias("depth"))


def rescore(choice: Choice, joint: str) -> float:
    return passing(choice.cascade, choice.matrix, joint)

"""Measures of filters, cascades and choices, as DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.compile import tree_to_column
from .cascade import describe


def selected_fraction(df: DataFrame, keep) -> DataFrame:
    return df.agg(F.count("*").alias("rows"), F.count_if(keep).alias("selected"), F.avg(keep.cast("double")).alias("fraction"))


def passthrough(df: DataFrame, filters: dict, raw: str = "raw") -> DataFrame:
    """(filter, passing) of each named filter, in one scan."""
    one = df.agg(*[F.count_if(f.column(F.col(raw))).alias(n) for n, f in filters.items()])
    return one.select(F.explode(F.array(*[F.struct(F.lit(n).alias("filter"), F.col(n).alias("passing")) for n in filters])).alias("p")).select("p.*")


def confusion(df: DataFrame, tree, truth, raw: str = "raw") -> DataFrame:
    """False positives, false negatives (must be 0) and wasted parses of a cascade against the exact predicate."""
    t = F.coalesce(truth, F.lit(False))
    one = df.select(tree_to_column(tree, F.col(raw)).alias("p"), t.alias("t")).agg(
        F.count("*").alias("rows"), F.count_if(F.col("p")).alias("passing"), F.count_if(F.col("p") & ~F.col("t")).alias("false_positives"),
        F.count_if(~F.col("p") & F.col("t")).alias("false_negatives"), F.count_if(~F.col("t")).alias("_no"))
    return one.select("rows", "passing", "false_positives", "false_negatives", (F.col("false_positives") / F.col("_no")).alias("fp_rate"), (F.col("false_positives") / F.col("passing")).alias("wasted"))


def est_vs_real(df: DataFrame, choice, raw: str = "raw") -> DataFrame:
    real = F.avg(tree_to_column(choice.cascade, F.col(raw)).cast("double"))
    return df.agg(real.alias("real")).select(F.lit(choice.describe()).alias("cascade"), F.lit(float(choice.est_pass)).alias("estimated"), "real")


def optimizer_report(spark: SparkSession, choices: dict, query_seconds: dict | None = None) -> DataFrame:
    """Seconds of each stage of planning, a row a query, and their share of the query's time where given."""
    rows = []
    for n, c in choices.items():
        t, q = c.times, (query_seconds or {}).get(n)
        rows.append((n, t.get("filters_s", 0.0), t.get("parser_s", 0.0), t.get("scoring_s", 0.0), t.get("total_s", 0.0), q, t.get("total_s", 0.0) / q if q else None))
    return spark.createDataFrame(rows, "query string, filters_s double, parser_s double, scoring_s double, total_s double, query_s double, share double")


def optimality_gap(runs: DataFrame, chosen: str) -> DataFrame:
    """chosen / best and worst / best of a table (cascade, seconds, passing)."""
    return runs.agg(F.count("*").alias("cascades"), F.min("seconds").alias("best"), F.max("seconds").alias("worst"), F.min(F.when(F.col("cascade") == chosen, F.col("seconds"))).alias("chosen")).select(
        "cascades", "best", "worst", "chosen", (F.col("worst") / F.col("best")).alias("worst_to_best"), (F.col("chosen") / F.col("best")).alias("chosen_to_best"))


def space_report(spark: SparkSession, choices: dict) -> DataFrame:
    rows = [(n, len(c.owners), c.space.dropped, c.space.scored, c.space.ordered, c.space.overlapping, c.space.overlapping / max(1, c.space.ordered)) for n, c in choices.items()]
    return spark.createDataFrame(rows, "query string, candidates long, dropped long, scored long, sets long, overlapping long, share_overlapping double")


def raw_profile(df: DataFrame, raw: str = "raw") -> DataFrame:
    n = F.octet_length(raw).cast("long")
    return df.agg(F.count("*").alias("records"), F.sum(n).alias("bytes"), F.avg(n).alias("mean_bytes"))


def selectivity_cdf(fractions: DataFrame) -> DataFrame:
    """(query, fraction) to those and the share of queries that select no more."""
    return fractions.withColumn("share", F.cume_dist().over(Window.orderBy("fraction")))


def stage_split(spark: SparkSession, lines: DataFrame, kept: DataFrame, parsed: DataFrame, done: DataFrame) -> DataFrame:
    """Seconds of load, filter, parse and query, each by the difference of growing prefixes of the plan."""
    import time

    took = []
    for df in (lines, kept, parsed, done):
        t = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    rows = [(n, took[i], max(0.0, took[i] - (took[i - 1] if i else 0.0))) for i, n in enumerate(("load", "filter", "parse", "query"))]
    return spark.createDataFrame(rows, "stage string, upto_s double, own_s double")


def model_costs(spark: SparkSession, matrix, costs, trees) -> DataFrame:
    from .cost import expected, passing

    rows = [(describe(t), float(expected(t, matrix, costs)), float(passing(t, matrix))) for t in trees]
    return spark.createDataFrame(rows, "cascade string, cost_ns double, passes double")

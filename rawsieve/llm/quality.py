"""Quality rules with adaptive thresholds, in DataFrame functions only.

Text measures are whole numbers. Per language and source each measure goes into
a mergeable quantile sketch: counts over log-linear buckets (32 to an octave,
relative error below 1/32), summed by an ordinary aggregation; sketches of a
language and of everything are sums of those. A document is rejected when a
measure lies beyond the fences ``quartile +- spread * max(interquartile range,
least)`` of its own group, so what counts as odd follows each group; a group of
under ``least_rows`` documents uses its language's sketch, then the overall one.

Defined results: a null or empty text has no words and fails the base rule; null
languages or sources form groups of their own; repeated rows are each counted
and judged; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import SEPARATOR_PATTERN, SEPARATORS, WORD_PATTERN, materialise

#: Measure -> (fence below, fence above, least spread). Ratios are per mille, word length is in hundredths.
MEASURES = {
    "symbol_rate": (False, True, 10),
    "dup_line_rate": (False, True, 100),
    "repeat_rate": (False, True, 80),
    "word_length": (True, True, 40),
}
SPREAD = 4
LEAST_ROWS = 100
BROADCAST_ROWS = 50_000


def with_measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` and, in one struct column ``_q``, the counts and measures of each text."""
    body = F.coalesce(F.col(text), F.lit(""))
    d = docs.withColumn("_q_trim", F.btrim(body, F.lit(SEPARATORS)))
    d = d.withColumn("_q_words", F.when(F.col("_q_trim") != "", F.split("_q_trim", SEPARATOR_PATTERN)).otherwise(F.array().cast("array<string>")))
    d = d.withColumn("_q_lines", F.filter(F.split(body, "\n"), lambda x: x.rlike(WORD_PATTERN)))
    n = F.size("_q_words")
    d = d.withColumn("_q_grams", F.when(n >= 3, F.transform(
        F.sequence(F.lit(0), n - 3),
        lambda i: F.xxhash64(F.col("_q_words")[i], F.col("_q_words")[i + 1], F.col("_q_words")[i + 2]))))
    d = d.withColumn("_q_sorted", F.when(
        F.size(F.array_distinct("_q_grams")) < F.size("_q_grams"),
        F.sort_array(F.transform("_q_grams", lambda g, i: F.struct(g.alias("g"), i.alias("i"))))))
    s = F.col("_q_sorted")
    d = d.withColumn("_q_at", F.filter(s, lambda x, i: F.coalesce(x["g"] == F.get(s, i - 1)["g"], F.lit(False)) | F.coalesce(x["g"] == F.get(s, i + 1)["g"], F.lit(False))))
    repeat = F.when(F.size("_q_at") > 0, F.size(F.array_distinct(F.flatten(F.transform("_q_at", lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2)))))).otherwise(0)
    counts = {
        "n_words": n, "word_chars": F.char_length(F.array_join("_q_words", "")),
        "n_symbols": F.size(F.regexp_extract_all(body, F.lit("[#*$%&|<>]"), F.lit(0))),
        "n_lines": F.size("_q_lines"), "n_dup_lines": F.size("_q_lines") - F.size(F.array_distinct("_q_lines")),
        "n_repeat_words": repeat,
    }
    # columns of their own, so that no count is worked out again where it is used
    d = d.withColumns({f"_q_{k}": c.cast("long") for k, c in counts.items()})
    rate = lambda times, a, b: F.expr(f"coalesce({times} * _q_{a} div nullif(_q_{b}, 0), 0)")
    measures = F.struct(
        *[F.col(f"_q_{k}").alias(k) for k in counts], rate(1000, "n_symbols", "word_chars").alias("symbol_rate"),
        rate(1000, "n_dup_lines", "n_lines").alias("dup_line_rate"), rate(1000, "n_repeat_words", "n_words").alias("repeat_rate"),
        rate(100, "word_chars", "n_words").alias("word_length"),
        F.expr("_q_n_words < 50 or 100 * _q_n_repeat_words > 50 * _q_n_words").alias("base_failed"))
    # behind a generator: a filter on the measures must not be pushed below it, where it would repeat all of the above
    return d.select(*docs.columns, F.explode(F.array(measures)).alias("_q"))


def bucket(v: str) -> str:
    """SQL text of the bucket of a whole number >= 0: itself below 32, then 32 to an octave."""
    e = f"(length(bin({v})) - 6)"
    return f"case when {v} < 32 then {v} else 32 * {e} + shiftright({v}, int({e})) end"


def bucket_value(b: str) -> str:
    """SQL text of the least value of a bucket."""
    return f"case when {b} < 64 then {b} else shiftleft({b} - 32 * ({b} div 32 - 1), int({b} div 32 - 1)) end"


def sketch(measured: DataFrame, lang: str, source: str) -> DataFrame:
    """Counts by (lang, source, measure, bucket): a sketch that merges by addition."""
    pairs = F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), F.col(f"_q.{m}").alias("v")) for m in MEASURES]))
    return (measured.where("not _q.base_failed").select(F.col(lang).alias("lang"), F.col(source).alias("source"), pairs.alias("p"))
            .groupBy("lang", "source", F.col("p.measure").alias("measure"), F.expr(bucket("p.v")).cast("int").alias("bucket"))
            .agg(F.count("*").alias("n")))


def merge(sk: DataFrame, by: list[str]) -> DataFrame:
    return sk.groupBy(*by, "measure", "bucket").agg(F.sum("n").alias("n"))


def quantiles(sk: DataFrame, by: list[str], probabilities: dict[str, float]) -> DataFrame:
    """Values at the given probabilities of each sketch: the first bucket whose running count reaches p * total."""
    keys = [*by, "measure"]
    run = sk.withColumn("_run", F.sum("n").over(Window.partitionBy(*keys).orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)))
    run = run.withColumn("_all", F.sum("n").over(Window.partitionBy(*keys)))
    at = [F.expr(bucket_value(f"min(case when _run >= {p} * _all then bucket end)")).cast("long").alias(k) for k, p in probabilities.items()]
    return run.groupBy(*keys).agg(F.first("_all").alias("rows"), *at)


def fences(sk: DataFrame) -> DataFrame:
    """(lang, source, low_/high_ of each measure), each from the narrowest sketch with enough rows."""
    q = {"q1": 0.25, "q3": 0.75}
    own = quantiles(sk, ["lang", "source"], q)
    tongue = quantiles(merge(sk, ["lang"]), ["lang"], q).select(*[F.col(c).alias(f"l_{c}") for c in ("lang", "measure", "rows", "q1", "q3")])
    every = quantiles(merge(sk, []), [], q).select(*[F.col(c).alias(f"e_{c}") for c in ("measure", "q1", "q3")])
    j = own.join(tongue, F.col("lang").eqNullSafe(F.col("l_lang")) & (F.col("measure") == F.col("l_measure"))).join(every, F.col("measure") == F.col("e_measure"))
    pick = lambda c: F.when(F.col("rows") >= LEAST_ROWS, F.col(c)).when(F.col("l_rows") >= LEAST_ROWS, F.col(f"l_{c}")).otherwise(F.col(f"e_{c}"))
    j = j.select("lang", "source", "measure", pick("q1").alias("q1"), pick("q3").alias("q3"))
    out = []
    for m, (low, high, least) in MEASURES.items():
        width = SPREAD * F.greatest(F.col("q3") - F.col("q1"), F.lit(least))
        mine = F.col("measure") == m
        out += [F.max(F.when(mine, F.col("q1") - width)).alias(f"low_{m}")] if low else []
        out += [F.max(F.when(mine, F.col("q3") + width)).alias(f"high_{m}")] if high else []
    return j.groupBy("lang", "source").agg(*out)


def judge(docs: DataFrame, text: str = "text", lang: str = "lang", source: str = "source", store: bool = True) -> DataFrame:
    """``docs`` with the struct ``_q`` and boolean ``_kept``.

    With ``store`` the measured rows are written once, without their texts, and
    the result has no texts either; without, measures are worked out where the
    sketch is made and again where the filter runs, which costs processor time
    and no disk. The fences are broadcast only after their rows have been
    counted. Column names that begin with an underscore are the operator's own.
    """
    measured = with_measures(docs, text)
    if store:
        measured = materialise(measured.drop(text), "quality")
    limits = materialise(fences(sketch(measured, lang, source)), "fences")
    few = limits.count() <= BROADCAST_ROWS
    limits = limits.withColumnRenamed("lang", "_f_lang").withColumnRenamed("source", "_f_source")
    limits = F.broadcast(limits) if few else limits
    j = measured.join(limits, F.col(lang).eqNullSafe(F.col("_f_lang")) & F.col(source).eqNullSafe(F.col("_f_source")), "left")
    ok = ~F.col("_q.base_failed")
    for m, (low, high, _) in MEASURES.items():
        v = F.col(f"_q.{m}")
        ok = ok & F.coalesce(v >= F.col(f"low_{m}"), F.lit(True)) if low else ok
        ok = ok & F.coalesce(v <= F.col(f"high_{m}"), F.lit(True)) if high else ok
    return j.withColumn("_kept", ok).select(*measured.columns, "_kept")

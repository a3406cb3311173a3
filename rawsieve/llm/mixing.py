"""Mixing sources to target weights by systematic sampling, in DataFrame functions only.

Targets share a budget by weight, level by level: a source that reaches its
ceiling stays there and the rest is shared again, which equals one common level
``t`` with target ``min(ceiling, weight * t)``, found by running sums over the
sources in the order of ceiling / weight.

Within a source each document has the same expected copies, target over source
size. Documents are ordered by size and key; the running sum of expected copies,
moved by one offset per source, gives a document one copy for each whole number
crossed. Ordering by size makes each stretch of sizes carry its share, so the
words taken stray from the target by about one long document. The offset is one of
``OFFSETS`` evenly spread ones that start at random; of these the one whose words
come nearest to the target is used.

Defined results: null texts have size 0; a source of size 0 takes nothing;
repeated rows count and are drawn as rows of their own; null sources form one
source, last in order; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import SEPARATOR_PATTERN, SEPARATORS, gapless, materialise

WEIGHTS = (3, 1, 2)
SHARE, CEILING, SEED = 1.5, 2.0, 17
OFFSETS = 32


def word_count(text: Column) -> Column:
    body = F.btrim(F.coalesce(text, F.lit("")), F.lit(SEPARATORS))
    return F.when(body == "", 0).otherwise(F.size(F.split(body, SEPARATOR_PATTERN))).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, ceiling: float = CEILING) -> DataFrame:
    """(source, source_size) to those and target. One row a source; the windows see sources, not documents."""
    named = Window.orderBy(F.col("source").asc_nulls_last())
    w = sizes.withColumn("_w", F.array(*map(F.lit, weights))[((F.row_number().over(named) - 1) % len(weights))].cast("double"))
    w = w.withColumn("_cap", F.lit(ceiling) * F.col("source_size"))
    level = Window.orderBy(F.col("_cap") / F.col("_w"), F.col("source").asc_nulls_last())
    before, after = level.rowsBetween(Window.unboundedPreceding, -1), level.rowsBetween(0, Window.unboundedFollowing)
    w = w.withColumn("_budget", F.lit(share) * F.sum("source_size").over(Window.partitionBy()))
    w = w.withColumn("_t", (F.col("_budget") - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / F.sum("_w").over(after))
    w = w.withColumn("_rank", F.row_number().over(level)).withColumn("_open", F.col("_cap") > F.col("_t") * F.col("_w"))
    w = w.withColumn("_first", F.min(F.when(F.col("_open"), F.struct("_rank", "_t"))).over(Window.partitionBy()))
    over = F.col("_first").isNull() | (F.col("_rank") < F.col("_first._rank"))
    return w.select("source", "source_size", F.when(over, F.col("_cap")).otherwise(F.col("_first._t") * F.col("_w")).alias("target"))


def offset(source: Column, seed: int = SEED) -> Column:
    """One number in [0, 1) a source."""
    h = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(source, F.lit("\x00"))))
    return F.conv(F.substring(h, 1, 12), 16, 10).cast("double") / float(1 << 48)


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", weights=WEIGHTS,
        share: float = SHARE, ceiling: float = CEILING, seed: int = SEED, carry: list[str] | None = None,
        slices: int = 256) -> DataFrame:
    """key, _size, source_size, target and _copies of every document, with the columns ``carry``.

    ``slices`` deals documents of one size band into so many ranked parts; it is
    part of the order, so it is fixed by the caller and not by the cluster.
    Sizes are written once; with ``carry`` words are counted once more where the
    texts are ranked, so that no copy of the texts is written.
    """
    carry = [c for c in (carry or []) if c != key]
    # cells in order of size: 8 to an octave, each dealt into slices of the key's digest
    octave = F.when(F.col("_size") < 8, F.col("_size")).otherwise(F.expr("8 * (length(bin(_size)) - 4) + shiftright(_size, int(length(bin(_size)) - 4))"))
    part = F.floor(F.conv(F.substring("_h", 1, 8), 16, 10).cast("double") / float(1 << 32) * slices)

    def sized(columns):
        d = docs.select(key, *columns, F.col(source).alias("_source"), word_count(F.col(text)).alias("_size"))
        d = d.withColumn("_h", F.md5(F.coalesce(F.col(key).cast("string"), F.lit("\x00"))))
        return d.withColumn("_band", octave.cast("int")).withColumn("_slice", part.cast("int"))

    def placed(d):
        return gapless(d, ["_source"], ["_size", "_h", key], ["_band", "_slice"], "_place", counts=slim).join(shares, F.col("_source").eqNullSafe(F.col("_t_source")))

    def copies(u):
        taken = F.floor(F.col("_each") * (F.col("_place") + 1) + u) - F.floor(F.col("_each") * F.col("_place") + u)
        return F.least(taken.cast("long"), F.lit(int(ceiling)))

    slim = materialise(sized([]), "mix")
    sizes = slim.groupBy(F.col("_source").alias("source")).agg(F.sum("_size").alias("source_size"))
    each = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    shares = targets(sizes, weights, share, ceiling).select(F.col("source").alias("_t_source"), "source_size", "target", each.alias("_each"))
    u = (F.col("_try") + offset(F.col("_source"), seed)) / float(OFFSETS)
    tried = placed(slim).withColumn("_try", F.explode(F.sequence(F.lit(0), F.lit(OFFSETS - 1)))).withColumn("_u", u)
    words = tried.groupBy("_source", "_try", "_u", "target").agg(F.sum(copies(F.col("_u")) * F.col("_size")).alias("_words"))
    best = words.groupBy(F.col("_source").alias("_b_source")).agg(F.min(F.struct(F.abs(F.col("_words") - F.col("target")), "_try", "_u"))["_u"].alias("_u"))
    best = materialise(best, "offsets")
    d = placed(sized(carry) if carry else slim).join(best, F.col("_source").eqNullSafe(F.col("_b_source")))
    return d.withColumn("_copies", copies(F.col("_u"))).select(key, *carry, "_size", "source_size", "target", "_copies")

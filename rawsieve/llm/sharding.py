"""Rendezvous hashing of stable record keys over weighted shards, in DataFrame functions only.

Each (key, shard) pair draws u in (0, 1) from a digest; a record goes to the
shard with the least ``-ln(u) / weight``. Adding a shard adds one draw per
record, so records move only into the new shard; changing one weight moves
records only to or from that shard.

Defined results: a null key is a key of its own; repeated keys share a shard;
null texts have no bytes; ties go to the lower shard; an empty table gives no
rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import gapless, task_count

#: 15 hexadecimal digits, read as a whole number, and the span of a draw. Fixed values.
DIGITS, SPAN = 15, float(1 << 60)


def key_digest(key: Column) -> Column:
    return F.md5(F.coalesce(key.cast("string"), F.lit("\x00")))


def draw(digest: Column, shard: int) -> Column:
    number = F.conv(F.substring(F.md5(F.concat(digest, F.lit(f":{shard}"))), 1, DIGITS), 16, 10)
    return (number.cast("double") + 0.5) / SPAN


def offers(digest: Column, weights: list[float], first: int = 0) -> list[Column]:
    """(cost, shard) of the shards from ``first``; a weight of 0 closes a shard."""
    return [F.struct((-F.log(draw(digest, s)) / w).alias("cost"), F.lit(s).alias("shard")) for s, w in enumerate(weights[first:], first) if w > 0]


def place(digest: Column, weights: list[float]) -> Column:
    """The shard, from 0, of a key digest."""
    return F.array_min(F.array(*offers(digest, weights)))["shard"]


RESULT = ("shard", "slot", "grown_shard")


def assign(rows: DataFrame, key: str, weights: list[float], grown: list[float] | None = None,
           order: list[str] | None = None) -> DataFrame:
    """Adds shard, slot (gapless from 0 in each shard) and, for other weights ``grown``, grown_shard.

    Slots follow the key digest, which also deals each shard into slices that
    are numbered apart; no task holds a shard. Columns of ``rows`` with one of the
    result's names are replaced; all others pass by whatever they are called.
    """
    kept = [c for c in rows.columns if c not in RESULT]
    of = lambda c: F.col(f"_row.`{c}`")
    d = rows.select(F.struct(*[F.col(f"`{c}`") for c in rows.columns]).alias("_row"))
    d = d.withColumn("_digest", key_digest(of(key)))
    d = d.withColumn("_best", F.array_min(F.array(*offers(F.col("_digest"), weights))))
    d = d.withColumn("shard", F.col("_best.shard").cast("int"))
    if grown is not None:
        if grown[:len(weights)] == weights:  # shards that were there make the same offers: only new ones are drawn
            more = offers(F.col("_digest"), grown, len(weights))
            found = F.array_min(F.array(F.col("_best"), *more))["shard"]
        else:
            found = place(F.col("_digest"), grown)
        d = d.withColumn("grown_shard", found.cast("int"))
    slices = max(64, min(4096, task_count(rows)))
    d = d.withColumn("_slice", F.floor(F.conv(F.substring("_digest", 1, 8), 16, 10).cast("double") / float(1 << 32) * slices).cast("int"))
    d = gapless(d, ["shard"], ["_digest", of(key), *map(of, order or [])], ["_slice"], "slot")
    return d.select(*[of(c).alias(c) for c in kept], "shard", "slot", *(["grown_shard"] if grown is not None else []))

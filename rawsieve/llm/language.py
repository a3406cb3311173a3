"""Language identification by rank-order n-gram profiles.

A profile is the list of the most frequent n-grams (1 to 3 characters, blanks
standing for everything but letters) of a language. A document's own list is
compared with each profile: an n-gram at place i here and j there is out of
place by |i - j|, one that the profile lacks by the profile's length. The least
sum wins.

Training counts n-grams where the labelled documents lie, keeps each task's
sums, and adds them by language; at most ``bound`` documents a language are
used, chosen by a hash of the key (a documented parameter). The profiles, 400
entries a language, go to the workers with the closure.

Defined results: ``und`` with score 0 for a null text or one without letters, or
when nothing could be learned; equal texts get equal answers; ties go to the
language that sorts first; long texts are read whole; an empty table gives no
rows.
"""

from __future__ import annotations

import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels
from .common import materialise

PROFILE, BOUND = 400, 4000
MOST_LANGUAGES = 10_000
_DIRECT, _FOLDED = 592, 431  # letters below U+0250 stand for themselves, others share slots: 1023 in all
_CODES: np.ndarray | None = None


def _codes() -> np.ndarray:
    """Slot of each code point; 0 for whatever is no letter. Built once in a worker."""
    global _CODES
    if _CODES is None:
        is_letter = np.fromiter((chr(c).isalpha() for c in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1)
        c = np.arange(sys.maxunicode + 1)
        _CODES = np.where(is_letter, np.where(c < _DIRECT, c, _DIRECT + c % _FOLDED), 0).astype(np.uint32)
    return _CODES


def grams(text: str) -> np.ndarray:
    """All n-grams of a text as 32-bit keys: order n-grams of slots, 10 bits each; blanks are collapsed."""
    c = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    c = _codes()[c]
    keep = np.ones(len(c), bool)
    keep[1:] = (c[1:] != 0) | (c[:-1] != 0)
    c = np.concatenate([[0], c[keep], [0]]).astype(np.uint32)
    one = c[c != 0]
    two = (c[:-1] << np.uint32(10)) | c[1:]
    three = (two[:-1] << np.uint32(10)) | c[2:]
    big = np.uint32(1 << 30)
    two = two[(c[:-1] != 0) | (c[1:] != 0)]
    three = three[c[1:-1] != 0]
    # the order is part of the key: a leading blank is a slot of its own
    return np.concatenate([one, two | big, three | np.uint32(2 << 30)])


def counted(g: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    g = np.sort(g)
    if not len(g):
        return g, np.zeros(0, np.int64)
    at = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1]]))
    return g[at], np.diff(np.append(at, len(g)))


def ranked(g: np.ndarray, n: np.ndarray, most: int) -> np.ndarray:
    """The ``most`` most frequent keys in order; equal counts by key."""
    if len(g) > most:
        cut = np.partition(n, len(n) - most)[len(n) - most]
        keep = n >= cut
        g, n = g[keep], n[keep]
    return g[np.lexsort((g, -n))][:most]


def train(labelled: DataFrame, bound: int = BOUND, profile: int = PROFILE) -> dict[str, np.ndarray]:
    """{language: ranked keys} from (doc_id, text, lang). Reaches the driver: languages x ``profile`` keys."""
    rows = labelled.where("lang is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang")
    share = rows.groupBy("lang").agg(F.count("*").alias("n")).select(F.col("lang").alias("_l"), F.least(F.lit(1.0), F.lit(float(bound)) / F.col("n")).alias("share"))
    share = materialise(share, "shares")  # a row a language: broadcast after a count, so that texts stay where they lie
    share = F.broadcast(share) if share.count() <= MOST_LANGUAGES else share
    luck = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 30)) / float(1 << 30)
    chosen = rows.join(share, F.col("lang") == F.col("_l")).where(luck < F.col("share")).select("lang", "text")

    def count(batches):
        held: dict[str, np.ndarray] = {}
        sums: dict[str, tuple[np.ndarray, np.ndarray]] = {}

        def fold(lang):
            g, n = counted(np.concatenate(held.pop(lang)))
            if lang in sums:
                g0, n0 = sums[lang]
                all_g, inverse = np.unique(np.concatenate([g0, g]), return_inverse=True)
                n = np.bincount(inverse, np.concatenate([n0, n]), len(all_g)).astype(np.int64)
                g = all_g
            sums[lang] = g, n

        for batch in batches:
            for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text").to_pylist(), strict=True):
                held.setdefault(lang, []).append(grams(text))
                if sum(map(len, held[lang])) > 2_000_000:
                    fold(lang)
        for lang in list(held):
            fold(lang)
        for lang, (g, n) in sums.items():
            for at in range(0, len(g), 50_000):
                part = slice(at, at + 50_000)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g[part]), pa.string()), pa.array(g[part].astype(np.int64)), pa.array(n[part])], ["lang", "gram", "n"])

    total = chosen.mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))
    top = total.withColumn("place", place).where(F.col("place") <= profile)
    found: dict[str, list] = {}
    for r in top.orderBy("lang", "place").collect():
        found.setdefault(r["lang"], []).append(r["gram"])
    return {k: np.array(v, np.uint32) for k, v in found.items()}


def predict(docs: DataFrame, profiles: dict[str, np.ndarray], profile: int = PROFILE) -> DataFrame:
    """doc_id, lang_pred, score of every document. score: 1 at no distance, 0 where nothing is shared."""
    names = sorted(profiles)
    keys = np.unique(np.concatenate([profiles[k] for k in names])) if names else np.zeros(0, np.uint32)
    places = np.full((len(names), len(keys) + 1), -1, np.int64)
    for i, k in enumerate(names):
        places[i, np.searchsorted(keys, profiles[k])] = np.arange(len(profiles[k]))

    def answer(text):
        g = grams(text) if text and names else np.zeros(0, np.uint32)
        top = ranked(*counted(g), profile)
        if not len(top):
            return "und", 0.0
        at = np.searchsorted(keys, top)
        at = np.where((at < len(keys)) & (keys[np.minimum(at, len(keys) - 1)] == top), at, len(keys))
        there = places[:, at]
        away = np.where(there < 0, profile, np.minimum(np.abs(there - np.arange(len(top))), profile)).sum(1)
        best = int(np.argmin(away))
        return names[best], 1.0 - float(away[best]) / (profile * len(top))

    def run(batches):
        for batch in batches:
            for part in kernels.pieces(batch, "text", 4 << 20):
                out = [answer(t) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([x[0] for x in out], pa.string()), pa.array([x[1] for x in out], pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")

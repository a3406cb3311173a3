"""Folded files: the bytes of the whole file at any place, texts stored once."""

import io
import os

import pytest
from pyspark.sql import functions as F

from rawsieve.plans.sampling import read_lines
from rawsieve.session import local_path
from rawsieve.sources import encode, folded
from rawsieve.sources.binary import row_blocks
from rawsieve.sources.buffers import chunks, file_sizes
from rawsieve.streaming.scan import lines_stream
from tests.conftest import SMALL


@pytest.fixture()
def odd(spark, tmp_path):
    """Documents and events with null texts, quotes, breaks, a document without events, ids met by several events, an event without a document."""
    docs = [(0, 'a "b"\n\\ \x01 é', "en", "s"), (1, None, None, None), (2, "", "fr", "t"), (3, "x" * 3_000_000, "en", "s"), (5, "never met", "en", "s")]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string").write.parquet(str(tmp_path / "documents.parquet"))
    at = "timestamp_ntz'2024-01-13 10:00:00.000001'"
    events = spark.range(23).select(F.col("id").alias("event_id"), F.expr(f"{at} + make_dt_interval(0, 0, 0, id)").alias("ts"), (F.col("id") % 3).alias("user_id"), F.lit("buy").alias("event_type"),
                                    F.when(F.col("id") % 4 > 0, F.col("id") * 30.5).alias("value"), F.lit('{"k": 5}').alias("props"))
    events.write.parquet(str(tmp_path / "events.parquet"))
    return str(tmp_path)


def plain(df):
    cols = [c for c in df.columns if c != "ts"]
    return [r["value"].encode() for r in df.orderBy("ts").select(F.to_json(F.struct(*cols), encode.STAMP).alias("value")).collect()]


def whole(path, spark):
    return b"".join(folded.Reader(f).read(1 << 40) for f, _ in file_sizes(spark, path))


@pytest.mark.parametrize("form", ["feed", "swept_0.5"])
def test_lines(spark, odd, form):
    want = encode.feed_frame(spark, odd)
    if form != "feed":
        want = want.withColumn("text", F.concat("text", F.when(F.pmod(F.col("id") * 7919, F.lit(10000)) < 5000, F.lit(" zqxjkvw")).otherwise(F.lit(""))))
    want, path = plain(want), encode.raw(spark, odd, form)
    assert whole(path, spark) == b"".join(x + b"\n" for x in want)
    assert [r["raw"].encode() for r in read_lines(spark, path).collect()] == want
    assert sum(os.path.getsize(local_path(f)) for f, _ in file_sizes(spark, path)) < 100_000  # the texts lie elsewhere, once


def test_any_place(spark, odd):
    for name, size in file_sizes(spark, encode.raw(spark, odd, "feed")):
        f = folded.Reader(name)
        data = f.read(1 << 40)
        assert len(data) == size == folded.size_of(name)
        for at in (0, 1, size // 3, size - 1, size):
            f.seek(at)
            assert f.read(12345) == data[at:at + 12345]
        cuts = [0, 1, size // 2, size // 2 + 1, size]
        assert b"".join(x for a, b in zip(cuts, cuts[1:], strict=False) for x in chunks(name, a, b - a, 999)) == data


def test_blocks(spark, odd):
    path = encode.raw(spark, odd, "feed.avro")
    rows = {r["id"]: r for r in encode.feed_frame(spark, odd).collect()}
    for name, _ in file_sizes(spark, path):
        got = folded.Reader(name).read(1 << 40)
        ids = [r["id"] for r in row_blocks(spark, name).select("id").collect()]
        assert got == encode._avro_file([rows[i].asDict(recursive=True) for i in ids])
    assert row_blocks(spark, path).count() == len(rows)


def test_other_readers(spark, odd):
    want = sorted(plain(encode.feed_frame(spark, odd)))
    assert sorted(r["value"].encode() for r in spark.read.option("lineSep", "\n").text(encode.raw(spark, odd, "feed.gz")).collect()) == want
    seen = []
    lines_stream(spark, encode.raw(spark, odd, "feed"), 1).writeStream.foreachBatch(lambda b, _: seen.extend(r["raw"].encode() for r in b.collect())).trigger(availableNow=True).start().awaitTermination()
    assert sorted(seen) == want


def test_frames(tmp_path):
    """Frames end with records, and a reference may open or close one."""
    (tmp_path / "part-00000").write_bytes(b"0123456789" * 200_000)
    out = io.BytesIO()
    w, want = folded.Writer(out, str(tmp_path)), b""
    for i in range(40):
        w.refer(0, i * 10, i * 10_000)
        w.add(b"|%d|" % i)
        w.end_record()
        want += (b"0123456789" * 200_000)[i * 10:i * 10 + i * 10_000] + b"|%d|" % i
    w.close()
    (tmp_path / "x.fold").write_bytes(out.getvalue())
    r = folded.Reader(str(tmp_path / "x.fold"))
    assert r.read(len(want) + 1) == want and len(r.starts) > 3 and folded.is_folded(str(tmp_path))


def test_small_on_disk(spark):
    """The feed of the given tables takes less room than the documents and events that it is made of have as lines."""
    path = encode.raw(spark, SMALL, "feed")
    files = file_sizes(spark, path)
    assert sum(os.path.getsize(local_path(f)) for f, _ in files) * 10 < sum(n for _, n in files)


def test_only_stored_columns_are_shuffled(spark):
    """Stamps and flags are made behind the shuffle, of the stored columns that they come from."""
    _, rows = encode._events_with_refs(spark, SMALL, "json")
    want, seen = {"event_id", "ts", "user_id", "event_type", "value", "k", "doc_id", "part", "start", "size", "source", "lang"}, []

    def walk(node):
        below = node.children()
        if node.nodeName() in ("RepartitionByExpression", "Join"):
            for i in range(below.size()):
                out = below.apply(i).output()
                seen.append({out.apply(k).name() for k in range(out.size())})
        for i in range(below.size()):
            walk(below.apply(i))

    walk(rows._jdf.queryExecution().optimizedPlan())
    assert len(seen) == 3 and all(x <= want for x in seen)

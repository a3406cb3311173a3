"""Raw copies of the given tables, in the shared scratch folder; written once a session."""

from __future__ import annotations

import json
import os
import struct

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import struct as struct_of
from ..plans.sampling import read_lines
from ..session import local_path, reach, scratch
from . import folded

STAMP = {"timestampFormat": "yyyy-MM-dd HH:mm:ss.SSSSSS", "timestampNTZFormat": "yyyy-MM-dd HH:mm:ss.SSSSSS", "ignoreNullFields": "true"}
_MADE: dict[tuple, str] = {}

FEED = struct_of("id bigint, created_at string, text string, source string, user struct<id: bigint, lang: string>, event_type string, "
                            "value double, k bigint, flags struct<is_big: boolean, is_any: boolean, is_even: boolean>")
EVENTS = struct_of("event_id bigint, ts string, user_id bigint, event_type string, value double, props struct<k: bigint>")
ACCOUNT = struct_of(
    "c_custkey bigint, name string, segment string, nation struct<key: int, name: string, region: string>, "
    "flags struct<vip: struct<banner: string>, debt: struct<since: string>, audit: struct<note: string>, big: struct<support: boolean>>, "
    "orders array<struct<key: bigint, total: double, day: string, priority: string, lines: array<struct<part: bigint, qty: double, flag: string, status: string>>>>")
PAGE = struct_of("page_id bigint, http struct<get: struct<url: string, body: string>>")
DOC = struct_of("doc_id bigint, text string, lang string, source string")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return reach(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def _stamp(c: str) -> F.Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss.SSSSSS")


def feed_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    e, d = table(spark, sf_dir, "events"), table(spark, sf_dir, "documents")
    n = d.count()
    j = e.withColumn("_d", F.col("event_id") % n).join(d.select("doc_id", "text", "source", "lang"), F.col("_d") == F.col("doc_id"))
    flags = F.struct((F.col("value") > 200).alias("is_big"), F.lit(True).alias("is_any"), (F.col("event_id") % 2 == 0).alias("is_even"))
    return j.select(F.col("event_id").alias("id"), _stamp("ts").alias("created_at"), "text", "source", F.struct(F.col("user_id").alias("id"), "lang").alias("user"),
                    "event_type", "value", F.get_json_object("props", "$.k").cast("long").alias("k"), flags.alias("flags"), "ts")


def events_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", _stamp("ts").alias("ts"), "user_id", "event_type", "value", F.from_json("props", "k bigint").alias("props"))


def account_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n, r = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    o, li = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    lines = li.groupBy("l_orderkey").agg(F.sort_array(F.collect_list(F.struct(
        F.col("l_linenumber").alias("n"), F.col("l_partkey").alias("part"), F.col("l_quantity").alias("qty"), F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")))).alias("lines"))
    orders = o.join(lines, o.o_orderkey == lines.l_orderkey, "left").groupBy("o_custkey").agg(
        F.sort_array(F.collect_list(F.struct(F.col("o_orderkey").alias("key"), F.col("o_totalprice").alias("total"), _stamp("o_orderdate").alias("day"), F.col("o_orderpriority").alias("priority"), "lines"))).alias("orders"),
        F.max(F.col("o_totalprice") > 499900).alias("big"))
    j = c.join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).join(orders, c.c_custkey == orders.o_custkey, "left")
    bal = F.col("c_acctbal")
    flags = F.struct(F.when(bal > 9000, F.struct(F.lit("gold").alias("banner"))).alias("vip"), F.when(bal < 0, F.struct(F.lit("2020").alias("since"))).alias("debt"),
                     F.when(F.col("c_custkey") % 500 == 0, F.struct(F.lit("check").alias("note"))).alias("audit"), F.struct(F.coalesce("big", F.lit(False)).alias("support")).alias("big"))
    return j.select("c_custkey", F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment"),
                    F.struct(F.col("c_nationkey").alias("key"), F.col("n_name").alias("name"), F.col("r_name").alias("region")).alias("nation"), flags.alias("flags"), "orders")


def page_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select("page_id", F.struct(F.struct("url", F.col("html").alias("body")).alias("get")).alias("http"))


def doc_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")


def log_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    e, p = table(spark, sf_dir, "events"), table(spark, sf_dir, "pages")
    n = p.count()
    j = e.withColumn("_p", F.col("event_id") % n).join(p.select("page_id", "url"), F.col("_p") == F.col("page_id"))
    head = [F.date_format("ts", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"), F.concat(F.lit("u"), F.col("user_id"))]
    line = F.when(F.col("event_id") % 2 == 1, F.concat_ws(" ", *head, "url", "event_type", "props")).otherwise(F.concat_ws(" ", *head, "event_type", "url", "props"))
    return j.select("ts", line.alias("raw"))


def _files(df: DataFrame, order: str | None) -> DataFrame:
    parts = max(4, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "8")))
    return df.repartitionByRange(parts, order).sortWithinPartitions(order) if order else df


def _json_lines(df: DataFrame, path: str, order: str | None = None, compression: str = "none") -> None:
    df = _files(df, order)
    cols = [c for c in df.columns if c != "ts" or order is None]
    df.select(F.to_json(F.struct(*cols), STAMP).alias("value")).write.option("compression", compression).text(path)


# --- the feed, folded -------------------------------------------------------

REF = "\x01"  # stands around a reference; JSON never holds this character itself


def _texts(spark: SparkSession, sf_dir: str, form: str) -> tuple[str, str]:
    """(folder of texts, table of where each document's lies); ``form`` json, ``"text":"...`` up to the closing quote, or utf8."""
    key = (spark.sparkContext.applicationId, sf_dir, f"texts-{form}")
    if key not in _MADE:
        folder, refs = local_path(scratch(spark, f"texts-{form}")), scratch(spark, f"refs-{form}")
        quoted = F.to_json(F.struct("text"), STAMP)
        text = F.when(F.col("text").isNotNull(), quoted.substr(F.lit(2), F.char_length(quoted) - 3)) if form == "json" else F.coalesce("text", F.lit(""))
        docs = table(spark, sf_dir, "documents").select("doc_id", "source", "lang", text.cast("binary").alias("text"))

        def run(batches):
            from pyspark import TaskContext

            task, at = TaskContext.get(), 0
            own = f"{folder}/.{task.taskAttemptId()}"
            os.makedirs(folder, exist_ok=True)
            with open(own, "wb") as f:
                for b in batches:
                    sizes, starts = [], []
                    for t in b.column("text").to_pylist():
                        sizes.append(None if t is None else len(t))
                        starts.append(None if t is None else at)
                        f.write(t or b"")
                        at += len(t or b"")
                    part = pa.array([task.partitionId()] * b.num_rows, pa.int32())
                    yield pa.RecordBatch.from_arrays([*b.columns[:3], part, pa.array(starts, pa.int64()), pa.array(sizes, pa.int64())], ["doc_id", "source", "lang", "part", "start", "size"])
            os.replace(own, folded.text_name(folder, task.partitionId()))

        docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, source string, lang string, part int, start long, size long").write.parquet(refs)
        _MADE[key] = (folder, refs)
    return _MADE[key]


def _events_with_refs(spark: SparkSession, sf_dir: str, form: str) -> tuple[str, DataFrame]:
    """(folder of texts, rows of the feed in files in order of time). Only what is stored is shuffled; stamps and flags are made from it behind."""
    folder, refs = _texts(spark, sf_dir, form)
    n = table(spark, sf_dir, "documents").count()
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", F.get_json_object("props", "$.k").cast("long").alias("k"))
    j = _files(e.join(spark.read.parquet(refs), F.col("event_id") % n == F.col("doc_id")).drop("doc_id"), "ts")
    flags = F.struct((F.col("value") > 200).alias("is_big"), F.lit(True).alias("is_any"), (F.col("event_id") % 2 == 0).alias("is_even"))
    return folder, j.select(F.col("event_id").alias("id"), _stamp("ts").alias("created_at"), "part", "start", "size", "source", F.struct(F.col("user_id").alias("id"), "lang").alias("user"),
                            "event_type", "value", "k", flags.alias("flags"))


def _folded_feed(spark: SparkSession, sf_dir: str, path: str, mark: F.Column | None = None) -> None:
    """Lines of the feed with references for texts; ``mark`` goes to the end of a text. Texts are moved by no shuffle and stored once."""
    folder, rows = _events_with_refs(spark, sf_dir, "json")
    head = F.to_json(F.struct("id", "created_at"), STAMP)
    ref = F.concat(F.lit("," + REF), F.concat_ws(":", "part", "start", "size"), F.lit(REF), F.lit("") if mark is None else mark, F.lit('"'))
    rest = F.to_json(F.struct("source", "user", "event_type", "value", "k", "flags"), STAMP)
    line = F.concat(head.substr(F.lit(1), F.char_length(head) - 1), F.when(F.col("size").isNotNull(), ref).otherwise(F.lit("")), F.lit(","), F.substring(rest, 2, 1 << 30))

    def render(batches, out):
        for b in batches:
            for text in b.column("raw").cast(pa.binary()).to_pylist():
                before, _, more = text.partition(b"\x01")
                out.add(before)
                if more:
                    place, _, after = more.partition(b"\x01")
                    out.refer(*map(int, place.split(b":")))
                    out.add(after)
                out.add(b"\n")
                out.end_record()

    write_folded(rows.select(line.alias("raw")), path, folder, render)


def write_folded(df: DataFrame, path: str, folder: str, render) -> None:
    """A folded file for each partition, named by it and put in place whole."""
    target = local_path(path)
    os.makedirs(target, exist_ok=True)

    def run(batches):
        from pyspark import TaskContext

        task = TaskContext.get()
        own = f"{target}/.{task.taskAttemptId()}"
        with open(own, "wb") as f:
            out = folded.Writer(f, folder)
            render(batches, out)
            out.close()
        os.replace(own, f"{target}/part-{task.partitionId():05d}{folded.SUFFIX}")
        yield pa.RecordBatch.from_arrays([pa.array([out.total], pa.int64())], ["n"])

    df.mapInArrow(run, "n long").agg(F.sum("n")).collect()


def raw(spark: SparkSession, sf_dir: str, name: str) -> str:
    """Path of an encoding, written at its first use in a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key in _MADE:
        return _MADE[key]
    path = scratch(spark, f"raw-{name.replace('.', '-')}")
    here = "://" not in local_path(path)  # workers read and write folded files themselves
    if name == "feed":
        _folded_feed(spark, sf_dir, path) if here else _json_lines(feed_frame(spark, sf_dir), path, "ts")
    elif name == "feed.gz":
        # neighbouring lines stay neighbours, so nothing is shuffled
        read_lines(spark, raw(spark, sf_dir, "feed")).write.option("compression", "gzip").text(path)
    elif name == "feed.parquet":
        flat = feed_frame(spark, sf_dir).transform(_files, "ts").withColumns({"user_id": F.col("user.id"), "user_lang": F.col("user.lang"), "is_big": F.col("flags.is_big")})
        flat.drop("ts", "user", "flags").write.option("parquet.block.size", 1 << 20).parquet(path)
    elif name == "events":
        _json_lines(events_frame(spark, sf_dir).withColumnRenamed("ts", "ts_").withColumn("ts", F.col("ts_")).select(*EVENTS.names), path)
    elif name in ("account", "page_json", "doc_json"):
        _json_lines({"account": account_frame, "page_json": page_frame, "doc_json": doc_frame}[name](spark, sf_dir), path)
    elif name == "logline":
        _files(log_frame(spark, sf_dir), "ts").select("raw").write.text(path)
    elif name == "feed.avro":
        folder, rows = _events_with_refs(spark, sf_dir, "utf8")
        write_folded(rows, path, folder, _avro_folded)
    elif name == "pcap":
        write_blocks(packet_frame(spark, sf_dir), path, _pcap_file)
    elif name.startswith("flat_"):
        _json_lines(table(spark, sf_dir, name[5:]), path)
    elif name.startswith("csv_"):
        table(spark, sf_dir, name[4:]).write.options(timestampFormat=STAMP["timestampFormat"], timestampNTZFormat=STAMP["timestampFormat"]).csv(path)
    elif name.startswith("swept_"):
        # a planted token in a known share of the records
        share = float(name[6:])
        mark = F.when(F.pmod(F.col("id") * 7919, F.lit(10000)) < int(round(share * 10000)), F.lit(" zqxjkvw")).otherwise(F.lit(""))
        _folded_feed(spark, sf_dir, path, mark) if here else _json_lines(feed_frame(spark, sf_dir).withColumn("text", F.concat("text", mark)), path, "ts")
    else:
        raise ValueError(name)
    _MADE[key] = path
    return path


# --- binary containers ------------------------------------------------------

SYNC = bytes(range(16))
AVRO_SCHEMA = {"type": "record", "name": "feed", "fields": [
    {"name": "id", "type": "long"}, {"name": "created_at", "type": "string"}, {"name": "text", "type": "string"}, {"name": "source", "type": "string"},
    {"name": "user_id", "type": "long"}, {"name": "user_lang", "type": "string"}, {"name": "event_type", "type": "string"}, {"name": "value", "type": "double"},
    {"name": "k", "type": "long"}, {"name": "is_big", "type": "boolean"}]}
BLOCK_RECORDS = 16


def varint(n: int) -> bytes:
    """A zigzag variable-length whole number."""
    z, out = (n << 1) ^ (n >> 63), bytearray()
    while z > 0x7F:
        out.append(z & 0x7F | 0x80)
        z >>= 7
    out.append(z)
    return bytes(out)


def _bytes(b: bytes) -> bytes:
    return varint(len(b)) + b


def avro_header() -> bytes:
    meta = {"avro.schema": json.dumps(AVRO_SCHEMA).encode(), "avro.codec": b"null"}
    return b"Obj\x01" + varint(len(meta)) + b"".join(_bytes(k.encode()) + _bytes(v) for k, v in meta.items()) + varint(0) + SYNC


def avro_around(r: dict) -> tuple[bytes, bytes]:
    """What stands before a record's text with its length, and behind it."""
    text = lambda s: _bytes((s or "").encode())
    return varint(r["id"]) + text(r["created_at"]), b"".join([
        text(r["source"]), varint(r["user"]["id"]), text(r["user"]["lang"]), text(r["event_type"]),
        struct.pack("<d", r["value"] if r["value"] is not None else float("nan")), varint(r["k"] or 0), b"\x01" if r["flags"]["is_big"] else b"\x00"])


def avro_record(r: dict) -> bytes:
    before, after = avro_around(r)
    return before + _bytes((r["text"] or "").encode()) + after


def _avro_file(rows: list[dict]) -> bytes:
    out = [avro_header()]
    for i in range(0, len(rows), BLOCK_RECORDS):
        part = rows[i:i + BLOCK_RECORDS]
        body = b"".join(map(avro_record, part))
        out.append(varint(len(part)) + varint(len(body)) + body + SYNC)
    return b"".join(out)


def _avro_folded(batches, out: folded.Writer) -> None:
    """The same containers as ``_avro_file``, a block at a time."""
    def block(part):
        pieces = [(before + varint(r["size"]), r, after) for r in part for before, after in (avro_around(r),)]
        size = sum(len(a) + r["size"] + len(b) for a, r, b in pieces)
        out.add(varint(len(part)) + varint(size))
        for before, r, after in pieces:
            out.add(before)
            out.refer(r["part"], r["start"], r["size"])
            out.add(after)
        out.add(SYNC)
        out.end_record()

    out.add(avro_header())
    held = []
    for b in batches:
        for r in b.to_pylist():
            held.append(r)
            if len(held) == BLOCK_RECORDS:
                block(held)
                held = []
    if held:
        block(held)


def packet_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Payloads of a small trace: page requests and responses, and mail dialogues."""
    e, p, c = (table(spark, sf_dir, t) for t in ("events", "pages", "conversations"))
    n = p.count()
    j = e.withColumn("_p", F.col("event_id") % n).join(p.select("page_id", "url"), F.col("_p") == F.col("page_id"))
    i, flow = F.col("event_id"), F.col("user_id") % 60000 + 1024
    body = (F.when(i % 100 < 81, F.concat(F.lit("GET "), "url", F.lit(" HTTP/1.1\r\n\r\n")))
            .when(i % 100 == 81, F.lit("HTTP/1.1 200 OK\r\nContent-Type: image/gif\r\n\r\nGIF89a"))
            .when(i % 1000 == 182, F.concat(F.lit("POST "), "url", F.lit(" HTTP/1.1\r\n\r\nname=x&password=y")))
            .otherwise(F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html\r\n\r\n"), "url")))
    web = j.select(i.alias("id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), flow.cast("int").alias("sport"), F.lit(80).alias("dport"), body.alias("payload"))
    mail = c.select((F.lit(10_000_000_000) + F.col("conv_id") * 1000 + F.col("turn")).alias("id"), (F.col("conv_id") * 1000 + F.col("turn")).alias("at"),
                    (F.col("conv_id") % 60000 + 1024).cast("int").alias("sport"), F.lit(110).alias("dport"),
                    F.concat(F.when((F.col("turn") == 0) & (F.col("conv_id") % 20 == 0), F.lit("user ")).otherwise(F.lit("")), F.lit("MAIL "), F.substring("role", 1, 2), F.lit("\r\n")).alias("payload"))
    return _files(web.union(mail), "id")


def frame(sport: int, dport: int, payload: bytes) -> bytes:
    """Ethernet, IPv4 and TCP headers, without checksums."""
    ip = struct.pack(">BBHHHBBH4s4s", 0x45, 0, 40 + len(payload), 0, 0, 64, 6, 0, bytes([10, 0, sport >> 8 & 255, sport & 255]), bytes([10, 1, 0, 1]))
    return bytes(12) + b"\x08\x00" + ip + struct.pack(">HHIIBBHHH", sport, dport, 0, 0, 0x50, 0x18, 65535, 0, 0) + payload


PCAP_HEADER = struct.pack("<IHHiIII", 0xA1B2C3D4, 2, 4, 0, 0, 1 << 18, 1)


def _pcap_file(rows: list[dict]) -> bytes:
    out = [PCAP_HEADER]
    for r in rows:
        f = frame(r["sport"], r["dport"], r["payload"].encode())
        out.append(struct.pack("<IIII", r["at"] // 1_000_000 % (1 << 32), r["at"] % 1_000_000, len(f), len(f)) + f)
    return b"".join(out)


def write_blocks(df: DataFrame, path: str, render) -> None:
    """A file for each partition, named by it and put in place whole, so that a retried task only repeats itself."""
    target = local_path(path)
    os.makedirs(target, exist_ok=True)

    def run(batches):
        from pyspark import TaskContext

        rows = [r for b in batches for r in b.to_pylist()]
        name = f"{target}/part-{TaskContext.get().partitionId():05d}"
        own = f"{target}/.{TaskContext.get().taskAttemptId()}"
        with open(own, "wb") as f:
            f.write(render(rows))
        os.replace(own, name)
        yield pa.RecordBatch.from_arrays([pa.array([len(rows)], pa.int64())], ["n"])

    df.mapInArrow(run, "n long").agg(F.sum("n")).collect()

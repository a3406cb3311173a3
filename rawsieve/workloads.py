"""The experiment workloads, re-expressed on the given tables."""

from __future__ import annotations

import time
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.compile import guard, guarded
from .functions.rawfilters import Options, RawFilter
from .operators import baselines, parse
from .operators.adaptive import throughput_trace
from .operators.engine import plan_scan, raw_scan
from .plans import measures
from .plans.bitmatrix import BitMatrix
from .plans.cascade import PARSE, enumerate_cascades, filters_of, reduced
from .plans.cost import Choice, Costs, choose, passing
from .plans.planner import plan_cascade
from .plans.predicates import P, Pred, keys_of
from .plans.sampling import draw, read_lines
from .schemas import struct as struct_of
from .sources import encode
from .sources.binary import sample_records
from .sources.buffers import searched_lines
from .sources.columns import read_columns, sample_column, scan_columns
from .streaming.scan import sieve_stream

O = Options()
DAY = "2024-01-13"

#: id: (encoding, schema, predicate). Which rows a workload selects.
SELECT: dict[str, tuple[str, T.StructType | None, Pred]] = {
    "w_mb1": ("feed", encode.FEED, P.contains("text", "haha") & P.contains("created_at", DAY)),
    "w_mb2": ("feed", encode.FEED, P.contains("text", "MIT License")),
    "w_mb3": ("feed", encode.FEED, P.eq("user.lang", "es")),
    "w_mb3_rare": ("feed", encode.FEED, P.eq("user.id", 8)),
    "w_mb4": ("feed", encode.FEED, P.contains("text", "@mail")),
    "w_ps1": ("account", encode.ACCOUNT, P.has_key("flags.vip") & P.eq("nation.key", 18)),
    "w_ps2": ("page_json", encode.PAGE, P.contains("http.get.body", "&amp;")),
    "w_ps3": ("account", encode.ACCOUNT, P.eq("nation.key", 7)),
    "w_ps4": ("account", encode.ACCOUNT, P.eq("nation.name", "NATION_3") & P.has_key("flags.debt")),
    "w_ps5": ("page_json", encode.PAGE, P.contains("http.get.url", "example.net")),
    "w_ps5_rare": ("page_json", encode.PAGE, P.contains("http.get.url", "/fr/")),
    "w_ps6": ("account", encode.ACCOUNT, P.has_key("flags.vip") | P.has_key("flags.audit")),
    "w_ps7": ("doc_json", encode.DOC, P.contains("text", "License")),
    "w_ps8": ("account", encode.ACCOUNT, P.is_true("flags.big.support")),
    "w_ps9": ("account", encode.ACCOUNT, P.contains("nation.name", "NATION_2")),
    "w_lg1": ("logline", None, P.record("https") & P.record("error")),
    "w_lg2": ("logline", None, P.record("http") & (P.like(None, "%error%page=2%") | P.like(None, "%page=2%error%"))),
    "w_lg3": ("logline", None, P.record("http") & P.like(None, "%purchase%example%") & P.record("#top")),
    "w_lg4": ("logline", None, P.record("http") & (P.record("69") | P.record("666") | P.record("888") | P.record("6969"))),
    "w_kv": ("feed", encode.FEED, P.is_true("flags.is_big")),
}
PORT_SCAN = [f"w_ps{i}" for i in range(1, 10)]


def selected(spark: SparkSession, sf_dir: str, name: str, options: Options = O, columns: list[str] | None = None) -> DataFrame:
    encoding, schema, pred = SELECT[name]
    return raw_scan(spark, encode.raw(spark, sf_dir, encoding), "json" if schema else "text", pred, schema, options, columns)


def planned(spark: SparkSession, sf_dir: str, name: str, options: Options = O) -> Choice:
    encoding, schema, pred = SELECT[name]
    return plan_scan(spark, encode.raw(spark, sf_dir, encoding), "json" if schema else "text", pred, schema, options)[0]


def _counted(name: str, columns: list[str] | None):
    def run(spark: SparkSession, sf_dir: str, options: Options = O) -> DataFrame:
        return selected(spark, sf_dir, name, options, columns).agg(F.count("*").alias("n"))

    run.__name__ = name
    return run


def w_mb2(spark, sf_dir, options=O):
    return selected(spark, sf_dir, "w_mb2", options, ["user.id", "k"]).groupBy(F.col("user.id").alias("user_id")).agg(F.sum("k").alias("total"))


def w_mb3(spark, sf_dir, options=O):
    return selected(spark, sf_dir, "w_mb3", options, ["id", "user.lang", "event_type"]).select("id", "event_type")


def w_mb3_rare(spark, sf_dir, options=O):
    return selected(spark, sf_dir, "w_mb3_rare", options, ["id", "user.id", "event_type"]).select("id", "event_type")


def w_mb4(spark, sf_dir, options=O):
    return selected(spark, sf_dir, "w_mb4", options, ["user.id"]).select(F.col("user.id").alias("user_id")).distinct()


def w_ps9(spark, sf_dir, options=O):
    return selected(spark, sf_dir, "w_ps9", options, ["nation.key"]).groupBy(F.col("nation.key").alias("nation_key")).agg(F.count("*").alias("n"))


#: id: (the predicate searched for in a packet's bytes, the exact one). A port is two bytes that a search could meet anywhere.
PACKETS = {
    "w_pk1": (P.contains("payload", "GET"), "contains(payload, 'GET')"),
    "w_pk2": (P.starts("payload", "HTTP") & P.contains("payload", "image/gif"), "startswith(payload, 'HTTP') and contains(payload, 'image/gif')"),
    "w_pk3": (P.opaque("dport = 110") & P.contains("payload", "user "), "dport = 110 and contains(payload, 'user ')"),
    "w_pk4": (P.contains("payload", "POST") & P.contains("payload", "password"), "contains(payload, 'POST') and contains(payload, 'password')"),
}


def binary_plan(spark, path: str, kind: str, pred: Pred, options=O) -> Choice:
    """The optimizer over undecoded records of a binary file, with the decoder's timed cost."""
    records, ns = sample_records(spark, path, kind, options.n_sample)
    return plan_cascade(records, pred, "binary", options, (ns, ns))


def packets_of(spark, sf_dir, name: str, options=O) -> DataFrame:
    path, (pred, where) = encode.raw(spark, sf_dir, "pcap"), PACKETS[name]
    return baselines.packets(spark, path, "cascade", binary_plan(spark, path, "pcap", pred, options).cascade).where(where)


def w_pk1(spark, sf_dir, options=O):
    return packets_of(spark, sf_dir, "w_pk1", options).agg(F.count("*").alias("n"))


def w_pk2(spark, sf_dir, options=O):
    return packets_of(spark, sf_dir, "w_pk2", options).agg(F.count("*").alias("n"))


def _flows(packets: DataFrame) -> DataFrame:
    return packets.groupBy("src", "sport", "dport").agg(F.count("*").alias("packets")).groupBy().agg(F.count("*").alias("flows"))


def w_pk3(spark, sf_dir, options=O):
    return _flows(packets_of(spark, sf_dir, "w_pk3", options))


def w_pk4(spark, sf_dir, options=O):
    return _flows(packets_of(spark, sf_dir, "w_pk4", options))


FLAT = {
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
}
_SCHEMAS = {k: struct_of(v) for k, v in FLAT.items()}


def met(left: DataFrame, right: DataFrame, on) -> DataFrame:
    """Join of scans. Spark takes what comes from a search in Python for a few bytes and would send it to the driver to broadcast it; by merging neither side goes there."""
    return left.join(right.hint("merge"), on)


def flat(spark, sf_dir, table, pred, columns, options=O):
    return raw_scan(spark, encode.raw(spark, sf_dir, f"flat_{table}"), "json", pred, _SCHEMAS[table], options, columns)


def w_th3(spark, sf_dir, options=O, by_priority: bool = False):
    """Revenue of open orders of a segment; dates stay with the parser. The second form searches orders instead."""
    everything = P.opaque("true")
    customers = flat(spark, sf_dir, "customer", everything if by_priority else P.eq("c_mktsegment", "BUILDING"), ["c_custkey", "c_mktsegment"], options)
    dated = P.opaque("o_orderdate < timestamp'1998-01-01'")
    orders = flat(spark, sf_dir, "orders", (P.eq("o_orderpriority", "1-URGENT") & dated) if by_priority else dated, ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"], options)
    lines = flat(spark, sf_dir, "lineitem", P.opaque("l_shipdate > timestamp'1995-01-01'"), ["l_orderkey", "l_extendedprice", "l_discount", "l_shipdate"], options)
    j = customers.join(orders, F.col("c_custkey") == F.col("o_custkey")).join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
    total = j.groupBy("l_orderkey").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))
    return total.orderBy(F.desc("revenue"), "l_orderkey").limit(10)


def w_th3_priority(spark, sf_dir, options=O):
    return w_th3(spark, sf_dir, options, True)


def w_th12(spark, sf_dir, options=O):
    lines = flat(spark, sf_dir, "lineitem", P.eq("l_returnflag", "R") & P.opaque("l_quantity = 17"), ["l_orderkey", "l_returnflag", "l_quantity"], options)
    orders = flat(spark, sf_dir, "orders", P.opaque("true"), ["o_orderkey", "o_orderpriority"], options)
    high = F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_returnflag").agg(
        F.sum(high.cast("long")).alias("high"), F.sum((~high).cast("long")).alias("low"))


BRANCHES = (("Brand#12", "SMALL", 1, 11), ("Brand#23", "MEDIUM", 10, 20), ("Brand#7", "LARGE", 20, 30))


def w_th19(spark, sf_dir, options=O, flag: str | None = None):
    """Each table gets its projection of the disjunction; part is searched for brands and types, lineitem has only ranges."""
    parts = flat(spark, sf_dir, "part", P.any(*[P.eq("p_brand", b) & P.contains("p_type", t) for b, t, _, _ in BRANCHES]), ["p_partkey", "p_brand", "p_type"], options)
    ranges = P.opaque("(" + " OR ".join(f"l_quantity BETWEEN {a} AND {b}" for *_, a, b in BRANCHES) + ")")
    lines = flat(spark, sf_dir, "lineitem", ranges if flag is None else P.eq("l_returnflag", flag) & ranges, ["l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_returnflag"], options)
    which = F.lit(False)
    for brand, kind, low, high in BRANCHES:
        which = which | ((F.col("p_brand") == brand) & F.contains("p_type", F.lit(kind)) & F.col("l_quantity").between(low, high))
    return met(lines, parts, F.col("l_partkey") == F.col("p_partkey")).where(which).agg(
        F.count("*").alias("n"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


def w_th19_flag(spark, sf_dir, options=O):
    return w_th19(spark, sf_dir, options, "R")


SHARES = ("0.0001", "0.001", "0.01", "0.1", "0.5", "1.0")


def w_sel(spark, sf_dir, options=O):
    """Planted tokens in growing shares of the records."""
    parts = []
    for s in SHARES:
        n = raw_scan(spark, encode.raw(spark, sf_dir, f"swept_{s}"), "json", P.contains("text", "zqxjkvw"), encode.FEED, options, ["text"]).agg(F.count("*").alias("n"))
        parts.append(n.select(F.lit(float(s)).alias("share"), "n"))
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


#: The four feed queries in binary containers: predicate, its SQL text, columns, the column that a columnar file is searched in.
BINARY = {
    "mb1": (P.contains("text", "haha") & P.contains("created_at", DAY), f"contains(text, 'haha') and contains(created_at, '{DAY}')", "text string, created_at string", P.contains("text", "haha")),
    "mb2": (P.contains("text", "MIT License"), "contains(text, 'MIT License')", "text string, user_id long, k long", P.contains("text", "MIT License")),
    "mb3": (P.eq("user_lang", "es"), "user_lang = 'es'", "user_lang string, id long, event_type string", P.eq("user_lang", "es")),
    "mb4": (P.contains("text", "@mail"), "contains(text, '@mail')", "text string, user_id long", P.contains("text", "@mail")),
}


def _each(make) -> DataFrame:
    """Rows of each of the four queries, counted."""
    parts = [make(name).where(where).agg(F.count("*").alias("n")).select(F.lit(name).alias("query"), "n") for name, (_, where, *_) in BINARY.items()]
    return reduce(DataFrame.union, parts)


def w_avro(spark, sf_dir, options=O):
    """The four feed queries on the block container: whole blocks without a hit are stepped over."""
    path = encode.raw(spark, sf_dir, "feed.avro")
    return _each(lambda name: baselines.row_blocks(spark, path, binary_plan(spark, path, "blocks", BINARY[name][0], options).cascade))


def b8_avro_full(spark, sf_dir, options=O):
    return _each(lambda name: baselines.row_blocks(spark, encode.raw(spark, sf_dir, "feed.avro")))


def w_parq(spark, sf_dir, options=O):
    """The four feed queries on the columnar file: one column's chunks are searched, others fetched where they hit."""
    path = encode.raw(spark, sf_dir, "feed.parquet")

    def one(name):
        _, _, schema, pred = BINARY[name]
        flat = schema.startswith("text")
        names = [c.split()[0] for c in schema.split(", ")]
        search = "text" if flat else "user_lang"
        tree = plan_cascade(sample_column(spark, path, search, options.n_sample), pred, "binary", options, form="batch").cascade
        return scan_columns(spark, path, search, tree, names, schema)

    return _each(one)


def b9_parquet_arrow(spark, sf_dir, options=O):
    """The C++ reader over every row group, then the predicate."""
    schemas = {n: b[2] for n, b in BINARY.items()}
    return _each(lambda name: read_columns(spark, encode.raw(spark, sf_dir, "feed.parquet"), [c.split()[0] for c in schemas[name].split(", ")], schemas[name]))


def b9_parquet_spark(spark, sf_dir, options=O):
    """Spark's own vectorised reader."""
    return _each(lambda name: spark.read.parquet(encode.raw(spark, sf_dir, "feed.parquet")).select(*[c.split()[0] for c in BINARY[name][2].split(", ")]))


def w_gz(spark, sf_dir, options=O):
    out = None
    for name in ("feed", "feed.gz"):
        n = raw_scan(spark, encode.raw(spark, sf_dir, name), "json", SELECT["w_mb1"][2], encode.FEED, options, ["text", "created_at"]).agg(F.count("*").alias("n"))
        n = n.select(F.lit(name).alias("input"), "n")
        out = n if out is None else out.union(n)
    return out


def w_casc(spark, sf_dir, options=O):
    """Every enumerated cascade of one query over the whole input: how many give how many rows; all are valid, so all give the same."""
    c = planned(spark, sf_dir, "w_ps1", options)
    encoding, schema, pred = SELECT["w_ps1"]
    path = encode.raw(spark, sf_dir, encoding)
    runs = baselines.run_all(spark, path, "json", pred, parse.minimal_schema(schema, keys_of(pred)), trees_of(c), options)
    return runs.select("rows").distinct().withColumnRenamed("rows", "n")


def trees_of(c: Choice, most: int | None = None, bound: int = 4) -> list:
    useful = reduced(c.matrix, c.owners, c.costs.filters)
    found = list(enumerate_cascades(useful, c.clauses, bound, "adjacent"))
    if most is None or len(found) <= most:
        return found
    return [found[i * len(found) // most] for i in range(most)]


def replace_tree(c: Choice, tree) -> Choice:
    return replace(c, cascade=tree)


def w_unb(spark, sf_dir, options=O):
    """Every query of the set by an unbounded search (no depth, no cap): the same rows, and no cheaper cascade than is expected with bounds."""
    free = replace(options, depth=None, cap=None, costs="analytic")
    rows = []
    for name in PORT_SCAN:
        bound, wide = planned(spark, sf_dir, name, replace(options, costs="analytic")), planned(spark, sf_dir, name, free)
        encoding, schema, pred = SELECT[name]
        n = raw_scan(spark, encode.raw(spark, sf_dir, encoding), "json", pred, schema, options, sorted(keys_of(pred)), choice=wide).count()
        rows.append((name, n, wide.space.cut or wide.est_cost <= bound.est_cost + 1e-6))
    return spark.createDataFrame(rows, "query string, n long, no_dearer boolean")


IND = {"/fr/": RawFilter(b"/fr/", b"/fr/"), 'lang="fr"': RawFilter(b'lang=\\"fr\\"', b"lang"), "example.net": RawFilter(b"example.net", b"example.net")}


def independence(spark, sf_dir) -> tuple:
    """(matrix over all pages, costs, owners) of three whole needles, two of which always occur together; batches are counted where they lie."""
    owners = {f: frozenset([0]) for f in IND.values()}
    flags = read_lines(spark, encode.raw(spark, sf_dir, "page_json")).select(*[f.column(F.col("raw")).alias(f"f{i}") for i, f in enumerate(owners)])
    # the matrix of all records, from how many show each of the eight patterns
    counts = {tuple(r[:3]): r[3] for r in flags.groupBy("f0", "f1", "f2").count().collect()}
    bits, at = dict.fromkeys(owners, 0), 0
    for pattern, n in sorted(counts.items()):
        for f, hit in zip(owners, pattern, strict=True):
            bits[f] |= ((1 << n) - 1) << at if hit else 0
        at += n
    return BitMatrix(bits, at), Costs({f: 100.0 for f in owners}, 20000.0), owners


def w_ind(spark, sf_dir, options=O):
    """The optimizer's choice at depth 2 with joint and with independent rates: which pair each takes, what it expects and what passes."""
    matrix, costs, owners = independence(spark, sf_dir)
    rows = []
    for joint in ("bitmap", "independent"):
        c = choose(matrix, costs, owners, 1, 2, None, joint)
        used = {f.label() for f in filters_of(c.cascade)}
        rows.append((joint, {"/fr/", 'lang=\\"fr\\"'} <= used, round(c.est_pass, 6), round(passing(c.cascade, matrix), 6)))
    return spark.createDataFrame(rows, "joint string, correlated_pair boolean, estimated double, real double")


def w_kv(spark, sf_dir, options=O):
    """The boolean query planned with and without key-value filters: share that each plan parses, and rows, which are the same."""
    encoding, schema, pred = SELECT["w_kv"]
    path = encode.raw(spark, sf_dir, encoding)
    lines, out = read_lines(spark, path), None
    for name, kv in (("with", True), ("without", False)):
        o = replace(options, kv=kv, costs="analytic")
        choice, _ = plan_scan(spark, path, "json", pred, schema, o)
        rows = raw_scan(spark, path, "json", pred, schema, o, ["id"], choice).agg(F.count("*").alias("n"))
        parsed = lines.agg(F.count_if(guarded(choice.cascade, F.col("raw"), "json", o)).alias("parsed"))
        one = rows.crossJoin(parsed).select(F.lit(name).alias("keyvalue"), "n", "parsed")
        out = one if out is None else out.union(one)
    return out


def w_res(spark, sf_dir, options=O):
    """Ordered input, recalibrating: the rows of a query whose best cascade changes along the file."""
    o = replace(options, mode="partition", block_bytes=64 << 10, n_sample=200, by="passing")
    return selected(spark, sf_dir, "w_mb1", o, ["text", "created_at"]).agg(F.count("*").alias("n"))


def recalibrations(spark, sf_dir, resample=True) -> DataFrame:
    encoding, _, pred = SELECT["w_mb1"]
    o = replace(O, block_bytes=64 << 10, n_sample=200, resample=resample, by="passing")
    return throughput_trace(spark, encode.raw(spark, sf_dir, encoding), "json", pred, o)


def fractions(spark, sf_dir) -> DataFrame:
    out = None
    for name, (encoding, schema, pred) in SELECT.items():
        lines = read_lines(spark, encode.raw(spark, sf_dir, encoding))
        rows = lines if schema is None else parse.once(lines, schema)
        f = rows.agg(F.avg(F.coalesce(pred.column(), F.lit(False)).cast("double")).alias("fraction")).select(F.lit(name).alias("query"), "fraction")
        out = f if out is None else out.union(f)
    return out


def w_cdf(spark, sf_dir, options=O):
    return measures.selectivity_cdf(fractions(spark, sf_dir).select("query", F.round("fraction", 9).alias("fraction")))


def w_ovh(spark, sf_dir, options=O):
    """Optimizer overhead of each query of the set: rows selected, candidates within the cap, and its share of the query's time, which is below one."""
    rows = []
    for name in PORT_SCAN:
        encoding, schema, pred = SELECT[name]
        path, t = encode.raw(spark, sf_dir, encoding), time.perf_counter()
        c, _ = plan_scan(spark, path, "json", pred, schema, options)
        n = raw_scan(spark, path, "json", pred, schema, options, choice=c).count()
        spent = time.perf_counter() - t
        rows.append((name, n, len(c.owners) <= 32, 0 < c.times["total_s"] < spent))
    return spark.createDataFrame(rows, "query string, n long, within_cap boolean, below_one boolean")


def w_cores(spark, sf_dir, options=O):
    """The same scan dealt to one, two, four and eight tasks: rows of each, which are the same; times are in the bench."""
    encoding, schema, pred = SELECT["w_ps1"]
    path, out = encode.raw(spark, sf_dir, encoding), None
    c, files = plan_scan(spark, path, "json", pred, schema, options, ["c_custkey"])
    for tasks in CORES:
        lines = searched_lines(spark, path, c.cascade, guard(c.cascade, "json", options), files, tasks)
        n = parse.once(lines, parse.minimal_schema(schema, keys_of(pred))).where(pred.column()).agg(F.count("*").alias("n")).select(F.lit(tasks).alias("tasks"), "n")
        out = n if out is None else out.union(n)
    return out


CORES = (1, 2, 4, 8)


def w_ing(spark, sf_dir, options=O):
    """Everything to Parquet: nothing can be dropped, so the empty cascade is chosen."""
    from .session import scratch

    path = encode.raw(spark, sf_dir, "feed")
    c = plan_cascade(draw(spark, path), P.has_key("id"), "json", options)
    out = scratch(spark, "ingested")
    # texts come again and again: a dictionary of a page of the default size would not hold them
    raw_scan(spark, path, "json", P.has_key("id"), encode.FEED, options, choice=c).write.option("parquet.dictionary.page.size", 64 << 20).option("compression", "zstd").parquet(out)
    return spark.read.parquet(out).agg(F.count("*").alias("n")).select("n", F.lit(c.cascade == PARSE).alias("empty_cascade"))


def st_sieve(spark, sf_dir, options=O):
    rows, _ = sieve_stream(spark, encode.raw(spark, sf_dir, "feed"), SELECT["w_mb1"][2], parse.minimal_schema(encode.FEED, {"id", "text", "created_at"}))
    return rows.select("id", "created_at")


WORKLOADS = {n: _counted(n, ["c_custkey"] if SELECT[n][0] == "account" else None) for n in SELECT if n not in ("w_mb2", "w_mb3", "w_mb3_rare", "w_mb4", "w_ps9", "w_kv")} | {
    f.__name__: f for f in (w_mb2, w_mb3, w_mb3_rare, w_mb4, w_ps9, w_pk1, w_pk2, w_pk3, w_pk4, w_th3, w_th3_priority, w_th12, w_th19, w_th19_flag, w_sel, w_avro, w_parq, b8_avro_full, b9_parquet_arrow, b9_parquet_spark, w_gz, w_casc, w_unb, w_ind, w_kv, w_res, w_cdf, w_ovh, w_cores, w_ing)}

_DATE = "strftime(ts, '%Y-%m-%d %H:%M:%S.%f')"
_FEED = "(SELECT e.*, d.text, d.source, d.lang FROM events e JOIN documents d ON e.event_id % (SELECT count(*) FROM documents) = d.doc_id)"
_LOG = ("(SELECT strftime(ts, '%Y-%m-%dT%H:%M:%S.%f') || ' u' || user_id || ' ' || CASE WHEN event_id % 2 = 1 THEN url || ' ' || event_type ELSE event_type || ' ' || url END || ' ' || props AS raw "
        "FROM events JOIN pages ON event_id % (SELECT count(*) FROM pages) = page_id)")
_K = "CAST(json_extract_string(props, '$.k') AS BIGINT)"
_BIG = "c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 499900)"
_NATION = "customer JOIN nation ON c_nationkey = n_nationkey"
_MB1 = f"contains(text, 'haha') AND contains({_DATE}, '{DAY}')"
_N = "SELECT count(*) AS n FROM "
_REV = "round(sum(l_extendedprice * (1 - l_discount)), 2)"
_TH3 = (f"SELECT l_orderkey, {_REV} AS revenue FROM customer, orders, lineitem WHERE c_custkey = o_custkey AND o_orderkey = l_orderkey AND o_orderdate < TIMESTAMP '1998-01-01' "
        "AND l_shipdate > TIMESTAMP '1995-01-01' AND %s GROUP BY 1 ORDER BY revenue DESC, l_orderkey LIMIT 10")
_TH19 = f"SELECT count(*) AS n, {_REV} AS revenue FROM lineitem JOIN part ON l_partkey = p_partkey WHERE %s (" + " OR ".join(
    f"(p_brand = '{b}' AND contains(p_type, '{t}') AND l_quantity BETWEEN {lo} AND {hi})" for b, t, lo, hi in BRANCHES) + ")"
_PAY = "(SELECT event_id % 100 AS a, event_id % 1000 AS b, user_id % 60000 + 1024 AS sport, url FROM events JOIN pages ON event_id % (SELECT count(*) FROM pages) = page_id)"
_FRACTION = {
    "w_mb1": (_FEED, _MB1), "w_mb2": (_FEED, "contains(text, 'MIT License')"), "w_mb3": (_FEED, "lang = 'es'"), "w_mb3_rare": ("events", "user_id = 8"), "w_mb4": (_FEED, "contains(text, '@mail')"),
    "w_ps1": ("customer", "c_acctbal > 9000 AND c_nationkey = 18"), "w_ps2": ("pages", "contains(html, '&amp;')"), "w_ps3": ("customer", "c_nationkey = 7"),
    "w_ps4": (_NATION, "n_name = 'NATION_3' AND c_acctbal < 0"), "w_ps5": ("pages", "contains(url, 'example.net')"), "w_ps5_rare": ("pages", "contains(url, '/fr/')"),
    "w_ps6": ("customer", "c_acctbal > 9000 OR c_custkey % 500 = 0"), "w_ps7": ("documents", "contains(text, 'License')"), "w_ps8": ("customer", _BIG), "w_ps9": (_NATION, "contains(n_name, 'NATION_2')"),
    "w_lg1": (_LOG, "contains(raw, 'https') AND contains(raw, 'error')"), "w_lg2": (_LOG, "contains(raw, 'http') AND (raw LIKE '%error%page=2%' OR raw LIKE '%page=2%error%')"),
    "w_lg3": (_LOG, "contains(raw, 'http') AND raw LIKE '%purchase%example%' AND contains(raw, '#top')"),
    "w_lg4": (_LOG, "contains(raw, 'http') AND (contains(raw, '69') OR contains(raw, '666') OR contains(raw, '888') OR contains(raw, '6969'))"),
    "w_kv": ("events", "value > 200"),
}
ORACLES = {n: f"{_N}{t} WHERE {w}" for n, (t, w) in _FRACTION.items()} | {
    "w_mb2": f"SELECT user_id, CAST(sum({_K}) AS BIGINT) AS total FROM {_FEED} WHERE contains(text, 'MIT License') GROUP BY 1",
    "w_mb3": f"SELECT event_id AS id, event_type FROM {_FEED} WHERE lang = 'es'", "w_mb3_rare": "SELECT event_id AS id, event_type FROM events WHERE user_id = 8",
    "w_mb4": f"SELECT DISTINCT user_id FROM {_FEED} WHERE contains(text, '@mail')",
    "w_ps9": f"SELECT c_nationkey AS nation_key, count(*) AS n FROM {_NATION} WHERE contains(n_name, 'NATION_2') GROUP BY 1",
    "w_pk1": f"{_N}{_PAY} WHERE a < 81 OR contains(url, 'GET')", "w_pk2": f"{_N}{_PAY} WHERE a = 81",
    "w_pk3": "SELECT count(DISTINCT conv_id % 60000) AS flows FROM conversations WHERE turn = 0 AND conv_id % 20 = 0",
    "w_pk4": f"SELECT count(DISTINCT sport) AS flows FROM {_PAY} WHERE b = 182",
    "w_th3": _TH3 % "c_mktsegment = 'BUILDING'", "w_th3_priority": _TH3 % "o_orderpriority = '1-URGENT'",
    "w_th12": "SELECT l_returnflag, CAST(sum(CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1 ELSE 0 END) AS BIGINT) AS high, CAST(sum(CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 0 ELSE 1 END) AS BIGINT) AS low "
              "FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' AND l_quantity = 17 GROUP BY 1",
    "w_th19": _TH19 % "", "w_th19_flag": _TH19 % "l_returnflag = 'R' AND",
    "w_sel": " UNION ALL ".join(f"SELECT CAST({s} AS DOUBLE) AS share, count(*) AS n FROM events WHERE (event_id * 7919) % 10000 < {round(float(s) * 10000)}" for s in SHARES),
    "w_avro": " UNION ALL ".join(f"SELECT '{q}' AS query, count(*) AS n FROM {_FEED} WHERE {w}" for q, w in (("mb1", _MB1), ("mb2", "contains(text, 'MIT License')"), ("mb3", "lang = 'es'"), ("mb4", "contains(text, '@mail')"))),
    "w_gz": f"SELECT i AS input, count(*) AS n FROM {_FEED}, (VALUES ('feed'), ('feed.gz')) v(i) WHERE {_MB1} GROUP BY 1",
    "w_casc": f"{_N}customer WHERE c_acctbal > 9000 AND c_nationkey = 18",
    "w_unb": " UNION ALL ".join(f"SELECT '{q}' AS query, count(*) AS n, true AS no_dearer FROM {_FRACTION[q][0]} WHERE {_FRACTION[q][1]}" for q in PORT_SCAN),
    "w_ind": "WITH p AS (SELECT contains(url, '/fr/') OR contains(html, '/fr/') AS a, contains(html, 'lang=\"fr\"') AS b, contains(url, 'example.net') OR contains(html, 'example.net') AS c FROM pages), "
             "r AS (SELECT count(*)::DOUBLE AS n, count_if(a) AS a, count_if(b) AS b, count_if(a AND b) AS ab, count_if(a AND c) AS ac FROM p) "
             "SELECT 'bitmap' AS joint, false AS correlated_pair, round(ac / n, 6) AS estimated, round(ac / n, 6) AS real FROM r UNION ALL SELECT 'independent', true, round((a / n) * (b / n), 6), round(ab / n, 6) FROM r",
    "w_kv": "SELECT 'with' AS keyvalue, count_if(value > 200) AS n, count_if(value > 200) AS parsed FROM events UNION ALL SELECT 'without', count_if(value > 200), count(*) FROM events",
    "w_res": f"{_N}{_FEED} WHERE {_MB1}",
    "w_cdf": "WITH f AS (" + " UNION ALL ".join(f"SELECT '{q}' AS query, round(avg(CASE WHEN {w} THEN 1.0 ELSE 0.0 END), 9) AS fraction FROM {t}" for q, (t, w) in _FRACTION.items()) + ") SELECT query, fraction, cume_dist() OVER (ORDER BY fraction) AS share FROM f",
    "w_ovh": " UNION ALL ".join(f"SELECT '{q}' AS query, count(*) AS n, true AS within_cap, true AS below_one FROM {_FRACTION[q][0]} WHERE {_FRACTION[q][1]}" for q in PORT_SCAN),
    "w_cores": f"SELECT unnest([1, 2, 4, 8]) AS tasks, count(*) AS n FROM {_FRACTION['w_ps1'][0]} WHERE {_FRACTION['w_ps1'][1]}",
    "w_ing": "SELECT count(*) AS n, true AS empty_cascade FROM events",
}
for _name in ("w_parq", "b8_avro_full", "b9_parquet_arrow", "b9_parquet_spark"):
    ORACLES[_name] = ORACLES["w_avro"]

"""The relational operators around a filtered scan, one query each, over the given tables.

Each is a plain DataFrame or SQL plan, so that pushdown, pruning, join choice and
adaptive execution stay with the optimizer.
"""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rawfilters import RawFilter
from ..plans.predicates import P
from ..schemas import struct as struct_of
from ..session import scratch
from ..sources import encode
from ..streaming import scan as stream
from . import parse
from .engine import raw_scan

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def op(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


def _t(spark, sf_dir, name) -> DataFrame:
    return encode.table(spark, sf_dir, name)


# --- scan -------------------------------------------------------------------

@op("SELECT count(*) AS n FROM events")
def scan_text(spark, sf_dir):
    from ..plans.sampling import read_lines

    return read_lines(spark, encode.raw(spark, sf_dir, "events")).agg(F.count("*").alias("n"))


@op("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def scan_json(spark, sf_dir):
    return spark.read.schema(encode.EVENTS).options(**parse.JSON_OPTIONS).json(encode.raw(spark, sf_dir, "events")).groupBy("event_type").agg(F.count("*").alias("n"))


@op("SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY 1")
def scan_csv(spark, sf_dir):
    s = struct_of("o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate string, o_orderpriority string")
    return spark.read.schema(s).csv(encode.raw(spark, sf_dir, "csv_orders")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@op("SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_returnflag = 'R' AND l_quantity = 17")
def scan_parquet(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").where("l_returnflag = 'R' AND l_quantity = 17").select("l_orderkey", "l_linenumber")


@op("SELECT count(*) AS n FROM orders WHERE o_orderpriority = '1-URGENT'")
def scan_orc(spark, sf_dir):
    path = scratch(spark, "orc")
    _t(spark, sf_dir, "orders").drop("o_orderdate").write.orc(path)
    return spark.read.orc(path).where("o_orderpriority = '1-URGENT'").agg(F.count("*").alias("n"))


@op("SELECT true AS whole FROM range(1)")
def scan_binary(spark, sf_dir):
    files = spark.read.format("binaryFile").load(encode.raw(spark, sf_dir, "pcap"))
    return files.agg((F.min(F.length("content") == F.col("length")) & F.min(F.hex(F.substring("content", 1, 4)) == "D4C3B2A1")).alias("whole"))


@op("SELECT count(*) AS n FROM events")
def scan_source(spark, sf_dir):
    from ..methods import _source

    return _source(spark, sf_dir).agg(F.count("*").alias("n"))


@op("SELECT count(*) AS n, true AS has_files FROM events")
def scan_meta(spark, sf_dir):
    lines = spark.read.text(encode.raw(spark, sf_dir, "events")).select("_metadata.file_path", "_metadata.file_block_start", "_metadata.file_size")
    return lines.agg(F.count("*").alias("n"), (F.count_distinct("file_path") >= 1).alias("has_files"))


@op("SELECT count(*) AS n FROM events")
def scan_gzip(spark, sf_dir):
    return spark.read.text(encode.raw(spark, sf_dir, "feed.gz")).agg(F.count("*").alias("n"))


# --- sinks ------------------------------------------------------------------

_SUM = "SELECT event_type, count(*) AS n, sum(event_id) AS ids FROM events GROUP BY 1"


def _summed(df):
    return df.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))


@op(_SUM)
def sink_parquet(spark, sf_dir):
    path = scratch(spark, "sink")
    _t(spark, sf_dir, "events").write.parquet(path)
    return _summed(spark.read.parquet(path))


@op(_SUM)
def sink_json(spark, sf_dir):
    path = scratch(spark, "sink")
    _t(spark, sf_dir, "events").select("event_id", "event_type").write.json(path)
    return _summed(spark.read.schema("event_id bigint, event_type string").json(path))


@op("SELECT count(*) AS n FROM events")
def sink_text(spark, sf_dir):
    path = scratch(spark, "sink")
    _t(spark, sf_dir, "events").select(F.to_json(F.struct("event_id", "event_type"))).write.text(path)
    return spark.read.text(path).agg(F.count("*").alias("n"))


@op("SELECT count(*) AS n FROM events WHERE event_type = 'purchase'")
def sink_partitioned(spark, sf_dir):
    """Partition folders; the read opens one of them."""
    path = scratch(spark, "sink")
    _t(spark, sf_dir, "events").repartition("event_type").write.partitionBy("event_type").parquet(path)
    return spark.read.parquet(path).where("event_type = 'purchase'").agg(F.count("*").alias("n"))


@op("SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def sink_bucketed(spark, sf_dir):
    """Both sides bucketed on the key: the join needs no exchange."""
    names = []
    for t, k in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        name = f"bucketed_{t}_{scratch(spark, 'x')[-8:]}"
        _t(spark, sf_dir, t).write.bucketBy(8, k).sortBy(k).option("path", scratch(spark, name)).saveAsTable(name)
        names.append(name)
    o, li = map(spark.table, names)
    return o.join(li, o.o_orderkey == li.l_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@op(_SUM)
def sink_source(spark, sf_dir):
    from ..sources.records import RecordSource

    spark.dataSource.register(RecordSource)
    path = scratch(spark, "sink")
    _t(spark, sf_dir, "events").select("event_id", "event_type").write.format("rawsieve").option("path", path).mode("append").save()
    return _summed(spark.read.schema("event_id bigint, event_type string").json(path))


# --- project, filter --------------------------------------------------------

def _accounts(spark, sf_dir, columns):
    return raw_scan(spark, encode.raw(spark, sf_dir, "account"), "json", P.opaque("true"), encode.ACCOUNT, columns=columns)


@op("SELECT c_custkey, n_name AS nation, r_name AS region FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def proj_nested(spark, sf_dir):
    return _accounts(spark, sf_dir, ["c_custkey", "nation.name", "nation.region"]).select("c_custkey", F.col("nation.name").alias("nation"), F.col("nation.region").alias("region"))


@op("SELECT o_custkey AS c_custkey, o_orderkey AS key, o_totalprice AS total FROM orders JOIN customer ON o_custkey = c_custkey")
def proj_star(spark, sf_dir):
    return _accounts(spark, sf_dir, ["c_custkey", "orders"]).select("c_custkey", F.inline("orders")).select("c_custkey", "key", "total")


@op("SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) AS net FROM lineitem")
def proj_expr(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net"))


def _flt(name, table, key, cond, sql=None):
    def run(spark, sf_dir):
        return _t(spark, sf_dir, table).where(cond()).select(*key)

    run.__name__ = name
    op(f"SELECT {', '.join(key)} FROM {table} WHERE {sql}")(run)


_flt("flt_eq", "part", ["p_partkey"], lambda: F.col("p_brand") == "Brand#12", "p_brand = 'Brand#12'")
_flt("flt_in", "part", ["p_partkey"], lambda: F.col("p_size").isin(1, 5, 9), "p_size IN (1, 5, 9)")
_flt("flt_like", "part", ["p_partkey"], lambda: F.col("p_type").like("%SMALL%"), "p_type LIKE '%SMALL%'")
_flt("flt_ilike", "part", ["p_partkey"], lambda: F.col("p_type").ilike("%small%"), "p_type ILIKE '%small%'")
_flt("flt_rlike", "pages", ["page_id"], lambda: F.col("url").rlike("example\\.(net|org)"), "regexp_matches(url, 'example\\.(net|org)')")
_flt("flt_and", "lineitem", ["l_orderkey", "l_linenumber"], lambda: (F.col("l_returnflag") == "R") & (F.col("l_quantity") < 5), "l_returnflag = 'R' AND l_quantity < 5")
_flt("flt_or", "lineitem", ["l_orderkey", "l_linenumber"], lambda: (F.col("l_returnflag") == "R") | (F.col("l_quantity") < 2), "l_returnflag = 'R' OR l_quantity < 2")
_flt("flt_not", "orders", ["o_orderkey"], lambda: ~F.col("o_orderpriority").startswith("1"), "NOT starts_with(o_orderpriority, '1')")
_flt("flt_range", "lineitem", ["l_orderkey", "l_linenumber"], lambda: F.col("l_extendedprice").between(1000, 2000), "l_extendedprice BETWEEN 1000 AND 2000")


@op("SELECT c_custkey FROM customer WHERE c_acctbal < 0")
def flt_null(spark, sf_dir):
    return _accounts(spark, sf_dir, ["c_custkey", "flags.debt"]).where(F.col("flags.debt").isNotNull()).select("c_custkey")


@op("SELECT DISTINCT o_custkey AS c_custkey FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_totalprice > 499900")
def flt_bool(spark, sf_dir):
    return _accounts(spark, sf_dir, ["c_custkey", "flags.big.support"]).where(F.col("flags.big.support")).select("c_custkey")


# --- join -------------------------------------------------------------------

_J = "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"


def _join(name, hint):
    def run(spark, sf_dir):
        o, li = _t(spark, sf_dir, "orders"), _t(spark, sf_dir, "lineitem")
        return li.join(o.hint(hint), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))

    run.__name__ = name
    op(_J)(run)


_join("join_hash", "shuffle_hash")
_join("join_merge", "merge")


@op("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_broadcast(spark, sf_dir):
    """nation has 25 rows by definition."""
    return _t(spark, sf_dir, "customer").join(F.broadcast(_t(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


def _kind(name, how, sql):
    def run(spark, sf_dir):
        c, o = _t(spark, sf_dir, "customer"), _t(spark, sf_dir, "orders").where("o_totalprice > 400000")
        j = c.join(o, F.col("c_custkey") == F.col("o_custkey"), how)
        return j.select("c_custkey") if how in ("left_semi", "left_anti") else j.select("c_custkey", "o_orderkey")

    run.__name__ = name
    op(sql)(run)


_O = "(SELECT * FROM orders WHERE o_totalprice > 400000)"
_kind("join_left", "left", f"SELECT c_custkey, o_orderkey FROM customer LEFT JOIN {_O} ON c_custkey = o_custkey")
_kind("join_full", "full", f"SELECT c_custkey, o_orderkey FROM customer FULL JOIN {_O} ON c_custkey = o_custkey")
_kind("join_semi", "left_semi", f"SELECT c_custkey FROM customer SEMI JOIN {_O} ON c_custkey = o_custkey")
_kind("join_anti", "left_anti", f"SELECT c_custkey FROM customer ANTI JOIN {_O} ON c_custkey = o_custkey")


@op("SELECT r_name, n_name FROM region CROSS JOIN nation")
def join_cross(spark, sf_dir):
    return _t(spark, sf_dir, "region").crossJoin(_t(spark, sf_dir, "nation")).select("r_name", "n_name")


@op("SELECT count(*) AS n FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")
def join_theta(spark, sf_dir):
    a = _t(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("a"))
    return a.join(a.select(F.col("a").alias("b")), F.expr("a < b")).agg(F.count("*").alias("n"))


@op("SELECT count(*) AS n FROM part a JOIN (SELECT p_partkey AS k, p_retailprice AS lo FROM part WHERE p_size = 1) b ON a.p_retailprice BETWEEN b.lo AND b.lo + 5")
def join_range(spark, sf_dir):
    """Range join by buckets of the range's width: equal buckets meet, the exact range decides."""
    width = 5.0
    p = _t(spark, sf_dir, "part").select("p_partkey", "p_retailprice").withColumn("bucket", F.floor(F.col("p_retailprice") / width))
    lows = _t(spark, sf_dir, "part").where("p_size = 1").select(F.col("p_partkey").alias("k"), F.col("p_retailprice").alias("lo"))
    lows = lows.withColumn("bucket", F.explode(F.array(F.floor(F.col("lo") / width), F.floor(F.col("lo") / width) + 1)))
    return p.join(lows, "bucket").where("p_retailprice BETWEEN lo AND lo + 5").agg(F.count("*").alias("n"))


@op("SELECT event_id, (SELECT max(b.event_id) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'view' AND b.ts <= a.ts) AS view_id FROM events a WHERE event_type = 'purchase'")
def join_asof(spark, sf_dir):
    """Latest view before each purchase of a user: a union and a running last value."""
    e = _t(spark, sf_dir, "events").where("event_type IN ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc()).rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("view_id", last).where("event_type = 'purchase'").select("event_id", "view_id")


@op("SELECT count(*) AS n FROM (SELECT event_id AS a, ts AS s, ts + INTERVAL 10 MINUTE AS e FROM events WHERE event_type = 'purchase') x JOIN (SELECT event_id AS b, ts AS t FROM events WHERE event_type = 'view') y ON t BETWEEN s AND e")
def join_interval(spark, sf_dir):
    """Points in intervals by hour buckets."""
    e = _t(spark, sf_dir, "events").select("event_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    x = e.where("event_type = 'purchase'").select(F.col("ts").alias("s"), (F.col("ts") + F.expr("INTERVAL 10 MINUTES")).alias("e"))
    hour = lambda c: F.floor(F.unix_timestamp(c) / 3600)
    x = x.withColumn("bucket", F.explode(F.sequence(hour("s"), hour("e"))))
    y = e.where("event_type = 'view'").select(F.col("ts").alias("t")).withColumn("bucket", hour("t"))
    return x.join(y, "bucket").where("t BETWEEN s AND e").agg(F.count("*").alias("n"))


@op("SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R' GROUP BY 1")
def join_rawboth(spark, sf_dir):
    """Both inputs raw-filtered before they meet."""
    from ..workloads import flat, met

    o = flat(spark, sf_dir, "orders", P.eq("o_orderpriority", "1-URGENT"), ["o_orderkey"])
    li = flat(spark, sf_dir, "lineitem", P.eq("l_returnflag", "R"), ["l_orderkey", "l_returnflag"])
    return met(o, li, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n"))


NEEDLE_KEYS = 16


@op("SELECT o_orderkey FROM orders JOIN (SELECT c_custkey FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10) ON o_custkey = c_custkey")
def join_keyneedles(spark, sf_dir):
    """The keys of a small side become needles for the other; above ``NEEDLE_KEYS`` keys it is a plain join of parsed rows."""
    from ..workloads import flat

    small = _t(spark, sf_dir, "customer").orderBy(F.desc("c_acctbal"), "c_custkey").limit(10).select("c_custkey")
    keys = [r["c_custkey"] for r in small.limit(NEEDLE_KEYS + 1).collect()]
    if len(keys) > NEEDLE_KEYS:
        return flat(spark, sf_dir, "orders", P.opaque("true"), ["o_orderkey", "o_custkey"]).join(small, F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("o_orderkey")
    return flat(spark, sf_dir, "orders", P.is_in("o_custkey", keys), ["o_orderkey", "o_custkey"]).select("o_orderkey")


# --- aggregate --------------------------------------------------------------

@op("SELECT l_returnflag, l_linestatus, sum(l_quantity) AS qty, count(*) AS n FROM lineitem GROUP BY 1, 2")
def agg_hash(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("qty"), F.count("*").alias("n"))


@op("SELECT user_id, min(event_type) AS first_type, max(event_type) AS last_type FROM events GROUP BY 1")
def agg_sort(spark, sf_dir):
    return _t(spark, sf_dir, "events").groupBy("user_id").agg(F.min("event_type").alias("first_type"), F.max("event_type").alias("last_type"))


@op("SELECT count(*) AS n, max(o_totalprice) AS most FROM orders")
def agg_partial(spark, sf_dir):
    return _t(spark, sf_dir, "orders").agg(F.count("*").alias("n"), F.max("o_totalprice").alias("most"))


@op("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def agg_distinct(spark, sf_dir):
    return _t(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@op("SELECT true AS close FROM range(1)")
def agg_approx(spark, sf_dir):
    e = _t(spark, sf_dir, "events").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.count_distinct("user_id").alias("b"))
    return e.select((F.abs(F.col("a") - F.col("b")) <= F.col("b") * 0.1).alias("close"))


@op("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 15")
def agg_having(spark, sf_dir):
    return _t(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 15")


@op("SELECT o_orderstatus, count(*) FILTER (o_totalprice > 100000) AS big FROM orders GROUP BY 1")
def agg_filter(spark, sf_dir):
    return _t(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.count_if(F.col("o_totalprice") > 100000).alias("big"))


@op("SELECT o_orderstatus, CAST(sum(CASE WHEN o_orderpriority = '1-URGENT' THEN 1 ELSE 0 END) AS BIGINT) AS urgent FROM orders GROUP BY 1")
def agg_cond(spark, sf_dir):
    return _t(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.sum(F.when(F.col("o_orderpriority") == "1-URGENT", 1).otherwise(0)).alias("urgent"))


_SETS = "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY %s"


@op(_SETS % "GROUPING SETS ((o_orderstatus), (o_orderpriority))")
def agg_sets(spark, sf_dir):
    _t(spark, sf_dir, "orders").createOrReplaceTempView("sets_orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM sets_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")


@op(_SETS % "CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(spark, sf_dir):
    return _t(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@op(_SETS % "ROLLUP (o_orderstatus, o_orderpriority)")
def agg_rollup(spark, sf_dir):
    return _t(spark, sf_dir, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@op("SELECT o_orderstatus, count(*) FILTER (o_orderpriority = '1-URGENT') AS urgent, count(*) FILTER (o_orderpriority = '2-HIGH') AS high FROM orders GROUP BY 1")
def agg_pivot(spark, sf_dir):
    p = _t(spark, sf_dir, "orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "2-HIGH"]).agg(F.count("o_orderkey"))
    return p.select("o_orderstatus", F.coalesce("1-URGENT", F.lit(0)).alias("urgent"), F.coalesce("2-HIGH", F.lit(0)).alias("high"))


@op("SELECT event_type, quantile_cont(value, 0.5) AS median FROM events GROUP BY 1")
def agg_percentile(spark, sf_dir):
    return _t(spark, sf_dir, "events").groupBy("event_type").agg(F.expr("percentile(value, 0.5)").alias("median"))


@op("SELECT user_id, len(list(DISTINCT event_type)) AS kinds FROM events GROUP BY 1")
def agg_collect(spark, sf_dir):
    return _t(spark, sf_dir, "events").groupBy("user_id").agg(F.size(F.collect_set("event_type")).cast("long").alias("kinds"))


@op("SELECT count_if(contains(text, 'MIT ')) AS n FROM documents")
def agg_bitmap(spark, sf_dir):
    d = _t(spark, sf_dir, "documents").where(F.contains("text", F.lit("MIT ")))
    b = d.groupBy(F.bitmap_bucket_number("doc_id").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("doc_id")).alias("bits"))
    return b.agg(F.sum(F.bitmap_count("bits")).alias("n"))


@op("SELECT count(DISTINCT conv_id % 60000) AS flows FROM conversations")
def agg_flow(spark, sf_dir):
    from .baselines import packets

    p = packets(spark, encode.raw(spark, sf_dir, "pcap"), "headers").where("dport = 110")
    return p.groupBy("src", "sport", "dport").agg(F.count("*").alias("n")).agg(F.count("*").alias("flows"))


# --- window, sort, set ------------------------------------------------------

def _win(name, sql, make):
    def run(spark, sf_dir):
        return make(_t(spark, sf_dir, "orders"))

    run.__name__ = name
    op(sql)(run)


_W = "PARTITION BY o_custkey ORDER BY o_orderkey"
_by = lambda: Window.partitionBy("o_custkey").orderBy("o_orderkey")
_win("win_rank", f"SELECT o_orderkey, row_number() OVER ({_W}) AS r, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS k FROM orders",
     lambda o: o.select("o_orderkey", F.row_number().over(_by()).alias("r"), F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("k")))
_win("win_ntile", f"SELECT o_orderkey, ntile(4) OVER ({_W}) AS q FROM orders", lambda o: o.select("o_orderkey", F.ntile(4).over(_by()).alias("q")))
_win("win_cume", f"SELECT o_orderkey, cume_dist() OVER ({_W}) AS c FROM orders", lambda o: o.select("o_orderkey", F.cume_dist().over(_by()).alias("c")))
_win("win_lag", f"SELECT o_orderkey, lag(o_orderkey) OVER ({_W}) AS p FROM orders", lambda o: o.select("o_orderkey", F.lag("o_orderkey").over(_by()).alias("p")))
_win("win_running", f"SELECT o_orderkey, count(*) OVER ({_W} ROWS UNBOUNDED PRECEDING) AS n FROM orders", lambda o: o.select("o_orderkey", F.count("*").over(_by().rowsBetween(Window.unboundedPreceding, 0)).alias("n")))
_win("win_moving", f"SELECT o_orderkey, max(o_totalprice) OVER ({_W} ROWS 2 PRECEDING) AS m FROM orders", lambda o: o.select("o_orderkey", F.max("o_totalprice").over(_by().rowsBetween(-2, 0)).alias("m")))
_win("win_range", f"SELECT o_orderkey, count(*) OVER ({_W} RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS n FROM orders", lambda o: o.select("o_orderkey", F.count("*").over(_by().rangeBetween(-1000, 0)).alias("n")))


@op("SELECT o_orderkey, o_totalprice FROM orders")
def sort_global(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey")


@op("SELECT o_orderkey, o_totalprice FROM orders")
def sort_local(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").repartition("o_orderkey").sortWithinPartitions("o_orderkey")


@op("SELECT least(100, count(*)) AS n FROM orders")
def limit(spark, sf_dir):
    return _t(spark, sf_dir, "orders").limit(100).agg(F.count("*").alias("n"))


@op("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk(spark, sf_dir):
    return _t(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey")


def _docs_with(spark, sf_dir, word):
    return _t(spark, sf_dir, "documents").where(F.contains("text", F.lit(word))).select("doc_id")


_A, _B = ("(SELECT doc_id FROM documents WHERE contains(text, '%s'))" % w for w in ("cens", "MIT License"))


@op(f"SELECT * FROM {_A} UNION ALL SELECT * FROM {_B}")
def set_union(spark, sf_dir):
    return _docs_with(spark, sf_dir, "cens").unionByName(_docs_with(spark, sf_dir, "MIT License"))


@op(f"SELECT * FROM {_A} INTERSECT SELECT * FROM {_B}")
def set_intersect(spark, sf_dir):
    return _docs_with(spark, sf_dir, "cens").intersect(_docs_with(spark, sf_dir, "MIT License"))


@op(f"SELECT * FROM {_A} EXCEPT SELECT * FROM {_B}")
def set_except(spark, sf_dir):
    """Survivors without matches: the false positives."""
    return _docs_with(spark, sf_dir, "cens").exceptAll(_docs_with(spark, sf_dir, "MIT License"))


# --- functions --------------------------------------------------------------

@op("SELECT doc_id, strpos(text, 'the') AS at, strlen(text) AS bytes, length(text) AS chars, translate(substring(text, 1, 5), 'aeiou', 'AEIOU') AS t FROM documents")
def fn_string(spark, sf_dir):
    return _t(spark, sf_dir, "documents").select("doc_id", F.instr("text", "the").alias("at"), F.octet_length("text").alias("bytes"), F.length("text").alias("chars"), F.translate(F.substring("text", 1, 5), "aeiou", "AEIOU").alias("t"))


@op("SELECT count_if(contains(text, 'haha')) AS n, count_if(starts_with(hex(encode(text)), '41')) AS a FROM documents")
def fn_binary(spark, sf_dir):
    raw = F.encode("text", "utf-8")
    return _t(spark, sf_dir, "documents").agg(F.count_if(F.contains(raw, F.lit(b"haha"))).alias("n"), F.count_if(F.hex(raw).startswith("41")).alias("a"))


_KJ = "CAST(json_extract_string(props, '$.k') AS BIGINT)"


@op(f"SELECT event_id, {_KJ} AS a, {_KJ} AS b, 1 AS keys FROM events")
def fn_json(spark, sf_dir):
    return _t(spark, sf_dir, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("a"), F.get_json_object("props", "$.k").cast("long").alias("b"), F.size(F.json_object_keys("props")).alias("keys"))


@op(f"SELECT event_id, {_KJ} AS k FROM events")
def fn_variant(spark, sf_dir):
    return _t(spark, sf_dir, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


@op("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, len(embedding) AS n FROM embeddings")
def fn_array(spark, sf_dir):
    return _t(spark, sf_dir, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.size("embedding").alias("n"))


@op("SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY 1")
def fn_map(spark, sf_dir):
    m = _t(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.count("*").alias("c")).select(F.create_map("o_orderstatus", "c").alias("m"))
    return m.select(F.explode("m").alias("o_orderstatus", "n"))


@op("SELECT c_custkey, n_name AS name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def fn_struct(spark, sf_dir):
    return _accounts(spark, sf_dir, ["c_custkey", "nation"]).select("c_custkey", F.col("nation").dropFields("key", "region").alias("s")).select("c_custkey", "s.name")


@op("SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS month FROM orders")
def fn_date(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("month"))


@op("SELECT o_orderkey, floor(ln(o_totalprice))::BIGINT AS l, round(sqrt(o_totalprice), 3) AS r FROM orders")
def fn_math(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.floor(F.ln("o_totalprice")).alias("l"), F.round(F.sqrt("o_totalprice"), 3).alias("r"))


@op("SELECT doc_id, bit_count(doc_id)::INT AS ones, (doc_id & 7) AS low, (doc_id << 2) AS up FROM documents")
def fn_bits(spark, sf_dir):
    return _t(spark, sf_dir, "documents").select("doc_id", F.bit_count("doc_id").alias("ones"), F.col("doc_id").bitwiseAND(7).alias("low"), F.shiftleft("doc_id", 2).alias("up"))


# --- stream -----------------------------------------------------------------

def _events(spark, sf_dir):
    return stream.events_stream(spark, encode.raw(spark, sf_dir, "events"))


_E = "strftime(ts, '%Y-%m-%d %H:%M:%S')"


@op("SELECT event_id FROM events WHERE contains(event_type, 'purc')")
def st_file(spark, sf_dir):
    raw = stream.lines_stream(spark, encode.raw(spark, sf_dir, "events"), 4).where(RawFilter(b"purc", b"purchase").column(F.col("raw")))
    rows = raw.select(F.inline(F.array(F.from_json("raw", struct_of("event_id bigint, event_type string"), parse.JSON_OPTIONS)))).where(F.contains("event_type", F.lit("purc")))
    return stream.drain(rows.select("event_id"))


@op("SELECT e.event_id AS id FROM events e JOIN documents d ON e.event_id % (SELECT count(*) FROM documents) = d.doc_id WHERE contains(text, 'haha') AND contains(strftime(ts, '%Y-%m-%d'), '2024-01-13')")
def st_batch(spark, sf_dir):
    """foreachBatch with a kept cascade and drift."""
    from ..workloads import st_sieve

    return st_sieve(spark, sf_dir).select("id")


_HOUR = "SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2"


@op(_HOUR)
def st_tumble(spark, sf_dir):
    w = _events(spark, sf_dir).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return stream.drain(w, "complete").select(F.col("window.start").alias("start"), "event_type", "n")


@op("SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS start FROM events) GROUP BY 1")
def st_slide(spark, sf_dir):
    w = _events(spark, sf_dir).groupBy(F.window("ts", "1 hour", "30 minutes")).agg(F.count("*").alias("n"))
    return stream.drain(w, "complete").select(F.col("window.start").alias("start"), "n")


@op("SELECT count(*) AS sessions FROM (SELECT CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS s FROM events) WHERE s = 1")
def st_session(spark, sf_dir):
    """Sessions of a stream: windows that close 30 minutes after a user's last event."""
    e = _events(spark, sf_dir).withWatermark("ts", "3650 days")
    w = e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return stream.drain(w, "complete").agg(F.count("*").alias("sessions"))


@op("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def st_watermark(spark, sf_dir):
    """Watermarked windows in update form; the newest value of each window holds."""
    w = _events(spark, sf_dir).withWatermark("ts", "3650 days").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    newest = stream.drain(w, "update").groupBy("window", "event_type").agg(F.max("n").alias("n"))
    return newest.groupBy("event_type").agg(F.sum("n").alias("n"))


_LATE = [("2024-01-01 10:00:00", "2024-01-01 10:40:00"), ("2024-01-01 12:00:00",), ("2024-01-01 12:05:00",), ("2024-01-01 10:59:00", "2024-01-01 11:55:00", "2024-01-01 12:10:00"), ("2024-01-01 14:00:00",)]


@op("SELECT * FROM (VALUES (TIMESTAMP '2024-01-01 10:00:00', 2::BIGINT), (TIMESTAMP '2024-01-01 11:00:00', 1), (TIMESTAMP '2024-01-01 12:00:00', 3)) t(start, n)")
def st_late(spark, sf_dir):
    """Five batches with a watermark of ten minutes: two batches after 12:00 was seen 10:59 is late and dropped, 11:55 is not; the hour of 14:00 stays open."""
    return stream.late_counts(spark, _LATE, "10 minutes")


@op("SELECT event_type, count(*) AS n, true AS mean_follows FROM events GROUP BY 1")
def st_state(spark, sf_dir):
    """Keyed state: totals, and the moving mean of batch counts, recomputed from the batches that the state saw."""
    out = stream.drain(stream.stateful_shares(_events(spark, sf_dir)), "update")
    steps = out.withColumn("_batch", F.col("n") - F.lag("n", 1, 0).over(Window.partitionBy("event_type").orderBy("n")))
    seen = steps.groupBy("event_type").agg(F.max("n").alias("n"), F.sort_array(F.collect_list(F.struct("n", "_batch", "mean_batch"))).alias("s"))
    mean = F.aggregate("s", F.lit(None).cast("double"), lambda m, x: F.when(m.isNull(), x["_batch"].cast("double")).otherwise(0.3 * x["_batch"] + 0.7 * m))
    return seen.select("event_type", "n", (F.abs(mean - F.element_at("s", -1)["mean_batch"]) < 1e-9).alias("mean_follows"))


@op("SELECT event_id, c_name FROM events JOIN customer ON user_id = c_custkey WHERE event_type = 'purchase'")
def st_join(spark, sf_dir):
    c = _t(spark, sf_dir, "customer").select("c_custkey", "c_name")
    return stream.drain(_events(spark, sf_dir).where("event_type = 'purchase'").join(c, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_name"))


@op("SELECT DISTINCT user_id, event_type FROM events")
def st_dedup(spark, sf_dir):
    d = _events(spark, sf_dir).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return stream.drain(d.select("user_id", "event_type"))


# --- user functions ---------------------------------------------------------

_FR = "SELECT count_if(contains(html, 'lang=\"fr\"')) AS n FROM pages"
_NEEDLE = RawFilter(b'lang="fr"', b"lang")


@op(_FR)
def udf_arrow(spark, sf_dir):
    def test(raw: pa.Array) -> pa.Array:
        return _NEEDLE.arrow(raw.cast(pa.large_string()))

    return _t(spark, sf_dir, "pages").agg(F.count_if(F.arrow_udf(test, "boolean")("html")).alias("n"))


@op(_FR)
def udf_pandas(spark, sf_dir):

    def test(raw: pd.Series) -> pd.Series:
        return raw.str.contains('lang="fr"', regex=False)

    return _t(spark, sf_dir, "pages").agg(F.count_if(F.pandas_udf(test, "boolean")("html")).alias("n"))


@op(_FR)
def udf_map(spark, sf_dir):
    """The cascade runner over Arrow batches."""
    from ..functions.compile import arrow_mask
    from ..plans.cascade import DISCARD, PARSE, Node

    tree = Node(_NEEDLE, PARSE, DISCARD)

    def run(batches):
        for b in batches:
            yield b.filter(arrow_mask(tree, b.column("raw").cast(pa.large_string()), "text"))

    return _t(spark, sf_dir, "pages").select(F.col("html").alias("raw")).mapInArrow(run, "raw string").agg(F.count("*").alias("n"))


@op(_FR)
def udaf_bitrow(spark, sf_dir):
    """One row of a bit-matrix by a grouped-aggregate function, a bucket of records a group."""

    def row(hit: pd.Series, at: pd.Series) -> bytes:
        bits = 0
        for h, i in zip(hit, at, strict=True):
            bits |= int(h) << int(i)
        return bits.to_bytes(512, "little")

    made = F.pandas_udf(row, "binary")
    p = _t(spark, sf_dir, "pages").select(F.floor(F.col("page_id") / 4096).alias("b"), (F.col("page_id") % 4096).alias("i"), F.contains("html", F.lit('lang="fr"')).alias("h"))
    ones = "length(replace(array_join(transform(sequence(1, length(hex(bits)), 15), i -> bin(cast(conv(substring(hex(bits), i, 15), 16, 10) AS bigint))), ''), '0', ''))"
    return p.groupBy("b").agg(made("h", "i").alias("bits")).agg(F.sum(F.expr(ones)).cast("long").alias("n"))


@op("SELECT (SELECT count(*) FROM events) + (SELECT count(*) FROM conversations) AS n")
def udtf_locate(spark, sf_dir):
    """Record bounds of a buffer as rows."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="start: bigint, length: bigint")
    class Locate:
        def eval(self, content: bytes):
            from rawsieve.sources.binary import pcap_records

            following, at = pcap_records(content), 24
            while (b := following(at)) is not None:
                yield b[0], b[1] - b[0]
                at = b[1]

    spark.udtf.register("locate_records", Locate)
    spark.read.format("binaryFile").load(encode.raw(spark, sf_dir, "pcap")).createOrReplaceTempView("captures")
    return spark.sql("SELECT count(*) AS n FROM captures, LATERAL locate_records(content)")


@op("SELECT 29::BIGINT AS n, 6::BIGINT AS keyvalue")
def udtf_candidates(spark, sf_dir):
    """Predicate text to its candidate filters."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="clause: int, kind: string, needle: string")
    class Candidates:
        def eval(self, where: str):
            from rawsieve.functions.rawfilters import clause_filters
            from rawsieve.plans.predicates import to_dnf
            from rawsieve.plans.sqlwhere import parse_where

            for f, clauses in clause_filters(to_dnf(parse_where(where)), "json").items():
                for c in clauses:
                    yield c, f.kind, f.label()

    spark.udtf.register("candidate_filters", Candidates)
    return spark.sql("SELECT count(*) AS n, count_if(kind = 'keyvalue') AS keyvalue FROM candidate_filters(\"event_type = 'purchase' AND user_id = 8\")")


@op("SELECT count_if(contains(props, '69')) AS sub, count_if(regexp_matches(props, '\"k\"[^,}]*69')) AS kv FROM events")
def sql_surface(spark, sf_dir):
    """Raw filters callable from SQL: expressions registered as SQL functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION raw_contains(raw STRING, needle STRING) RETURNS BOOLEAN RETURN contains(raw, needle)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION raw_keyvalue(raw STRING, key STRING, value STRING) RETURNS BOOLEAN "
              "RETURN regexp_like(raw, concat('\"\\\\Q', key, '\\\\E\"[^,}]*\\\\Q', value, '\\\\E'))")
    _t(spark, sf_dir, "events").createOrReplaceTempView("surface_events")
    return spark.sql("SELECT count_if(raw_contains(props, '69')) AS sub, count_if(raw_keyvalue(props, 'k', '69')) AS kv FROM surface_events")

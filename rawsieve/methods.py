"""Queries for single methods: filters, compiler, sampling, cascades, costs, execution modes, baselines, measures.

Where an oracle exists the query uses whole tables in their own columns
(documents.text, pages.html and url, events.props) or encodings of them.
"""

from __future__ import annotations

import itertools
import json
import time
from dataclasses import replace

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import tokens as T
from .functions.compile import guard, tree_to_column
from .functions.rawfilters import KeyValue, Options, RawFilter, cap, candidates, clause_filters
from .operators import baselines, parse
from .operators.adaptive import throughput_trace
from .operators.engine import plan_scan, raw_scan
from .plans import measures, sampling
from .plans.bitmatrix import fill
from .plans.cascade import DISCARD, PARSE, Node, Space, chain_tree, enumerate_cascades, filters_of, is_valid, overlaps
from .plans.cost import Choice, Costs, choose, expected, passing, rank_order
from .plans.planner import plan_cascade
from .plans.predicates import P, keys_of, to_dnf
from .plans.sampling import draw, read_lines
from .plans.sqlwhere import parse_where
from .schemas import struct as struct_of
from .sources import encode
from .workloads import DAY, SELECT, planned, selected, trees_of

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
O = Options()


def query(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


def _docs(spark, sf_dir):
    return encode.table(spark, sf_dir, "documents").select("doc_id", F.col("text").alias("raw"))


def _pages(spark, sf_dir):
    return encode.table(spark, sf_dir, "pages").select("page_id", F.col("html").alias("raw"))


def _props(spark, sf_dir):
    return encode.table(spark, sf_dir, "events").select("event_id", F.col("props").alias("raw"))


def _hits(df: DataFrame, filters) -> DataFrame:
    return df.agg(*[F.count_if(f.column(F.col("raw"))).alias(n) for n, f in filters.items()])


def _sub(text: str, **k) -> RawFilter:
    return RawFilter(text.encode(), text.encode(), **k)


# --- raw filters ------------------------------------------------------------

@query("SELECT count_if(contains(text, 'haha')) AS haha, count_if(contains(text, 'ó')) AS accent FROM documents")
def f_substring(spark, sf_dir):
    return _hits(_docs(spark, sf_dir), {"haha": _sub("haha"), "accent": _sub("ó")})


def _window_query(name, token, sizes):
    names = {f"w{i}": w for i, w in enumerate(dict.fromkeys(w for s in sizes for w in T.windows(token.encode(), s)))}

    def run(spark, sf_dir):
        return _hits(_docs(spark, sf_dir), {n: RawFilter(w, token.encode()) for n, w in names.items()})

    run.__name__ = name
    query("SELECT " + ", ".join(f"count_if(contains(text, '{w.decode()}')) AS {n}" for n, w in names.items()) + " FROM documents")(run)


_window_query("f_windows4", "MIT License", (4,))
_window_query("f_windows8", "MIT License", (8,))
_window_query("f_windows2", "MIT", (2,))


@query("SELECT count_if(contains(text, 'MIT License')) AS n FROM documents")
def f_whole(spark, sf_dir):
    return _hits(_docs(spark, sf_dir), {"n": _sub("MIT License")})


_KV = "regexp_matches(props, '\"k\"[^,}]*%s')"


@query(f"SELECT count_if({_KV % '69'}) AS n69, count_if({_KV % '7'}) AS n7 FROM events")
def f_keyvalue(spark, sf_dir):
    return _hits(_props(spark, sf_dir), {"n69": KeyValue(b"69", b"69", key=b"k"), "n7": KeyValue(b"7", b"7", key=b"k")})


@query(f"SELECT count_if({_KV % '69'}) AS arrow_form, count_if({_KV % '69'}) AS bytes_form FROM events")
def f_forms(spark, sf_dir):
    """The Arrow and byte forms of one filter agree with the compiled one."""
    f = KeyValue(b"69", b"69", key=b"k")

    def run(batches):
        for b in batches:
            raw = b.column("raw").cast(pa.large_string())
            yield pa.RecordBatch.from_arrays([f.arrow(raw), pa.array([f.bytes(r.encode()) for r in raw.to_pylist()])], ["a", "b"])

    return _props(spark, sf_dir).select("raw").mapInArrow(run, "a boolean, b boolean").agg(F.count_if("a").alias("arrow_form"), F.count_if("b").alias("bytes_form"))


@query("SELECT count_if(contains(raw, 'purc')) AS w0, count_if(contains(raw, 'urch')) AS w1, count_if(contains(raw, 'rcha')) AS w2, count_if(contains(raw, 'chas')) AS w3, count_if(contains(raw, 'hase')) AS w4 "
       "FROM (SELECT event_type AS raw FROM events)")
def f_keyvalue_windows(spark, sf_dir):
    lines = read_lines(spark, encode.raw(spark, sf_dir, "events"))
    return _hits(lines, {f"w{i}": KeyValue(w, b"purchase", key=b"event_type") for i, w in enumerate(T.windows(b"purchase", 4))})


@query("SELECT count_if(c_acctbal > 9000) AS n FROM customer")
def f_haskey(spark, sf_dir):
    """Key presence: the presence of its bytes, then the parser."""
    return raw_scan(spark, encode.raw(spark, sf_dir, "account"), "json", P.has_key("flags.vip"), encode.ACCOUNT, columns=["c_custkey"]).agg(F.count("*").alias("n"))


@query("SELECT count_if(c_acctbal > 9000) AS n FROM customer")
def f_nested(spark, sf_dir):
    """Nested key: every segment must occur, the leaf must match."""
    return raw_scan(spark, encode.raw(spark, sf_dir, "account"), "json", P.eq("flags.vip.banner", "gold"), encode.ACCOUNT, columns=["c_custkey"]).agg(F.count("*").alias("n"))


@query("SELECT count_if(event_type = 'purchase') AS n FROM events")
def f_anywhere(spark, sf_dir):
    """A value without a key, as in binary formats."""
    return baselines.row_blocks(spark, encode.raw(spark, sf_dir, "feed.avro"), Node(_sub("purchase"), PARSE, DISCARD)).where("event_type = 'purchase'").agg(F.count("*").alias("n"))


@query("SELECT count_if(user_id = 8) AS n FROM events")
def f_inteq(spark, sf_dir):
    return raw_scan(spark, encode.raw(spark, sf_dir, "events"), "json", P.eq("user_id", 8), encode.EVENTS, columns=["user_id"]).agg(F.count("*").alias("n"))


@query("SELECT count_if(value > 200) AS n FROM events")
def f_booleq(spark, sf_dir):
    return raw_scan(spark, encode.raw(spark, sf_dir, "feed"), "json", P.is_true("flags.is_big"), encode.FEED, columns=["id"]).agg(F.count("*").alias("n"))


@query("SELECT count_if(contains(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), 'license')) AS n FROM documents")
def f_fold(spark, sf_dir):
    return _hits(_docs(spark, sf_dir), {"n": _sub("LICENSE", fold=True)})


@query(r"SELECT count_if(doc_id % 4 < 3 OR regexp_matches(t, '[\x00-\x07\x0B\x0E-\x1F]|\\u|\\/|A/x')) AS guarded, count_if(doc_id % 4 = 2 OR contains(t, 'A/x')) AS plain, count_if(doc_id % 4 < 3) AS parsed FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents)")
def f_guards(spark, sf_dir):
    """Records with unicode escapes, or with the other spelling of a slash, take the slow path; the parser reads all three spellings alike."""
    place = F.pmod("doc_id", F.lit(4))
    spelled = F.when(place == 0, "\\u0041/x").when(place == 1, "A\\/x").when(place == 2, "A/x").otherwise("B")
    rest = F.to_json(F.struct(F.coalesce("text", F.lit("")).alias("text")))
    rows = encode.table(spark, sf_dir, "documents").select(F.concat(F.lit('{"a": "'), spelled, F.lit('", '), F.substring(rest, 2, 1 << 30)).alias("raw"))
    tree = Node(_sub("A/x"), PARSE, DISCARD)
    keep = tree_to_column(tree, F.col("raw"))
    shielded = keep | guard(tree, "json", O).column(F.col("raw"))
    parsed = parse.once(rows.where(shielded), struct_of("a string")).agg(F.count_if(F.col("a") == "A/x").alias("parsed"))
    return rows.agg(F.count_if(shielded).alias("guarded"), F.count_if(keep).alias("plain")).crossJoin(parsed)


@query("SELECT 0::BIGINT AS varying, 1::BIGINT AS canonical")
def f_numeric(spark, sf_dir):
    """Floating point has no one spelling: no filter, unless the user declares a canonical one."""
    p = P.eq("value", 5.5)
    subs = [len([f for f in candidates(p, "json", o) if f.needle == b"5.5" and f.kind == "substring"]) for o in (O, replace(O, numeric_may_vary=False))]
    return spark.createDataFrame([tuple(subs)], "varying long, canonical long")


@query("SELECT count(*) AS n FROM events")
def f_parseall(spark, sf_dir):
    choice = plan_cascade([b"{}"], P.opaque("true"), "json")
    return raw_scan(spark, encode.raw(spark, sf_dir, "events"), "json", P.opaque("true"), encode.EVENTS, columns=["event_id"], choice=choice).agg(F.count("*").alias("n"))


@query(f"SELECT count_if({_KV % '69'}) AS n69, count_if(json_extract_string(props, '$.k') = '7') AS n7 FROM events")
def f_anchored(spark, sf_dir):
    """Extension: the whole value right after the colon."""
    return _hits(_props(spark, sf_dir), {"n69": KeyValue(b"69", b"69", key=b"k", anchored=True), "n7": KeyValue(b"7", b"7", key=b"k", anchored=True)})


# --- predicate compiler -----------------------------------------------------

EXAMPLE = (P.eq("name", "Athena") & P.eq("text", "Greetings")) | P.eq("name", "Jupiter")


@query("SELECT count(*) AS n FROM events WHERE (event_type = 'click' AND user_id < 100) OR event_type IN ('purchase', 'view') AND NOT contains(props, '7')")
def p_algebra(spark, sf_dir):
    """A boolean tree and its exact column."""
    pred = (P.eq("event_type", "click") & P.opaque("user_id < 100")) | (P.is_in("event_type", ["purchase", "view"]) & ~P.contains("props", "7"))
    return encode.table(spark, sf_dir, "events").where(pred.column()).agg(F.count("*").alias("n"))


@query("SELECT 2::BIGINT AS clauses, 3::BIGINT AS simple, true AS negation_is_opaque, true AS too_many_is_none")
def p_dnf(spark, sf_dir):
    dnf = to_dnf(EXAMPLE)
    big = P.all(*[P.eq("a", i) | P.eq("b", i) for i in range(8)])
    negated = next(iter(to_dnf(~P.eq("a", 1))[0])).op == "opaque"
    return spark.createDataFrame([(len(dnf), len(set().union(*dnf)), negated, to_dnf(big) is None)], "clauses long, simple long, negation_is_opaque boolean, too_many_is_none boolean")


@query("SELECT * FROM (VALUES ('name=Athena', 8::BIGINT), ('text=Greetings', 16), ('name=Jupiter', 10), ('first clause', 24), ('second clause', 10), ('all', 33), ('capped', 32), ('binary', 4)) t(what, n)")
def p_candidates(spark, sf_dir):
    found = clause_filters([[P.eq("name", "Athena"), P.eq("text", "Greetings")], [P.eq("name", "Jupiter")]], "json")
    rows = [(f"{s.key}={s.value}", len(candidates(s, "json"))) for s in (P.eq("name", "Athena"), P.eq("text", "Greetings"), P.eq("name", "Jupiter"))]
    rows += [("first clause", sum(0 in c for c in found.values())), ("second clause", sum(1 in c for c in found.values())), ("all", len(found)), ("capped", len(cap(found, 32, 42))), ("binary", len(candidates(P.eq("name", "Athena"), "binary")))]
    return spark.createDataFrame(rows, "what string, n long")


@query("SELECT count(*) AS n FROM events WHERE event_type = 'purchase' AND (user_id = 8 OR props LIKE '%69%')")
def p_where(spark, sf_dir):
    pred = parse_where("event_type = 'purchase' AND (user_id = 8 OR props LIKE '%69%')")
    return encode.table(spark, sf_dir, "events").where(pred.column()).agg(F.count("*").alias("n"))


@query("SELECT count(*) AS n FROM events WHERE event_type = 'purchase' AND user_id = 8")
def p_pushed(spark, sf_dir):
    """Filters pushed by Spark to the data source; it calibrates and searches in each split."""
    return _source(spark, sf_dir).where("event_type = 'purchase' AND user_id = 8").agg(F.count("*").alias("n"))


def _source(spark, sf_dir, where=None):
    from .sources.records import RecordSource

    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(RecordSource)
    r = spark.read.format("rawsieve").schema("event_id bigint, user_id bigint, event_type string, value double").option("path", encode.raw(spark, sf_dir, "events"))
    return (r.option("where", where) if where else r).load()


# --- sampling and estimation -----------------------------------------------

@query("SELECT unnest(['head', 'stratified', 'partition']) AS strategy, least(96, count(*)) AS drawn, least(96, count(*)) AS known FROM events")
def s_draw(spark, sf_dir):
    """Records by each strategy: as many as asked for, no record twice, each one of the input."""
    path = encode.raw(spark, sf_dir, "feed")
    ids = [(strategy, json.loads(r)["id"]) for strategy in ("head", "stratified", "partition") for r in draw(spark, path, 96, strategy)]
    drawn = spark.createDataFrame(ids, "strategy string, id long")
    events = encode.table(spark, sf_dir, "events").select(F.col("event_id").alias("id"))
    known = events.join(F.broadcast(drawn.distinct()), "id").groupBy("strategy").agg(F.count("*").alias("known"))
    return drawn.groupBy("strategy").agg(F.count("*").alias("drawn")).join(known, "strategy")


_BITS = "SELECT CAST(count_if(contains(text, '%s')) AS BIGINT) AS a, CAST(count_if(contains(text, '%s')) AS BIGINT) AS b, CAST(count_if(contains(text, '%s') AND contains(text, '%s')) AS BIGINT) AS ab FROM documents"
_PAIR = ("MIT ", "cense")


@query(_BITS % (*_PAIR, *_PAIR))
def s_matrix(spark, sf_dir):
    """Bit-matrices of batches of records, and the sums of their joint counts."""
    a, b = map(_sub, _PAIR)

    def run(batches):
        for batch in batches:
            m = fill([(r or "").encode() for r in batch.column("raw").to_pylist()], [a, b])
            counts = (m.rows[a].bit_count(), m.rows[b].bit_count(), (m.rows[a] & m.rows[b]).bit_count())
            yield pa.RecordBatch.from_arrays([pa.array([c], pa.int64()) for c in counts], ["a", "b", "ab"])

    rows = _docs(spark, sf_dir).select(F.translate("raw", "\n", " ").alias("raw")).mapInArrow(run, "a long, b long, ab long")
    return rows.agg(*[F.sum(c).alias(c) for c in ("a", "b", "ab")])


@query(_BITS % (*_PAIR, *_PAIR))
def s_matrix_distributed(spark, sf_dir):
    """The same where the records lie, by bitmap aggregates."""
    m = sampling.matrix_frame(_docs(spark, sf_dir), [_sub(x) for x in _PAIR])
    one = lambda f, n: sampling.joint_count(m, f).select(F.col("n").alias(n))
    return one([0], "a").crossJoin(one([1], "b")).crossJoin(one([0, 1], "ab"))


@query("SELECT 29::BIGINT AS filters, 29::BIGINT AS timed, true AS parser_timed, 45.0::DOUBLE AS substring_ns, 110.0::DOUBLE AS keyvalue_ns, 900.0::DOUBLE AS parse_ns")
def s_costs(spark, sf_dir):
    """Timed costs of every candidate and of Spark's parser; analytic ones of a record of 100 bytes."""
    choice, _ = plan_scan(spark, encode.raw(spark, sf_dir, "events"), "json", SELECT_EVENT, encode.EVENTS, replace(O, mode="buffer"))
    took = choice.costs.filters
    fixed = Costs.analytic([A, KeyValue(b"8", b"8", key=b"k")], 100.0)
    sub, kv = (next(c for f, c in fixed.filters.items() if f.kind == kind) for kind in ("substring", "keyvalue"))
    return spark.createDataFrame([(len(took), sum(v > 0 for v in took.values()), choice.costs.parse > 0, sub, kv, fixed.parse)],
                                 "filters long, timed long, parser_timed boolean, substring_ns double, keyvalue_ns double, parse_ns double")


SELECT_EVENT = P.eq("event_type", "purchase") & P.eq("user_id", 8)


# --- cascades and costs -----------------------------------------------------

A, B, C = _sub("name"), _sub("text"), _sub("Jupi")


#: Three filters on documents, and the rows that two clauses of them, A and B or C, select.
DA, DB, DC = _sub("MIT "), _sub("cense"), _sub("haha")
_ABC = "(SELECT contains(text, 'MIT ') AS a, contains(text, 'cense') AS b, contains(text, 'haha') AS c FROM documents)"


def _run_trees(spark, sf_dir, spaces: dict[str, tuple], schema: str) -> DataFrame:
    """A row for each space (values, trees, matching): its values, then records that match, the fewest that a tree passes, and matching ones that trees lose, over all documents."""
    raw, aggs, rows = F.col("raw"), [], []
    for i, (name, (values, trees, matching)) in enumerate(spaces.items()):
        aggs.append(F.count_if(matching).alias(f"m{i}"))
        for j, t in enumerate(trees):
            keep = tree_to_column(t, raw)
            aggs += [F.count_if(keep).alias(f"p{i}_{j}"), F.count_if(matching & ~keep).alias(f"l{i}_{j}")]
        passing = F.array_min(F.array(*[f"p{i}_{j}" for j in range(len(trees))]))
        lost = sum((F.col(f"l{i}_{j}") for j in range(len(trees))), F.lit(0))
        rows.append(F.struct(*[F.lit(v).alias(n) for n, v in zip(schema.split(), (name, *values), strict=True)], F.col(f"m{i}").alias("matching"), passing.alias("fewest"), lost.cast("long").alias("lost")))
    return _docs(spark, sf_dir).agg(*aggs).select(F.inline(F.array(*rows)))


@query(f"SELECT unnest(['one chain a clause', 'part of a clause', 'a clause skipped']) AS tree, unnest([true, true, false]) AS valid, m AS matching, unnest([m, p, q]) AS fewest, unnest([0, 0, l]) AS lost "
       f"FROM (SELECT count_if(a AND b OR c) AS m, count_if(a OR c) AS p, count_if(a AND c) AS q, count_if((a AND b OR c) AND NOT (a AND c)) AS l FROM {_ABC})")
def c_validity(spark, sf_dir):
    """Valid trees lose no matching document, one that skips a clause does."""
    owners = {DA: frozenset([0]), DB: frozenset([0]), DC: frozenset([1])}
    trees = {"one chain a clause": chain_tree([(DA, DB), (DC,)]), "part of a clause": chain_tree([(DA,), (DC,)]), "a clause skipped": Node(DA, Node(DC, PARSE, DISCARD), DISCARD)}
    a, b, c = (f.column(F.col("raw")) for f in (DA, DB, DC))
    return _run_trees(spark, sf_dir, {n: ((is_valid(t, 2, owners),), [t], a & b | c) for n, t in trees.items()}, "tree valid")


@query(r"SELECT count(*) AS tokens, sum(k * (k - 1) // 2)::BIGINT AS pairs, sum(k - 1)::BIGINT AS contained, sum(k * (k - 1) // 2)::BIGINT AS adjacent, 0::BIGINT AS of_other_tokens FROM "
       r"(SELECT len(list_distinct([w[1:4], w[2:5], w[3:6], w])) AS k FROM (SELECT DISTINCT unnest(regexp_split_to_array(text, '[ \n]+')) AS w FROM documents) WHERE regexp_full_match(w, '[a-z]{6}'))")
def c_space(spark, sf_dir):
    """Overlapping pairs among the windows of every word of six letters and the word, by either rule; none between tokens."""
    words = _docs(spark, sf_dir).select(F.explode(F.split("raw", "[ \\n]+")).alias("w")).where(F.col("w").rlike("^[a-z]{6}$")).distinct()
    names = ["tokens", "pairs", "contained", "adjacent", "of_other_tokens"]

    def run(batches):
        for batch in batches:
            total = [0] * 5
            for w in batch.column("w").to_pylist():
                t = w.encode()
                own = [RawFilter(n, t) for n in T.needles(t)]
                pairs = list(itertools.combinations(own, 2))
                other = [RawFilter(f.needle, t + b"s") for f in own]
                found = (1, len(pairs), sum(overlaps(a, b, "contain") for a, b in pairs), sum(overlaps(a, b) for a, b in pairs), sum(overlaps(a, b) for a in own for b in other))
                total = [x + y for x, y in zip(total, found, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in total], names)

    return words.mapInArrow(run, ", ".join(f"{n} long" for n in names)).agg(*[F.coalesce(F.sum(n), F.lit(0)).alias(n) for n in names])


@query("SELECT unnest(['one clause, depth 2', 'one clause, depth 3', 'two clauses', 'shared filter']) AS space, unnest([1 + 3 + 3 * 2, 1 + 3 + 3 * 2 + 6, 1 + (2 + 2) * 1 * 2, 1 + 1 + (2 + 2) * 1 * 2]) AS cascades, "
       "unnest([1 + 3 + 3 * 2, 1 + 3 + 3 * 2 + 6, 1 + (2 + 2) * 1 * 2, 1 + 1 + (2 + 2) * 1 * 2]) AS valid, unnest([0, 0, 0, 1]) AS hoisted, unnest([abc, abc, m, c]) AS matching, unnest([least(ab, ac, bc), abc, m, c]) AS fewest, 0::BIGINT AS lost "
       f"FROM (SELECT count_if(a AND b AND c) AS abc, count_if(a AND b) AS ab, count_if(a AND c) AS ac, count_if(b AND c) AS bc, count_if(a AND b OR c) AS m, count_if(c) AS c FROM {_ABC})")
def c_enumerate(spark, sf_dir):
    """Cascades of small spaces, counted by hand: ordered chains for each clause, orders of the clauses, the empty cascade; a filter of all clauses also alone at the root.

    Each of them runs over all documents and loses none that matches.
    """
    one, two = frozenset([0]), frozenset([1])
    a, b, c = (f.column(F.col("raw")) for f in (DA, DB, DC))
    spaces = {"one clause, depth 2": ({DA: one, DB: one, DC: one}, 1, 2, a & b & c), "one clause, depth 3": ({DA: one, DB: one, DC: one}, 1, 3, a & b & c),
              "two clauses": ({DA: one, DB: one, DC: two}, 2, 4, a & b | c), "shared filter": ({DA: one, DC: one | two}, 2, 3, c)}
    found = {}
    for name, (owners, clauses, bound, matching) in spaces.items():
        trees = list(enumerate_cascades(owners, clauses, bound, None))
        found[name] = ((len(trees), sum(is_valid(t, clauses, owners) for t in trees), sum(t == Node(DC, PARSE, DISCARD) for t in trees if clauses > 1)), trees, matching)
    return _run_trees(spark, sf_dir, found, "space cascades valid hoisted")


def _fixture():
    """Three filters on eight records: 11110000, 11100001, 00001111, first record first."""
    from .plans.bitmatrix import BitMatrix

    bits = lambda s: sum(1 << i for i, c in enumerate(s) if c == "1")
    return BitMatrix({A: bits("11110000"), B: bits("11100001"), C: bits("00001111")}, 8)


@query("SELECT 0.5::DOUBLE AS pr_a, 0.5::DOUBLE AS not_a, 0.375::DOUBLE AS ab, 0.0::DOUBLE AS ac, 0.125::DOUBLE AS bc, 0.25::DOUBLE AS independent, 1.5::DOUBLE AS lift")
def k_probabilities(spark, sf_dir):
    m = _fixture()
    return spark.createDataFrame([(m.pr(A), m.pr_not(A), m.pr_all(A, B), m.pr_all(A, C), m.pr_all(B, C), m.pr_independent(A, B), m.lift(A, B))], "pr_a double, not_a double, ab double, ac double, bc double, independent double, lift double")


@query("SELECT 0.875::DOUBLE AS parsed, 4.0 / 8 * 10 + 10 + 5.0 / 8 * 10 + 7.0 / 8 * 100 AS cost")
def k_expected(spark, sf_dir):
    """Cost of the first tree: its second filter runs on 4 of 8 records, its third on 5, the parser on 7."""
    tree, costs = chain_tree([(A, B), (C,)]), Costs({A: 10.0, B: 10.0, C: 10.0}, 100.0)
    return spark.createDataFrame([(passing(tree, _fixture()), expected(tree, _fixture(), costs))], "parsed double, cost double")


@query("SELECT true AS same_as_executed")
def k_execute(spark, sf_dir):
    """Joint counts by bit operations equal running every cascade on the sample."""
    c = planned(spark, sf_dir, "w_ps1", replace(O, n_sample=200))
    same = all(abs(expected(t, c.matrix, c.costs) - expected(t, c.matrix, c.costs, "execute", c.records)) < 1e-6 * c.costs.parse for t in trees_of(c, 60))
    return spark.createDataFrame([(same,)], "same_as_executed boolean")


@query("SELECT true AS least, true AS rate_is_a_product")
def k_choose(spark, sf_dir):
    """The choice is the least of the whole space; the independent optimizer's rate is the product of single rates."""
    c = planned(spark, sf_dir, "w_ps1", replace(O, costs="analytic"))
    least = min(expected(t, c.matrix, c.costs) for t in trees_of(c))
    other = planned(spark, sf_dir, "w_ps1", replace(O, joint="independent", costs="analytic"))
    product = other.matrix.pr_independent(*filters_of(other.cascade))
    return spark.createDataFrame([(abs(c.est_cost - least) < 1e-9 * max(1, least), abs(other.est_pass - product) < 1e-12)], "least boolean, rate_is_a_product boolean")


@query("SELECT 0::BIGINT AS first_is_most_selective_per_cost")
def k_rank(spark, sf_dir):
    """Classical order: most dropped per unit of cost first."""
    m = _fixture()
    order = rank_order([A, B, C], m, Costs({A: 10.0, B: 20.0, C: 30.0}, 100.0))
    return spark.createDataFrame([([A, B, C].index(order[0]),)], "first_is_most_selective_per_cost long")


# --- execution --------------------------------------------------------------

_MB1 = f"FROM events e JOIN documents d ON e.event_id % (SELECT count(*) FROM documents) = d.doc_id WHERE contains(text, 'haha') AND contains(strftime(ts, '%Y-%m-%d %H:%M:%S.%f'), '{DAY}')"


def _mode(mode):
    @query(f"SELECT event_id AS id {_MB1}")
    def run(spark, sf_dir):
        return selected(spark, sf_dir, "w_mb1", replace(O, mode=mode), ["id", "text", "created_at"]).select("id")

    QUERIES[f"x_{mode}"], ORACLES[f"x_{mode}"] = QUERIES.pop("run"), ORACLES.pop("run")


for _m in ("global", "buffer", "files", "partition"):
    _mode(_m)


@query("SELECT count(*) AS n FROM events WHERE event_type = 'purchase' OR user_id = 8")
def x_source(spark, sf_dir):
    """Data source with the predicate as an option, for a disjunction is never pushed."""
    return _source(spark, sf_dir, "event_type = 'purchase' OR user_id = 8").where("event_type = 'purchase' OR user_id = 8").agg(F.count("*").alias("n"))


@query(f"SELECT count(*) AS records FROM (SELECT event_id AS id {_MB1})")
def x_recalibrate(spark, sf_dir):
    """Block by block: survivors of whatever cascades were chosen still hold every matching record."""
    o = replace(O, mode="partition", block_bytes=32 << 10, n_sample=100)
    return selected(spark, sf_dir, "w_mb1", o, ["id", "text", "created_at"]).agg(F.count("*").alias("records"))


@query("SELECT count(*) AS records, true AS changed, true AS by_date, (SELECT count(*) FROM (SELECT event_id " + _MB1 + ")) AS kept FROM events")
def x_trace(spark, sf_dir):
    """Blocks along an input in order of time: every record is in one, the cascade changes where the date sets in, and no matching record is lost."""
    encoding, schema, pred = SELECT["w_mb1"]
    path = encode.raw(spark, sf_dir, encoding)
    o = replace(O, block_bytes=64 << 10, n_sample=100, by="passing", costs="analytic", mode="partition")
    blocks = throughput_trace(spark, path, "json", pred, o)
    seen = blocks.agg(F.sum("records").alias("records"), (F.countDistinct("cascade") > 1).alias("changed"),
                      (F.max(F.contains("cascade", F.lit("haha"))) & F.max(~F.contains("cascade", F.lit("haha")))).alias("by_date"))
    kept = raw_scan(spark, path, "json", pred, schema, o, ["id"]).agg(F.count("*").alias("kept"))
    return seen.crossJoin(kept)


@query("SELECT count(*) AS n FROM orders WHERE o_orderpriority = '1-URGENT'")
def x_csv(spark, sf_dir):
    s = struct_of("o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate string, o_orderpriority string")
    return raw_scan(spark, encode.raw(spark, sf_dir, "csv_orders"), "csv", P.eq("o_orderpriority", "1-URGENT"), s).agg(F.count("*").alias("n"))


@query("SELECT count(*) AS n FROM region WHERE contains(r_name, 'A')")
def x_xml(spark, sf_dir):
    rows = encode.table(spark, sf_dir, "region").select(F.to_xml(F.struct("r_regionkey", "r_name")).alias("raw"))
    kept = rows.where(RawFilter(b"A", b"A").column(F.col("raw")))
    return kept.select(F.inline(F.array(F.from_xml("raw", "r_regionkey int, r_name string")))).where(F.contains("r_name", F.lit("A"))).agg(F.count("*").alias("n"))


@query("SELECT count(*) AS n FROM events WHERE event_type = 'purchase' AND user_id = 8")
def x_parse_once(spark, sf_dir):
    lines = read_lines(spark, encode.raw(spark, sf_dir, "events")).where(F.contains("raw", F.lit("purc")))
    return parse.once(lines, parse.minimal_schema(encode.EVENTS, {"user_id", "event_type"})).where("event_type = 'purchase' AND user_id = 8").agg(F.count("*").alias("n"))


# --- baselines --------------------------------------------------------------

_EV = "SELECT event_id FROM events WHERE event_type = 'purchase' AND user_id = 8"
_EVS = parse.minimal_schema(encode.EVENTS, {"event_id", "event_type", "user_id"})


@query(_EV)
def b_spark_json(spark, sf_dir):
    return baselines.spark_json(spark, encode.raw(spark, sf_dir, "events"), _EVS, SELECT_EVENT).select("event_id")


@query(_EV)
def b_spark_json_nopush(spark, sf_dir):
    return baselines.spark_json(spark, encode.raw(spark, sf_dir, "events"), _EVS, SELECT_EVENT, False).select("event_id")


@query(_EV)
def b_full_parse(spark, sf_dir):
    return baselines.full_parse(spark, encode.raw(spark, sf_dir, "events"), encode.EVENTS, SELECT_EVENT).select("event_id")


@query(_EV)
def b_indexed(spark, sf_dir):
    return baselines.indexed_parse(read_lines(spark, encode.raw(spark, sf_dir, "events")), _EVS).where(SELECT_EVENT.column()).select("event_id")


@query(_EV)
def b_indexed_cascade(spark, sf_dir):
    return raw_scan(spark, encode.raw(spark, sf_dir, "events"), "json", SELECT_EVENT, _EVS, replace(O, parser="indexed")).select("event_id")


@query("SELECT count_if(c_acctbal > 9000 AND c_nationkey = 18) AS n FROM customer")
def b_indexed_nested(spark, sf_dir):
    s = parse.minimal_schema(encode.ACCOUNT, {"c_custkey", "nation.key", "flags.vip"})
    return raw_scan(spark, encode.raw(spark, sf_dir, "account"), "json", SELECT["w_ps1"][2], s, replace(O, parser="indexed")).agg(F.count("*").alias("n"))


@query(_EV)
def b_path_parse(spark, sf_dir):
    rows = baselines.path_parse(read_lines(spark, encode.raw(spark, sf_dir, "events")), {"event_id": "$.event_id", "user_id": "$.user_id", "event_type": "$.event_type"})
    return rows.where("event_type = 'purchase' AND user_id = '8'").select(F.col("event_id").cast("long").alias("event_id"))


@query(_EV)
def b_tuple_parse(spark, sf_dir):
    rows = baselines.tuple_parse(read_lines(spark, encode.raw(spark, sf_dir, "events")), ["event_id", "user_id", "event_type"])
    return rows.where("event_type = 'purchase' AND user_id = '8'").select(F.col("event_id").cast("long").alias("event_id"))


@query(_EV)
def b_variant_parse(spark, sf_dir):
    rows = baselines.variant_parse(read_lines(spark, encode.raw(spark, sf_dir, "events")), {"event_id": ("$.event_id", "bigint"), "user_id": ("$.user_id", "bigint"), "event_type": ("$.event_type", "string")})
    return rows.where("event_type = 'purchase' AND user_id = 8").select("event_id")


@query("SELECT count(*) AS n FROM (SELECT CASE WHEN event_id % 2 = 1 THEN url || ' ' || event_type ELSE event_type || ' ' || url END AS raw FROM events JOIN pages ON event_id % (SELECT count(*) FROM pages) = page_id) WHERE contains(raw, 'http') AND contains(raw, 'purchase')")
def b_first_term(spark, sf_dir):
    return baselines.first_term(read_lines(spark, encode.raw(spark, sf_dir, "logline")), ["http", "purchase"]).agg(F.count("*").alias("n"))


_PACKETS = "(SELECT count(*) FROM events JOIN pages ON event_id % (SELECT count(*) FROM pages) = page_id)"


@query(f"SELECT {_PACKETS} + (SELECT count(*) FROM conversations) AS packets, count_if(event_id % 100 = 81) AS images FROM events")
def b_decode_all(spark, sf_dir):
    return baselines.packets(spark, encode.raw(spark, sf_dir, "pcap"), "decode").agg(F.count("*").alias("packets"), F.count_if(F.contains("payload", F.lit("image/gif"))).alias("images"))


@query("SELECT count_if(event_id % 100 = 81) AS images, count_if(event_id % 100 < 81) AS gets FROM events")
def b_dissect_all(spark, sf_dir):
    return baselines.packets(spark, encode.raw(spark, sf_dir, "pcap"), "dissect").agg(F.count_if(F.col("host") == "image/gif").alias("images"), F.count_if(F.col("verb") == "GET").alias("gets"))


@query("SELECT count(*) AS mail FROM conversations")
def b_headers_only(spark, sf_dir):
    return baselines.packets(spark, encode.raw(spark, sf_dir, "pcap"), "headers").agg(F.count_if(F.col("dport") == 110).alias("mail"))


@query("SELECT round(ac / n, 6) AS joint, round(ab / n, 6) AS independent, round((a / n) * (b / n), 6) AS believed FROM (SELECT count(*)::DOUBLE AS n, count_if(a) AS a, count_if(b) AS b, count_if(a AND b) AS ab, count_if(a AND c) AS ac FROM "
       "(SELECT contains(url, '/fr/') OR contains(html, '/fr/') AS a, contains(html, 'lang=\"fr\"') AS b, contains(url, 'example.net') OR contains(html, 'example.net') AS c FROM pages))")
def b_independent(spark, sf_dir):
    """What the pair of each optimizer lets through, and what the independence-assuming one believes of its own."""
    from .workloads import w_ind

    r = w_ind(spark, sf_dir)
    pick = lambda j, c, n: F.max(F.when(F.col("joint") == j, F.col(c))).alias(n)
    return r.agg(pick("bitmap", "real", "joint"), pick("independent", "real", "independent"), pick("independent", "estimated", "believed"))


@query("SELECT true AS same_choice")
def b_execute(spark, sf_dir):
    """Running every combination on the sample ends in a cascade of the same cost."""
    c = planned(spark, sf_dir, "w_ps1", replace(O, n_sample=100, strategy="spread"))
    d = choose(c.matrix, c.costs, c.owners, c.clauses, 2, joint="execute", records=c.records)
    e = choose(c.matrix, c.costs, c.owners, c.clauses, 2)
    return spark.createDataFrame([(abs(d.est_cost - e.est_cost) < 1e-6 * max(1.0, e.est_cost),)], "same_choice boolean")


def _ablation(name, oracle_rows, **change):
    @query(oracle_rows)
    def run(spark, sf_dir):
        return selected(spark, sf_dir, "w_ps1", replace(O, **change), ["c_custkey"]).agg(F.count("*").alias("n"))

    QUERIES[name], ORACLES[name] = QUERIES.pop("run"), ORACLES.pop("run")


_PS1 = "SELECT count_if(c_acctbal > 9000 AND c_nationkey = 18) AS n FROM customer"
_ablation("b_no_kv", _PS1, kv=False)
_ablation("b_no_resample", _PS1, mode="partition", resample=False, block_bytes=64 << 10)
_ablation("b_unbounded", _PS1, depth=None, cap=None)
_ablation("b_no_overlap", _PS1, overlap=None)
_ablation("b_rate_independent", _PS1, joint="independent")


@query(_PS1)
def b_empty(spark, sf_dir):
    encoding, schema, pred = SELECT["w_ps1"]
    c = replace(planned(spark, sf_dir, "w_ps1"), cascade=PARSE)
    return raw_scan(spark, encode.raw(spark, sf_dir, encoding), "json", pred, schema, O, ["c_custkey"], c).agg(F.count("*").alias("n"))


@query(f"SELECT n AS rows, true AS all_equal, true AS all_timed, true AS none_passes_less FROM ({_PS1})")
def b_run_all(spark, sf_dir):
    """Every enumerated cascade of one query, run over the whole input: all give the same rows, none passes fewer records."""
    runs = every_cascade(spark, sf_dir, "w_ps1")
    return runs.agg(F.max("rows").alias("rows"), (F.min("rows") == F.max("rows")).alias("all_equal"), (F.min("seconds") > 0).alias("all_timed"), (F.min("passing") >= F.max("rows")).alias("none_passes_less"))


# --- measures ---------------------------------------------------------------

@query("SELECT count(*) AS rows, count_if(contains(text, 'License')) AS selected, avg(CASE WHEN contains(text, 'License') THEN 1.0 ELSE 0.0 END) AS fraction FROM documents")
def m_selected(spark, sf_dir):
    return measures.selected_fraction(_docs(spark, sf_dir), F.contains("raw", F.lit("License")))


@query("SELECT 'MIT ' AS filter, count_if(contains(text, 'MIT ')) AS passing FROM documents UNION ALL SELECT 'cens', count_if(contains(text, 'cens')) FROM documents")
def m_passthrough(spark, sf_dir):
    return measures.passthrough(_docs(spark, sf_dir), {"MIT ": _sub("MIT "), "cens": _sub("cens")})


_T, _P = "contains(text, 'MIT License')", "contains(text, 'cens')"


@query(f"SELECT count(*) AS rows, count_if({_P}) AS passing, count_if({_P} AND NOT {_T}) AS false_positives, 0::BIGINT AS false_negatives, count_if({_P} AND NOT {_T})::DOUBLE / count_if(NOT {_T}) AS fp_rate, "
       f"count_if({_P} AND NOT {_T})::DOUBLE / count_if({_P}) AS wasted FROM documents")
def m_confusion(spark, sf_dir):
    """False positive rate, wasted parses, and false negatives, which must be none."""
    return measures.confusion(_docs(spark, sf_dir), Node(_sub("cens"), PARSE, DISCARD), F.contains("raw", F.lit("MIT License")))


@query(f"SELECT round(avg(CASE WHEN {_P} THEN 1.0 ELSE 0.0 END), 9) AS real, true AS close FROM documents")
def m_est_vs_real(spark, sf_dir):
    """Share that a cascade passes, as estimated from a sample and over all; the sample's error stays within five standard errors."""
    docs, cascade = _docs(spark, sf_dir), Node(_sub("cens"), PARSE, DISCARD)
    sample = [r["raw"].encode() for r in docs.where("raw is not null").orderBy(F.xxhash64("doc_id")).limit(400).select(F.translate("raw", "\n", " ").alias("raw")).collect()]
    matrix = fill(sample, [cascade.filter])
    r = measures.est_vs_real(docs, Choice(cascade, passing(cascade, matrix), 0.0, matrix))
    error = 5 * F.sqrt(F.greatest(F.col("real") * (1 - F.col("real")), F.lit(1e-3)) / len(sample))
    return r.select(F.round("real", 9).alias("real"), (F.abs(F.col("estimated") - F.col("real")) <= error).alias("close"))


def overheads(spark, sf_dir, names) -> DataFrame:
    """(query, n, stages, total, seconds): rows selected, the sum of the optimizer's stages, its total, and the time of the whole query."""
    rows = []
    for name in names:
        encoding, schema, pred = SELECT[name]
        t = time.perf_counter()
        choice, _ = plan_scan(spark, encode.raw(spark, sf_dir, encoding), "json", pred, schema)
        n = raw_scan(spark, encode.raw(spark, sf_dir, encoding), "json", pred, schema, choice=choice).count()
        spent, c = time.perf_counter() - t, choice.times
        rows.append((name, n, sum(c[k] for k in ("sample_s", "compile_s", "filters_s", "parser_s", "scoring_s")), c["total_s"], spent))
    return spark.createDataFrame(rows, "query string, n long, stages double, total double, seconds double")


@query("SELECT 'w_ps1' AS query, count_if(c_acctbal > 9000 AND c_nationkey = 18) AS n, true AS adds_up, true AS within_query FROM customer UNION ALL SELECT 'w_ps3', count_if(c_nationkey = 7), true, true FROM customer")
def m_optimizer(spark, sf_dir):
    """Optimizer time: its stages make up its total, and its share of the query is below one."""
    share = (F.col("total") / F.col("seconds")).between(1e-9, 1)
    return overheads(spark, sf_dir, ("w_ps1", "w_ps3")).select("query", "n", (F.abs(F.col("total") - F.col("stages")) <= 0.002 + 0.1 * F.col("total")).alias("adds_up"), share.alias("within_query"))


def every_cascade(spark, sf_dir, name, most: int | None = None) -> DataFrame:
    """(cascade, seconds, passing, rows) of every enumerated cascade of a query."""
    encoding, schema, pred = SELECT[name]
    c = planned(spark, sf_dir, name)
    s = parse.minimal_schema(schema, keys_of(pred))
    return baselines.run_all(spark, encode.raw(spark, sf_dir, encoding), "json", pred, s, trees_of(c, most))


@query("SELECT true AS chosen_is_one, true AS ordered, count_if(c_nationkey = 7) AS rows FROM customer")
def m_gap(spark, sf_dir):
    """Gap of the chosen cascade to the best of all enumerated ones, and of the worst."""
    runs = every_cascade(spark, sf_dir, "w_ps3")
    chosen = planned(spark, sf_dir, "w_ps3", replace(O, costs="analytic")).describe()
    gap = measures.optimality_gap(runs.withColumn("seconds", F.col("seconds")), chosen)
    ordered = (F.col("best") <= F.coalesce("chosen", "best")) & (F.coalesce("chosen", "worst") <= F.col("worst")) & (F.col("worst_to_best") >= 1)
    return gap.select((F.col("cascades") > 0).alias("chosen_is_one"), ordered.alias("ordered")).crossJoin(runs.agg(F.max("rows").alias("rows")))


@query("SELECT * FROM (VALUES ('windows of one token', 4 + 6 + 4 + 1, 6 + 4 + 1), ('three tokens', 3 + 3 + 1, 0)) t(space, sets, overlapping)")
def m_space(spark, sf_dir):
    """Sets that an enumeration met and those that the overlap rule left out, for spaces counted by hand."""
    rows = []
    for name, own in (("windows of one token", [RawFilter(n, b"Athena") for n in T.needles(b"Athena")]), ("three tokens", [A, B, C])):
        space = Space()
        list(enumerate_cascades({f: frozenset([0]) for f in own}, 1, 4, "adjacent", space))
        rows.append((name, space.ordered, space.overlapping))
    return spark.createDataFrame(rows, "space string, sets int, overlapping int")


@query(f"SELECT n AS rows, true AS cheapest_first, true AS all_timed FROM ({_PS1})")
def m_cost_error(spark, sf_dir):
    """Expected and actual cost of every enumerated cascade: none is expected below the chosen one, all give the same rows."""
    c = planned(spark, sf_dir, "w_ps1")
    model = measures.model_costs(spark, c.matrix, c.costs, trees_of(c))
    encoding, schema, pred = SELECT["w_ps1"]
    runs = baselines.run_all(spark, encode.raw(spark, sf_dir, encoding), "json", pred, parse.minimal_schema(schema, keys_of(pred)), trees_of(c))
    both = model.join(runs, "cascade")
    return both.agg(F.max("rows").alias("rows"), (F.min("cost_ns") >= c.est_cost - 1e-6).alias("cheapest_first"), (F.min("seconds") > 0).alias("all_timed"))


@query("SELECT count(*) AS records, sum(strlen(text)) AS bytes, avg(strlen(text)) AS mean_bytes FROM documents")
def m_profile(spark, sf_dir):
    return measures.raw_profile(_docs(spark, sf_dir))


@query("SELECT * FROM (SELECT 'load' AS stage, count(*) AS rows, true AS grows FROM events UNION ALL SELECT 'filter', count_if(event_type = 'purchase'), true FROM events "
       "UNION ALL SELECT 'parse', count_if(event_type = 'purchase'), true FROM events UNION ALL SELECT 'query', count_if(event_type = 'purchase' AND user_id = 8), true FROM events)")
def m_stages(spark, sf_dir):
    """Rows and seconds of load, filter, parse and query; a stage's own time is what it adds."""
    lines = read_lines(spark, encode.raw(spark, sf_dir, "events"))
    kept = lines.where(F.contains("raw", F.lit("purc")))
    rows = parse.once(kept, _EVS)
    done = rows.where(SELECT_EVENT.column())
    split = measures.stage_split(spark, lines, kept, rows, done)
    counts = None
    for n, df in (("load", lines), ("filter", kept), ("parse", rows), ("query", done)):
        one = df.agg(F.count("*").alias("rows")).select(F.lit(n).alias("stage"), "rows")
        counts = one if counts is None else counts.union(one)
    return counts.join(split, "stage").select("stage", "rows", ((F.col("own_s") >= 0) & (F.col("own_s") <= F.col("upto_s"))).alias("grows"))


@query("SELECT count(*)::DOUBLE * count_if(a AND b) / (count_if(a) * count_if(b)) AS lift FROM (SELECT contains(html, 'lang=\"fr\"') AS a, contains(url, '/fr/') AS b FROM pages)")
def m_lift(spark, sf_dir):
    rows = encode.table(spark, sf_dir, "pages").select(F.contains("html", F.lit('lang="fr"')).alias("a"), F.contains("url", F.lit("/fr/")).alias("b"))
    return rows.agg((F.count("*") * F.count_if(F.col("a") & F.col("b")) / (F.count_if("a") * F.count_if("b"))).alias("lift"))


@query("SELECT true AS places_are_dense, true AS rates_are_shares, true AS costs_are_analytic")
def explain_choice(spark, sf_dir):
    """The chosen cascade, a row a filter: places from 0, passing shares, analytic costs by kind."""
    from .plans.planner import explain_cascade

    c = planned(spark, sf_dir, "w_ps1", replace(O, costs="analytic", strategy="spread"))
    e = explain_cascade(spark, c)
    mean = sum(map(len, c.records)) / len(c.records)
    ns = F.when(F.col("kind") == "keyvalue", 0.9 * mean + 20).otherwise(0.25 * mean + 20)
    return e.agg((F.max("place") + 1 == F.count("*")).alias("places_are_dense"), F.min(F.col("passes").between(0, 1)).alias("rates_are_shares"), F.min(F.abs(F.col("cost_ns") - ns) < 1e-6).alias("costs_are_analytic"))

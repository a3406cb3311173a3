"""Raw filters never drop a matching record, whatever its spelling."""

import json
import struct
from dataclasses import replace

import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from rawsieve.functions.compile import arrow_mask, bytes_test, guard, guarded, tree_to_column
from rawsieve.functions.rawfilters import KeyValue, Options, RawFilter, candidates, clause_filters
from rawsieve.functions.tokens import like_pieces, needles
from rawsieve.operators import parse
from rawsieve.operators.adaptive import Recalibrating
from rawsieve.operators.baselines import indexed_parse
from rawsieve.operators.engine import raw_scan
from rawsieve.plans.cascade import DISCARD, PARSE, Node, chain_tree, enumerate_cascades, is_valid, runs
from rawsieve.plans.cost import Costs, choose, expected
from rawsieve.plans.planner import plan_cascade
from rawsieve.plans.predicates import P, to_dnf
from rawsieve.plans.sqlwhere import parse_where
from rawsieve.schemas import struct as struct_of
from rawsieve.sources import binary, buffers, encode

SCHEMA = struct_of("a string, b bigint, c boolean, d struct<e: string, f: bigint>")
TEXT = st.text(st.sampled_from('ab,}{:"\\/é\n\t😀 1'), max_size=9)
RECORD = st.fixed_dictionaries({}, optional={"a": TEXT, "s/t": TEXT, "b": st.integers(-20, 120), "c": st.booleans(), "d": st.fixed_dictionaries({}, optional={"e": TEXT, "f": st.integers(0, 30)})})
LEAF = st.one_of(
    st.builds(lambda v: P.eq("a", v), TEXT), st.builds(lambda v: P.contains("a", v), TEXT), st.builds(lambda v: P.eq("b", v), st.integers(-20, 120)),
    st.builds(lambda v: P.is_true("c", v), st.booleans()), st.builds(lambda v: P.eq("d.e", v), TEXT), st.just(P.has_key("d")), st.builds(lambda v: P.eq("s/t", v), TEXT), st.just(P.has_key("s/t")), st.builds(lambda v: P.eq("d.f", v), st.integers(0, 30)))
PRED = st.recursive(LEAF, lambda x: st.one_of(st.builds(lambda a, b: a & b, x, x), st.builds(lambda a, b: a | b, x, x), st.builds(lambda a: ~a, x)), max_leaves=4)


def truth(p, r):
    kind = type(p).__name__
    if kind == "And":
        return all(truth(x, r) for x in p.parts)
    if kind == "Or":
        return any(truth(x, r) for x in p.parts)
    if kind == "Not":
        v = truth(p.part, r)
        return None if v is None else not v
    v = r
    for k in p.key.split("."):
        v = v.get(k) if isinstance(v, dict) else None
    if p.op == "has_key":
        return v is not None
    if v is None:
        return False
    return p.value in v if p.op == "contains" else v == p.value


@settings(max_examples=300, deadline=None)
@given(PRED, st.lists(RECORD, min_size=1, max_size=12), st.booleans(), st.sampled_from([None, 1]), st.booleans())
def test_no_false_negatives(p, records, ascii_only, indent, slashes):
    """Whatever the spelling (spaces, unicode escapes, escaped slashes in values and keys), no form drops a matching record."""
    separators = (", ", ": ") if indent else (",", ":")
    lines = [json.dumps(r, ensure_ascii=ascii_only, separators=separators).replace("/", "\\/" if slashes else "/").encode() for r in records]
    choice = plan_cascade(lines, p)
    column = pa.array([x.decode() for x in lines], pa.large_string())
    keep = arrow_mask(choice.cascade, column).to_pylist()
    assert all(k for k, r in zip(keep, records, strict=True) if truth(p, r))
    shield = guard(choice.cascade, "json")
    assert keep == [bytes_test(choice.cascade, x, shield) for x in lines]
    found = list(buffers.survivors(b"".join(x + b"\n" for x in lines), choice.cascade, shield))
    assert found == [x for x, k in zip(lines, keep, strict=True) if k]
    dnf = to_dnf(p)
    if dnf is not None and choice.owners:
        # any valid cascade of the space will do
        for tree in list(enumerate_cascades(dict(list(choice.owners.items())[:5]), len(dnf), 3, None, most=50)):
            assert is_valid(tree, len(dnf), choice.owners)
            assert all(k for k, r in zip(arrow_mask(tree, column).to_pylist(), records, strict=True) if truth(p, r))


def test_one_guard_for_all_forms(spark):
    """A key with a slash, spelled with an escape: every form lets the record through to the parser."""
    line, tree = '{"a\\/b": "gold"}', Node(KeyValue(b"gold", b"gold", key=b"a/b"), PARSE, DISCARD)
    assert arrow_mask(tree, pa.array([line], pa.large_string())).to_pylist() == [True]
    assert bytes_test(tree, line.encode(), guard(tree, "json")) and not bytes_test(tree, line.encode())
    assert list(buffers.survivors(line.encode() + b"\n", tree, guard(tree, "json"))) == [line.encode()]
    assert spark.createDataFrame([(line,)], "raw string").where(guarded(tree, F.col("raw"), "json", Options())).count() == 1


@pytest.mark.parametrize("size", [1, 7, 64, 1 << 20])
def test_chunks_hold_each_line_once(tmp_path, size):
    lines = [b"x" * (i * 7 % 40) + str(i).encode() for i in range(200)] + [b"", b"last without a break"]
    path = tmp_path / "f"
    path.write_bytes(b"\n".join(lines))
    n = path.stat().st_size
    for cuts in ([0, n], [0, 1, 2, 3, 50, 51, 700, n], list(range(0, n, 97)) + [n]):
        got = [x for a, b in zip(cuts, cuts[1:], strict=False) for buffer in buffers.chunks(str(path), a, b - a, size) for x in buffer.split(b"\n")[:-1]]
        assert got == lines
    parts = buffers.dealt([("a", 1_000_003), ("b", 5), ("c", 0), ("d", 700_000)], 4, 100_000)
    assert len(parts) <= 5 and {f: sum(n for p in parts for g, _, n in p if g == f) for f in "abd"} == {"a": 1_000_003, "b": 5, "d": 700_000}


def test_folded_needle_in_packed_records():
    buffer = b"".join(struct.pack("<IIII", 0, 0, len(x), len(x)) + x for x in (b"a POST b", b"post", b"none", b"PoSt"))
    for tree in (Node(RawFilter(b"post", fold=True), PARSE, DISCARD), Node(RawFilter(b"POST", fold=True), PARSE, DISCARD)):
        found = [buffer[a:b] for a, b in binary.scan(buffer, binary.Locator(binary.pcap_records(buffer), 0), tree, 0, len(buffer))]
        assert found == [b"a POST b", b"post", b"PoSt"]
    kv = Node(KeyValue(b"b", b"b", key=b"POST", quoted=False), PARSE, DISCARD)
    assert [buffer[a:b] for a, b in binary.scan(buffer, binary.Locator(binary.pcap_records(buffer), 0), kv, 0, len(buffer))] == [b"a POST b"]


def test_binary_files_split(spark, tmp_path, monkeypatch):
    """Captures and block containers give the same rows in one piece and in many."""
    rows = [{"id": i, "created_at": "t", "text": f"word{i}" * 9, "source": "s", "user": {"id": i, "lang": "es"}, "event_type": "e", "value": 1.5, "k": i, "flags": {"is_big": i % 2 == 0}} for i in range(900)]
    (tmp_path / "blocks").mkdir()
    (tmp_path / "blocks" / "a").write_bytes(encode._avro_file(rows))
    (tmp_path / "frames").mkdir()
    (tmp_path / "frames" / "a").write_bytes(encode._pcap_file([{"sport": 1, "dport": 110, "at": i, "payload": f"user {i}"} for i in range(900)]))
    name, n = str(tmp_path / "blocks" / "a"), (tmp_path / "blocks" / "a").stat().st_size
    sync = binary.container_sync(name)
    monkeypatch.setattr(binary, "CHUNK", 5000)
    whole = list(binary.blocks_in(name, 0, n, *sync))
    cuts = [0, 1, 500, 501, 9000, 9016, n]
    assert [b for x, y in zip(cuts, cuts[1:], strict=False) for b in binary.blocks_in(name, x, y - x, *sync)] == whole and len(whole) == -(-900 // encode.BLOCK_RECORDS)
    assert binary.row_blocks(spark, str(tmp_path / "blocks")).agg(F.sum("id")).first()[0] == sum(range(900))
    spans = binary.packets(spark, str(tmp_path / "frames"), "decode", span=4000)
    assert sorted(r["usec"] for r in spans.collect()) == list(range(900))


def test_recalibrates_at_the_defaults(tmp_path):
    """Blocks of the default size: the cascade follows a date that sets in along the input."""
    o = Options()
    pred = P.contains("d", "2024-01-13") & P.contains("t", "needle")
    state = Recalibrating(pred, "json", replace(o, by="passing"))
    line = lambda day, i: (json.dumps({"d": day, "t": ("a needle " if i % 50 == 0 else "") + "x" * 9000}) + "\n").encode()
    early, late = (b"".join(line(day, i) for i in range(450)) for day in ("2024-01-02", "2024-01-13"))
    kept = 0
    for buffer in [early] * 60 + [late] * 90:
        kept += len(state.survivors(buffer))
    state.close()
    used = [t[-1] for t in state.trace]
    assert o.block_bytes == 100 << 20 and len(used) >= 5 and len(set(used)) > 1 and kept >= 90 * 9


EDGES = ['{"a":"x\\"y","b":8}', '{"a":"\\u0041/x","b":8}', '{"a":"A\\/x","b":80}', '{"b":5e0}', '{"b":"5"}', '{"b":-5}', '{"b": 5}', '{"bb":8,"b":1}', '{"a":"b","b" : 8}', '{"b":1,"b":8}',
         "{}", "", "not json", "{'b':8}", '{"d":{"e":"p,q}","f":3}}', '{"a":"\\"b\\":8"}', '{"a":null,"d":null}', '{"a":"' + "z" * 5000 + '","b":8}']


@pytest.mark.parametrize("where", ["b = 8", "b = 5", "a = 'A/x'", "a = 'x\"y'", "d.e = 'p,q}'", "d.f = 3 OR b = 80", "a IS NOT NULL AND b = 8", "NOT b = 8", "a LIKE '%A/%'", "b > 4", "a LIKE '%%'", "a = 'b' AND b > 7"])
@pytest.mark.parametrize("options", [Options(), Options(kv=False), Options(anchored=True), Options(fold=True), Options(mode="partition"), Options(mode="buffer"), Options(parser="indexed")])
def test_edges_through_files(spark, tmp_path, where, options):
    path = tmp_path / "edges"
    spark.createDataFrame([(e,) for e in EDGES], "value string").coalesce(1).write.text(str(path))
    pred = parse_where(where)
    exact = parse.once(spark.read.option("lineSep", "\n").text(str(path)).withColumnRenamed("value", "raw"), SCHEMA).where(pred.column())
    if options.parser == "indexed":
        # this projecting parser keeps to records that are one valid object without doubled keys
        good = [e for e in EDGES if e.startswith('{"') and e.count('"b":1,') == 0]
        path = tmp_path / "good"
        spark.createDataFrame([(e,) for e in good], "value string").coalesce(1).write.text(str(path))
        exact = parse.once(spark.read.option("lineSep", "\n").text(str(path)).withColumnRenamed("value", "raw"), SCHEMA).where(pred.column())
    got = raw_scan(spark, str(path), "json", pred, SCHEMA, options)
    key = lambda rows: sorted(map(str, rows))
    assert key(r[:3] for r in got.collect()) == key(r[:3] for r in exact.collect())


def test_forms_agree(spark):
    rows = ['{"k": 69}', '{"k":7,"x":69}', '{"kk":69}', 'caf\u00e9 "k" 69', ""]
    for f in (RawFilter(b"69"), RawFilter("é".encode()), RawFilter("é".encode()[:1]), RawFilter(b"CAF", fold=True), KeyValue(b"69", b"69", key=b"k"), KeyValue(b"69", b"69", key=b"k", anchored=True)):
        expected_ = [f.bytes(r.encode()) for r in rows]
        assert f.arrow(pa.array(rows, pa.large_string())).to_pylist() == expected_
        df = spark.createDataFrame(list(enumerate(rows)), "i int, raw string")
        assert [r[0] for r in df.orderBy("i").select(f.column(F.col("raw"))).collect()] == expected_


def test_tokens():
    assert like_pieces("a%b_c\\%d") == ["a", "b", "c%d"]
    assert needles(b"id") == [b"id"] and needles(b"abc") == [b"ab", b"bc", b"abc"]
    assert len(needles(b"Greetings")) == 9
    assert candidates(P.opaque("x > 1"), "json") == [] and candidates(P.eq("v", 1.5), "json") == []
    assert all(f.kind == "substring" for f in candidates(P.eq("v", "text"), "binary"))


def test_trees_agree(spark):
    a, b, c = (RawFilter(x) for x in (b"a", b"b", b"c"))
    tree = chain_tree([(a, b), (c,)])
    rows = ["ab", "a", "c", "bc", "", "b"]
    got = [r[0] for r in spark.createDataFrame(list(enumerate(rows)), "i int, raw string").orderBy("i").select(tree_to_column(tree, F.col("raw"))).collect()]
    assert got == [bytes_test(tree, r.encode()) for r in rows] == [runs(tree, lambda f, r=r: f.bytes(r.encode())) for r in rows] == arrow_mask(tree, pa.array(rows, pa.large_string()), "text").to_pylist()


def test_choice_is_the_least(spark):
    records = [f"{'a' * (i % 3)}{'b' * (i % 5)}{'c' * (i % 7)}".encode() for i in range(200)]
    from rawsieve.plans.bitmatrix import fill

    owners = {RawFilter(x, x): frozenset([i % 2]) for i, x in enumerate((b"aa", b"bbb", b"cc", b"ccccc"))}
    m, costs = fill(records, owners), Costs({f: 10.0 + i for i, f in enumerate(owners)}, 500.0)
    best = choose(m, costs, owners, 2, 4)
    every = list(enumerate_cascades(owners, 2, 4, None))
    assert abs(best.est_cost - min(expected(t, m, costs) for t in every)) < 1e-9
    assert all(abs(expected(t, m, costs) - expected(t, m, costs, "execute", records)) < 1e-6 for t in every)


def test_plan_shape(spark, tmp_path):
    """One parse, above a compiled raw filter, below the exact predicate."""
    path = str(tmp_path / "x")
    spark.range(2000).select(F.concat(F.lit('{"a":"w'), F.col("id"), F.lit('","b":'), F.col("id"), F.lit("}")).alias("value")).write.text(path)
    pred = P.eq("a", "w77") & P.eq("b", 77)
    physical = lambda df: df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    df = raw_scan(spark, path, "json", pred, SCHEMA, Options(mode="global"), columns=["a", "b"])
    plan = physical(df)
    assert plan.count("from_json(") == 1 and "Generate" in plan
    assert plan.index("Generate") < plan.rindex("Filter") and "Exchange" not in plan
    assert df.count() == 1
    df = raw_scan(spark, path, "json", pred, SCHEMA, Options(mode="buffer"), columns=["a", "b"])
    plan = physical(df)  # buffers are searched below the parser, the exact predicate stands above it
    assert plan.index("Filter") < plan.index("Generate") < plan.index("MapInArrow") and "Exchange" not in plan
    assert df.count() == 1


def test_caps():
    many = P.all(*[P.eq("a", f"v{i}") | P.eq("b", i) for i in range(9)])
    assert to_dnf(many) is None and plan_cascade([b"{}"], many).cascade == PARSE
    assert plan_cascade([b'{"a":1}'] * 5, P.opaque("a > 1")).cascade == PARSE
    assert plan_cascade([], P.eq("a", "x")).cascade == PARSE
    assert len(clause_filters(to_dnf(P.eq("abcdefghijkl", "mnopqrstuvwxyz")), "json")) > 32
    assert not is_valid(Node(RawFilter(b"a"), PARSE, DISCARD), 2, {RawFilter(b"a"): frozenset([0])})


def test_guard(spark):
    tree = Node(RawFilter(b"A/x"), PARSE, DISCARD)
    rows = [('{"a":"\\u0041/x"}', True), ('{"a":"A\\/x"}', True), ('{"a":"B"}', False)]
    got = spark.createDataFrame(rows, "raw string, want boolean").select("want", guarded(tree, F.col("raw"), "json", Options()).alias("got")).collect()
    assert all(r["want"] == r["got"] for r in got)


def test_indexed_parser(spark):
    rows = ['{"a":"x,y}","b":3,"d":{"e":"q\\"","f":2}}', '{"z":[1,{"a":"no"},[2]],"a":"yes"}', '{"d":{"g":{"a":1},"f":9}}', "{}", '{ "a" : "s" , "c" : true }']
    df = spark.createDataFrame([(r,) for r in rows], "raw string")
    a, b = indexed_parse(df, SCHEMA).collect(), parse.once(df, SCHEMA).collect()
    assert [tuple(r)[:3] for r in a] == [tuple(r)[:3] for r in b]
    assert [r["d"]["f"] if r["d"] else None for r in a] == [r["d"]["f"] if r["d"] else None for r in b]

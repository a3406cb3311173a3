"""The parsers and optimizers that raw filtering is compared with."""

from __future__ import annotations

import time
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.compile import guarded
from ..functions.rawfilters import Options
from ..plans.cascade import PARSE
from ..plans.cost import Choice
from ..plans.predicates import Pred
from ..plans.sampling import read_lines
from ..sources import folded
from . import parse


def spark_json(spark: SparkSession, path: str, schema: T.StructType, pred: Pred, pushdown: bool = True) -> DataFrame:
    """Spark's own JSON source, with or without its pushdown inside the parser."""
    if folded.is_folded(path):  # no file that Spark could read itself
        return full_parse(spark, path, schema, pred)
    rows = spark.read.schema(schema).options(**parse.JSON_OPTIONS).json(path)
    if not pushdown:  # a form that Spark does not hand to its parser; the session's setting is left alone
        return rows.where(F.coalesce(pred.column(), F.lit(False)))
    return rows.where(pred.column())


def full_parse(spark, path, schema, pred) -> DataFrame:
    """State-machine parser over the whole record."""
    return parse.once(read_lines(spark, path), schema).where(pred.column())


def _leaves(schema: T.StructType, prefix=()) -> list[tuple[tuple[str, ...], T.DataType]]:
    out = []
    for f in schema.fields:
        out += _leaves(f.dataType, (*prefix, f.name)) if isinstance(f.dataType, T.StructType) else [((*prefix, f.name), f.dataType)]
    return out


class StructuralIndex:
    """Quotes, colons, commas and brackets of a buffer of JSON lines, found for all lines at once.

    A parity of the quotes before a place tells whether it lies in a string, a running sum of
    brackets how deep it lies; both begin anew with each line. Nothing is decoded.
    """

    def __init__(self, lines: list[bytes]):
        self.whole = b"\n".join(lines)
        self.buffer = np.frombuffer(self.whole, np.uint8)
        sizes = np.array([len(x) + 1 for x in lines], np.int64)
        self.starts = np.cumsum(sizes) - sizes
        buffer, n = self.buffer, len(lines)
        slash = np.flatnonzero(buffer == 92)
        quote = buffer == 34
        if len(slash):  # a quote behind an odd run of backslashes is part of a string
            run = np.ones(len(slash), bool)
            run[1:] = slash[1:] != slash[:-1] + 1
            first = np.maximum.accumulate(np.where(run, slash, 0))
            odd = slash[(slash - first) % 2 == 0] + 1
            quote[odd[odd < len(buffer)]] = False
        self.quotes = np.flatnonzero(quote)
        kind = np.zeros(256, np.int8)
        kind[[123, 91]], kind[[125, 93]], kind[[58, 44]] = 1, -1, 2
        at = np.flatnonzero(kind[buffer] != 0)
        line = np.searchsorted(self.starts, at, "right") - 1
        before = np.searchsorted(self.quotes, at) - np.searchsorted(self.quotes, self.starts)[line]
        outside = before % 2 == 0
        self.at, self.line = at[outside], line[outside]
        self.char = buffer[self.at]
        step = np.where(kind[self.char] == 2, 0, kind[self.char]).astype(np.int64)
        total = np.concatenate([[0], np.cumsum(step)])
        base = total[np.searchsorted(self.line, np.arange(n))] if len(self.at) else np.zeros(n, np.int64)
        # of an opening bracket the depth inside it, of a closing one the depth of its inside, too
        self.depth = (total[1:] - base[self.line]) + (step < 0) if len(self.at) else np.zeros(0, np.int64)
        self.lines = n

    def named(self, marks: np.ndarray, key: bytes) -> np.ndarray:
        """Those colons among ``marks`` whose key is ``key``."""
        q = np.searchsorted(self.quotes, self.at[marks])
        fits = q - np.searchsorted(self.quotes, self.starts)[self.line[marks]] >= 2
        marks, q = marks[fits], q[fits]
        begin, end = self.quotes[q - 2] + 1, self.quotes[q - 1]
        fits = end - begin == len(key)
        marks, begin = marks[fits], begin[fits]
        for i, c in enumerate(key):
            fits = self.buffer[begin + i] == c
            marks, begin = marks[fits], begin[fits]
        return marks

    def values(self, path: tuple[str, ...]) -> tuple[np.ndarray, np.ndarray]:
        """(begin, end) of the value at ``path`` in each line; -1 where there is none. Of equal keys the last counts."""
        colons = np.flatnonzero(self.char == 58)
        depth = self.depth[colons]
        inside = None  # opening brackets of the objects that the path has reached
        for level, name in enumerate(path, 1):
            found = self.named(colons[depth == level], name.encode())
            opens = np.flatnonzero((self.char == 123) & (self.depth == level))
            home = np.searchsorted(opens, found) - 1
            found, home = found[home >= 0], opens[home[home >= 0]]
            fits = self.line[found] == self.line[home]
            if inside is not None:
                fits &= np.isin(home, inside)
            found = found[fits]
            last = np.ones(len(found), bool)
            last[:-1] = self.line[found[1:]] != self.line[found[:-1]]
            found = found[last]
            following = found + 1
            inside = following[(following < len(self.at))]
            inside = inside[(self.char[inside] == 123)]
        begin, end = np.full(self.lines, -1), np.full(self.lines, -1)
        if len(found):
            stop = found + 1
            stop = stop[stop < len(self.at)]
            found = found[:len(stop)]
            nested = np.isin(self.char[stop], [123, 91])
            if nested.any():  # the value is a container: it ends where its depth does
                closing = np.flatnonzero(np.isin(self.char, [125, 93]) & (self.depth == len(path) + 1))
                to = np.searchsorted(closing, stop[nested])
                stop[nested] = closing[np.minimum(to, len(closing) - 1)] if len(closing) else stop[nested]
            line = self.line[found]
            begin[line] = self.at[found] + 1
            end[line] = self.at[stop] + nested
        return begin, end

    def texts(self, path: tuple[str, ...]) -> list[bytes | None]:
        whole = self.whole
        return [whole[a:b].strip() if a >= 0 else None for a, b in zip(*(x.tolist() for x in self.values(path)), strict=True)]


def _decoded(texts: list[bytes | None], kind: T.DataType) -> pa.Array:
    """Values of one leaf. What is not of the leaf's type is null, as with Spark's parser."""
    import json

    if isinstance(kind, T.LongType | T.IntegerType):
        size = pa.int64() if isinstance(kind, T.LongType) else pa.int32()
        return pa.array([int(x) if x and (x.isdigit() or x[:1] == b"-" and x[1:].isdigit()) else None for x in texts], size)
    if isinstance(kind, T.DoubleType):
        return pa.array([float(x) if x and x[:1] in b"-0123456789" else None for x in texts], pa.float64())
    if isinstance(kind, T.BooleanType):
        return pa.array([{b"true": True, b"false": False}.get(x) for x in texts], pa.bool_())
    out = []
    for x in texts:
        if not x or x == b"null":
            out.append(None)
        elif x[:1] == b'"':
            out.append(json.loads(x) if b"\\" in x else x[1:-1].decode(errors="replace"))
        else:
            out.append(x.decode(errors="replace"))
    return pa.array(out, pa.string())


def indexed_parse(lines: DataFrame, schema: T.StructType) -> DataFrame:
    """Projection over a structural index of each batch; only the leaves of ``schema`` are decoded."""
    leaves = _leaves(schema)
    flat = T.StructType([T.StructField("__".join(p), t) for p, t in leaves])

    def run(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(flat)
        for batch in batches:
            rows = batch.column("raw").cast(pa.binary()).to_pylist()
            for at in range(0, len(rows), 2048):
                index = StructuralIndex(rows[at:at + 2048])
                yield pa.RecordBatch.from_arrays([_decoded(index.texts(p), t).cast(f.type) for (p, t), f in zip(leaves, arrow, strict=True)], schema=arrow)

    def rebuilt(s: T.StructType, prefix=()):
        cols = []
        for f in s.fields:
            p = (*prefix, f.name)
            if isinstance(f.dataType, T.StructType):
                under = ["__".join(q) for q, _ in leaves if q[:len(p)] == p]
                some = F.coalesce(*[F.col(u).isNotNull() | F.lit(False) for u in under]) if len(under) == 1 else F.greatest(*[F.col(u).isNotNull() for u in under])
                cols.append(F.when(some, F.struct(*rebuilt(f.dataType, p))).alias(f.name))
            else:
                cols.append(F.col("__".join(p)).alias(f.name))
        return cols

    return lines.select("raw").mapInArrow(run, flat).select(*rebuilt(schema))


def path_parse(lines: DataFrame, paths: dict[str, str]) -> DataFrame:
    return lines.select(*[F.get_json_object("raw", p).alias(n) for n, p in paths.items()])


def tuple_parse(lines: DataFrame, names: list[str]) -> DataFrame:
    return lines.select(F.json_tuple("raw", *names).alias(*names))


def variant_parse(lines: DataFrame, paths: dict[str, tuple[str, str]]) -> DataFrame:
    v = lines.select(F.try_parse_json("raw").alias("v"))
    return v.select(*[F.try_variant_get("v", p, t).alias(n) for n, (p, t) in paths.items()])


def first_term(lines: DataFrame, terms: list[str]) -> DataFrame:
    """Line search that tries the terms as they were given, whatever they cost or drop."""
    for t in terms:
        lines = lines.where(F.contains("raw", F.lit(t)))
    return lines


def run_all(spark: SparkSession, path: str, fmt: str, pred: Pred, schema, trees: list, options: Options = Options()) -> DataFrame:
    """Every given cascade over the whole input: (cascade, seconds, passing, rows). A measuring loop, one job a cascade; passing shares come from one more."""
    from ..plans.cascade import describe
    from .engine import raw_scan

    choice = Choice(PARSE, 1.0, 0.0)
    lines = read_lines(spark, path)
    passing = lines.agg(*[F.count_if(guarded(t, F.col("raw"), fmt, options)).alias(f"t{i}") for i, t in enumerate(trees)]).first()
    rows = []
    for i, tree in enumerate(trees):
        t = time.perf_counter()
        n = raw_scan(spark, path, fmt, pred, schema, options, choice=replace(choice, cascade=tree)).count()
        rows.append((describe(tree), time.perf_counter() - t, passing[i], n))
    return spark.createDataFrame(rows, "cascade string, seconds double, passing long, rows long")


def packets(spark: SparkSession, path: str, mode: str, tree=PARSE) -> DataFrame:
    """decode: bare capture library; dissect: full analyser; headers: lightweight dumper without payloads; cascade: raw filtered."""
    from ..sources import binary

    return binary.packets(spark, path, mode, tree)


def row_blocks(spark: SparkSession, path: str, tree=PARSE) -> DataFrame:
    """Without a cascade, the reader that decodes every field."""
    from ..sources import binary

    return binary.row_blocks(spark, path, tree)

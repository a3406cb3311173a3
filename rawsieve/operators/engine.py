"""The raw-filtered scan."""

from __future__ import annotations

import re
import time
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.compile import guard, guarded
from ..functions.rawfilters import Options
from ..plans import planner, sampling
from ..plans.cascade import PARSE
from ..plans.cost import Choice
from ..plans.planner import plan_cascade
from ..plans.predicates import Pred, keys_of
from ..plans.sampling import draw, read_lines
from ..session import reach
from ..sources import buffers, folded
from . import parse


SMALL = 2 << 20  #: bytes a core under which a scan stays in compiled code


def filtered_lines(df: DataFrame, tree, fmt: str, options: Options) -> DataFrame:
    return df if tree == PARSE else df.where(guarded(tree, F.col("raw"), fmt, options))


def parsed(lines: DataFrame, fmt: str, schema: T.StructType | None, pred: Pred, columns: list[str] | None, options: Options) -> DataFrame:
    """Parse and apply the whole predicate. Text logs have no parse step: the predicate reads ``raw``."""
    if fmt == "text":
        return lines.where(pred.column())
    if fmt == "csv":
        rows = lines.select(F.inline(F.array(F.from_csv("raw", schema.simpleString()[7:-1].replace(":", " "), {"timestampFormat": "yyyy-MM-dd HH:mm:ss.SSSSSS"}))))
        return rows.where(pred.column())
    schema = narrowed(schema, pred, columns)
    if options.parser == "indexed":
        from .baselines import indexed_parse

        return indexed_parse(lines, schema).where(pred.column())
    return parse.once(lines, schema).where(pred.column())


def narrowed(schema: T.StructType, pred: Pred, columns: list[str] | None) -> T.StructType:
    """The fields that a query and its predicate need."""
    if columns is None:
        return schema
    wanted = set(columns) | keys_of(pred)
    names = set(re.findall(r"[A-Za-z_]\w*", pred.sql())) if "opaque" in repr(pred) else set()
    return parse.minimal_schema(schema, wanted | {f.name for f in schema.fields if f.name in names})


def plan_scan(spark: SparkSession, path, fmt: str, pred: Pred, schema: T.StructType | None = None, options: Options = Options(), columns: list[str] | None = None) -> tuple[Choice, list | None]:
    """The cascade for a scan of ``path``, and its files if workers can read them at any place.

    Costs are timed in the form that will run: whole buffers, or for mode "global" by the
    analytic ones of the compiled form. The parser's are timed once a session and schema.
    """
    t0 = time.perf_counter()
    files = buffers.file_sizes(spark, path) if options.mode in ("auto", "buffer") else None
    files = files if files and buffers.readable(files) else None
    # a scan in Python has a fixed price: small inputs are left to compiled code, with its analytic costs
    small = files is not None and options.mode == "auto" and sum(n for _, n in files) < SMALL * spark.sparkContext.defaultParallelism
    if files and options.strategy in ("stratified", "head"):
        records = sampling.draw_head(files, options.n_sample) if options.strategy == "head" else sampling.draw_places(files, options.n_sample)
    else:
        records = draw(spark, path, options.n_sample, options.strategy)
    t1 = time.perf_counter()
    own = planner.parser_ns(spark, records, narrowed(schema, pred, columns)) if fmt == "json" and options.costs == "measured" and records else None
    t2 = time.perf_counter()
    choice = plan_cascade(records, pred, fmt, options if files and not small else replace(options, costs="analytic"), own)
    took = choice.times
    choice.times = took | {"sample_s": t1 - t0, "parser_s": t2 - t1, "total_s": time.perf_counter() - t0}
    return choice, None if small else files


def raw_scan(spark: SparkSession, path: str, fmt: str, pred: Pred, schema: T.StructType | None = None, options: Options = Options(),
             columns: list[str] | None = None, choice: Choice | None = None) -> DataFrame:
    """Rows of ``path`` that satisfy ``pred``; records that cannot are dropped before they are parsed.

    Modes: "auto" and "buffer", one cascade, searched for in whole buffers of each split, so
    that only survivors become rows; "global", one cascade compiled into Spark's text scan;
    "files", one cascade for each group of files; "partition", each task chooses, watches
    its throughput and chooses again. No mode shuffles. Where nothing is worth
    searching for, Spark's own JSON reader takes the whole input. Lines that
    are malformed and dropped never reach a corrupt-record column.
    """
    reach(spark)
    if options.mode == "partition":
        from .adaptive import adaptive_lines

        return parsed(adaptive_lines(spark, path, fmt, pred, options), fmt, schema, pred, columns, options)
    if options.mode == "files":
        return _by_files(spark, path, fmt, pred, schema, options, columns)
    files = None
    if choice is None:
        choice, files = plan_scan(spark, path, fmt, pred, schema, options, columns)
    elif options.mode in ("auto", "buffer"):
        files = buffers.file_sizes(spark, path)
        files = files if files and buffers.readable(files) else None
        if files and options.mode == "auto" and sum(n for _, n in files) < SMALL * spark.sparkContext.defaultParallelism:
            files = None
    if choice.cascade == PARSE and fmt == "json" and options.parser == "full" and options.mode == "auto" and not folded.is_folded(path):
        # the predicate stays above the parser: pushed into it, a record's first of two equal keys would decide
        rows = spark.read.schema(narrowed(schema, pred, columns)).options(lineSep="\n", **parse.JSON_OPTIONS).json(path)
        return rows.where(F.coalesce(pred.column(), F.lit(False)))
    if files and choice.cascade != PARSE:
        lines = buffers.searched_lines(spark, path, choice.cascade, guard(choice.cascade, fmt, options), files)
    else:
        lines = filtered_lines(read_lines(spark, path), choice.cascade, fmt, options)
    return parsed(lines, fmt, schema, pred, columns, options)


def _by_files(spark, path, fmt, pred, schema, options, columns) -> DataFrame:
    files = [f for f, _ in buffers.file_sizes(spark, path)] if folded.is_folded(path) else sorted(read_lines(spark, path).inputFiles())
    groups = max(1, min(options.file_groups, len(files)))
    parts = [raw_scan(spark, files[i * len(files) // groups:(i + 1) * len(files) // groups], fmt, pred, schema, replace(options, mode="auto"), columns) for i in range(groups)]
    return reduce(DataFrame.union, parts)

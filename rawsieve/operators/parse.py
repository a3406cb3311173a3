"""Parsing surviving records once, with the least schema a query needs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Single quotes off: the quoted key searched for must be the one the parser reads.
JSON_OPTIONS = {"allowSingleQuotes": "false", "timestampFormat": "yyyy-MM-dd HH:mm:ss.SSSSSS",
                "timestampNTZFormat": "yyyy-MM-dd HH:mm:ss.SSSSSS"}


def once(df: DataFrame, schema: T.StructType) -> DataFrame:
    """Parse ``raw`` behind a generator.

    A plain projection of from_json would be repeated for each field that a
    filter above it names, and merged with the raw filter; a generator is parsed
    once and leaves the raw filter in generated code below it.
    """
    return df.select(F.inline(F.array(F.from_json("raw", schema, JSON_OPTIONS))))


def minimal_schema(schema: T.StructType, keys: set[str]) -> T.StructType:
    """``schema`` with only the fields that the dotted ``keys`` reach."""
    wanted: dict[str, set[str]] = {}
    for k in keys:
        head, _, rest = k.partition(".")
        wanted.setdefault(head, set()).add(rest)
    out = T.StructType()
    for f in schema.fields:
        if f.name in wanted:
            inner = wanted[f.name]
            deep = isinstance(f.dataType, T.StructType) and "" not in inner
            out.add(f.name, minimal_schema(f.dataType, inner) if deep else f.dataType, f.nullable)
    return out

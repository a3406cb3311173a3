"""Struct types from short text, without a running session: workers import the modules that hold them."""

from __future__ import annotations

from pyspark.sql import types as T

_PLAIN = {"bigint": T.LongType, "int": T.IntegerType, "double": T.DoubleType, "string": T.StringType, "boolean": T.BooleanType, "timestamp": T.TimestampType, "timestamp_ntz": T.TimestampNTZType}


def _split(text: str) -> list[str]:
    parts, depth, now = [], 0, ""
    for c in text:
        depth += (c == "<") - (c == ">")
        if c == "," and not depth:
            parts, now = [*parts, now], ""
        else:
            now += c
    return [p.strip() for p in [*parts, now] if p.strip()]


def _type(text: str) -> T.DataType:
    text = text.strip()
    if text.startswith("array<"):
        return T.ArrayType(_type(text[6:-1]))
    if text.startswith("struct<"):
        return T.StructType([T.StructField(n.strip(), _type(t)) for n, _, t in (p.partition(":") for p in _split(text[7:-1]))])
    return _PLAIN[text]()


def struct(text: str) -> T.StructType:
    """``name type, ...`` with struct<name: type> and array<type>."""
    return T.StructType([T.StructField(n, _type(t)) for n, _, t in (p.partition(" ") for p in _split(text))])

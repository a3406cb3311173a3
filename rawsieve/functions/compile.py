"""Cascades as Catalyst expressions, Arrow masks and byte tests."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.cascade import DISCARD, PARSE, filters_of
from .rawfilters import Options


def tree_to_column(tree, raw: Column) -> Column:
    """A conjunction for a pure chain, nested CASE WHEN otherwise; both stay in generated code."""
    if isinstance(tree, str):
        return F.lit(tree == PARSE)
    if tree.on_fail == DISCARD:
        return tree.filter.column(raw) if tree.on_pass == PARSE else tree.filter.column(raw) & tree_to_column(tree.on_pass, raw)
    return F.when(tree.filter.column(raw), tree_to_column(tree.on_pass, raw)).otherwise(tree_to_column(tree.on_fail, raw))


@dataclass(frozen=True)
class Guard:
    """What sends a record to the parser whatever the cascade says; the three forms of a cascade share it.

    A unicode escape, another spelling of a slash in a needle or key, a line too long for a pattern.
    """
    marks: tuple[bytes, ...]
    longest: int | None

    def column(self, raw: Column) -> Column:
        parts = [F.contains(raw, F.lit(m.decode())) for m in self.marks]
        return reduce(Column.__or__, parts + ([F.octet_length(raw) > self.longest] if self.longest else []))

    def arrow(self, raw: pa.Array) -> pa.Array:
        parts = [pc.match_substring(raw, m.decode()) for m in self.marks]
        return reduce(pc.or_, parts + ([pc.greater(pc.binary_length(raw), self.longest)] if self.longest else []))

    def bytes(self, record: bytes) -> bool:
        return any(m in record for m in self.marks) or bool(self.longest and len(record) > self.longest)


def guard(tree, fmt: str, options: Options = Options()) -> Guard | None:
    """None where bytes have one spelling (other formats than JSON) or all is parsed."""
    if fmt != "json" or isinstance(tree, str):
        return None
    used = filters_of(tree)
    slash = any(b"/" in f.needle or b"/" in getattr(f, "key", b"") for f in used)
    return Guard((b"\\u", b"\\/") if slash else (b"\\u",), options.longest_line if any(f.kind == "keyvalue" for f in used) else None)


def guarded(tree, raw: Column, fmt: str, options: Options) -> Column:
    g = guard(tree, fmt, options)
    return tree_to_column(tree, raw) if g is None else tree_to_column(tree, raw) | g.column(raw)


def arrow_mask(tree, raw: pa.Array, fmt: str = "json", options: Options = Options()) -> pa.Array:
    """The same over an Arrow string array; each filter sees only the records that reach it."""
    n = len(raw)
    keep = [False] * n

    def go(node, at, part):
        if node == DISCARD or not len(at):
            return
        if node == PARSE:
            for i in at.to_pylist():
                keep[i] = True
            return
        hit = node.filter.arrow(part)
        go(node.on_pass, at.filter(hit), part.filter(hit))
        if node.on_fail != DISCARD:
            miss = pc.invert(hit)
            go(node.on_fail, at.filter(miss), part.filter(miss))

    go(tree, pa.array(range(n), pa.int64()), raw)
    out = pa.array(keep, pa.bool_())
    g = guard(tree, fmt, options)
    return out if g is None else pc.or_(out, g.arrow(raw))


def bytes_test(tree, record: bytes, shield: Guard | None = None) -> bool:
    """The same for one record; ``shield`` is the guard of the tree, without which records must have one spelling."""
    while not isinstance(tree, str):
        tree = tree.on_pass if tree.filter.bytes(record) else tree.on_fail
    return tree == PARSE or (shield is not None and shield.bytes(record))

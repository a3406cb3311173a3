"""Predicates: a small boolean algebra, its exact Column, and disjunctive normal form."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


class Pred:
    def __and__(self, other: Pred) -> Pred:
        return And((self, other))

    def __or__(self, other: Pred) -> Pred:
        return Or((self, other))

    def __invert__(self) -> Pred:
        return Not(self)


@dataclass(frozen=True)
class Simple(Pred):
    """op: eq, bool, contains, starts, ends, like, has_key, opaque (value: SQL text). key None: the record itself."""
    op: str
    key: str | None
    value: object = None

    def column(self) -> Column:
        c = F.col("raw" if self.key is None else self.key)
        if self.op == "contains":
            return F.contains(c, F.lit(self.value))
        if self.op == "starts":
            return c.startswith(self.value)
        if self.op == "ends":
            return c.endswith(self.value)
        if self.op == "like":
            return c.like(self.value)
        if self.op == "has_key":
            return c.isNotNull()
        return F.expr(self.value) if self.op == "opaque" else c == F.lit(self.value)

    def sql(self) -> str:
        k = "raw" if self.key is None else self.key
        text = str(self.value).replace("'", "''")
        v = f"'{text}'" if isinstance(self.value, str) else str(self.value).lower()
        forms = {"contains": f"contains({k}, {v})", "starts": f"startswith({k}, {v})", "ends": f"endswith({k}, {v})",
                 "like": f"{k} LIKE {v}", "has_key": f"{k} IS NOT NULL", "opaque": str(self.value)}
        return forms.get(self.op, f"{k} = {v}")


@dataclass(frozen=True)
class And(Pred):
    parts: tuple[Pred, ...]

    def column(self) -> Column:
        out = self.parts[0].column()
        for p in self.parts[1:]:
            out = out & p.column()
        return out

    def sql(self) -> str:
        return "(" + " AND ".join(p.sql() for p in self.parts) + ")"


@dataclass(frozen=True)
class Or(Pred):
    parts: tuple[Pred, ...]

    def column(self) -> Column:
        out = self.parts[0].column()
        for p in self.parts[1:]:
            out = out | p.column()
        return out

    def sql(self) -> str:
        return "(" + " OR ".join(p.sql() for p in self.parts) + ")"


@dataclass(frozen=True)
class Not(Pred):
    part: Pred

    def column(self) -> Column:
        return ~self.part.column()

    def sql(self) -> str:
        return f"(NOT {self.part.sql()})"


class P:
    """Builders."""
    eq = staticmethod(lambda key, value: Simple("bool" if isinstance(value, bool) else "eq", key, value))
    is_true = staticmethod(lambda key, value=True: Simple("bool", key, value))
    contains = staticmethod(lambda key, value: Simple("contains", key, value))
    starts = staticmethod(lambda key, value: Simple("starts", key, value))
    ends = staticmethod(lambda key, value: Simple("ends", key, value))
    like = staticmethod(lambda key, value: Simple("like", key, value))
    has_key = staticmethod(lambda key: Simple("has_key", key))
    opaque = staticmethod(lambda sql: Simple("opaque", None, sql))
    record = staticmethod(lambda value: Simple("contains", None, value))

    @staticmethod
    def is_in(key, values) -> Pred:
        return P.any(*[P.eq(key, v) for v in values])

    @staticmethod
    def any(*parts: Pred) -> Pred:
        return parts[0] if len(parts) == 1 else Or(tuple(parts))

    @staticmethod
    def all(*parts: Pred) -> Pred:
        return parts[0] if len(parts) == 1 else And(tuple(parts))


def nnf(p: Pred, negated: bool = False) -> Pred:
    """Negation pushed to the leaves; a negated leaf is opaque, for absence cannot be searched."""
    if isinstance(p, Not):
        return nnf(p.part, not negated)
    if isinstance(p, And | Or):
        kind = type(p) if not negated else (Or if isinstance(p, And) else And)
        return kind(tuple(nnf(x, negated) for x in p.parts))
    return Simple("opaque", None, f"NOT ({p.sql()})") if negated else p


def to_dnf(p: Pred, most: int = 64) -> tuple[frozenset[Simple], ...] | None:
    """Clauses of the disjunctive normal form, absorbed ones dropped; None beyond ``most``."""
    def go(q: Pred) -> list[frozenset[Simple]] | None:
        if isinstance(q, Simple):
            return [frozenset([q])]
        parts = [go(x) for x in q.parts]
        if any(x is None for x in parts):
            return None
        if isinstance(q, Or):
            out = [c for x in parts for c in x]
        else:
            out = [frozenset()]
            for x in parts:
                if len(out) * len(x) > 16 * most:
                    return None
                out = [a | b for a in out for b in x]
        return list(dict.fromkeys(out))

    found = go(nnf(p))
    if found is None:
        return None
    kept = tuple(c for c in found if not any(d < c for d in found))
    return kept if len(kept) <= most else None


def keys_of(p: Pred) -> set[str]:
    if isinstance(p, Simple):
        return {p.key} if p.key else set()
    parts = [p.part] if isinstance(p, Not) else p.parts
    return set().union(*map(keys_of, parts))

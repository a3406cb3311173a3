"""Raw filters: tests on undecoded bytes that may pass a record wrongly but never drop one wrongly.

Each filter has three equal forms: a Catalyst expression that stays in generated
code, an Arrow kernel for batches, and a function of bytes for buffers.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Where a JSON value ends. A quote is no delimiter: an escaped one may stand inside the value.
DELIMITERS = b",}"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _text(b: bytes) -> str | None:
    try:
        return b.decode()
    except UnicodeDecodeError:
        return None


def _quoted(b: bytes) -> str:
    """A literal inside a Java or RE2 pattern."""
    return re.sub(r"([^\w\s\"'<>=&#@~`;:,!%/\x80-\U0010ffff-])", r"\\\1", b.decode())


@dataclass(frozen=True)
class RawFilter:
    """``token`` says from which predicate value the needle came; it takes no part in equality."""
    needle: bytes
    token: bytes = field(default=b"", compare=False)
    fold: bool = False

    kind = "substring"

    def column(self, raw: Column) -> Column:
        text = _text(self.needle)
        if text is None:  # a window that splits a code point is searched as bytes
            return F.contains(raw.cast("binary"), F.lit(self.needle))
        if self.fold:  # both cases of ASCII letters; translate stays compiled
            return F.contains(F.translate(raw, _UPPER, _LOWER), F.lit(text.translate(str.maketrans(_UPPER, _LOWER))))
        return F.contains(raw, F.lit(text))

    def arrow(self, raw: pa.Array) -> pa.Array:
        if _text(self.needle) is None:
            return pc.match_substring(raw.cast(pa.large_binary()), self.needle)
        if self.fold:
            return pc.match_substring(pc.ascii_lower(raw), self.needle.lower().decode())
        return pc.match_substring(raw, self.needle.decode())

    def bytes(self, raw: bytes) -> bool:
        return self.needle.lower() in raw.lower() if self.fold else self.needle in raw

    def label(self) -> str:
        return self.needle.decode(errors="backslashreplace")


@dataclass(frozen=True)
class KeyValue(RawFilter):
    """The key's bytes, then the needle before a delimiter. ``anchored`` (an extension): the whole value, right after the colon."""
    key: bytes = b""
    delimiters: bytes = DELIMITERS
    quoted: bool = True
    anchored: bool = False

    kind = "keyvalue"

    def _key(self) -> bytes:
        return b'"' + self.key + b'"' if self.quoted or self.anchored else self.key

    def pattern(self) -> str:
        key, value = _quoted(self._key()), _quoted(self.needle)
        if self.anchored:
            return rf"{key}\s*:\s*{value}\s*[,}}\]]"
        return f"{key}[^{re.escape(self.delimiters.decode())}]*{value}"

    def column(self, raw: Column) -> Column:
        return raw.rlike(self.pattern())

    def arrow(self, raw: pa.Array) -> pa.Array:
        return pc.match_substring_regex(raw, self.pattern())

    def bytes(self, raw: bytes) -> bool:
        if self.anchored:
            return re.search(re.escape(self._key()) + rb"\s*:\s*" + re.escape(self.needle) + rb"\s*[,}\]]", raw) is not None
        return re.search(re.escape(self._key()) + b"[^" + re.escape(self.delimiters) + b"]*" + re.escape(self.needle), raw) is not None

    def label(self) -> str:
        return f"{self.key.decode()}:{self.needle.decode(errors='backslashreplace')}"


@dataclass(frozen=True)
class Options:
    """Choices of the planner. Cap 32, depth, 100 MB and 20 % are the method's defaults; the rest is ours.

    mode: "auto" searches whole buffers where files can be read at any place and compiles the
    cascade into Spark's text scan elsewhere; "buffer" and "global" name one of the two.
    """
    mode: str = "auto"
    n_sample: int = 1000
    strategy: str = "stratified"
    depth: int | None = -1  # -1: max(number of clauses, 4); None: no bound
    cap: int | None = 32
    kv: bool = True
    anchored: bool = False
    fold: bool = False
    numeric_may_vary: bool = True
    overlap: str | None = "adjacent"
    joint: str = "bitmap"
    resample: bool = True
    block_bytes: int = 100 << 20
    drift: float = 0.2
    alpha: float = 0.3
    seed: int = 42
    costs: str = "measured"
    by: str = "throughput"
    file_groups: int = 4
    parser: str = "full"
    longest_line: int = 1 << 20
    clause_cap: int = 64


def candidates(simple, fmt: str, options: Options = Options()) -> list[RawFilter]:
    """The filters of a simple predicate; each must pass wherever the predicate holds. Empty: it cannot be searched."""
    from . import tokens as T

    path = simple.key.split(".") if simple.key and fmt == "json" else []
    encode = T.escaped if fmt == "json" else str.encode
    if simple.op in ("eq", "bool"):
        if isinstance(simple.value, float):
            text = None if options.numeric_may_vary else repr(simple.value).encode()
        elif fmt == "json":
            text = T.literal(simple.value)
        else:  # binary encodings hold numbers in other forms
            text = simple.value.encode() if isinstance(simple.value, str) else None
        if text is None:
            return []
        values = [text]
    elif simple.op in ("contains", "starts", "ends"):
        values = [encode(simple.value)]
    elif simple.op == "like":
        values = [encode(p) for p in T.like_pieces(simple.value)]
    elif simple.op == "has_key":
        values = []
    else:
        return []
    if fmt == "csv":
        values = [v for v in values if b'"' not in v]
    if fmt == "xml":
        values = [v for v in values if not set(v) & set(b"<>&'\"")]
    parts = [T.escaped(p) for p in path] + values
    found = [RawFilter(n, t, options.fold) for t in parts for n in T.needles(t)]
    if options.kv and fmt == "json" and path and simple.op in ("eq", "bool"):
        seen = T.before_delimiter(values[0], DELIMITERS)
        leaf = T.escaped(path[-1])
        if options.anchored and seen == values[0] and not isinstance(simple.value, str):
            found.append(KeyValue(values[0], values[0], key=leaf, anchored=True))
        elif len(seen) >= 4:
            # a pattern is text: windows that split a code point stay with the substring search
            found += [KeyValue(w, values[0], key=leaf) for w in T.windows(seen, 4) if _text(w) is not None]
        elif seen and len(values[0]) == len(seen) and _text(seen) is not None:
            found.append(KeyValue(seen, values[0], key=leaf))
    return list(dict.fromkeys(f for f in found if f.needle))


def clause_filters(dnf, fmt: str, options: Options = Options()) -> dict[RawFilter, frozenset[int]]:
    """Each filter with the clauses it belongs to; a clause's set is the union over its predicates."""
    where: dict[RawFilter, set[int]] = {}
    for c, clause in enumerate(dnf):
        for simple in clause:
            for f in candidates(simple, fmt, options):
                where.setdefault(f, set()).add(c)
    return {f: frozenset(c) for f, c in where.items()}


def cap(filters: dict[RawFilter, frozenset[int]], most: int | None, seed: int) -> dict[RawFilter, frozenset[int]]:
    """At most ``most`` filters: one at random from each token in turn."""
    import random

    if most is None or len(filters) <= most:
        return filters
    rng = random.Random(seed)
    pools: dict[tuple, list[RawFilter]] = {}
    for f, c in filters.items():
        pools.setdefault((f.token, tuple(sorted(c))), []).append(f)
    for pool in pools.values():
        rng.shuffle(pool)
    kept: list[RawFilter] = []
    while len(kept) < most:
        for pool in [p for p in pools.values() if p]:
            if len(kept) < most:
                kept.append(pool.pop())
    return {f: filters[f] for f in filters if f in set(kept)}

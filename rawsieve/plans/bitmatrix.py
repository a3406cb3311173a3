"""Which sampled records each filter passes: one whole number per filter, a bit per record."""

from __future__ import annotations

import math
from bisect import bisect_right
from dataclasses import dataclass


@dataclass(frozen=True)
class BitMatrix:
    rows: dict
    records: int

    @property
    def full(self) -> int:
        return (1 << self.records) - 1

    def pr(self, f) -> float:
        return self.rows[f].bit_count() / max(1, self.records)

    def pr_not(self, f) -> float:
        return (self.full & ~self.rows[f]).bit_count() / max(1, self.records)

    def pr_all(self, *filters) -> float:
        mask = self.full
        for f in filters:
            mask &= self.rows[f]
        return mask.bit_count() / max(1, self.records)

    def pr_independent(self, *filters) -> float:
        return math.prod(self.pr(f) for f in filters)

    def lift(self, a, b) -> float:
        product = self.pr(a) * self.pr(b)
        return self.pr_all(a, b) / product if product else 0.0


class Joined:
    """A sample as one buffer: a needle is searched for once, not once a record."""

    def __init__(self, records: list[bytes]):
        self.records, self.buffer, self.starts, at = records, b"\n".join(records), [], 0
        for r in records:
            self.starts.append(at)
            at += len(r) + 1
        self.starts.append(at)
        self._low, self._known = None, {}

    @property
    def low(self) -> bytes:
        if self._low is None:
            self._low = self.buffer.lower()
        return self._low

    def holding(self, needle: bytes, fold: bool = False) -> list[int]:
        """Records that hold ``needle``, in order."""
        if (needle, fold) in self._known:
            return self._known[needle, fold]
        find, starts, out = (self.low if fold else self.buffer).find, self.starts, []
        needle_ = needle.lower() if fold else needle
        at = find(needle_) if b"\n" not in needle else -1
        while at >= 0:
            i = bisect_right(starts, at) - 1
            if i == len(self.records):
                break  # an empty needle behind the last record
            out.append(i)
            at = find(needle_, starts[i + 1])
        self._known[needle, fold] = out
        return out


def fill(records: list[bytes] | Joined, filters) -> BitMatrix:
    """Evaluate every filter on every record: needles over the joined sample, patterns only where their parts are."""
    joined = records if isinstance(records, Joined) else Joined(records)
    n, rows = len(joined.records), {}
    for f in filters:
        if f.kind == "keyvalue":
            both = set(joined.holding(f.needle)).intersection(joined.holding(f.key))
            hits = [i for i in both if f.bytes(joined.records[i])]
        else:
            hits = joined.holding(f.needle, f.fold)
        bits = bytearray(n // 8 + 1)
        for i in hits:
            bits[i >> 3] |= 1 << (i & 7)
        rows[f] = int.from_bytes(bits, "little")
    return BitMatrix(rows, n)

"""NumPy kernels over Arrow string buffers, shared by the text operators."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U64 = np.uint64


#: Called by kernels that need memory, to free what other operators hold in a reused Python worker.
HELD: list = []


def release() -> None:
    for free in HELD:
        free()


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (multiply and xor-shift)."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(31)
    x *= U64(0x7FB5D329728EA185)
    x ^= x >> U64(27)
    x *= U64(0x81DADEF4BC2DD44D)
    x ^= x >> U64(33)
    return x


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; nulls count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offs = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    data = column.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offs[0]:offs[-1]], offs - offs[0]


def pieces(batch: pa.RecordBatch, column: str, most: int):
    """Row slices of ``batch`` with about ``most`` bytes of ``column`` each, one row at least."""
    _, offs = buffers(batch.column(column))
    at, n = 0, batch.num_rows
    while at < n:
        to = max(at + 1, int(np.searchsorted(offs, offs[at] + most, "right")) - 1)
        to = min(to, n)
        yield batch.slice(at, to - at)
        at = to


_ROW = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.int64).astype(U64)
_BASE = 0x9E3779B97F4A7C15
_INV = pow(_BASE, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.ones(max(1, n), U64)
    have, b = 1, base & (2**64 - 1)
    step = b
    while have < n:
        take = min(have, n - have)
        out[have:have + take] = out[:take] * U64(step)
        have += take
        step = (step * step) & (2**64 - 1)
    return out


IS_SPACE = np.zeros(256, bool)
IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


class Words:
    """Words of a batch of texts: byte spans, owning rows and 64-bit hashes."""

    def __init__(self, raw: np.ndarray, offs: np.ndarray, lower: bool = True):
        n = len(raw)
        data = LOWER[raw] if lower else raw
        space = np.ones(n + 2, bool)
        space[1:n + 1] = IS_SPACE[raw]
        begin = ~space[1:n + 1] & space[:n]
        end = ~space[1:n + 1] & space[2:]
        cut = offs[1:-1]
        cut = cut[(cut > 0) & (cut < n)]
        begin[cut] = ~space[cut + 1]
        end[cut - 1] |= ~space[cut]
        self.start = np.flatnonzero(begin)
        self.end = np.flatnonzero(end) + 1
        self.row = np.searchsorted(offs, self.start, "right") - 1
        self.first = np.searchsorted(self.start, offs)  # word index at which each row begins; len rows + 1
        if n:
            pw, inv = _powers(_BASE, n), None
            total = np.empty(n + 1, U64)
            total[0] = 0
            np.cumsum(_ROW[data] * pw, out=total[1:])
            inv = _powers(_INV, n)
            h = (total[self.end] - total[self.start]) * inv[self.start]
            self.hash = mix(h + (self.end - self.start).astype(U64) * U64(0xD6E8FEB86659FD93))
        else:
            self.hash = np.zeros(0, U64)

    def grams(self, k: int, short_whole: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """(row, hash) of every k-word window; with ``short_whole``, a shorter row gives its whole sequence as one."""
        w = len(self.hash)
        rows, out = np.zeros(0, np.int64), np.zeros(0, U64)
        if w >= k:
            at = np.arange(w - k + 1)
            ok = self.row[at] == self.row[at + k - 1]
            at = at[ok]
            h = np.zeros(len(at), U64)
            for j in range(k):
                h = h * U64(_BASE) + self.hash[at + j]
            rows, out = self.row[at], mix(h + U64(k))
        if short_whole:
            n = np.diff(self.first)
            extra_rows = np.flatnonzero((n > 0) & (n < k))
            extra = np.zeros(len(extra_rows), U64)
            for j in range(k - 1):
                has = n[extra_rows] > j
                extra[has] = extra[has] * U64(_BASE) + self.hash[self.first[extra_rows[has]] + j]
            extra = mix(extra + n[extra_rows].astype(U64))
            rows, out = np.concatenate([rows, extra_rows]), np.concatenate([out, extra])
        return rows, out


def byte_grams(raw: np.ndarray, k: int) -> np.ndarray:
    """64-bit hashes of all k-byte strings, by doubling; len(raw) - k + 1 of them."""
    n = len(raw)
    if n < k:
        return np.zeros(0, U64)
    level, width, base = _ROW[raw], 1, _BASE | 1
    out, have = None, 0
    left, b = k, base
    while True:
        if left & 1:
            if out is None:
                out, have = level.copy(), width
            else:
                m = n - have - width + 1
                out = out[:m] * U64(b) + level[have:have + m]
                have += width
        left >>= 1
        if not left:
            break
        m = len(level) - width
        level = level[:m] * U64(b) + level[width:width + m]
        b = (b * b) & (2**64 - 1)
        width *= 2
    return mix(out[:n - k + 1])


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum over every window of w values."""
    if len(x) < w:
        return x[:0]
    out, have = x, 1
    while have * 2 <= w:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    if have < w:
        shift = w - have
        out = np.minimum(out[:-shift], out[shift:])
    return out[:len(x) - w + 1]


def merged(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs covered by half-open intervals; touching intervals join."""
    if len(starts) == 0:
        return starts, ends
    by = np.argsort(starts, kind="stable")
    s, e = starts[by], np.maximum.accumulate(ends[by])
    new = np.ones(len(s), bool)
    new[1:] = s[1:] > e[:-1]
    first = np.flatnonzero(new)
    return s[first], e[np.append(first[1:] - 1, len(s) - 1)]

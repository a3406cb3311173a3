"""First holders of hashed items, met in packed blocks.

An item is (document, place, width, 64-bit hash). All documents that hold a hash
meet its first holder, the least document and its first place, never one another.
Items do not travel as rows: each map task sorts what it holds by hash and sends
every bucket one row of byte planes, so an item costs about ten bytes of shuffle,
once. A hash with too many items in a block of a task sends its bucket only its least
and greatest document; its items go, as they are, to the bucket of the block and are
joined to the holder afterwards by a plain join, which adaptive execution can split.
Too many is what would bring a bucket over ``BUCKET_ITEMS`` if every block held as many,
but never under ``HOT``.

Defined results: hashes held by one document alone give nothing; an empty table
gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise
from .kernels import U64

HOT = 4
BLOCK_ITEMS = 200_000
BUCKET_ITEMS = 1_000_000
BATCH_ROWS = 100_000
PLAIN, HEAD, CROWD = 0, 1, 2
PACKED = "bucket int, kind int, n int, first long, h binary, doc binary, at binary, width binary"
FIELDS = [f.split()[0] for f in PACKED.split(", ")]
MET = "kind int, doc_id long, at int, width int, h long, other_id long, y int"

Items = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]  #: doc int64, place int32, width int32, hash uint64


def planes(x: np.ndarray) -> bytes:
    """The bytes of whole numbers by significance, so that high bytes, mostly equal, lie together."""
    return x.view(np.uint8).reshape(len(x), x.dtype.itemsize).T.tobytes()


def unplanes(b: bytes, dtype) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(b, np.uint8).reshape(np.dtype(dtype).itemsize, -1).T).view(dtype).reshape(-1)


def _row(bucket: int, kind: int, doc, at, width, h) -> tuple:
    first = int(doc.min())
    steps = np.diff(h, prepend=U64(0))
    return bucket, kind, len(h), first, planes(steps), planes((doc - first).astype(U64)), planes(at.astype(np.uint32)), planes(width.astype(np.uint32))


def pack(items: Items, buckets: int, most: int) -> pa.RecordBatch:
    """One block of items as rows for the buckets; a bucket is a range of hashes."""
    doc, at, width, h = items
    order = np.lexsort((at, doc, h))
    doc, at, width, h = doc[order], at[order], width[order], h[order]
    n = len(h)
    begin = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if n else np.zeros(0, np.int64)
    size = np.diff(np.append(begin, n))
    crowded = np.repeat(size > most, size)
    kinds = [(PLAIN, np.flatnonzero(~crowded)), (HEAD, np.sort(np.concatenate([begin[size > most], (begin + size - 1)[size > most]])))]
    rows = []
    for kind, at_ in kinds:
        to = (h[at_] >> U64(32)) * U64(buckets) >> U64(32)
        cuts = np.flatnonzero(np.concatenate([[True], to[1:] != to[:-1]])) if len(to) else []
        for i, j in zip(cuts, np.append(cuts[1:], len(to)), strict=True) if len(to) else ():
            part = at_[i:j]
            rows.append(_row(int(to[i]), kind, doc[part], at[part], width[part], h[part]))
    crowd = np.flatnonzero(crowded)
    if len(crowd):
        rows.append(_row(int(h[crowd[0]] % U64(buckets)), CROWD, doc[crowd], at[crowd], width[crowd], h[crowd]))
    kinds_ = (pa.int32(), pa.int32(), pa.int32(), pa.int64(), *[pa.binary()] * 4)
    cols = list(zip(*rows, strict=True)) if rows else [()] * 8
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds_, strict=True)], FIELDS)


def hot(buckets: int) -> int:
    """Items of one hash that a block may send. Blocks are about buckets * BUCKET_ITEMS / BLOCK_ITEMS."""
    return max(HOT, BLOCK_ITEMS // max(1, buckets))


def packer(blocks: Callable[[Iterator[pa.RecordBatch]], Iterator[Items]], buckets: int, most: int | None = None):
    """A function for ``mapInArrow`` that gathers items up to a block and packs it."""
    most = hot(buckets) if most is None else most

    def run(batches):
        held, n = [], 0
        for items in blocks(batches):
            held.append(items)
            n += len(items[0])
            if n >= BLOCK_ITEMS:
                yield pack(tuple(np.concatenate(c) for c in zip(*held, strict=True)), buckets, most)
                held, n = [], 0
        if n:
            yield pack(tuple(np.concatenate(c) for c in zip(*held, strict=True)), buckets, most)

    return run


def meet(items: Items, head: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Plain items with their first holders, and the first holders of crowded hashes, of one bucket."""
    doc, at, width, h = items
    order = np.argsort(h, kind="stable")
    hs = h[order]
    same = np.zeros(len(hs) + 1, bool)
    same[1:-1] = hs[1:] == hs[:-1]
    order = order[same[1:] | same[:-1]]  # hashes met once end here
    if not len(order):
        return
    doc, at, width, h, head = doc[order], at[order], width[order], h[order], head[order]
    order = np.lexsort((at, doc, h))
    doc, at, width, h, head = doc[order], at[order], width[order], h[order], head[order]
    begin = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
    size = np.diff(np.append(begin, len(h)))
    shared = doc[begin] != doc[begin + size - 1]
    crowded = np.logical_or.reduceat(head, begin) & shared
    first = np.repeat(begin, size)
    plain = np.flatnonzero(np.repeat(shared, size) & ~head)
    heads = begin[crowded]
    i, o = np.concatenate([plain, heads]), np.concatenate([first[plain], heads])
    kind = np.repeat([PLAIN, HEAD], [len(plain), len(heads)]).astype(np.int32)
    for n in range(0, len(i), BATCH_ROWS):
        x, y = i[n:n + BATCH_ROWS], o[n:n + BATCH_ROWS]
        yield pa.RecordBatch.from_arrays(list(map(pa.array, (kind[n:n + BATCH_ROWS], doc[x], at[x], width[x], h[x].view(np.int64), doc[y], at[y]))), NAMES)


NAMES = [f.split()[0] for f in MET.split(", ")]


def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of whole buckets, in order of bucket, to MET rows."""
    held, heads, now = [], [], None

    def solve():
        if held:
            items, head = tuple(np.concatenate(c) for c in zip(*held, strict=True)), np.concatenate(heads)
            held.clear()
            heads.clear()
            yield from meet(items, head)

    for batch in batches:
        for bucket, kind, n, first, h, doc, at, width in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            items = (unplanes(doc, U64).astype(np.int64) + first, unplanes(at, np.uint32).astype(np.int32), unplanes(width, np.uint32).astype(np.int32), np.cumsum(unplanes(h, U64), dtype=U64))
            if kind == CROWD:
                none = pa.nulls(n, pa.int64()), pa.nulls(n, pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, CROWD, np.int32)), *map(pa.array, items[:3]), pa.array(items[3].view(np.int64)), *none], NAMES)
                continue
            if bucket != now:
                yield from solve()
                now = bucket
            held.append(items)
            heads.append(np.full(n, kind == HEAD))
    yield from solve()


def first_holders(packed: DataFrame, buckets: int, label: str) -> tuple[DataFrame, DataFrame]:
    """(doc_id, at, width, h, other_id, y) of every item whose hash two documents hold, its first holder's own items too; and the table behind it."""
    dealt = packed.repartition(buckets, "bucket").sortWithinPartitions("bucket")
    met = materialise(dealt.mapInArrow(_unpacked, MET), label)
    names = ["doc_id", "at", "width", "h", "other_id", "y"]
    # both sides read from files, so the join has plain exchanges: a hot hash can be split
    holder = met.where(F.col("kind") == HEAD).select(F.col("h").alias("_h"), F.col("other_id").alias("_o"), F.col("y").alias("_y"))
    crowd = met.where(F.col("kind") == CROWD).join(holder, F.col("h") == F.col("_h")).select("doc_id", "at", "width", "h", F.col("_o").alias("other_id"), F.col("_y").alias("y"))
    return met.where(F.col("kind") == PLAIN).select(*names).union(crowd), met

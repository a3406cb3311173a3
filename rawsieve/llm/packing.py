"""Packing token sequences: first-fit decreasing over a tournament tree of free space.

Documents are cut every ``capacity`` ids; pieces are dealt at random into groups
of bounded size and packed group by group. In a group the tree's leaves hold the
free space of the bins and every inner node the larger of its two children, so
the first bin that fits is one walk down from the root.

Defined results: a null or empty text is the end id alone; repeated rows are
packed as often as given; a text of any length is cut into pieces that may lie
in different groups; an empty table gives no rows.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .common import materialise
from .token_counts import PART, encoder

CAPACITY, END_ID, GROUP_PIECES = 2048, 1, 4096


def first_fit_decreasing(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each item. Larger items first, equal ones in the order given."""
    n = len(sizes)
    width = 1 << max(0, math.ceil(math.log2(max(1, n))))
    tree = [capacity] * (2 * width)
    bins, offsets = np.zeros(n, np.int64), np.zeros(n, np.int64)
    sized = sizes.tolist()
    for i in np.argsort(-sizes, kind="stable").tolist():
        need, node = sized[i], 1
        while node < width:
            node *= 2
            if tree[node] < need:
                node += 1
        bins[i], offsets[i] = node - width, capacity - tree[node]
        tree[node] -= need
        node //= 2
        while node:
            a, b = tree[2 * node], tree[2 * node + 1]
            most = a if a > b else b
            if tree[node] == most:
                break
            tree[node] = most
            node //= 2
    return bins, offsets


def cut(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY) -> DataFrame:
    """Pieces of each tokenised document: doc_id, start, length, ids_crc32, doc_tokens."""
    def run(batches):
        tokens = encoder(tokenizer, False)
        end = np.array([END_ID], "<u4").tobytes()
        for batch in batches:
            for part in kernels.pieces(batch, "text", PART):
                cols = [[] for _ in range(5)]
                for key, ids in zip(part.column("doc_id").to_pylist(), tokens.ids(part.column("text").to_pylist()), strict=True):
                    ids += end
                    n = len(ids) // 4
                    for start in range(0, n, capacity):
                        piece = ids[4 * start:4 * (start + capacity)]
                        for c, v in zip(cols, (key, start, len(piece) // 4, zlib.crc32(piece), n), strict=True):
                            c.append(v)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInArrow(run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long")


def pack(pieces: DataFrame, capacity: int = CAPACITY, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """Adds sequence_id and offset to pieces of at most ``capacity``. ``pieces`` must be cheap to read twice."""
    groups = max(1, -(-pieces.count() // group_pieces))
    # the deal is a hash of whole rows: the same on a retried task, and free of order and of hot keys
    dealt = pieces.withColumn("_group", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32", F.lit(5)), F.lit(groups)).cast("long"))

    def fill(rows: pa.Table) -> pa.Table:
        rows = rows.combine_chunks()
        order = pa.compute.sort_indices(rows, [("doc_id", "ascending"), ("start", "ascending"), ("ids_crc32", "ascending")])
        rows = rows.take(order)
        bins, offsets = first_fit_decreasing(rows["length"].to_numpy(), capacity)
        rows = rows.append_column("sequence_id", pa.array(rows["_group"].to_numpy() * (1 << 24) + bins))
        return rows.append_column("offset", pa.array(offsets)).drop_columns(["_group"])

    cols = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "_group"]
    return dealt.select(*names).groupBy("_group").applyInArrow(fill, cols)


def packed(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """Tokenise once into the shared folder, then pack."""
    return pack(materialise(cut(docs, tokenizer, capacity), "pieces"), capacity, group_pieces)

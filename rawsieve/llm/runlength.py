"""Long exact repeats by a run-length compressed Burrows-Wheeler index.

Every ``LENGTH``-byte string that also starts elsewhere is found, and the bytes
it covers are removed. Three steps, each exact:

1. Anchors. Each string has one anchor, the ``GRAM``-byte piece of least hash in
   it, so equal strings have equal anchors. Strings of one anchor lie next to
   each other and form a stretch. An anchor met once ends here; stretches that
   are equal wherever their anchor occurs go to the index as they are, neighbours joined.
2. Cores. Other stretches are cut so that the strings of a piece share a core.
   Pieces are counted by the 128-bit key of core and content, first within each
   task, so a passage in a third of all documents is a few rows. A core with over
   ``CORE_PIECES`` surroundings is cut again, into cores that are longer by some
   of the surrounding bytes and so have fewer of them, down to whole strings.
3. Index. Each content is brought once, with its weight, into a block with
   the others of its core. A block's suffix order is run-length
   encoded (equal texts only lengthen runs), suffix positions are kept at run ends only, and the statistics of a
   text (the longest match of each of its suffixes elsewhere) follow the
   last-to-first mapping: inside a run a match grows by one, at a run's edge it
   is measured anew against the kept position. Matches of ``LENGTH`` are marked, and
   marks of a content hold wherever it lies.

Anchors and cores only say which texts must meet in a block; the index decides.

Defined results: a null or empty text is no bytes; texts shorter than ``LENGTH``
keep all; repeated rows are repeats of one another; an empty table gives no
rows; long texts are read in overlapping segments.
"""

from __future__ import annotations

import hashlib
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .common import forget, materialise
from .kernels import U64

LENGTH, GRAM = 400, 100
WIDES = (40, 8, 1)
CORE_PIECES, BLOCK, TEXT_BYTES = 4096, 1 << 20, 1 << 13
SEGMENT = 1 << 21
_B2, _I2 = 0xD1342543DE82EF95, pow(0xD1342543DE82EF95, -1, 1 << 64)


class SpanHash:
    """64-bit hashes of any spans of a byte buffer, from running sums."""

    def __init__(self, raw: np.ndarray):
        n = len(raw)
        self.total = np.zeros(n + 1, U64)
        np.cumsum(kernels._ROW[raw] * kernels._powers(_B2, n), out=self.total[1:])
        self.inverse = kernels._powers(_I2, n + 1)

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.total[end] - self.total[start]) * self.inverse[start]


def stretches(raw: np.ndarray, offs: np.ndarray, length: int = LENGTH, gram: int = GRAM):
    """(row, anchor hash, content hash, first, size) of each run of ``length``-byte strings with one anchor; first is in the row."""
    out = []
    for base in range(0, max(0, len(raw) - length + 1), SEGMENT):
        part = raw[base:base + SEGMENT + length - 1]
        g = kernels.byte_grams(part, gram)
        low = U64((1 << 23) - 1)
        x = (g & ~low) | np.arange(len(g), dtype=U64)
        at = (kernels.sliding_min(x, length - gram + 1) & low).astype(np.int64)  # leftmost least gram of each string
        start = np.arange(len(at))
        row = np.searchsorted(offs, base + start, "right") - 1
        ok = base + start + length <= offs[row + 1]
        start, at, row = start[ok], at[ok], row[ok]
        if not len(start):
            continue
        new = np.ones(len(start), bool)
        new[1:] = (at[1:] != at[:-1]) | (row[1:] != row[:-1]) | (start[1:] != start[:-1] + 1)
        a = np.flatnonzero(new)
        b = np.append(a[1:] - 1, len(start) - 1)
        first, end = start[a], start[b] + length
        content = kernels.mix(SpanHash(part)(first, end) + (at[a] - first).astype(U64) * U64(0x9E3779B97F4A7C15) + (end - first).astype(U64))
        out.append((row[a], g[at[a]], content, base + first - offs[row[a]], end - first, at[a] + base - offs[row[a]]))
    if not out:
        return [np.zeros(0, np.int64)] * 6
    return [np.concatenate(c) for c in zip(*out, strict=True)]


class RunLengthIndex:
    """Run-compressed Burrows-Wheeler transform of byte strings, with suffix positions kept at run ends.

    A text may stand for several equal ones: its ``weight``. Equal texts lie side by side in
    the transform and only lengthen its runs, so they are held as one.
    """

    def __init__(self, texts: list[np.ndarray], weights: np.ndarray | None = None):
        n = len(texts)
        self.weights = np.ones(n, np.int64) if weights is None else np.asarray(weights, np.int64)
        sizes = np.array([len(t) for t in texts], np.int64)
        self.close = np.cumsum(sizes + 1) - 1  # place of each text's closing mark; marks are all different
        symbols = np.full(int(sizes.sum()) + n, 0, np.int64)
        body = np.ones(len(symbols), bool)
        body[self.close] = False
        symbols[body] = np.concatenate(texts).astype(np.int64) + n if n else []
        symbols[self.close] = np.arange(n)
        order = suffix_order(symbols, int(sizes.max()) + 1 if n else 1)
        last = symbols[order - 1]
        head = np.ones(len(last), bool)
        head[1:] = last[1:] != last[:-1]
        self.heads = np.flatnonzero(head)
        ends = np.append(self.heads[1:] - 1, len(last) - 1)
        self.char = last[self.heads]
        self.first_at, self.last_at = order[self.heads], order[ends]  # the only suffix positions kept
        lengths = ends - self.heads + 1
        by = np.lexsort((np.arange(len(self.char)), self.char))
        c = self.char[by]
        before = np.cumsum(lengths[by]) - lengths[by]
        self.target = np.empty(len(by), np.int64)  # row to which a run's head maps
        self.target[by] = before
        same = c[1:] == c[:-1]
        self.previous, self.next = np.full(len(by), -1), np.full(len(by), -1)
        self.previous[by[1:][same]] = by[:-1][same]
        self.next[by[:-1][same]] = by[1:][same]
        self.lengths, self.symbols, self.rows = lengths, symbols, len(order)
        self.start_row = np.empty(n, np.int64)  # rows of the closing marks are 0 .. n-1: they sort first
        self.start_row[:] = np.arange(n)
        spread = kernels.mix(symbols.astype(U64) + U64(1))
        self.total = np.zeros(len(symbols) + 1, U64)
        np.cumsum(spread * kernels._powers(_B2, len(symbols)), out=self.total[1:])
        self.inverse = kernels._powers(_I2, len(symbols) + 1)

    @property
    def runs(self) -> int:
        return len(self.heads)

    def common(self, a: np.ndarray, b: np.ndarray, most: int) -> np.ndarray:
        """Length of the longest common prefix of suffixes a and b, at most ``most``."""
        lo, n = np.zeros(len(a), np.int64), len(self.symbols)
        hi = np.minimum(most, n - np.maximum(a, b))
        while (lo < hi).any():
            mid = (lo + hi + 1) >> 1
            eq = (self.total[a + mid] - self.total[a]) * self.inverse[a] == (self.total[b + mid] - self.total[b]) * self.inverse[b]
            lo, hi = np.where(eq, mid, lo), np.where(eq, hi, mid - 1)
        return lo

    def statistics(self, which: np.ndarray, most: int):
        """Yields, from the last byte of the texts ``which`` backwards, (texts still running, offset, longest match elsewhere)."""
        which = np.asarray(which, np.int64)
        at = self.close[which].copy()
        begin = np.where(which > 0, self.close[which - 1] + 1, 0)
        row = self.start_row[which].copy()
        up, down = np.zeros(len(which), np.int64), np.zeros(len(which), np.int64)
        live = np.flatnonzero(at > begin)
        while len(live):
            r = row[live]
            run = np.searchsorted(self.heads, r, "right") - 1
            inside = r - self.heads[run]
            here = at[live] - 1
            u, d = up[live] + 1, down[live] + 1
            edge = np.flatnonzero(inside == 0)
            if len(edge):
                near = self.previous[run[edge]]
                u[edge] = 0
                has = edge[near >= 0]
                u[has] = self.common(here[has], self.last_at[near[near >= 0]] - 1, most)
            edge = np.flatnonzero(inside == self.lengths[run] - 1)
            if len(edge):
                near = self.next[run[edge]]
                d[edge] = 0
                has = edge[near >= 0]
                d[has] = self.common(here[has], self.first_at[near[near >= 0]] - 1, most)
            up[live], down[live], at[live] = u, d, here
            row[live] = self.target[run] + inside
            yield live, here - begin[live], np.maximum(u, d)
            live = live[here > begin[live]]


def suffix_order(symbols: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes in order, by doubling; they must differ within ``depth`` symbols.

    Only suffixes that are not yet alone in their rank are sorted again.
    """
    n = len(symbols)
    if not n:
        return np.zeros(0, np.int64)
    bits = max(1, int(symbols.max()).bit_length() + 1)
    width = min(n, max(1, 62 // bits))  # so many symbols fit into the first key
    key = np.zeros(n, U64)
    for j in range(width):
        key <<= U64(bits)
        key[:n - j] |= (symbols[j:] + 1).astype(U64)
    order = np.argsort(key)
    rank = np.empty(n, np.int64)
    new = np.ones(n, bool)
    new[1:] = key[order][1:] != key[order][:-1]
    first = np.maximum.accumulate(np.where(new, np.arange(n), 0))  # a rank is the first place of its group
    rank[order] = first
    while width < depth:
        alone = new & np.append(new[1:], True)
        at = np.flatnonzero(~alone)  # places in the order that are still open
        if not len(at):
            break
        suffix = order[at]
        second = np.zeros(len(at), np.int64)
        inside = suffix + width < n
        second[inside] = rank[suffix[inside] + width] + 1
        k = (first[at].astype(U64) << U64(32)) | second.astype(U64)
        by = np.argsort(k)
        order[at] = suffix[by]
        k = k[by]
        fresh = np.ones(len(at), bool)
        fresh[1:] = k[1:] != k[:-1]
        new[at] = fresh
        first[at] = at[np.maximum.accumulate(np.where(fresh, np.arange(len(at)), 0))]
        rank[order[at]] = first[at]
        width *= 2
    return order


def repeated(texts: list[np.ndarray], which: np.ndarray, length: int = LENGTH, weights: np.ndarray | None = None) -> list[list[tuple[int, int]]]:
    """For each of the texts ``which``, the runs (first, last) of starts of its ``length``-byte strings that also start elsewhere."""
    found: list[list[tuple[int, int]]] = [[] for _ in which]
    if not len(which):
        return found
    which = np.asarray(which, np.int64)
    index = RunLengthIndex(texts, weights)
    sizes = np.array([len(texts[i]) for i in which])
    # the next row of a text of weight is its own copy, which matches to the end
    heavy = index.weights[which] > 1
    for i in np.flatnonzero(heavy & (sizes >= length)).tolist():
        found[i].append((0, int(sizes[i]) - length))
    alone = np.flatnonzero(~heavy)
    if not len(alone):
        return found
    sizes = sizes[alone]
    base = np.cumsum(sizes) - sizes
    long = np.zeros(int(sizes.sum()) + 1, bool)
    for live, offset, longest in index.statistics(which[alone], length + 64):
        hit = longest >= length
        long[(base[live] + offset)[hit]] = True
    edge = np.flatnonzero(np.diff(np.concatenate([[False], long])))
    row = np.searchsorted(base, edge, "right") - 1
    begin, end = edge[::2], edge[1::2]
    # a string needs ``length`` bytes behind its start, so a run never goes on into the next text
    for i, a, e in zip(row[::2].tolist(), begin.tolist(), end.tolist(), strict=True):
        found[alone[i]].append((a - int(base[i]), e - 1 - int(base[i])))
    return found


_ID = "doc_id long, th long"


def _with_id(docs: DataFrame) -> DataFrame:
    """Rows are known by doc_id and a digest of the text, so that repeated ids do no harm."""
    body = F.coalesce("text", F.lit(""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(body).alias("th"), body.alias("text"))


def _anchors(docs: DataFrame, length: int, gram: int) -> DataFrame:
    """Stretches of each document. Those that a document holds several times (periodic text) are one row of weight
    ``w``; the others are known repeats at once and come as merged spans without an anchor."""
    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", SEGMENT // 2):
                raw, offs = kernels.buffers(part.column("text"))
                row, h, sh, first, size, at = stretches(raw, offs, length, gram)
                order = np.lexsort((first, size, sh, h, row))
                row, h, sh, first, size, at = (c[order] for c in (row, h, sh, first, size, at))
                again = np.zeros(len(row), bool)
                again[1:] = (row[1:] == row[:-1]) & (h[1:] == h[:-1]) & (sh[1:] == sh[:-1]) & (size[1:] == size[:-1])
                one = np.flatnonzero(~again)
                weight = np.diff(np.append(one, len(row)))
                base = offs[row[again]] + row[again] + first[again]  # a gap of one keeps rows apart
                s, e = kernels.merged(base, base + size[again])
                r = np.searchsorted(offs[:-1] + np.arange(len(offs) - 1), s, "right") - 1
                rows = np.concatenate([row[one], r])
                known = np.arange(len(rows)) >= len(one)
                take = pa.array(rows)
                place = np.concatenate([first[one], s - offs[r] - r]).astype(np.int32)
                hashes = [pa.array(np.concatenate([x[one], np.zeros(len(s), U64)]).view(np.int64), mask=known) for x in (h, sh)]
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").take(take), part.column("th").take(take), *hashes, pa.array(place), pa.array(np.concatenate([size[one], e - s]).astype(np.int32)),
                     pa.array(np.concatenate([at[one], np.zeros(len(s), np.int64)]).astype(np.int32)), pa.array(np.concatenate([weight, np.full(len(s), 2)]).astype(np.int32))],
                    ["doc_id", "th", "h", "sh", "first", "size", "at", "w"])

    return docs.mapInArrow(run, f"{_ID}, h long, sh long, first int, size int, at int, w int")


def _repeats(rows: DataFrame, key: str, held: list) -> DataFrame:
    """Rows whose key occurs again, with whether all of its occurrences have one content; ``held`` takes the table of counts.

    The counts are written before they are joined: with plain exchanges on both
    sides, adaptive execution can split a hot key.
    """
    n = rows.where(F.col(key).isNotNull()).groupBy(key).agg(F.sum("w").alias("_n"), F.min("sh").alias("_lo"), F.max("sh").alias("_hi")).where("_n > 1")
    n = materialise(n.select(F.col(key).alias("_k"), (F.col("_lo") == F.col("_hi")).alias("same")), "counts")
    held.append(n)
    # counts grow with the corpus, so they are never broadcast
    return rows.join(n.hint("merge"), F.col(key) == F.col("_k")).drop("_k")


def _by_document(rows: DataFrame, fields: list[str]) -> DataFrame:
    return rows.groupBy("doc_id", "th").agg(F.collect_set(F.struct(*fields)).alias("spans"))


def _cores(docs: DataFrame, length: int, wide: int) -> DataFrame:
    """Cut each document's open stretches into pieces whose strings, ``wide`` at most, share a core."""
    core = length - wide + 1

    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", SEGMENT):
                raw, offs = kernels.buffers(part.column("text"))
                lists = part.column("spans")
                counts = np.diff(np.asarray(lists.offsets))
                s = lists.flatten()
                row = np.repeat(np.arange(part.num_rows), counts)
                first, size, at = (np.asarray(s.field(i)).astype(np.int64) for i in range(3))
                # a string at ``start`` lies ``at - start`` before its anchor; classes of ``wide`` such distances
                strings = size - length + 1
                near, far = at - (first + strings - 1), at - first
                lo, hi = near // wide, far // wide
                n = hi - lo + 1
                i = np.repeat(np.arange(len(n)), n)
                cls = np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n) + lo[i]
                begin = np.maximum(at[i] - cls * wide - (wide - 1), first[i])
                end = np.minimum(at[i] - cls * wide, first[i] + strings[i] - 1) + length
                middle = at[i] - cls * wide
                base = offs[row[i]]
                span = SpanHash(raw)
                key = kernels.mix(span(base + middle, base + middle + core) + cls.astype(U64) * U64(0xD6E8FEB86659FD93) + U64(wide))
                sh = kernels.mix(span(base + begin, base + end) + (middle - begin).astype(U64) * U64(0x9E3779B97F4A7C15) + (end - begin).astype(U64))
                take = pa.array(row[i])
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").take(take), part.column("th").take(take), pa.array(key.view(np.int64)), pa.array(sh.view(np.int64)),
                     pa.array(begin.astype(np.int32)), pa.array((end - begin).astype(np.int32)), pa.array(middle.astype(np.int32))],
                    ["doc_id", "th", "key", "sh", "first", "size", "at"])

    return docs.mapInArrow(run, f"{_ID}, key long, sh long, first int, size int, at int").withColumn("w", F.lit(1))


def _settled(rows: DataFrame) -> DataFrame:
    """Texts of contents that lie in several places and whose key has no other content.

    Of each content the place in the least document is taken; neighbours in it are
    one text: (doc_id, th, first, size) with the contents in it as (key, sh, place, size).
    """
    one = rows.groupBy("key", "sh").agg(F.min(F.struct("doc_id", "th", "first")).alias("a"), F.first("size").alias("size"), F.count("*").alias("n")).where("n > 1")
    held = one.groupBy(F.col("a.doc_id").alias("doc_id"), F.col("a.th").alias("th")).agg(F.sort_array(F.collect_list(F.struct(F.col("a.first").alias("first"), "size", "key", "sh"))).alias("s"))

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                s = batch.column("s")[i].values
                first, size = (np.asarray(s.field(f)).astype(np.int64) for f in (0, 1))
                key_, sh = np.asarray(s.field(2)), np.asarray(s.field(3))
                end = np.maximum.accumulate(first + size)
                new = np.ones(len(first), bool)
                new[1:] = first[1:] > end[:-1]
                # and anew where a text would grow beyond its bound; contents stay whole
                begin = 0
                for j in range(len(first)):
                    if new[j] or first[j] + size[j] - first[begin] > TEXT_BYTES:
                        new[j], begin = True, j
                cut = np.flatnonzero(new)
                to = np.append(cut[1:], len(first))
                sizes = np.array([int((first + size)[x:y].max()) for x, y in zip(cut, to, strict=True)]) - first[cut]
                members = [[{"key": int(key_[j]), "sh": int(sh[j]), "at": int(first[j] - first[x]), "size": int(size[j])} for j in range(x, y)] for x, y in zip(cut.tolist(), to.tolist(), strict=True)]
                ids = [pa.array([batch.column(c)[i].as_py()] * len(cut), pa.int64()) for c in ("doc_id", "th")]
                yield pa.RecordBatch.from_arrays([*ids, pa.array(first[cut].astype(np.int32)), pa.array(sizes.astype(np.int32)), pa.array(members, pa.list_(_MEMBER))], ["doc_id", "th", "first", "size", "members"])

    return held.mapInArrow(run, f"{_ID}, first int, size int, members array<struct<key: long, sh: long, at: int, size: int>>")


_MEMBER = pa.struct([("key", pa.int64()), ("sh", pa.int64()), ("at", pa.int32()), ("size", pa.int32())])
PIECE = f"{_ID}, key long, first int, members array<struct<key: long, sh: long, at: int, size: int>>, piece binary"


def _pieces_of(docs: DataFrame) -> DataFrame:
    """The bytes of the listed spans, a row each. spans: (first, size, key, members)."""
    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", SEGMENT):
                raw, offs = kernels.buffers(part.column("text"))
                lists = part.column("spans")
                counts = np.diff(np.asarray(lists.offsets))
                s = lists.flatten()
                row = np.repeat(np.arange(part.num_rows), counts)
                first, size, key, members = (s.field(i) for i in range(4))
                a = offs[row] + np.asarray(first)
                whole = raw.tobytes()
                cut = [whole[x:y] for x, y in zip(a.tolist(), (a + np.asarray(size)).tolist(), strict=True)]
                take = pa.array(row)
                cols = [part.column("doc_id").take(take), part.column("th").take(take), key, first, members.cast(pa.list_(_MEMBER)), pa.array(cut, pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "th", "key", "first", "members", "piece"])

    return docs.mapInArrow(run, PIECE)


MATCHED = f"{_ID}, first int, size int, key long, sh long"


def _indexed(pieces: DataFrame, length: int) -> DataFrame:
    """Repeats among pieces, block by block of whole keys.

    Strings of a piece are marked as spans of its document, or, where it has members and so
    stands for several equal texts, as spans of their contents (key, sh), which lie in other places too.
    """
    names = [f.split()[0] for f in MATCHED.split(", ")]

    def solve(rows):
        texts = [np.frombuffer(r["piece"], np.uint8) for r in rows]
        out = []
        for r, runs in zip(rows, repeated(texts, np.arange(len(rows)), length, np.array([2 if r["members"] else 1 for r in rows])), strict=True):
            if not r["members"]:
                out += [(r["doc_id"], r["th"], r["first"] + a, b - a + length, None, None) for a, b in runs]
                continue
            for m in r["members"]:
                last = m["at"] + m["size"] - length
                out += [(None, None, max(a, m["at"]) - m["at"], min(b, last) - max(a, m["at"]) + length, m["key"], m["sh"]) for a, b in runs if a <= last and b >= m["at"]]
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64())
        cols = list(zip(*out, strict=True)) if out else [()] * 6
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)

    def run(batches):
        held, size, now = [], 0, None
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                for r in batch.slice(at, 256).to_pylist():
                    if held and size >= BLOCK and r["key"] != now:
                        yield solve(held)
                        held, size = [], 0
                    held.append(r)
                    size, now = size + len(r["piece"]), r["key"]
        if held:
            yield solve(held)

    # blocks need processor time by their bytes, so their number follows the bytes, not the size of shuffle files
    total = pieces.agg(F.sum(F.octet_length("piece"))).first()[0] or 0
    parts = max(1, -(-total // (4 * BLOCK)), min(-(-total // (BLOCK // 8)), pieces.sparkSession.sparkContext.defaultParallelism))
    return pieces.repartition(int(parts), "key").sortWithinPartitions("key").mapInArrow(run, MATCHED)


def _for_documents(known: DataFrame, rows: DataFrame, fields: list[str]) -> DataFrame:
    """The texts of the documents that ``rows`` name, each with its rows as ``spans``."""
    held = _by_document(rows, fields).withColumnRenamed("doc_id", "_d").withColumnRenamed("th", "_t")
    return known.join(held.hint("merge"), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("th") == F.col("_t"))).select("doc_id", "th", "text", "spans")


def repeat_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, wides=WIDES, core_pieces: int = CORE_PIECES) -> DataFrame:
    """(doc_id, th, first, size): spans of bytes that long repeats cover; they may overlap."""
    known = _with_id(docs)
    held = []  # tables that go when the spans are written
    keep = lambda df, label: held.append(materialise(df, label)) or held[-1]
    anchors = keep(_anchors(known, length, gram), "stretches")
    spans = [anchors.where("h is null").select("doc_id", "th", "first", "size")]
    rows = keep(_repeats(anchors.where("h is not null"), "h", held), "anchors").withColumn("key", F.col("h"))
    settled, wanted = [rows.where("same")], []  # contents whose key has no other; pieces for the index
    none = F.lit(None).cast("array<struct<key: long, sh: long, at: int, size: int>>")
    open_rows = rows.where("not same").select("doc_id", "th", "first", "size", "at")
    spans.append(rows.where("w > 1").select("doc_id", "th", "first", "size"))
    for wide in wides:
        cores = keep(_repeats(_cores(_for_documents(known, open_rows, ["first", "size", "at"]), length, wide), "key", held), f"cores-{wide}")
        settled.append(cores.where("same"))
        mixed = cores.where("not same")
        contents = keep(mixed.groupBy("key", "sh").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "th", "first", "size")).alias("a")), f"contents-{wide}")
        crowd = keep(contents.groupBy("key").agg(F.count("*").alias("_c")).where(F.col("_c") > core_pieces).select(F.col("key").alias("_k")), f"crowd-{wide}")
        crowded = not crowd.isEmpty()
        fits = contents.join(crowd, F.col("key") == F.col("_k"), "left_anti") if crowded else contents
        member = F.when(F.col("n") > 1, F.array(F.struct("key", "sh", F.lit(0).alias("at"), F.col("a.size").alias("size"))))
        wanted.append(fits.select("a.doc_id", "a.th", "a.first", "a.size", "key", member.alias("members")))
        settled.append(mixed)  # those of contents met once find no match below
        if not crowded:
            break
        open_rows = mixed.join(crowd, F.col("key") == F.col("_k"), "left_semi").select("doc_id", "th", "first", "size", "at")
    settled = reduce(DataFrame.union, [s.select("doc_id", "th", "key", "sh", "first", "size", "same") for s in settled])
    texts = _settled(settled.where("same"))
    wanted.append(texts.select("doc_id", "th", "first", "size", F.xxhash64("doc_id", "th", "first").alias("key"), F.coalesce("members", none).alias("members")))
    pieces = materialise(_pieces_of(_for_documents(known, reduce(DataFrame.union, wanted), ["first", "size", "key", "members"])), "piece-bytes")
    found = keep(_indexed(pieces, length), "matched")
    forget(pieces)
    spans.append(found.where("key is null").select("doc_id", "th", "first", "size"))
    content = found.where("key is not null").select(F.col("key").alias("_k"), F.col("sh").alias("_s"), F.col("first").alias("_at"), F.col("size").alias("_n"))
    met = settled.join(content.hint("merge"), (F.col("key") == F.col("_k")) & (F.col("sh") == F.col("_s")))
    spans.append(met.select("doc_id", "th", (F.col("first") + F.col("_at")).alias("first"), F.col("_n").alias("size")))
    out = materialise(reduce(DataFrame.union, spans), "spans")
    forget(*held)
    return out


def remove_repeats(docs: DataFrame, length: int = LENGTH, **options) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every document."""
    spans = _by_document(repeat_spans(docs, length, **options), ["first", "size"]).withColumnRenamed("doc_id", "_d").withColumnRenamed("th", "_t")
    known = _with_id(docs)
    rows = known.join(spans, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("th") == F.col("_t")), "left").select("doc_id", "text", "spans")

    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", SEGMENT):
                raw, offs = kernels.buffers(part.column("text"))
                whole, lists = raw.tobytes(), part.column("spans")
                bounds, s = np.asarray(lists.offsets), lists.values
                first, size = np.asarray(s.field(0)).astype(np.int64), np.asarray(s.field(1)).astype(np.int64)
                out = []
                for i in range(part.num_rows):
                    text = whole[offs[i]:offs[i + 1]]
                    a, b = bounds[i], bounds[i + 1]
                    starts, ends = kernels.merged(first[a:b], first[a:b] + size[a:b])
                    kept = hashlib.sha256()
                    at = 0
                    for x, y in zip(starts.tolist(), ends.tolist(), strict=True):
                        kept.update(text[at:x])
                        at = y
                    kept.update(text[at:])
                    out.append((len(text), int((ends - starts).sum()), len(starts), kept.hexdigest()))
                cols = list(zip(*out, strict=True)) if out else [()] * 4
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), *[pa.array(c, pa.int64()) for c in cols[:3]], pa.array(cols[3], pa.string())],
                    ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return rows.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")

"""Searching packed bytes: a hit is mapped back to its record, and only that record is decoded.

A buffer is searched whole for a cascade's first filter. The locator walks record
headers (which hold lengths) only as far as the hit; the rest of the cascade runs
within that record; after a failure the search goes on behind it.
"""

from __future__ import annotations

import struct
import time
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..functions.compile import bytes_test
from ..plans.cascade import DISCARD, PARSE
from .buffers import CHUNK, SPLIT, file_sizes, opened, scan_splits


class Locator:
    """Record bounds in a buffer, found by walking forward once; ``at(pos)`` gives the record around a position."""

    def __init__(self, next_record: Callable[[int], tuple[int, int] | None], start: int):
        self.next_record, self.place, self.bounds = next_record, start, None

    def at(self, pos: int) -> tuple[int, int] | None:
        while self.bounds is None or self.bounds[1] <= pos:
            found = self.next_record(self.place)
            if found is None:
                return None
            self.bounds, self.place = found, found[1]
        return self.bounds if self.bounds[0] <= pos else None


def scan(buffer: bytes, locator: Locator, tree, first: int, last: int) -> Iterator[tuple[int, int]]:
    """Bounds of the records in [first, last) that a cascade passes."""
    if tree == DISCARD:
        return
    if tree == PARSE or tree.on_fail != DISCARD:
        # nothing to search ahead for: each record goes through the cascade
        at = first
        while at < last and (b := locator.next_record(at)) is not None:
            if bytes_test(tree, buffer[b[0]:b[1]]):
                yield b
            at = b[1]
        return
    needle, pos, rest = tree.filter.needle, first, tree.on_pass
    searched = buffer
    if tree.filter.fold:
        searched, needle = buffer.lower(), needle.lower()
    if tree.filter.kind != "substring":
        rest = tree  # a hit of the needle is not yet one of the filter
    while (hit := searched.find(needle, pos, last)) >= 0:
        b = locator.at(hit)
        if b is None:
            pos = hit + 1  # in a header between records
            continue
        if hit + len(needle) <= b[1] and bytes_test(rest, buffer[b[0]:b[1]]):
            yield b
            pos = b[1]
        else:
            pos = b[1] if hit + len(needle) <= b[1] else hit + 1


def _batch(columns: list[list], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, schema.types, strict=True)], schema=schema)


def _batched(rows: Iterator[tuple], schema: pa.Schema, most: int = 4096) -> Iterator[pa.RecordBatch]:
    """Rows as Arrow batches of bounded length."""
    held = []
    for r in rows:
        held.append(r)
        if len(held) == most:
            yield _batch(list(zip(*held, strict=True)), schema)
            held = []
    if held:
        yield _batch(list(zip(*held, strict=True)), schema)


def _arrow(ddl: str) -> pa.Schema:
    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "double": pa.float64(), "boolean": pa.bool_()}
    return pa.schema([(n, kinds[t]) for n, t in (f.split() for f in ddl.split(", "))])


# --- packets ----------------------------------------------------------------

HEADER = 24  # bytes before the first frame of a capture
PACKET = "sec long, usec long, sport int, dport int, src string, payload string"
DISSECTED = PACKET + ", verb string, host string"


def pcap_records(buffer: bytes) -> Callable[[int], tuple[int, int] | None]:
    def following(at: int):
        if at + 16 > len(buffer):
            return None
        size = struct.unpack_from("<I", buffer, at + 8)[0]
        return (at + 16, at + 16 + size)

    return following


def frame_places(name: str, n: int, every: int) -> Iterator[tuple[str, int, int]]:
    """Spans of a capture of about ``every`` bytes that begin and end between frames, by a walk over its headers.

    Frames hold no mark that could be found from the middle of a file, so whoever wants
    several spans must walk its headers once; the walk holds one chunk at a time.
    """
    if n <= every + HEADER:
        yield name, HEADER, n - HEADER
        return
    with opened(name) as f:
        at = begin = HEADER
        f.seek(at)
        held = b""
        base = at  # file place of held[0]
        while at + 16 <= n:
            if at + 16 > base + len(held):
                f.seek(at)
                held, base = f.read(CHUNK), at
                if len(held) < 16:
                    break
            at += 16 + struct.unpack_from("<I", held, at - base + 8)[0]
            if at - begin >= every:
                yield name, begin, min(at, n) - begin
                begin = at
        if begin < n:
            yield name, begin, n - begin


def frame_buffers(name: str, start: int, length: int, size: int = CHUNK) -> Iterator[bytes]:
    """Buffers of whole frames of a span that begins and ends between frames."""
    with opened(name) as f:
        f.seek(start)
        kept, left = b"", length
        while left > 0:
            data = f.read(min(size, left))
            if not data:
                return
            left -= len(data)
            kept = kept + data if kept else data
            at = 0
            while at + 16 <= len(kept):
                to = at + 16 + struct.unpack_from("<I", kept, at + 8)[0]
                if to > len(kept):
                    break
                at = to
            if at:
                yield kept[:at]
                kept = kept[at:]


def decode_packet(buffer: bytes, a: int, b: int, whole: bool = True) -> tuple:
    """(seconds, micros, source port, destination port, source address, payload)."""
    sec, usec = struct.unpack_from("<II", buffer, a - 16)
    ihl = (buffer[a + 14] & 15) * 4
    tcp = a + 14 + ihl
    sport, dport = struct.unpack_from(">HH", buffer, tcp)
    source = ".".join(map(str, buffer[a + 26:a + 30]))
    data = tcp + (buffer[tcp + 12] >> 4) * 4
    return sec, usec, sport, dport, source, (bytes(buffer[data:b]).decode("latin-1") if whole else None)


def _dissected(row: tuple) -> tuple:
    verb, _, rest = row[5].partition(" ")
    head = dict(x.split(": ", 1) for x in rest.split("\r\n") if ": " in x)
    return (*row, verb, head.get("Content-Type"))


def packets(spark: SparkSession, path: str, mode: str = "decode", tree=PARSE, span: int = SPLIT) -> DataFrame:
    """Rows of captures. Modes: decode, every packet; headers, no payload; dissect, with protocol fields; cascade, those that ``tree`` passes.

    Captures above ``span`` bytes are first walked, a task a file, and then read in spans.
    """
    schema = DISSECTED if mode == "dissect" else PACKET
    arrow = _arrow(schema)
    tree = tree if mode == "cascade" else PARSE

    def rows(pieces):
        for name, start, n in pieces:
            for buffer in frame_buffers(name, start, n):
                for a, b in scan(buffer, Locator(pcap_records(buffer), 0), tree, 0, len(buffer)):
                    row = decode_packet(buffer, a, b, mode != "headers")
                    yield _dissected(row) if mode == "dissect" else row

    def whole(files):
        for name, _, n in files:
            yield from frame_places(name, n, span)

    files = file_sizes(spark, path)
    if files is not None and all(n <= span + HEADER for _, n in files):
        return scan_splits(spark, path, lambda splits: _batched(rows(whole(splits)), arrow), schema, [(f, n) for f, n in files if n > HEADER], whole=True)

    def index(splits):
        yield from _batched(whole(splits), _arrow("path string, start long, n long"))

    placed = scan_splits(spark, path, index, "path string, start long, n long", files, whole=True)
    dealt = placed.repartition(max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), "path", "start")
    return dealt.mapInArrow(lambda batches: _batched(rows(r for b in batches for r in zip(*[c.to_pylist() for c in b.columns], strict=True)), arrow), schema)


# --- row blocks -------------------------------------------------------------

def _varint(b: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        c = b[at]
        at += 1
        n |= (c & 0x7F) << shift
        shift += 7
        if not c & 0x80:
            return (n >> 1) ^ -(n & 1), at


#: Field kinds of the block container, in order.
FIELDS = (("id", "l"), ("created_at", "s"), ("text", "s"), ("source", "s"), ("user_id", "l"), ("user_lang", "s"), ("event_type", "s"), ("value", "d"), ("k", "l"), ("is_big", "b"))
ROW_BLOCK = "id long, created_at string, text string, source string, user_id long, user_lang string, event_type string, value double, k long, is_big boolean"


def walk_record(b: bytes, at: int, decode: bool) -> tuple[int, list]:
    """(end, values) of the record at ``at``; without ``decode`` it is only stepped over."""
    out = []
    for _, kind in FIELDS:
        if kind == "l":
            v, at = _varint(b, at)
        elif kind == "s":
            n, at = _varint(b, at)
            v = b[at:at + n].decode() if decode else None
            at += n
        elif kind == "d":
            v = struct.unpack_from("<d", b, at)[0] if decode else None
            at += 8
        else:
            v = b[at] == 1
            at += 1
        if decode:
            out.append(v)
    return at, out


def container_sync(name: str) -> tuple[bytes, int]:
    """The sync mark of a container file and where its blocks begin."""
    with opened(name) as f:
        head = f.read(1 << 16)
    at = 4
    while True:  # the header's map of metadata
        n, at = _varint(head, at)
        if not n:
            return head[at:at + 16], at + 16
        if n < 0:
            n, (_, at) = -n, _varint(head, at)
        for _ in range(2 * n):
            size, at = _varint(head, at)
            at += size


def blocks_in(name: str, start: int, length: int, sync: bytes, first: int) -> Iterator[bytes]:
    """Bodies of the blocks behind the sync marks that begin in [start, start + length)."""
    with opened(name) as f:
        at = max(start, first - 16)
        f.seek(at)
        held = f.read(CHUNK)
        mark = held.find(sync)
        while mark < 0 and held:
            at += max(0, len(held) - 15)
            if at >= start + length:
                return
            f.seek(at)
            held = f.read(CHUNK)
            if len(held) < 16:
                return
            mark = held.find(sync)
        if mark < 0:
            return
        here = at + mark  # file place of the mark; held[0] lies at ``at``
        while here < start + length:
            here += 16
            if here + 40 > at + len(held):
                f.seek(here)
                held, at = f.read(CHUNK), here
            if here - at >= len(held):
                return
            _, p = _varint(held, here - at)
            size, p = _varint(held, p)
            if p + size + 16 > len(held):
                f.seek(at + p)
                body = f.read(size)
            else:
                body = held[p:p + size]
            yield body
            here = at + p + size


def row_blocks(spark: SparkSession, path: str, tree=PARSE) -> DataFrame:
    """Records of container files that ``tree`` passes; without it, every one. Files are split at their sync marks."""
    arrow = _arrow(ROW_BLOCK)

    def rows(splits):
        known: dict[str, tuple] = {}
        for name, start, n in splits:
            if name not in known:
                known = {name: container_sync(name)}
            for body in blocks_in(name, start, n, *known[name]):
                end = len(body)
                if tree == PARSE:
                    at = 0
                    while at < end:
                        at, row = walk_record(body, at, True)
                        yield tuple(row)
                    continue

                def following(at, body=body, end=end):
                    return (at, walk_record(body, at, False)[0]) if at < end else None

                # a block without a hit is passed over by its length, undecoded
                for a, _ in scan(body, Locator(following, 0), tree, 0, end):
                    yield tuple(walk_record(body, a, True)[1])

    return scan_splits(spark, path, lambda splits: _batched(rows(splits), arrow), ROW_BLOCK)


# --- samples ----------------------------------------------------------------

def sample_records(spark: SparkSession, path: str, kind: str, n: int = 1000) -> tuple[list[bytes], float]:
    """Undecoded records from the heads of up to 16 files, and nanoseconds a byte to decode them; ``kind`` pcap or blocks."""
    files = file_sizes(spark, path) or [(f, 1 << 20) for f in spark.read.text(path).inputFiles()[:16]]
    step = max(1, len(files) // 16)
    some, out, spent = files[::step][:16], [], 0
    for name, size in some:
        mine, most = [], -(-n // len(some))
        if kind == "pcap":
            for buffer in frame_buffers(name, HEADER, min(size - HEADER, 1 << 18)):
                following, at = pcap_records(buffer), 0
                while len(mine) < most and (b := following(at)) is not None:
                    mine.append((buffer, *b))
                    at = b[1]
        else:
            for body in blocks_in(name, 0, min(size, 1 << 18), *container_sync(name)):
                at = 0
                while at < len(body) and len(mine) < most:
                    to = walk_record(body, at, False)[0]
                    mine.append((body, at, to))
                    at = to
        t = time.perf_counter_ns()
        for buffer, a, b in mine:
            decode_packet(buffer, a, b) if kind == "pcap" else walk_record(buffer, a, True)
        spent += time.perf_counter_ns() - t
        out += [buffer[a:b] for buffer, a, b in mine]
    return out, spent / max(1, sum(map(len, out)))

"""Raw search over whole buffers of lines: a hit is mapped back to its line, and only such lines leave the buffer.

A record that no filter meets is never cut out, copied or handed to Spark; the search
runs at the speed of memory. Splits of files are read in bounded chunks of whole lines
through ``pyarrow.fs``, so any store it knows can be read; other paths and compressed
files stay with Spark's own text scan.
"""

from __future__ import annotations

import os
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.compile import Guard, bytes_test
from ..plans.cascade import DISCARD, PARSE
from ..session import local_path, reach
from . import folded

CHUNK, SPLIT, TASK = 4 << 20, 64 << 20, 1 << 30
DRIVER_FILES = 2000
PACKED = (".gz", ".bz2", ".snappy", ".lz4", ".deflate", ".zst")


def first_filters(tree) -> list | None:
    """Filters of which a record that is parsed must pass one: those met while every test fails. None: a record that passes none may be parsed."""
    out = []
    while not isinstance(tree, str):
        out.append(tree.filter)
        tree = tree.on_fail
    return None if tree == PARSE else out


def lines_with(buffer: bytes, needle: bytes, found: dict[int, int]) -> None:
    """Adds begin and end of each line that holds ``needle``."""
    if b"\n" in needle:
        return
    find, back, at = buffer.find, buffer.rfind, buffer.find(needle)
    while at >= 0:
        begin, end = back(b"\n", 0, at) + 1, find(b"\n", at)
        if end < 0:
            end = len(buffer)
        found[begin] = end
        at = find(needle, end + 1)


def survivors(buffer: bytes, tree, shield: Guard | None) -> Iterator[bytes]:
    """The lines of ``buffer``, whole lines, that a cascade and its guard pass, in order."""
    first = first_filters(tree)
    if first is None or (shield is not None and shield.longest and len(buffer) > shield.longest and b"\n" not in buffer[:-1]):
        yield from (x for x in buffer.split(b"\n")[:-1] if bytes_test(tree, x, shield))
        return
    if tree == DISCARD:
        return
    found: dict[int, int] = {}
    low = buffer.lower() if any(f.fold for f in first) else None
    for f in first:
        if f.fold:
            lines_with(low, f.needle.lower(), found)
        else:
            lines_with(buffer, f.needle, found)
    sure: dict[int, int] = {}
    for mark in shield.marks if shield is not None else ():
        lines_with(buffer, mark, sure)
    if shield is not None and shield.longest:
        at = 0
        while at + shield.longest < len(buffer):  # from break to break no further than a long line reaches
            end = buffer.find(b"\n", at)
            last = buffer.rfind(b"\n", at, at + shield.longest + 1)
            if last < 0:
                end = len(buffer) if end < 0 else end
                sure[at] = end
                at = end + 1
            else:
                at = last + 1
    rest = tree.on_pass if len(first) == 1 and tree.filter.kind == "substring" else tree
    for begin in sorted(found.keys() | sure.keys()) if sure else found if len(first) == 1 else sorted(found):
        if begin in sure:
            yield buffer[begin:sure[begin]]
            continue
        line = buffer[begin:found[begin]]
        if rest == PARSE or bytes_test(rest, line):
            yield line


def opened(path: str):
    """A binary file of any store that ``pyarrow.fs`` knows; local paths without it."""
    name = local_path(path)
    if name.endswith(folded.SUFFIX):
        return folded.Reader(name)
    if "://" not in name:
        return open(name, "rb", buffering=0)  # noqa: SIM115
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(name)
    return store.open_input_file(inner)


def chunks(path: str, start: int, length: int, size: int = CHUNK) -> Iterator[bytes]:
    """Whole lines that begin in [start, start + length), in buffers of about ``size``; a last line without a break gets one."""
    with opened(path) as f:
        end, kept = start + length, b""
        at = max(0, start - 1)
        f.seek(at)
        skip = start > 0  # up to and with the break before the first own line
        while at < end:
            data = f.read(min(size, end - at))
            if not data:
                break
            at += len(data)
            if skip:
                cut = data.find(b"\n")
                if cut < 0:
                    continue
                data, skip = data[cut + 1:], False
            cut = data.rfind(b"\n") + 1
            if cut:
                yield kept + data[:cut] if kept else data[:cut]
                kept = data[cut:]
            else:
                kept += data
        if skip:
            return
        while kept:  # the rest of a line that begins here
            data = f.read(1 << 16)
            cut = data.find(b"\n") + 1
            kept += data[:cut] if cut else data
            if cut or not data:
                yield kept if kept.endswith(b"\n") else kept + b"\n"
                return


def lines_of(batch: list[bytes]) -> pa.RecordBatch:
    """Lines as a string column without a check of their encoding, as Spark's text scan gives them."""
    return pa.RecordBatch.from_arrays([pa.array(batch, pa.binary()).view(pa.string())], ["raw"])


_LISTED = re.compile(r"path=(.*?); isDirectory=false; length=(\d+);")


def _size(name: str) -> int:
    return folded.size_of(name) if name.endswith(folded.SUFFIX) else os.path.getsize(name)


def _local_files(path) -> list[tuple[str, int]] | None:
    """Files of a plain local folder or of a file, hidden ones left out as Spark does; None for whatever is less plain."""
    if isinstance(path, list | tuple) and folded.is_folded(path):
        return [(local_path(p), _size(local_path(p))) for p in path]
    name = local_path(path) if isinstance(path, str) else ""
    if not name or "://" in name or any(c in name for c in "*?[{"):
        return None
    if os.path.isfile(name):
        return [(name, _size(name))]
    if not os.path.isdir(name):
        return None
    with os.scandir(name) as found:
        entries = [e for e in found if not e.name.startswith((".", "_"))]
        if any(e.is_dir() for e in entries) or len(entries) > DRIVER_FILES:
            return None
        return sorted((e.path, _size(e.path)) for e in entries)


def file_sizes(spark: SparkSession, path) -> list[tuple[str, int]] | None:
    """(path, bytes) of the input files in order of name, as Spark's file index lists them; None for too many to hold here."""
    local = _local_files(path)
    if local is not None:
        return local
    leaves = spark.read.text(path)._jdf.queryExecution().optimizedPlan().collectLeaves()
    out = []
    for i in range(leaves.size()):
        listed = leaves.apply(i).relation().location().allFiles()
        n = listed.size()
        if n > DRIVER_FILES:
            return None
        found = [(f, int(size)) for f, size in _LISTED.findall(listed.mkString("\n"))]  # one call, not three a file
        out += found if len(found) == n else [(listed.apply(j).getPath().toUri().toString(), listed.apply(j).getLen()) for j in range(n)]
    return sorted(out)


def readable(files: list[tuple[str, int]]) -> bool:
    """Whether Python workers can read these files at any place."""
    if any(name.endswith(PACKED) for name, _ in files):
        return False
    name = local_path(files[0][0]) if files else ""
    if "://" not in name:
        return bool(files) and os.path.exists(name)
    try:
        from pyarrow import fs

        store, inner = fs.FileSystem.from_uri(name)
        return store.get_file_info(inner).is_file
    except (OSError, ValueError, pa.ArrowInvalid):
        return False


def dealt(files: list[tuple[str, int]], tasks: int, split: int = SPLIT, spread: int = 1) -> list[list[tuple[str, int, int]]]:
    """Splits for each task, of about equal size: neighbouring bytes in order, or with ``spread`` so many runs from all over the input, for what is searched for may lie together."""
    total = sum(n for _, n in files)
    tasks = max(1, min(tasks, total // (1 << 16) + 1))
    runs = tasks * max(1, min(spread, total // (tasks << 20)))
    each, out, room = -(-total // runs) or 1, [[]], -(-total // runs) or 1
    for name, n in files:
        at = 0
        while at < n:
            take = min(n - at, room, split)
            out[-1].append((name, at, take))
            at, room = at + take, room - take
            if not room:
                out.append([])
                room = each
    return [x for x in ([s for run in out[i::tasks] for s in run] for i in range(tasks)) if x]


def scan_splits(spark: SparkSession, path, work: Callable[[Iterator[tuple[str, int, int]]], Iterator[pa.RecordBatch]], schema: str, files=None, whole: bool = False, tasks: int | None = None, spread: int = 1) -> DataFrame:
    """``work`` over the splits of ``path``; a task's splits are neighbours, so what it learns on one helps with the next.

    ``spread``: runs of neighbours that a task gets. ``whole``: files are not split. ``tasks``: how many, else the session's parallelism or one for each gigabyte.
    """
    reach(spark)
    files = file_sizes(spark, path) if files is None else files
    if files is None:
        listed = spark.read.format("binaryFile").load(path).select("path", "length")
        size = "length" if whole else f"{SPLIT}L"
        splits = listed.where("length > 0").select("path", F.explode(F.expr(f"sequence(0L, length - 1, {size})")).alias("start"), "length").select("path", "start", F.least(F.expr(size), F.col("length") - F.col("start")).alias("n"))

        def by_rows(batches):
            yield from work(row for b in batches for row in zip(*[c.to_pylist() for c in b.columns], strict=True))

        return splits.repartitionByRange(max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), "path", "start").mapInArrow(by_rows, schema)
    total = sum(n for _, n in files)
    tasks = tasks or max(spark.sparkContext.defaultParallelism, -(-total // TASK))
    parts = [[(f, 0, n) for f, n in files[i::tasks]] for i in range(min(tasks, len(files)))] if whole else dealt(files, tasks, spread=spread)

    def by_task(batches):
        for b in batches:
            for i in b.column(0).to_pylist():
                yield from work(iter(parts[i]))

    return spark.range(0, len(parts), 1, max(1, len(parts))).mapInArrow(by_task, schema)


def folded_lines(batches) -> Iterator[pa.RecordBatch]:
    """All lines of the folded files that batches of ``path`` name."""
    for b in batches:
        for path in b.column("path").to_pylist():
            name = local_path(path)
            for buffer in chunks(name, 0, _size(name)):
                yield lines_of(buffer.split(b"\n")[:-1])


def all_lines(spark: SparkSession, path) -> DataFrame:
    """Every line as ``raw``, of files that only workers can read."""
    def work(splits):
        for name, start, n in splits:
            for buffer in chunks(name, start, n):
                yield lines_of(buffer.split(b"\n")[:-1])

    return scan_splits(spark, path, work, "raw string")


def searched_lines(spark: SparkSession, path, tree, shield: Guard | None, files=None, tasks: int | None = None) -> DataFrame:
    """``raw`` lines that the cascade or its guard passes."""
    def work(splits):
        held = []
        for name, start, n in splits:
            for buffer in chunks(name, start, n):
                held += survivors(buffer, tree, shield)
                if len(held) >= 4096:
                    yield lines_of(held)
                    held = []
        if held:
            yield lines_of(held)

    return scan_splits(spark, path, work, "raw string", files, tasks=tasks, spread=8)

"""A scan that calibrates in each task and again when its throughput drifts."""

from __future__ import annotations

import time

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..functions.compile import guard
from ..functions.rawfilters import Options
from ..plans.planner import PARSE_NS, parser_ns, plan_cascade
from ..plans.predicates import Pred
from ..plans.sampling import draw, read_lines
from ..sources import buffers
from ..sources.buffers import survivors


class Ewma:
    """Exponentially weighted mean of throughput, a value a block."""

    def __init__(self, alpha: float):
        self.alpha, self.value = alpha, None

    def update(self, x: float) -> float:
        self.value = x if self.value is None else self.alpha * x + (1 - self.alpha) * self.value
        return self.value


class Drift:
    """Whether a new value strays from the mean by more than a share of it."""

    def __init__(self, share: float = 0.2):
        self.share = share

    def tripped(self, mean: float | None, now: float) -> bool:
        return mean is not None and abs(now - mean) > self.share * mean


class Recalibrating:
    """Cascade of a stream of buffers; chosen on the first one, chosen anew when a block's measure drifts.

    The measure is a block's bytes per second of search and parsing (survivors at the
    parser's timed cost), or with ``by="passing"`` the share of records that pass, which does
    not vary with a machine's load.
    """

    def __init__(self, pred: Pred, fmt: str, options: Options, parse: tuple[float, float] | None = None):
        self.pred, self.fmt, self.options, self.parse = pred, fmt, options, parse
        self.mean, self.drift = Ewma(options.alpha), Drift(options.drift)
        self.choice, self.trace, self.block = None, [], 0
        self._clear()

    def _clear(self):
        self.size, self.spent, self.seen, self.kept, self.kept_bytes = 0, 0.0, 0, 0, 0

    def _calibrate(self, buffer: bytes):
        lines = buffer.split(b"\n")[:-1]
        step = max(1, len(lines) // self.options.n_sample)
        self.choice = plan_cascade(lines[::step][:self.options.n_sample], self.pred, self.fmt, self.options, self.parse)
        self.shield = guard(self.choice.cascade, self.fmt, self.options)

    def survivors(self, buffer: bytes) -> list[bytes]:
        if self.choice is None:
            self._calibrate(buffer)
        t = time.perf_counter()
        kept = list(survivors(buffer, self.choice.cascade, self.shield))
        self.spent += time.perf_counter() - t
        self.size += len(buffer)
        self.seen += buffer.count(b"\n")
        self.kept += len(kept)
        self.kept_bytes += sum(map(len, kept))
        if self.size >= self.options.block_bytes:
            self.close(buffer)
        return kept

    def close(self, buffer: bytes | None = None):
        """Ends a block; with ``buffer``, from which a sample can be drawn, the cascade may change."""
        if not self.size:
            return
        seconds = self.spent + self.kept_bytes * (self.parse or (PARSE_NS, 0.0))[0] * 1e-9
        now = self.size / max(seconds, 1e-9) if self.options.by == "throughput" else (self.kept + 1) / (self.seen + 1)
        self.trace.append((self.block, self.size, self.spent, self.seen, self.kept, self.choice.describe()))
        tripped = self.options.resample and self.drift.tripped(self.mean.value, now)
        self.mean.update(now)
        if tripped and buffer is not None:
            self._calibrate(buffer)
            self.mean = Ewma(self.options.alpha)
        self.block += 1
        self._clear()


def _state(spark: SparkSession, path: str, fmt: str, pred: Pred, options: Options, schema=None):
    parse = parser_ns(spark, draw(spark, path, 300), schema) if schema is not None and options.costs == "measured" else None
    return lambda: Recalibrating(pred, fmt, options, parse)


def adaptive_lines(spark: SparkSession, path: str, fmt: str, pred: Pred, options: Options, schema=None) -> DataFrame:
    """Surviving lines. The result is the same whatever cascades are chosen: all are valid.

    A task reads about a gigabyte of neighbouring splits, so its mean and its cascade
    outlive many blocks. Files that workers cannot read come through Spark's text scan.
    """
    new, size = _state(spark, path, fmt, pred, options, schema), min(buffers.CHUNK, options.block_bytes)
    files = buffers.file_sizes(spark, path)
    if files is not None and not (files and buffers.readable(files)):
        def run(batches):
            state = new()
            for batch in batches:
                kept = state.survivors(b"\n".join([*batch.column("raw").cast(pa.binary()).to_pylist(), b""]))
                yield buffers.lines_of(kept)

        return read_lines(spark, path).mapInArrow(run, "raw string")

    def work(splits):
        state = new()
        for name, start, n in splits:
            for buffer in buffers.chunks(name, start, n, size):
                kept = state.survivors(buffer)
                if kept:
                    yield buffers.lines_of(kept)

    return buffers.scan_splits(spark, path, work, "raw string", files)


def throughput_trace(spark: SparkSession, path: str, fmt: str, pred: Pred, options: Options, schema=None) -> DataFrame:
    """A row for each block: place, bytes, seconds, records, survivors, cascade. Blocks of a task follow one another in the input."""
    new, size = _state(spark, path, fmt, pred, options, schema), min(buffers.CHUNK, options.block_bytes)

    def work(splits):
        state = new()
        for name, start, n in splits:
            for buffer in buffers.chunks(name, start, n, size):
                state.survivors(buffer)
        state.close()
        rows = list(zip(*state.trace, strict=True)) if state.trace else [()] * 6
        types = [pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.string()]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, types, strict=True)], ["block", "bytes", "seconds", "records", "survivors", "cascade"])

    return buffers.scan_splits(spark, path, work, "block long, bytes long, seconds double, records long, survivors long, cascade string")

"""Raw filtering of streams."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.compile import guarded
from ..functions.rawfilters import Options
from ..operators import parse
from ..operators.adaptive import Drift, Ewma
from ..plans.planner import plan_cascade
from ..plans.predicates import Pred
from ..schemas import struct as struct_of
from ..session import scratch
from ..sources import buffers, folded


def lines_stream(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    if folded.is_folded(path):
        files = spark.readStream.format("binaryFile").schema("path string, modificationTime timestamp, length long, content binary").option("maxFilesPerTrigger", files_per_batch).load(path)
        return files.select("path").mapInArrow(buffers.folded_lines, "raw string")
    return spark.readStream.option("maxFilesPerTrigger", files_per_batch).option("lineSep", "\n").text(path).withColumnRenamed("value", "raw")


class BatchSieve:
    """foreachBatch worker: keeps the cascade between micro-batches and calibrates again when the passing share drifts.

    The cascade is a cache: results do not depend on it, and losing it costs one calibration.
    """

    def __init__(self, pred: Pred, schema: T.StructType, out: str, options: Options = Options()):
        self.pred, self.schema, self.out, self.options = pred, schema, out, options
        self.choice, self.mean, self.drift, self.log = None, Ewma(options.alpha), Drift(options.drift), []

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        if self.choice is None:
            self.choice = plan_cascade([r["raw"].encode() for r in batch.limit(self.options.n_sample).collect()], self.pred, "json", self.options)
        keep = guarded(self.choice.cascade, F.col("raw"), "json", self.options)
        watch = Observation()  # counts come with the one scan that writes
        seen_rows = batch.withColumn("_keep", keep).observe(watch, F.count("*").alias("n"), F.count_if("_keep").alias("k"))
        rows = parse.once(seen_rows.where("_keep").select("raw"), self.schema).where(self.pred.column())
        # a batch writes a folder of its own: replayed after a failure, it replaces what it wrote
        rows.write.mode("overwrite").parquet(f"{self.out}/epoch={epoch}")
        seen = watch.get
        share = (seen["k"] + 1) / (seen["n"] + 1)
        tripped = self.options.resample and self.drift.tripped(self.mean.value, share)
        self.log.append((epoch, seen["n"], seen["k"], self.choice.describe(), tripped))
        self.mean.update(share)
        if tripped:
            self.choice, self.mean = None, Ewma(self.options.alpha)


def sieve_stream(spark: SparkSession, path: str, pred: Pred, schema: T.StructType, options: Options = Options(), files_per_batch: int = 2) -> tuple[DataFrame, BatchSieve]:
    """Run a file stream to its present end; the surviving parsed rows."""
    out = scratch(spark, "stream-out")
    worker = BatchSieve(pred, schema, out, options)
    q = (lines_stream(spark, path, files_per_batch).writeStream.foreachBatch(worker).option("checkpointLocation", scratch(spark, "stream-state"))
         .trigger(availableNow=True).start())
    q.awaitTermination()
    return spark.read.schema(T.StructType([*schema.fields, T.StructField("epoch", T.IntegerType())])).parquet(out).drop("epoch"), worker


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now and read its result back from Parquet (append) or memory."""
    spark = stream.sparkSession
    if mode == "append":
        out = scratch(spark, "drained")
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", scratch(spark, "state")).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    name = "drained_" + scratch(spark, "x")[-32:]
    stream.writeStream.format("memory").queryName(name).option("checkpointLocation", scratch(spark, "state")).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def late_counts(spark: SparkSession, batches: list[tuple[str, ...]], delay: str) -> DataFrame:
    """Closed hourly counts of a stream of time stamps that comes in the given batches, a file each."""
    import os

    from ..session import local_path

    place = scratch(spark, "late")
    os.makedirs(local_path(place), exist_ok=True)
    for i, batch in enumerate(batches):
        name = f"{local_path(place)}/{i}.txt"
        with open(name, "w") as f:
            f.write("".join(f"{t}\n" for t in batch))
        os.utime(name, (1_000_000 + 60 * i,) * 2)
    raw = spark.readStream.schema("value string").option("maxFilesPerTrigger", 1).text(place)
    w = raw.select(F.col("value").cast("timestamp").alias("ts")).withWatermark("ts", delay).groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return drain(w).select(F.col("window.start").alias("start"), "n")


EVENT = struct_of("event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string")


def events_stream(spark: SparkSession, path: str, files_per_batch: int = 2) -> DataFrame:
    """The raw events as a typed stream."""
    raw = lines_stream(spark, path, files_per_batch)
    schema = struct_of("event_id bigint, ts timestamp, user_id bigint, event_type string, value double")
    return raw.select(F.inline(F.array(F.from_json("raw", schema, parse.JSON_OPTIONS))))


def stateful_shares(stream: DataFrame, alpha: float = 0.3) -> DataFrame:
    """Keyed state: for each event type the exponentially weighted mean of its batches' counts, beside the total."""
    import pandas as pd

    def update(key, frames, state):
        n = sum(len(f) for f in frames)
        total, mean = state.get if state.exists else (0, None)
        mean = float(n) if mean is None else alpha * n + (1 - alpha) * mean
        state.update((total + n, mean))
        yield pd.DataFrame({"event_type": [key[0]], "n": [total + n], "mean_batch": [mean]})

    return stream.groupBy("event_type").applyInPandasWithState(update, "event_type string, n long, mean_batch double", "n long, mean double", "update", "NoTimeout")


def describe_log(worker: BatchSieve) -> str:
    return json.dumps(worker.log)

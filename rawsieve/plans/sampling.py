"""Small samples of raw records, read from the heads of files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_lines(spark: SparkSession, path) -> DataFrame:
    """Raw lines as ``raw``; the line break is given, for the default would also split at a carriage return."""
    from ..sources import buffers, folded

    if folded.is_folded(path):
        return buffers.all_lines(spark, path)
    return spark.read.option("lineSep", "\n").text(path).withColumnRenamed("value", "raw")


def draw(spark: SparkSession, path: str, n: int = 1000, strategy: str = "stratified", most_files: int = 64) -> list[bytes]:
    """``n`` records: "head", the first; "stratified", from places spread over the input; "partition", the first of each split;
    "spread", about ``n`` of all records, picked by a hash in a job over the whole input.

    Where the files can be read at any place no job runs. Elsewhere a job reads the
    heads of up to 64 files spread over the input; each file adds its own limit, so only
    first ranges are read. The driver gets ``n`` records at most. Files in order of
    time would bias a head sample.
    """
    from ..sources import buffers

    if strategy == "spread":
        lines = read_lines(spark, path)
        total = lines.count()
        some = lines if total <= n else lines.where(F.pmod(F.xxhash64("raw"), F.lit(total)) < n)
        return [r["raw"].encode() for r in some.limit(2 * n).collect()]
    if strategy == "partition":
        return [r["raw"].encode() for r in partition_heads(spark, path, n).collect()]
    files = buffers.file_sizes(spark, path)
    if files and buffers.readable(files):
        return draw_head(files, n) if strategy == "head" else draw_places(files, n)
    df = read_lines(spark, path)
    if strategy == "head":
        return [r["raw"].encode() for r in df.limit(n).collect()]
    files = sorted(df.inputFiles())
    if not files:
        return []
    chosen = [files[i * len(files) // min(len(files), most_files)] for i in range(min(len(files), most_files))]
    each = -(-n // len(chosen))
    parts = None
    for f in chosen:
        part = read_lines(spark, f).limit(each)
        parts = part if parts is None else parts.union(part)
    return [r["raw"].encode() for r in parts.limit(n).collect()]


def partition_heads(spark: SparkSession, path: str, n: int) -> DataFrame:
    """The first records of every split, ``n`` in all."""
    lines = read_lines(spark, path)
    each = -(-n // max(1, lines.rdd.getNumPartitions()))

    def run(batches):
        left = each
        for b in batches:
            if left <= 0:
                return
            yield b.slice(0, left)
            left -= b.num_rows

    return lines.mapInArrow(run, "raw string").limit(n)


def draw_places(files: list[tuple[str, int]], n: int = 1000, places: int = 16, each: int = 32 << 10) -> list[bytes]:
    """``n`` records at most from ``places`` stretches spread over the bytes of all files, read without a job."""
    from ..sources.buffers import chunks

    total = sum(size for _, size in files)
    if not total:
        return []
    places = max(1, min(places, total // each))
    out, more, starts, at = [], [], [i * total // places for i in range(places)], 0
    for name, size in files:
        while starts and starts[0] < at + size:
            begin = starts.pop(0) - at
            lines = []
            for buffer in chunks(name, begin, min(each, size - begin), each):
                lines += buffer.split(b"\n")[:-1]
            out += lines[:-(-n // places)]
            more += lines[-(-n // places):]
        at += size
    return (out + more)[:n]  # places near the end of a file may give fewer


def draw_head(files: list[tuple[str, int]], n: int = 1000) -> list[bytes]:
    """The first ``n`` records."""
    from ..sources.buffers import chunks

    out = []
    for name, size in files:
        for buffer in chunks(name, 0, size, 1 << 18):
            out += buffer.split(b"\n")[:-1]
            if len(out) >= n:
                return out[:n]
    return out


def matrix_frame(df: DataFrame, filters: list, raw: str = "raw") -> DataFrame:
    """The bit-matrix of a large sample, built where it lies: (filter, words) with 1 bit a record.

    Records are numbered within hash slices; each filter's bitmap is assembled by
    Spark's own bitmap aggregate, one 32768-bit bucket a row.
    """
    numbered = df.withColumn("_n", F.monotonically_increasing_id())
    hits = numbered.select("_n", *[f.column(F.col(raw)).alias(f"f{i}") for i, f in enumerate(filters)])
    stacked = hits.select("_n", F.posexplode(F.array(*[F.col(f"f{i}") for i in range(len(filters))])).alias("filter", "hit")).where("hit")
    bucket, place = F.bitmap_bucket_number("_n"), F.bitmap_bit_position("_n")
    return stacked.groupBy("filter", bucket.alias("bucket")).agg(F.bitmap_construct_agg(place).alias("words"))


def joint_count(matrix: DataFrame, filters: list[int]) -> DataFrame:
    """Records that pass all of ``filters``, from a matrix frame."""
    picked = matrix.where(F.col("filter").isin(filters)).groupBy("bucket").agg(F.count("*").alias("n"), F.bitmap_and_agg("words").alias("words"))
    return picked.where(F.col("n") == len(filters)).agg(F.coalesce(F.sum(F.bitmap_count("words")), F.lit(0)).cast("long").alias("n"))

"""Shared plumbing: reading the tables, shared-folder checkpoints, components."""

from __future__ import annotations

import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Word separators of the contracts: space and \x09-\x0D. Fixed values.
SEPARATORS = " \t\n\x0b\x0c\r"
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
ROOT = str(Path(__file__).resolve().parents[2])
SEPARATOR_PATTERN = r"[\x20\x09-\x0D]+"


def reach(spark: SparkSession) -> None:
    """Python workers get this checkout on their path, where the driver did not set it."""
    known = spark.sparkContext.environment
    known["PYTHONPATH"] = ":".join(dict.fromkeys([*filter(None, known.get("PYTHONPATH", "").split(":")), ROOT]))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    reach(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is configured (tests)."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    local = tempfile.mkdtemp(prefix="rawsieve-")
    spark.conf.set("spark.checkpoint.dir", local)
    return local


def scratch(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


#: Spark's own setting: shuffle files of a finished execution are removed, not kept until the driver's next collection.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialise(df: DataFrame, label: str, **options) -> DataFrame:
    """Cut the lineage: write ``df`` as Parquet into the shared folder and read it back.

    Written tables survive lost executors and are columnar and compressed,
    unlike an RDD checkpoint. Shuffle files go when the table is written. The
    tables lie under the job's checkpoint folder and go with it, or with ``forget``.
    """
    spark = df.sparkSession
    path, before = scratch(spark, label), spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.options(**options).parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def forget(*tables: DataFrame) -> None:
    """Remove materialised tables that nothing reads any more."""
    for t in tables:
        p = t.sparkSession._jvm.org.apache.hadoop.fs.Path(t.stored_at)
        p.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


def folded(docs: DataFrame, keep: list[str]) -> DataFrame:
    """``docs`` with all but the columns ``keep`` in one struct, so that no name of theirs can clash."""
    rest = [c for c in docs.columns if c not in keep]
    return docs.select(*[F.col(f"`{c}`") for c in docs.columns if c in keep], (F.struct(*[F.col(f"`{c}`") for c in rest]) if rest else F.lit(None).cast("int")).alias("_rest"))


def unfolded(df: DataFrame, columns: list[str], keep: list[str]) -> DataFrame:
    """The columns that ``folded`` put away, in their old order."""
    return df.select(*[F.col(f"`{c}`") if c in keep else F.col(f"_rest.`{c}`").alias(c) for c in columns])


def task_count(df: DataFrame) -> int:
    """Shuffle partitions of the session; the unit by which slices are dealt."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200"))


def components(edges: DataFrame, label: str = "cc", most_rounds: int = 60) -> DataFrame:
    """Connected components of ``edges`` (src, dst): rows (node, root), root the least node reachable.

    Alternates large-star and small-star rewiring; each round is a pair of
    map-side combined aggregations and joins whose hot keys adaptive execution
    may split. The state is rewritten to the shared folder each round. An empty
    edge table gives an empty result.
    """
    e = (edges.select(F.col("src").cast("long").alias("u"), F.col("dst").cast("long").alias("v"))
         .where("u <> v")
         .select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    e = materialise(e, label)
    last = None
    for _ in range(most_rounds):
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
        # large star: strictly larger neighbours hang under the least neighbour
        large = (both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
                 .where("u <> v").distinct())
        # small star: a node and its smaller neighbours hang under the least of them
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (large.join(down, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")),
                                                              F.struct(F.col("u").alias("u"), F.col("m").alias("v")))).alias("p"))
                 .select("p.*").where("u <> v").distinct())
        before, e = e, materialise(small, label)
        forget(before)
        state = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if state == last:
            break
        last = state
    else:
        raise RuntimeError(f"components: no fixed point after {most_rounds} rounds")
    roots = e.groupBy("u").agg(F.min("v").alias("root")).select(F.col("u").alias("node"), "root")
    return roots.union(roots.select(F.col("root").alias("node"), "root").distinct())


def gapless(df: DataFrame, groups: list[str], order: list, cells: list[str], out: str, counts: DataFrame | None = None) -> DataFrame:
    """Number rows 0.. within ``groups`` without gathering a group in one task.

    ``cells`` are columns that refine the groups and whose order agrees with
    ``order``: rows are ranked within (groups, cells) and shifted by the rows of
    the cells before. The cell table has at most groups x cells rows; ``counts``
    may give it from a slimmer table of the same rows.
    """
    keys = [*groups, *cells]
    sizes = (df if counts is None else counts).groupBy(*keys).agg(F.count("*").alias("_cell_n"))
    before = Window.partitionBy(*groups).orderBy(*cells).rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select(*keys, F.coalesce(F.sum("_cell_n").over(before), F.lit(0)).alias("_cell_start"))
    starts = starts.select(*[F.col(k).alias(f"_s_{k}") for k in keys], "_cell_start")
    ranked = df.withColumn("_in_cell", F.row_number().over(Window.partitionBy(*keys).orderBy(*order)) - 1)
    on = None
    for k in keys:
        c = F.col(k).eqNullSafe(F.col(f"_s_{k}"))
        on = c if on is None else on & c
    return (ranked.join(starts, on)
            .withColumn(out, (F.col("_in_cell") + F.col("_cell_start")).cast("long"))
            .drop("_in_cell", "_cell_start", *[f"_s_{k}" for k in keys]))


def table_exists(spark: SparkSession, path: str) -> bool:
    """Whether ``path`` holds anything, asked of Spark's own file systems."""
    jvm = spark._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return bool(p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p))

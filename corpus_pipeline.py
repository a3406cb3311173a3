"""Corpus pipeline: quality rules, near duplicates, shared passages, mixing, packing.

Each stage takes (spark, docs, sf_dir) and works on every row its predecessor
kept. All but the last return the columns of ``docs`` as they came, extra ones
included; the last returns pieces of token sequences.

Null, empty and repeated rows: a null or empty text fails the quality rules;
repeated rows are one group, of which one stays; a row without an id is never
the one of a group with ids that stays; an empty table passes through empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rawsieve.llm import chaining, minhash, mixing, packing, quality
from rawsieve.llm.common import SEPARATORS, folded, materialise, reach, table, unfolded
from rawsieve.llm.queries import tokenizer_path


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rule and the fences of their language and source."""
    reach(spark)
    keep = ["text", "lang", "source"]
    return unfolded(quality.judge(folded(docs, keep), store=False).where("_kept"), docs.columns, keep)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of similarity 0.8 on five-word shingles: the least id."""
    reach(spark)
    keep = ["doc_id", "text"]
    kept = minhash.link(docs).where("kept").select(F.col("doc_id").alias("_kept_id"), F.col("text_digest").alias("_kept_digest")).distinct()
    rows = folded(docs, keep).withColumn("_digest", F.xxhash64(F.coalesce("text", F.lit(""))))
    # an id alone may be null or name several texts
    rows = rows.join(kept, F.col("doc_id").eqNullSafe(F.col("_kept_id")) & (F.col("_digest") == F.col("_kept_digest")), "left_semi")
    once = Window.partitionBy("doc_id", "_digest").orderBy(F.lit(1))
    return unfolded(rows.withColumn("_copy", F.row_number().over(once)).where("_copy = 1"), docs.columns, keep)


def shared_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cut passages that a document of lesser id holds too; drop documents of which nothing is left."""
    reach(spark)
    keep = ["doc_id", "text", "n_chars"]
    cut = chaining.without_passages(folded(docs, keep), chaining.shared_passages(docs))
    cut = cut.where(~F.col("_cut") | (F.btrim(F.col("text"), F.lit(SEPARATORS)) != ""))
    if "n_chars" in docs.columns:
        kind = docs.schema["n_chars"].dataType
        cut = cut.withColumn("n_chars", F.when(F.col("_cut"), F.char_length("text").cast(kind)).otherwise(F.col("n_chars")))
    return unfolded(cut, docs.columns, keep)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as its source's target weight asks for."""
    reach(spark)
    keep = ["doc_id", "text", "source"]
    drawn = mixing.mix(folded(docs, keep), carry=["text", "source", "_rest"]).where("_copies > 0")
    return unfolded(drawn.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies").cast("int")))), docs.columns, keep)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 2048 tokens."""
    reach(spark)
    return packing.packed(docs, tokenizer_path("word_bpe_49k.json"))


STAGES = [
    ("quality rules", quality_rules),
    ("near duplicates", near_duplicates),
    ("shared passages", shared_passages),
    ("mixing", mixed_sources),
    ("packing", packed_sequences),
]

#: Tokenisation and chaining are not SQL; the stages are tested against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = materialise(docs, f"stage-{i}")
    return docs

"""Token counts behind a digest cache.

The cache is an append-only Parquet table (tokenizer digest, content digest,
tokens). A count looks its digests up, encodes each distinct missing text once
and appends the new rows; a rerun after a lost executor or a killed job finds
what was appended, and doubled rows are harmless because equal keys hold equal
counts.

Texts are normalised for the digest only in that null becomes empty: any
stronger rule could join texts whose counts differ.

Defined results: a null or empty text has 0 tokens; repeated rows are counted
once and returned as often as given; an empty table gives no rows; long texts
are encoded whole.
"""

from __future__ import annotations

import hashlib
import json
import os
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .common import materialise, table_exists

#: A blank beside other white space: where the word cache below may not cut.
_UNEVEN = re.compile(r" \s|\s ")
_ODD = re.compile("[\x1c-\x1f]")  # Python splits there, the tokenizer does not
_WIDE = re.compile("[^\x00-\xff]")
_SIGNS = frozenset(".,;:!?|()-\"")  # none of them begins a contraction
CACHE_ENTRIES = 400_000
JOINT = 8192  #: pieces encoded in one call
PART = 6 << 20  #: bytes of text handled at once


def tokenizer_version(path: str) -> str:
    """Digest of the vocabulary file and of the library that reads it."""
    h = hashlib.sha256()
    if path.endswith(".model"):
        import sentencepiece as lib
    else:
        import tokenizers as lib
    h.update(f"{lib.__name__} {lib.__version__}".encode())
    with open(path, "rb") as f:
        for block in iter(lambda: f.read(1 << 20), b""):
            h.update(block)
    return h.hexdigest()


#: Letters of Latin-1 only: one word to the tokenizer, unchanged by normalisation but for its case.
_plain = re.compile("[A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\xff]+").fullmatch


class Encoder:
    """Counts and ids as the library for the file gives them, without added tokens.

    ``cut`` names how texts may be cut so that the ids of the pieces, joined, are
    the ids of the text; the pieces' ids are then kept in a bounded dictionary.
    "blank": before single blanks (byte-level BPE whose words carry the blank);
    "space": at white space (BPE that drops it); None: whole texts only.
    """

    def __init__(self, path: str, counting: bool):
        self.cut, self.known, self.older, self.counting = None, {}, {}, counting
        if path.endswith(".model"):
            import sentencepiece

            model = sentencepiece.SentencePieceProcessor(model_file=path)
            self.batch = lambda texts: model.encode(texts, num_threads=1)
            return
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a Spark task has one core
        from tokenizers import Tokenizer

        model = Tokenizer.from_file(path)
        model.no_truncation()
        model.no_padding()
        self.batch = lambda texts: [e.ids for e in model.encode_batch_fast(texts, add_special_tokens=False)]
        with open(path) as f:
            spec = json.load(f)
        plain = not any(t["lstrip"] or t["rstrip"] or t["single_word"] or re.search(r"\s", t["content"]) for t in spec["added_tokens"])
        kind, before = json.dumps(spec["pre_tokenizer"]), spec["normalizer"]
        if plain and before is None and '"ByteLevel"' in kind and '"add_prefix_space": false' in kind and '"Split"' not in kind:
            self.cut = "blank"
        elif plain and '"behavior": "Removed"' in kind and r"[^\\s\\p{L}\\p{N}]+" in kind:
            self.cut = "space"
        if self.cut:
            suffix = spec["model"].get("end_of_word_suffix")
            vocab = spec["model"]["vocab"]
            self.marks = np.zeros(max(max(vocab.values()), *[t["id"] for t in spec["added_tokens"]]) + 1, bool)
            self.marks[[i for t, i in vocab.items() if (t.startswith("\u0120") if self.cut == "blank" else suffix and t.endswith(suffix))]] = True

    def split(self, text: str) -> list[str]:
        if self.cut == "space":
            if _ODD.search(text):
                return [text]
            # of Latin-1 texts without marks of special tokens only the small letters count
            return text.lower().split() if "<|" not in text and (text.isascii() or not _WIDE.search(text)) else text.split()
        if self.cut == "blank" and not _UNEVEN.search(text):
            first, *rest = text.split(" ")
            return [first, *[" " + w for w in rest]] if not text.endswith(" ") else [text]
        return [text]

    def learn(self, words: set[str]) -> dict:
        known, old = self.known, self.older
        new = words - known.keys()
        if len(known) + len(new) > CACHE_ENTRIES:  # two generations: what is asked for again moves on
            self.older = old = known
            self.known = known = {w: old[w] for w in words if w in old}
        if old:
            again = new & old.keys()
            known.update(zip(again, map(old.__getitem__, again), strict=True))
            new -= again
        ended = {}
        if self.cut == "blank":
            joint = [w for w in new if w[:1] == " "]
        elif self.cut == "space":
            joint = [w for w in new if _plain(w)]
            # letters and one closing sign are two words to the tokenizer
            ended = {w: (w[:-1], w[-1]) for w in new.difference(joint) if w[-1] in _SIGNS and len(w) > 1 and _plain(w[:-1])}
            stems = {x for pair in ended.values() for x in pair} - known.keys()
            joint = list(stems.difference(_SIGNS).union(joint))
            new = new.difference(ended).union(stems)
        else:
            joint = []
        rest = list(new.difference(joint)) if joint else list(new)
        for at in range(0, len(joint), JOINT):
            part = joint[at:at + JOINT]
            lists = [part[i:i + 128] for i in range(0, len(part), 128)]
            texts = [("" if self.cut == "blank" else " ").join(x) for x in lists]
            for some, ids in zip(lists, self.batch(texts), strict=True):
                ids = np.array(ids, np.uint32)
                marked = np.flatnonzero(self.marks[ids])
                if len(marked) != len(some):  # never seen; the plain way is always right
                    rest += some
                    continue
                bounds = np.append(marked, len(ids)) if self.cut == "blank" else np.append(0, marked + 1)
                if self.counting:
                    known.update(zip(some, np.diff(bounds).tolist(), strict=True))
                else:
                    whole, bounds = ids.tobytes(), (4 * bounds).tolist()
                    known.update(zip(some, [whole[i:j] for i, j in zip(bounds, bounds[1:], strict=False)], strict=True))
        for at in range(0, len(rest), JOINT):
            part = rest[at:at + JOINT]
            known.update(zip(part, [len(x) if self.counting else np.array(x, np.uint32).tobytes() for x in self.batch(part)], strict=True))
        for w, (stem, sign) in ended.items():
            known[w] = known[stem] + known[sign]
        return known

    def packed(self, texts: list[str]) -> list[list]:
        """For each text the counts, or the ids as little-endian bytes, of its pieces."""
        split = [self.split(t) for t in texts]
        get = self.learn(set().union(*split)).__getitem__
        return [list(map(get, words)) for words in split]

    def counts(self, texts: list[str]) -> list[int]:
        return [sum(x) for x in self.packed(texts)]

    def ids(self, texts: list[str]) -> list[bytes]:
        return [b"".join(x) for x in self.packed(texts)]


_HELD: dict[tuple[str, bool], Encoder] = {}
kernels.HELD.append(_HELD.clear)


def encoder(path: str, counting: bool) -> Encoder:
    """One encoder for a Python worker, kept over its tasks."""
    if (path, counting) not in _HELD:
        _HELD.clear()
        _HELD[path, counting] = Encoder(path, counting)
    return _HELD[path, counting]


def count_misses(misses: DataFrame, path: str) -> DataFrame:
    """(digest, text) to (digest, n_tokens)."""
    def run(batches):
        tokens, done = encoder(path, True), set()
        for batch in batches:
            # repeated rows of one id lie in one task: each text is encoded once
            new = [d not in done and not done.add(d) for d in batch.column("digest").to_pylist()]
            for part in kernels.pieces(batch.filter(pa.array(new, pa.bool_())), "text", PART):
                counts = tokens.counts(part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([part.column("digest"), pa.array(counts, pa.int64())], ["digest", "n_tokens"])

    return misses.mapInArrow(run, "digest binary, n_tokens long")


def cached_counts(docs: DataFrame, tokenizer: str, cache: str) -> DataFrame:
    """doc_id, n_bytes, n_tokens of every document, through the cache table at ``cache``."""
    spark = docs.sparkSession
    version = tokenizer_version(tokenizer)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    keyed = rows.withColumn("digest", F.unhex(F.sha2("text", 256)))
    slim = materialise(keyed.select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), "digest"), "token-keys")

    def stored():
        return (spark.read.schema("digest binary, n_tokens long, tokenizer string").parquet(cache).where(F.col("tokenizer") == version)
                .groupBy("digest").agg(F.max("n_tokens").alias("n_tokens")))

    misses = slim.groupBy("digest").agg(F.min("doc_id").alias("chosen"))
    if table_exists(spark, cache):
        misses = misses.join(stored(), "digest", "left_anti")
    # one row of each missing text: the digest decides, the id only says which rows need not move
    chosen = misses.select(F.col("digest").alias("_d"), "chosen")
    picked = keyed.join(chosen, F.col("doc_id").eqNullSafe(F.col("chosen")) & (F.col("digest") == F.col("_d"))).select("digest", "text")
    fresh = count_misses(picked, tokenizer).withColumn("tokenizer", F.lit(version))
    fresh.write.mode("append").partitionBy("tokenizer").parquet(cache)
    return slim.join(stored(), "digest").select("doc_id", "n_bytes", "n_tokens")


def cache_report(spark, cache: str) -> DataFrame:
    """Entries and tokens held for each tokenizer version."""
    return (spark.read.parquet(cache).dropDuplicates(["tokenizer", "digest"]).groupBy("tokenizer")
            .agg(F.count("*").alias("entries"), F.sum("n_tokens").alias("tokens")))

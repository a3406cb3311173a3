"""Near duplicates by MinHash with tensored banding, confirmed on full shingle sets.

A document is the set of its distinct k-word shingles. Two small collections of
``SUBKEYS`` sub-keys, each of ``DEPTH`` minhashes, are computed; the keys of the
``SUBKEYS ** 2`` tables are all pairs of one sub-key from each collection, so 40
minhashes give 100 tables of four. At similarity 0.8 a pair misses every table
with a chance below 1e-4.

Equal sets are one class from the start, so groups of copies cost one row. In a
table each bucket names its least class; members meet it through a join, never one
another, and those that disagree with it go on without it, round by round. Pairs
whose signatures agree on half of the minhashes tie
classes into families, and links are confirmed inside a family on full sets:
all pairs of a family of up to ``FAMILY`` classes in one task, with pairs that
are already connected skipped; larger families first against a few hubs, in
chunks, then the classes left outside the family's largest part against all
its members, in blocks of chunk pairs. Blocks return only links that connect.

Defined results: a null or empty text, or one without words, has no shingles and
is linked with nothing; a text with fewer than k words is one shingle; repeated
rows are linked; a row without an id is linked with texts of the same shingles and
never chosen if one of them has an id; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels
from .common import components, forget, materialise
from .kernels import U64

SUBKEYS, DEPTH = 10, 2
FAMILY, CHUNK, HUBS, CROWD = 1500, 1000, 48, 3
AGREE = 0.5
_N = 2 * SUBKEYS * DEPTH
_RNG = np.random.default_rng(77)
_FLIP = _RNG.integers(1, 2**63, _N, dtype=np.int64).astype(U64)
_TIMES = _RNG.integers(1, 2**63, _N, dtype=np.int64).astype(U64) | U64(1)
PART = 1 << 20


def shingle_sets(raw: np.ndarray, offs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(bounds of rows, hashes): each row's distinct shingles in order."""
    rows, h = kernels.Words(raw, offs).grams(k, short_whole=True)
    order = np.lexsort((h, rows))
    rows, h = rows[order], h[order]
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (rows[1:] != rows[:-1])
    rows, h = rows[keep], h[keep]
    return np.searchsorted(rows, np.arange(len(offs))), h


def digests(bounds: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits for each set."""
    out = []
    for salt in (0x5851F42D4C957F2D, 0x14057B7EF767814F):
        total = np.concatenate([[U64(0)], np.cumsum(kernels.mix(h ^ U64(salt)))]).astype(U64)
        out.append(kernels.mix(total[bounds[1:]] - total[bounds[:-1]]).view(np.int64))
    return out[0], out[1]


def signatures(bounds: np.ndarray, h: np.ndarray) -> np.ndarray:
    """32-bit minhashes, a row for each nonempty set (empty sets: all ones)."""
    n = len(bounds) - 1
    out = np.full((n, _N), 0xFFFFFFFF, np.uint32)
    full = np.flatnonzero(np.diff(bounds) > 0)
    if len(full):
        at = bounds[full]
        for i in range(_N):
            low = np.minimum.reduceat((h ^ _FLIP[i]) * _TIMES[i], at)
            out[full, i] = (low >> U64(32)).astype(np.uint32)
    return out


def table_keys(sig: np.ndarray) -> np.ndarray:
    """Keys of all tables, a row for each signature: the pairs of one sub-key from each collection."""
    sub = np.zeros((len(sig), 2 * SUBKEYS), U64)
    for d in range(DEPTH):
        sub = kernels.mix(sub + sig[:, d::DEPTH].astype(U64) + U64(d + 1))
    a, b = sub[:, :SUBKEYS, None], sub[:, None, SUBKEYS:]
    table = np.arange(SUBKEYS * SUBKEYS, dtype=U64).reshape(1, SUBKEYS, SUBKEYS)
    return kernels.mix(a * U64(3) + (b << U64(7) ^ b >> U64(57)) + table).reshape(len(sig), -1)


def _signed(docs: DataFrame, k: int) -> DataFrame:
    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", PART):
                bounds, h = shingle_sets(*kernels.buffers(part.column("text")), k)
                d1, d2 = digests(bounds, h)
                sig = signatures(bounds, h)
                cols = [part.column("doc_id"), part.column("text_digest"), pa.array(np.diff(bounds).astype(np.int64)), pa.array(d1), pa.array(d2),
                        pa.array([s.tobytes() for s in sig], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "text_digest", "n", "d1", "d2", "sig"])

    return docs.mapInArrow(run, "doc_id long, text_digest long, n long, d1 long, d2 long, sig binary")


def _keys(classes: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 2000):
                part = batch.slice(at, 2000)
                sig = np.frombuffer(b"".join(part.column("sig").to_pylist()), np.uint32).reshape(-1, _N)
                keys = table_keys(sig)
                cls = np.repeat(np.asarray(part.column("cls")), keys.shape[1])
                yield pa.RecordBatch.from_arrays([pa.array(keys.reshape(-1).view(np.int64)), pa.array(cls)], ["key", "cls"])

    return classes.select("cls", "sig").mapInArrow(run, "key long, cls long")


def _judged(pairs: DataFrame) -> DataFrame:
    """Whether the signatures of each pair agree on enough minhashes."""
    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint32).reshape(-1, _N) for c in ("sig_a", "sig_b"))
            yield pa.RecordBatch.from_arrays([batch.column("src"), batch.column("dst"), pa.array((a == b).mean(1) >= AGREE)], ["src", "dst", "agree"])

    return pairs.mapInArrow(run, "src long, dst long, agree boolean")


def connecting(sets: list[np.ndarray], labels: np.ndarray, queries: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Links (i, j) of similarity >= percent / 100 between ``queries`` and all sets that join different labels."""
    n = len(sets)
    sizes = np.array([len(s) for s in sets], np.int64)
    flat = np.concatenate(sets)
    words, ids = np.unique(flat, return_inverse=True)
    bounds = np.concatenate([[0], np.cumsum(sizes)])
    marked = np.zeros(len(words), bool)
    label = np.unique(labels, return_inverse=True)[1].copy()
    found = []
    for q in queries.tolist():
        fits = (100 * np.minimum(sizes, sizes[q]) >= percent * np.maximum(sizes, sizes[q])) & (label != label[q])
        at = np.flatnonzero(fits)
        if not len(at):
            continue
        own = ids[bounds[q]:bounds[q + 1]]
        marked[own] = True
        if 4 * len(at) >= n:
            common = np.add.reduceat(marked[ids], bounds[:-1], dtype=np.int64)[at]
        else:
            common = np.array([np.count_nonzero(marked[ids[bounds[i]:bounds[i + 1]]]) for i in at.tolist()], np.int64)
        marked[own] = False
        union = sizes[at] + sizes[q] - common
        for i in at[100 * common >= percent * union].tolist():
            if label[i] != label[q]:
                found.append((q, i))
                label[label == label[i]] = label[q]
    return found


def _blocks(rows: DataFrame, percent: int) -> DataFrame:
    """Links within each block. rows: (block, label, asks, cls, shingles); empty sets never come here."""
    def solve(held):
        sets = [np.frombuffer(s, U64) for s in held["shingles"]]
        cls = held["cls"]
        links = connecting(sets, held["label"].astype(np.int64), np.flatnonzero(held["asks"].astype(bool)), percent)
        if links:
            i = np.array(links)
            yield pa.RecordBatch.from_arrays([pa.array(cls[i[:, 0]].astype(np.int64)), pa.array(cls[i[:, 1]].astype(np.int64))], ["src", "dst"])

    names = ("block", "label", "asks", "cls", "shingles")

    def run(batches):
        held = []
        for batch in batches:
            cols = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in names}
            cuts = np.flatnonzero(cols["block"][1:] != cols["block"][:-1]) + 1
            at = 0
            for to in [*cuts.tolist(), batch.num_rows]:
                if at == to:
                    continue
                if held and held[-1]["block"][-1] != cols["block"][at]:
                    yield from solve({c: np.concatenate([h[c] for h in held]) for c in names})
                    held = []
                held.append({c: v[at:to] for c, v in cols.items()})
                at = to
        if held:
            yield from solve({c: np.concatenate([h[c] for h in held]) for c in names})

    dealt = rows.select(*names).repartition("block").sortWithinPartitions("block", "cls")
    return dealt.mapInArrow(run, "src long, dst long")


def _labelled(members: DataFrame, edges: DataFrame) -> DataFrame:
    roots = components(edges)
    return members.join(roots.withColumnRenamed("root", "label"), F.col("cls") == F.col("node"), "left").withColumn("label", F.coalesce("label", "cls")).drop("node")


def _large_families(sets: DataFrame, percent: int) -> DataFrame:
    """Links of families too large for one task."""
    chunks = F.ceil(F.col("size") / CHUNK).cast("int")
    rows = sets.withColumn("chunk", F.pmod(F.xxhash64("cls"), chunks).cast("int"))
    rank = F.xxhash64("cls", F.lit(3))
    # the few classes of least hash, by an aggregation that keeps no more than that many
    hubs = rows.groupBy("root").agg(F.slice(F.sort_array(F.collect_set(F.when(F.pmod(rank, F.greatest(F.lit(1), F.col("size") / (2 * HUBS)).cast("long")) == 0, F.struct(rank.alias("r"), F.col("cls").alias("hub"))))), 1, HUBS).alias("h"))
    hubs = hubs.select("root", F.explode("h.hub").alias("hub"))
    hub_rows = rows.join(hubs.select(F.col("hub")), F.col("cls") == F.col("hub")).drop("hub")
    name = lambda *c: F.concat_ws(":", *c)
    every = hub_rows.withColumn("chunk", F.explode(F.sequence(F.lit(0), chunks - 1)))
    first = every.select(name("root", "chunk").alias("block"), F.col("cls").alias("label"), F.lit(True).alias("asks"), "cls", "shingles").union(
        rows.join(hubs.select("hub"), F.col("cls") == F.col("hub"), "left_anti")
        .select(name("root", "chunk").alias("block"), F.col("cls").alias("label"), F.lit(False).alias("asks"), "cls", "shingles"))
    edges = materialise(_blocks(first, percent), "hub-links")
    known = materialise(_labelled(rows.select("root", "cls", "size", "chunk"), edges), "labels")
    parts = known.groupBy("root", "label").agg(F.count("*").alias("n"))
    main = parts.groupBy("root").agg(F.max(F.struct("n", "label"))["label"].alias("main")).withColumnRenamed("root", "_r")
    known = materialise(known.join(main, F.col("root") == F.col("_r")).select("root", "cls", "size", "chunk", "label", (F.col("label") != F.col("main")).alias("outside")), "outside")
    outs = known.where("outside").groupBy("root").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias("groups")).withColumnRenamed("root", "_r")
    all_rows = rows.select("cls", "shingles").withColumnRenamed("cls", "_c").join(known, F.col("cls") == F.col("_c")).join(outs, F.col("root") == F.col("_r"))
    group = F.pmod(F.xxhash64("cls", F.lit(9)), F.col("groups")).cast("int")
    base = all_rows.withColumn("g", F.explode(F.sequence(F.lit(0), F.col("groups") - 1))).where(~F.col("outside") | (F.col("g") != group))
    asks = all_rows.where("outside").withColumn("g", group).withColumn("chunk", F.explode(F.sequence(F.lit(0), chunks - 1)))
    second = base.select(name("root", "g", "chunk").alias("block"), "label", F.lit(False).alias("asks"), "cls", "shingles").union(
        asks.select(name("root", "g", "chunk").alias("block"), "label", F.lit(True).alias("asks"), "cls", "shingles"))
    return edges.union(materialise(_blocks(second, percent), "block-links"))


def _with_sets(docs: DataFrame, members: DataFrame, k: int) -> DataFrame:
    """Full sets of the member classes, from the text of the document that names the class."""
    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", PART):
                bounds, h = shingle_sets(*kernels.buffers(part.column("text")), k)
                d1, _ = digests(bounds, h)
                whole = h.tobytes()
                sets = [whole[8 * a:8 * b] for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
                keep = pa.array(d1 == np.asarray(part.column("d1")))
                out = pa.RecordBatch.from_arrays([*[part.column(c) for c in ("cls", "root", "size")], pa.array(sets, pa.binary())], ["cls", "root", "size", "shingles"])
                yield out.filter(keep)

    texts = docs.join(members.select("cls", "root", "size", "d1"), F.col("doc_id") == F.col("cls")).select("cls", "root", "size", "d1", "text")
    return texts.mapInArrow(run, "cls long, root long, size long, shingles binary").dropDuplicates(["cls"])


def _near(classes: DataFrame) -> DataFrame:
    """(src, dst) of classes that share a table and agree. classes: (cls, sig).

    In each bucket all meet its least class. Those that do not agree with it meet the
    least among themselves in the next round, and so on until each has met one that
    agrees or is alone. Of a bucket with over ``CROWD`` members the rejected are dealt
    anew by one more minhash, which the bucket's key names: unrelated members part, a
    pair at 0.8 stays together with that chance in each of its many tables, and so
    rounds grow with the logarithm of a bucket.
    """
    a = classes.select(F.col("cls").alias("_a"), F.col("sig").alias("sig_a"))
    b = classes.select(F.col("cls").alias("_b"), F.col("sig").alias("sig_b"))
    keys, near, turn, verdicts = _keys(classes), None, 0, []
    while True:
        centres = keys.groupBy("key").agg(F.min("cls").alias("dst"), F.count("*").alias("_n")).where("_n > 1").select(F.col("key").alias("_k"), "dst", F.col("_n").alias("size"))
        centres = materialise(centres, "centres")  # plain exchanges below: a hot key can be split
        held = keys.join(centres, F.col("key") == F.col("_k")).where("cls <> dst").select("key", F.col("cls").alias("src"), "dst", "size")
        held = materialise(held, "held")
        met = held.select("src", "dst").distinct()
        judged = materialise(_judged(met.join(a, F.col("src") == F.col("_a")).join(b, F.col("dst") == F.col("_b")).select("src", "dst", "sig_a", "sig_b")), "near")
        verdicts.append(judged)
        agreed = judged.where("agree").select("src", "dst")
        near = agreed if near is None else near.union(agreed)
        away = judged.where("not agree").select(F.col("src").alias("_s"), F.col("dst").alias("_d"))
        if away.isEmpty():
            found = materialise(near.distinct(), "near-pairs")
            forget(held, centres, *verdicts, *([keys] if turn else []))
            return found
        place = F.pmod(F.xxhash64("key", F.lit(turn)), F.lit(_N)).cast("int")
        deeper = F.when(F.col("size") > CROWD, F.xxhash64("key", F.substring(F.col("sig_a"), 4 * place + 1, F.lit(4)))).otherwise(F.col("key"))
        rejected = held.join(away, (F.col("src") == F.col("_s")) & (F.col("dst") == F.col("_d")))
        before, keys = keys, materialise(rejected.join(a, F.col("src") == F.col("_a")).select(deeper.alias("key"), F.col("src").alias("cls")), "rejected")
        forget(held, centres, *([before] if turn else []))
        turn += 1


def link(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept, text_digest) of every document; defaults are five words and 0.8.

    The digest of the text tells rows that share an id apart.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    signed = materialise(_signed(rows.withColumn("text_digest", F.xxhash64("text")), k), "signatures")
    classes = materialise(signed.where("n > 0").groupBy("d1", "d2").agg(F.min("doc_id").alias("cls"), F.min("sig").alias("sig")).where("cls is not null"), "classes")
    near = _near(classes)
    families = components(near, "families")
    sizes = families.groupBy("root").agg(F.count("*").alias("size")).withColumnRenamed("root", "_r")
    members = families.join(sizes, F.col("root") == F.col("_r")).join(classes, F.col("node") == F.col("cls")).select("cls", "root", "size", "d1")
    sets = materialise(_with_sets(rows, members, k), "sets")
    small = _blocks(sets.where(F.col("size") <= FAMILY).select(F.col("root").cast("string").alias("block"), F.col("cls").alias("label"), F.lit(True).alias("asks"), "cls", "shingles"), percent)
    large = sets.where(F.col("size") > FAMILY)
    edges = materialise(small, "links")
    if not large.isEmpty():
        edges = materialise(edges.union(_large_families(large, percent)), "all-links")
    forget(sets)
    roots = components(edges, "linked").select(F.col("node").alias("_node"), "root")
    named = classes.join(roots, F.col("cls") == F.col("_node"), "left").select(F.col("d1").alias("_d1"), F.col("d2").alias("_d2"), F.coalesce("root", "cls").alias("found"))
    out = signed.join(named, (F.col("d1") == F.col("_d1")) & (F.col("d2") == F.col("_d2")) & (F.col("n") > 0), "left")
    out = out.withColumn("component_id", F.coalesce("found", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"), "text_digest")

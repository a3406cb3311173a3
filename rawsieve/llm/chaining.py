"""Fuzzy shared passages by collinear chaining of word seeds.

Seeds are k-word shingles, thinned to the least of every ``WINDOW`` in a row, so
any run of ``WINDOW + k - 1`` equal words has a common seed. The documents that
hold a seed are joined to its first occurrence (least document) only: a passage
in thousands of documents gives thousands of matches, not their square. Pieces of
a passage may have other first holders than the whole, so runs of shared seeds
over ``SPANS`` words are joined to the first holder of the run in the same way. The
matches of a pair of documents are chained in both orders at once: the best
chain ending in a match is its weight plus the best earlier one, less a cost for
the words skipped on both sides, found as a prefix maximum in a Fenwick tree over
the places in the other document. Chains are aligned word by word: along their
diagonals, with the best break where the diagonal changes, and beyond their ends;
passages are the best stretches of the alignment with ``LEAST_WORDS`` words and
``PERCENT`` identity; wherever there is such a stretch, one is found.

Defined results: null or empty texts and texts under ``LEAST_WORDS`` words take
no part; rows without an id neither; rows that share an id are taken to share a
text; repeats inside one document are not reported, but
each place of a passage that a lesser document holds is; of two documents that share a
passage the one with the least id owns it; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels, meeting
from .common import forget, materialise
from .kernels import U64

K, WINDOW = 5, 4
LEAST_WORDS, PERCENT = 50, 80
GAP_COST, MISMATCH = 0.05, 2
MOST_SHIFT = 25  #: words by which neighbouring diagonals of one chain may differ
SPANS = (10, 20, 40)
PART = 1 << 20


def seeds(raw: np.ndarray, offs: np.ndarray, k: int = K, window: int = WINDOW):
    """(row, word place in the row, hash) of the thinned shingles."""
    words = kernels.Words(raw, offs)
    n = len(words.hash) - k + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, U64)
    h = np.zeros(n, U64)
    for j in range(k):
        h = h * U64(0x9E3779B97F4A7C15) + words.hash[j:j + n]
    h = kernels.mix(h)
    inside = words.row[:n] == words.row[k - 1:]
    low = U64((1 << 24) - 1)
    x = (h & ~low) | np.arange(n, dtype=U64)
    x[~inside] = U64(2**64 - 1)  # shingles over a border never win against others
    picks = kernels.sliding_min(x, min(window, n))
    span = np.arange(len(picks))
    whole = words.row[span] == words.row[span + min(window, n) - 1 + k - 1]
    at = (picks[whole] & low).astype(np.int64)
    # rows with fewer shingles than a window give their least one
    count = np.diff(words.first)
    few = np.flatnonzero((count >= k) & (count < window + k - 1))
    if len(few):
        a, b = words.first[few], words.first[few] + count[few] - k + 1
        least = np.minimum.reduceat(np.append(x, U64(2**64 - 1)), np.stack([a, b], 1).reshape(-1))[::2]
        at = np.concatenate([at, (least & low).astype(np.int64)])
    at = np.unique(at)
    row, place, h = words.row[at], at - words.first[words.row[at]], h[at] & ~U64(1)
    # all places of a shingle have one seed, so a passage is met each time a document holds it. Periodic text
    # would only meet the first period of another one; close repeats have a second, odd, seed that counts them.
    order = np.lexsort((place, h, row))
    same = np.zeros(len(at), bool)
    same[1:] = (h[order][1:] == h[order][:-1]) & (row[order][1:] == row[order][:-1])
    close = same.copy()
    close[1:] &= np.diff(place[order]) < LEAST_WORDS
    count = np.arange(len(at))
    count -= np.maximum.accumulate(np.where(close, 0, count))
    again = order[close]
    odd = kernels.mix(h[again] + count[close].astype(U64) * U64(0xD6E8FEB86659FD93)) | U64(1)
    return np.concatenate([row, row[again]]), np.concatenate([place, place[again]]), np.concatenate([h, odd])


def chains(x: np.ndarray, y: np.ndarray, weight: int = K, gap: float = GAP_COST) -> list[np.ndarray]:
    """Disjoint chains of matches (x, y), each increasing in both, the best first."""
    order = np.lexsort((-y, x))
    xs, ys = x[order].tolist(), y[order].tolist()
    rank = (np.unique(y[order], return_inverse=True)[1] + 1).tolist()
    n = len(xs)
    size = max(rank)
    best, who = [-1e18] * (size + 1), [-1] * (size + 1)
    score, back = [0.0] * n, [-1] * n
    for i in range(n):
        most, j, r = -1e18, -1, rank[i] - 1
        while r > 0:  # prefix maximum
            if best[r] > most:
                most, j = best[r], who[r]
            r -= r & -r
        shift = gap * (xs[i] + ys[i])
        if most - shift > 0:
            score[i], back[i] = weight + most - shift, j
        else:
            score[i] = float(weight)
        value, r = score[i] + shift, rank[i]
        while r <= size:
            if value > best[r]:
                best[r], who[r] = value, i
            r += r & -r
    used, out = [False] * n, []
    for i in np.argsort(-np.array(score), kind="stable").tolist():
        chain = []
        while i >= 0 and not used[i]:
            used[i] = True
            chain.append(i)
            i = back[i]
        if chain:
            out.append(order[chain[::-1]])
    return out


def align(a: np.ndarray, b: np.ndarray, x: np.ndarray, y: np.ndarray, k: int = K) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Columns (place in a, place in b, equal) along a chain; -1 where one side has no word."""
    pa_, pb_, eq_ = [], [], []

    def put(i, j, n):
        if n > 0:
            r = np.arange(n)
            pa_.append(i + r)
            pb_.append(j + r)
            eq_.append(a[i:i + n] == b[j:j + n])

    def skip(i, j, di, dj):
        if di or dj:
            pa_.append(np.concatenate([np.arange(i, i + di), np.full(dj, -1)]))
            pb_.append(np.concatenate([np.full(di, -1), np.arange(j, j + dj)]))
            eq_.append(np.zeros(di + dj, bool))

    left = int(min(x[0], y[0]))
    put(int(x[0]) - left, int(y[0]) - left, left)
    i, j = int(x[0]), int(y[0])
    for u, v in zip(x[1:].tolist(), y[1:].tolist(), strict=True):
        if u < i + 1 or v < j + 1:
            continue
        di, dj = u - i, v - j
        if di == dj:
            put(i, j, di)
        else:  # stay on this diagonal up to the best break, then on the next
            n = min(di, dj)
            here = np.concatenate([[0], np.cumsum(a[i:i + n] == b[j:j + n])])
            there = np.concatenate([[0], np.cumsum((a[u - n:u] == b[v - n:v])[::-1])])[::-1]
            cut = int(np.argmax(here + there))
            put(i, j, cut)
            skip(i + cut, j + cut, di - n, dj - n)
            put(u - (n - cut), v - (n - cut), n - cut)
        i, j = u, v
    put(i, j, min(len(a) - i, len(b) - j))
    if not pa_:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool)
    return np.concatenate(pa_), np.concatenate(pb_), np.concatenate(eq_)


def passages(eq: np.ndarray, least: int, percent: int) -> list[tuple[int, int]]:
    """Stretches of alignment columns that are long and alike enough, best score first.

    The best stretches at +1 a match and -``MISMATCH`` bound where a passage can
    lie. One that is long but not alike enough is searched for its best part of
    ``least`` columns at +(100 - percent) and -percent, a score that is below 0
    just where a part is not alike enough. A short one only ends the search there,
    not on its two sides.
    """
    worth = max(1, least * (percent - MISMATCH * (100 - percent)) / 100)  # what a passage scores at least
    out, todo = [], [(0, len(eq), False)]
    while todo:
        lo, hi, strict = todo.pop()
        if hi - lo < least:
            continue
        gain, loss, n = (100 - percent, percent, least) if strict else (1, MISMATCH, 0)
        total = np.concatenate([[0], np.cumsum(np.where(eq[lo:hi], gain, -loss))])
        value = total[n:] - np.minimum.accumulate(total[:len(total) - n])
        end = int(np.argmax(value)) + n
        if value[end - n] < (0 if strict else worth):
            continue
        begin = int(np.argmin(total[:end - n + 1]))
        if end - begin >= least:
            if 100 * int(eq[lo + begin:lo + end].sum()) >= percent * (end - begin):
                out.append((lo + begin, lo + end))
            else:
                todo.append((lo + begin, lo + end, True))
        todo += [(lo, lo + begin, strict), (lo + end, hi, strict)]
    return sorted(out)


def _known(docs: DataFrame) -> DataFrame:
    return docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")


def _seed_items(docs: DataFrame, k: int, window: int, buckets: int) -> DataFrame:
    """Packed seeds; the width of an item says whether its seed counts a close repeat."""
    def blocks(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", PART):
                row, at, h = seeds(*kernels.buffers(part.column("text")), k, window)
                yield np.asarray(part.column("doc_id"))[row], at.astype(np.int32), (h & U64(1)).astype(np.int32), h

    return docs.mapInArrow(meeting.packer(blocks, buckets), meeting.PACKED)


def spans(doc: np.ndarray, at: np.ndarray, h: np.ndarray, k: int, window: int, lengths=SPANS):
    """(index, index of the last seed, hash) of runs of shared seeds over at least each of ``lengths`` words.

    The input is in order of document and place, one seed a place. The runs have
    no gap a passage would not have, and where a run lies over an equal one (in
    periodic text) only the first is given.
    """
    n = len(at)
    out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, U64))]
    if not n:
        return out[0]
    joined = np.zeros(n, np.int64)
    joined[1:] = (doc[1:] != doc[:-1]) | (np.diff(at) > window)
    run = np.cumsum(joined)
    wide = int(at.max()) + 2
    key = run * wide + at  # rises with the index
    step = np.zeros(n, U64)
    step[1:] = kernels.mix(h[1:] + np.diff(at).astype(U64) * U64(0xD6E8FEB86659FD93))
    power = lambda base: np.cumprod(np.concatenate([np.ones(1, U64), np.full(n - 1, base, U64)]))
    total = np.concatenate([np.zeros(1, U64), np.cumsum(step * power(0x9E3779B97F4A7C15))])
    back = power(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
    for length in lengths:
        i = np.arange(n)
        j = np.searchsorted(key, key + length - k)
        fits = j < n
        fits[fits] = run[j[fits]] == run[i[fits]]
        i, j = i[fits], j[fits]
        # seeds and their distances from one place to the other, wherever in the table
        body = (total[j + 1] - total[i + 1]) * back[i]
        mark = kernels.mix(kernels.mix(h[i] + U64(length)) ^ kernels.mix(body))
        order = np.lexsort((i, mark))
        over = np.zeros(len(i), bool)
        a, b = order[:-1], order[1:]
        over[b] = (mark[a] == mark[b]) & (doc[i[a]] == doc[i[b]]) & (at[i[b]] - at[i[a]] < length)
        out.append((i[~over], j[~over], mark[~over]))
    return tuple(np.concatenate(c) for c in zip(*out, strict=True))


def _chain_batch(doc: np.ndarray, other: np.ndarray, x: np.ndarray, y: np.ndarray, k: int) -> list[tuple]:
    """(document, other, xs, ys) of the chains that can belong to a passage; the input is in order of the pair."""
    out = []
    cuts = np.flatnonzero((doc[1:] != doc[:-1]) | (other[1:] != other[:-1])) + 1
    for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(doc)], strict=True):
        if b - a < 2 or x[a:b].max() - x[a:b].min() < k:
            continue
        # places of a passage that a document holds twice lie on far diagonals: each is chained by itself, or
        # the better place would take the matches of the other as its own continuation
        off = y[a:b] - x[a:b]
        order = np.argsort(off, kind="stable")
        for part in np.split(order, np.flatnonzero(np.diff(off[order]) > MOST_SHIFT) + 1):
            xs, ys = x[a:b][part], y[a:b][part]
            if len(part) < 2 or xs.max() - xs.min() < k:
                continue
            for c in chains(xs, ys, k):
                if xs[c[-1]] - xs[c[0]] >= k:
                    out.append((int(doc[a]), int(other[a]), xs[c].tolist(), ys[c].tolist()))
    return out


CHAIN = "doc_id long, other_id long, x array<int>, y array<int>"


def _own_chains(held: DataFrame, k: int, window: int, buckets: int) -> DataFrame:
    """For each document, chains with the first holders of its seeds, and packed spans whose seeds have several.

    held: (doc_id, s), s a set of (at, odd, other_id, y). A span whose seeds have one holder
    on one diagonal is held by it, and no other document's span has need of it: if the
    first holder of a span were found by its seeds, so would be all the others.
    """
    def run(batches):
        for batch in batches:
            lists = batch.column("s")
            bounds, s = np.asarray(lists.offsets), lists.values
            ids = np.asarray(batch.column("doc_id"))
            row = np.repeat(np.arange(batch.num_rows), np.diff(bounds))
            at, odd, other, y = (np.asarray(s.field(f))[bounds[0]:bounds[-1]].astype(np.int64) for f in range(4))
            found = np.flatnonzero(other != ids[row])
            found = found[np.lexsort((y[found], at[found], other[found], row[found]))]
            chained = _chain_batch(ids[row[found]], other[found], at[found], y[found], k)
            plain = np.flatnonzero(odd == 0)
            plain = plain[np.lexsort((at[plain], row[plain]))]
            row, at, other, y = row[plain], at[plain], other[plain], y[plain]
            i, j, mark = spans(row, at, kernels.mix(other.astype(U64) * U64(0x9E3779B97F4A7C15) + y.astype(U64)), k, window)
            turn = np.zeros(len(at), np.int64)
            turn[1:] = np.cumsum((other[1:] != other[:-1]) | (np.diff(y) != np.diff(at)))
            several = turn[i] != turn[j]
            i, j, mark = i[several], j[several], mark[several]
            packed = meeting.pack((ids[row[i]], at[i].astype(np.int32), (at[j] - at[i]).astype(np.int32), mark), buckets, meeting.hot(buckets))
            yield _both(chained, packed)

    return held.mapInArrow(run, f"{CHAIN}, {meeting.PACKED}")


def _both(chained: list[tuple], packed: pa.RecordBatch) -> pa.RecordBatch:
    """Chains and packed rows under one schema."""
    kinds = (pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()))
    left = list(zip(*chained, strict=True)) if chained else [()] * 4
    cols = [pa.concat_arrays([pa.array(c, t), pa.nulls(packed.num_rows, t)]) for c, t in zip(left, kinds, strict=True)]
    cols += [pa.concat_arrays([pa.nulls(len(chained), c.type), c]) for c in packed.columns]
    return pa.RecordBatch.from_arrays(cols, [f.split()[0] for f in f"{CHAIN}, {meeting.PACKED}".split(", ")])


def _chain_rows(pairs: DataFrame, k: int) -> DataFrame:
    """Chains of each pair's matches: (doc_id, other_id, m), m a set of (x, y)."""
    def run(batches):
        for batch in batches:
            lists = batch.column("m")
            bounds, m = np.asarray(lists.offsets), lists.values
            n = np.diff(bounds)
            x, y = (np.asarray(m.field(f))[bounds[0]:bounds[-1]].astype(np.int64) for f in (0, 1))
            found = _chain_batch(np.repeat(np.asarray(batch.column("doc_id")), n), np.repeat(np.asarray(batch.column("other_id")), n), x, y, k)
            cols = list(zip(*found, strict=True)) if found else [()] * 4
            kinds = (pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], ["doc_id", "other_id", "x", "y"])

    return pairs.mapInArrow(run, CHAIN)


def _word_rows(docs: DataFrame) -> DataFrame:
    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, "text", PART):
                words = kernels.Words(*kernels.buffers(part.column("text")))
                whole = (words.hash >> U64(32)).astype(np.uint32).tobytes()
                b = (4 * words.first).tolist()
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([whole[i:j] for i, j in zip(b[:-1], b[1:], strict=True)], pa.binary())], ["doc_id", "words"])

    return docs.mapInArrow(run, "doc_id long, words binary")


FIELDS = ["doc_id", "first_word", "n_words", "other_id", "other_first_word", "other_n_words", "n_matches"]


def _aligned(rows: DataFrame, k: int, least: int, percent: int) -> DataFrame:
    """Passages of each chain. rows: (doc_id, other_id, x, y, ax, by, words_a, words_b); words begin at places ax and by."""
    def run(batches):
        for batch in batches:
            out = []
            for d, o, x, y, ax, by, wa, wb in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                i, j, eq = align(np.frombuffer(wa, np.uint32), np.frombuffer(wb, np.uint32), np.array(x) - ax, np.array(y) - by, k)
                for s, e in passages(eq, least, percent):
                    p, q = i[s:e][i[s:e] >= 0] + ax, j[s:e][j[s:e] >= 0] + by
                    if len(p) >= least and len(q):
                        out.append((d, p[0], p[-1] - p[0] + 1, o, q[0], q[-1] - q[0] + 1, int(eq[s:e].sum())))
            cols = list(zip(*out, strict=True)) if out else [()] * 7
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], FIELDS)

    return rows.mapInArrow(run, ", ".join(f"{f} long" for f in FIELDS))


def shared_passages(docs: DataFrame, k: int = K, window: int = WINDOW, least: int = LEAST_WORDS, percent: int = PERCENT) -> DataFrame:
    """One row for each passage of a document (word places) that a document of lesser id shares."""
    known = _known(docs)
    # a seed has about window / 2 words of its own, a word about six bytes
    size = known.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = 1 + size // (3 * window * meeting.BUCKET_ITEMS)
    shared, met = meeting.first_holders(_seed_items(known, k, window, buckets), buckets, "shared")
    held = shared.groupBy("doc_id").agg(F.collect_set(F.struct("at", "width", "other_id", "y")).alias("s"))
    own = materialise(_own_chains(held, k, window, buckets), "own-chains")
    forget(met)
    longer, met = meeting.first_holders(own.where("bucket is not null").select(*meeting.FIELDS), buckets, "spans")
    ends = F.array(*[F.struct((F.col("at") + w).cast("int").alias("x"), (F.col("y") + w).cast("int").alias("y")) for w in (F.lit(0), F.col("width"))])
    hits = longer.where("doc_id <> other_id").select("doc_id", "other_id", F.explode(ends).alias("p"))
    pairs = hits.groupBy("doc_id", "other_id").agg(F.collect_set("p").alias("m")).where(F.size("m") > 1)
    chained = own.where("bucket is null").select("doc_id", "other_id", "x", "y").union(_chain_rows(pairs, k))
    chained = materialise(chained.distinct(), "chains")
    forget(own, met)
    ids = chained.select("doc_id").union(chained.select("other_id")).distinct().withColumnRenamed("doc_id", "_d")
    words = materialise(_word_rows(known.join(ids, F.col("doc_id") == F.col("_d")).select("doc_id", "text")).dropDuplicates(["doc_id"]), "words")

    def part(side, places, name):
        """The words that a passage of the chain can reach: beyond its ends by a few times the least length."""
        reach = 4 * least
        begin = F.greatest(F.lit(0), F.element_at(places, 1) - reach)
        size = F.element_at(places, -1) + reach - begin
        words_ = words.select(F.col("doc_id").alias(f"_{name}"), F.col("words").alias(f"_words_{name}"))
        return words_, F.col(side) == F.col(f"_{name}"), begin, F.substring(F.col(f"_words_{name}"), 4 * begin + 1, 4 * size)

    one, on, ax, wa = part("doc_id", "x", "a")
    rows = chained.join(one, on).select("doc_id", "other_id", "x", "y", ax.alias("ax"), wa.alias("words_a"))
    two, on, by, wb = part("other_id", "y", "b")
    rows = rows.join(two, on).select("doc_id", "other_id", "x", "y", "ax", by.alias("by"), "words_a", wb.alias("words_b"))
    return _aligned(rows, k, least, percent).distinct()


def without_passages(docs: DataFrame, found: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with the listed word spans cut from their texts, and the struct-free flag ``_cut`` on changed rows."""
    spans = found.groupBy("doc_id").agg(F.collect_set(F.struct("first_word", "n_words")).alias("_spans")).withColumnRenamed("doc_id", "_d")
    joined = docs.join(spans, F.col("doc_id") == F.col("_d"), "left").drop("_d")
    names = docs.columns
    place = names.index(text)

    def run(batches):
        kernels.release()
        for batch in batches:
            for part in kernels.pieces(batch, text, PART):
                raw, offs = kernels.buffers(part.column(text))
                lists = part.column("_spans")
                counts = np.diff(np.asarray(lists.offsets))
                old = part.column(text)
                changed = np.flatnonzero(counts > 0)
                cut = np.zeros(part.num_rows, bool)
                if len(changed):
                    words = kernels.Words(raw, offs)
                    texts = old.to_pylist()
                    for i in changed.tolist():
                        n = words.first[i + 1] - words.first[i]
                        s = np.array([(d["first_word"], d["n_words"]) for d in lists[i].as_py()], np.int64)
                        s = s[s[:, 0] + s[:, 1] <= n]
                        starts, ends = kernels.merged(s[:, 0], s[:, 0] + s[:, 1])
                        body, at, kept = raw[offs[i]:offs[i + 1]].tobytes(), 0, []
                        for a, b in zip(starts.tolist(), ends.tolist(), strict=True):
                            kept.append(body[at:words.start[words.first[i] + a] - offs[i]])
                            at = words.end[words.first[i] + b - 1] - offs[i]
                        kept.append(body[at:])
                        texts[i], cut[i] = b"".join(kept).decode(), len(s) > 0
                    old = pa.array(texts, part.schema.field(text).type)
                cols = [part.column(c) for c in names]
                cols[place] = old
                yield pa.RecordBatch.from_arrays([*cols, pa.array(cut)], [*names, "_cut"])

    schema = docs.select("*", F.lit(False).alias("_cut")).schema
    return joined.select(*names, "_spans").mapInArrow(run, schema)

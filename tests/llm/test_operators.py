"""The corpus operators against brute force, and on odd rows."""

import collections
import hashlib
import math
import random
import re
import wave
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rawsieve.llm import chaining, kernels, language, meeting, minhash, mixing, packing, quality, runlength, sharding, telephony, token_counts
from rawsieve.llm.common import components, folded, scratch
from rawsieve.llm.queries import tokenizer_path

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()),
                       T.StructField("key", T.LongType()), T.StructField("_copies", T.StringType()), T.StructField("_d", T.StringType()), T.StructField("h", T.StringType()), T.StructField("shard", T.StringType())])


def words(text):
    return WORD.findall(text or "")


@pytest.fixture(scope="module")
def corpus():
    """Copies, near copies, shared passages, periodic text, nulls, empties, a long text, repeated rows, ties."""
    rng = random.Random(4)
    voc = [f"w{i}" for i in range(4000)]
    passages = [[rng.choice(voc) for _ in range(90)] for _ in range(4)]
    base = [rng.choice(voc) for _ in range(80)]
    rows = []
    for i in range(160):
        w = [rng.choice(voc) for _ in range(rng.randrange(20, 180))]
        if i % 4 == 0:
            at = rng.randrange(len(w))
            w = w[:at] + passages[i // 4 % 4] + w[at:]
        if i % 5 == 1:
            w = list(base)
            for _ in range(rng.randrange(8)):
                w[rng.randrange(len(w))] = rng.choice(voc)
        rows.append((i, " ".join(w)))
    rows += [(200, None), (201, ""), (202, " \n\t "), (203, "One"), (204, "one"), (205, "a b"), (206, "ab " * 700), (207, rows[3][1]), (208, rows[3][1]), (209, "##$$ " * 90),
             (210, "ligne été\n" * 40), (211, " ".join(rng.choice(voc) for _ in range(30000)))]
    rows += [rows[10], rows[10]]
    langs = ["en", "fr", None]
    return [(d, t, langs[d % 3], f"s{d % 4}" if d % 7 else None, d, "x", "y", "z", "q") for d, t in rows]


@pytest.fixture(scope="module")
def docs(spark, corpus):
    return spark.createDataFrame(corpus, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def rows_of(df):
    return [tuple(r) for r in df.collect()]


# --- kernels ----------------------------------------------------------------

def test_kernels():
    rng = np.random.default_rng(0)
    raw = rng.integers(97, 101, 3000).astype(np.uint8)
    for k in (1, 2, 3, 7, 64, 200):
        g, seen = kernels.byte_grams(raw, k), {}
        assert len(g) == len(raw) - k + 1 and all(seen.setdefault(raw[i:i + k].tobytes(), x) == x for i, x in enumerate(g))
        assert len(set(seen.values())) == len(seen)
    x = rng.integers(0, 99, 500).astype(np.uint64)
    for w in (1, 2, 3, 8, 201, 500):
        assert (kernels.sliding_min(x, w) == np.lib.stride_tricks.sliding_window_view(x, w).min(1)).all()
    texts = ["A b", "", "a B\x0bc ", "é x a"]
    body = "".join(texts).encode()
    w = kernels.Words(np.frombuffer(body, np.uint8), np.cumsum([0, *[len(t.encode()) for t in texts]]))
    assert np.diff(w.first).tolist() == [2, 0, 3, 2]
    assert w.hash[0] == w.hash[2] == w.hash[6] and w.hash[1] == w.hash[3]


def test_components(spark):
    edges = [(5, 4), (4, 3), (9, 8), (3, 1), (8, 8), (20, 30), (30, 40), (40, 50), (50, 60)]
    got = dict(rows_of(components(spark.createDataFrame(edges, "src long, dst long"))))
    assert got == {5: 1, 4: 1, 3: 1, 1: 1, 9: 8, 8: 8, 20: 20, 30: 20, 40: 20, 50: 20, 60: 20}
    assert rows_of(components(spark.createDataFrame([], "src long, dst long"))) == []
    with pytest.raises(RuntimeError):
        components(spark.createDataFrame(edges, "src long, dst long"), most_rounds=1)


# --- 1 ----------------------------------------------------------------------

def test_language(spark, docs, empty):
    from tests.conftest import SMALL

    d = spark.read.parquet(f"{SMALL.replace('0.001', '0.01')}/documents.parquet")
    held = F.pmod("doc_id", F.lit(3)) == 1
    p = language.predict(d, language.train(d.where(~held))).join(d.select(F.col("doc_id").alias("i"), "lang"), F.col("doc_id") == F.col("i"))
    right, n = p.where(held & (F.length("lang") > 0)).agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double")), F.count("*")).first()
    assert right > 0.97 and n > 300
    got = {r[0]: r[1:] for r in rows_of(language.predict(docs, language.train(docs)))}
    assert got[200] == got[201] == got[202] == ("und", 0.0) and got[207] == got[208] and all(0 <= s <= 1 for _, s in got.values())
    assert language.train(empty) == {} and rows_of(language.predict(empty, {})) == []
    assert {r[1] for r in rows_of(language.predict(docs, {}))} == {"und"}


# --- 2 ----------------------------------------------------------------------

def test_language_by_hand(spark, docs, corpus):
    """Profiles and distances in plain Python."""
    def grams(text):
        out, c = [], [" "]
        for x in text.lower():
            x = x if x.isalpha() else " "
            if x != " " or c[-1] != " ":
                c.append(x)
        c = c if c[-1] == " " else [*c, " "]
        c = c if len(c) > 1 else [" ", " "]
        for n in (1, 2, 3):
            for i in range(len(c) - n + 1):
                g = c[i:i + n]
                if (n == 1 and g[0] != " ") or (n == 2 and g != [" ", " "]) or (n == 3 and g[1] != " "):
                    out.append("".join(g))
        return out

    slot = {c: int(language._codes()[ord(c)]) for c in {x for r in corpus for x in (r[1] or "").lower()} | {" "}}
    code = lambda g: ((len(g) - 1) << 30) | sum(slot.get(c, 0) << (10 * (len(g) - 1 - i)) for i, c in enumerate(g))
    ranked = lambda texts: [k for k, _ in sorted(collections.Counter(code(g) for t in texts for g in grams(t)).items(), key=lambda x: (-x[1], x[0]))][:language.PROFILE]
    learned = {lang: ranked([r[1] for r in corpus if r[2] == lang and r[1]]) for lang in ("en", "fr")}
    profiles = language.train(docs)
    assert {k: v.tolist() for k, v in profiles.items()} == learned
    for d, p, score in rows_of(language.predict(docs, profiles)):
        text = next(r[1] for r in corpus if r[0] == d)
        own = ranked([text or ""])
        if not own:
            assert (p, score) == ("und", 0.0)
            continue
        away = {k: sum(min(abs(v.index(g) - i), 400) if g in v else 400 for i, g in enumerate(own)) for k, v in learned.items()}
        best = min(sorted(away), key=away.get)
        assert p == best and abs(score - (1 - away[best] / (400 * len(own)))) < 1e-12


def test_companding_tables():
    mu, a = telephony.mulaw_table().astype(int), telephony.alaw_table().astype(int)
    assert mu[0x80] == 32124 and mu[0x00] == -32124 and mu[0xFF] == 0 and mu[0x7F] == 0
    assert a[0xD5] == 8 and a[0x55] == -8 and a[0xAA] == 32256 and a[0x2A] == -32256
    for t in (mu, a):
        assert (telephony.encode_companded(t.astype(np.int16), t.astype(np.int16)) == telephony.encode_companded(t[telephony.encode_companded(t.astype(np.int16), t.astype(np.int16))].astype(np.int16), t.astype(np.int16))).all()
        assert (t[telephony.encode_companded(t.astype(np.int16), t.astype(np.int16))] == t).all()


def test_adpcm(tmp_path):
    pcm = (8000 * np.sin(np.arange(2000) / 9)).astype(np.int16)
    out = telephony.decode_ima(telephony.encode_ima(pcm)).reshape(-1)[:2000]
    assert np.abs(out.astype(int) - pcm).mean() < 500
    # one block, sample by sample
    block = telephony.encode_ima(pcm)[3]
    now, index = int.from_bytes(block[:2].tobytes(), "little", signed=True), int(block[2])
    slow = [now]
    for b in block[4:].tolist():
        for n in (b & 15, b >> 4):
            step = int(telephony.IMA_STEPS[index])
            d = ((2 * (n & 7) + 1) * step) >> 3
            now = max(-32768, min(32767, now - d if n & 8 else now + d))
            index = max(0, min(88, index + int(telephony.IMA_MOVES[n])))
            slow.append(now)
    assert telephony.decode_ima(block[None]).tolist() == [slow]
    up = telephony.upsample2(pcm)
    assert (up[::2] == pcm).all() and np.abs(up[1:-3:2].astype(float) - 8000 * np.sin((np.arange(1998) + 0.5) / 9)).max() < 400
    (tmp_path / "x.wav").write_bytes(telephony.to_wav(pcm.tobytes(), telephony.PCM, 8000, 16))
    with wave.open(str(tmp_path / "x.wav")) as w:
        assert w.getframerate() == 8000 and w.readframes(9999) == pcm.tobytes()


def test_telephony(spark, docs, empty, corpus):
    media = telephony.resampled(telephony.store_media(docs))
    got = {r[0]: r for r in rows_of(telephony.decode_media(media))}
    for row in corpus:
        b = (row[1] or "").encode()
        p = b + bytes(-len(b) % 64 or (0 if b else 64))
        r = got[row[0]]
        assert r[1:5] == (len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert r[5] == len(p) + 44 and r[6] == hashlib.sha256(telephony.to_wav(p)).hexdigest()
    assert got[207][1:] == got[208][1:]
    assert telephony.decode_media(media).count() == len(corpus) and rows_of(telephony.decode_media(telephony.resampled(telephony.store_media(empty)))) == []
    tag, rate, data = telephony.from_wav(media.where("doc_id = 205").first()["pcm"])
    x = telephony.mulaw_table()[np.frombuffer(b"a b" + bytes(61), np.uint8)].astype(int)
    assert (tag, rate) == (telephony.PCM, 4000) and list(data) == [((a + b) // 2 // 256) + 128 for a, b in zip(x[::2], x[1::2], strict=True)]
    assert got[205][7].endswith(f";pcm={zlib.crc32(data):08x}")


def test_pcm_sink(spark, empty):
    """Mu-law, A-law, null and no files."""
    path = scratch(spark, "pcm")
    body = bytes(range(64))
    rows = spark.createDataFrame([(1, telephony.to_wav(body)), (2, telephony.to_wav(body, telephony.ALAW)), (3, None)], "doc_id long, media binary")
    telephony.write_pcm(rows, path)
    got = {r["doc_id"]: r["pcm"] for r in spark.read.parquet(path).collect()}
    for i, table in ((1, telephony.mulaw_table()), (2, telephony.alaw_table())):
        tag, rate, data = telephony.from_wav(bytes(got[i]))
        assert (tag, rate, len(data)) == (telephony.PCM, 16000, 4 * 64) and np.frombuffer(data, "<i2")[::2].tolist() == table[:64].tolist()
    assert got[3] is None
    path = scratch(spark, "pcm")
    telephony.write_pcm(rows.limit(0), path)
    assert spark.read.parquet(path).count() == 0


# --- 3 ----------------------------------------------------------------------

def links(rows, k, percent=80):
    sets = {}
    for r in rows:
        w = words(re.sub("[A-Z]", lambda m: m[0].lower(), r[1] or ""))
        sets[r[0]] = {tuple(w[i:i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(i for i in sets if sets[i])
    for n, i in enumerate(ids):
        for j in ids[:n]:
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: (len(s), find(i)) for i, s in sets.items()}


@pytest.mark.parametrize("k", [2, 5])
def test_minhash(docs, empty, corpus, k):
    got = rows_of(minhash.link(docs, k))
    want = links(corpus, k)
    assert len(got) == len(corpus)
    assert all(want[d] == (n, c) and kept == (c == d) for d, n, c, kept, _ in got)
    if k == 2:
        assert rows_of(minhash.link(empty, k)) == []


def test_minhash_heads_that_disagree(spark):
    rng = np.random.default_rng(6)
    sig = rng.integers(0, 2**32, (4, minhash._N)).astype(np.uint32)
    sig[3] = sig[2]  # near copies behind two unrelated heads that share their tables' values only
    sig[3, -1] += 1
    used = [c * minhash.SUBKEYS * minhash.DEPTH + d for c in range(2) for d in range(minhash.DEPTH)]
    sig[:2, used] = sig[2, used]
    sig[3, [i for i in range(2 * minhash.SUBKEYS * minhash.DEPTH) if i not in used and i % minhash.DEPTH == 0]] += 1
    shared = set(minhash.table_keys(sig)[0])
    assert all(len(shared & set(k)) == 1 for k in minhash.table_keys(sig)[1:])
    classes = spark.createDataFrame([(i, bytearray(s.tobytes())) for i, s in enumerate(sig)], "cls long, sig binary")
    assert rows_of(minhash._near(classes)) == [(3, 2)]


def test_minhash_in_a_crowd(spark):
    rng = np.random.default_rng(8)
    some = lambda n: rng.integers(1, 2**63, n).astype(np.uint64)
    pairs, crowd = 6, 500
    sets, ids, want = [], [], []
    for p in range(pairs):
        base = some(100)  # a pair of similarity 0.83 behind a crowd of lesser ids and of 0.38 to it
        sets += [np.concatenate([rng.permutation(base[:91])[:55], some(45)]) for _ in range(crowd)] + [base, np.concatenate([base[:91], some(9)])]
        want.append((10**6 + 2 * p, 10**6 + 2 * p + 1))
        ids += [*range(p * crowd, (p + 1) * crowd), *want[-1]]
    sig = minhash.signatures(np.arange(0, 100 * len(sets) + 1, 100), np.concatenate(sets))
    classes = spark.createDataFrame([(i, bytearray(x.tobytes())) for i, x in zip(ids, sig, strict=True)], "cls long, sig binary")
    root = dict(rows_of(components(minhash._near(classes))))
    assert all(root.get(a, a) == root.get(b, b) for a, b in want)


def test_minhash_large_families(docs, corpus, monkeypatch):
    for name, v in (("FAMILY", 8), ("CHUNK", 7), ("HUBS", 2)):
        monkeypatch.setattr(minhash, name, v)
    assert {r[0]: r[1:3] for r in rows_of(minhash.link(docs, 2))} == links(corpus, 2)


def test_tensored_keys():
    sig = np.random.default_rng(0).integers(0, 2**32, (3, minhash._N)).astype(np.uint32)
    sig[1] = sig[0]
    sig[1, minhash.SUBKEYS * minhash.DEPTH:] += 1  # the second collection differs in every value
    keys = minhash.table_keys(sig)
    assert keys.shape == (3, minhash.SUBKEYS ** 2) and not set(keys[0]) & set(keys[1])
    sig[1, minhash.SUBKEYS * minhash.DEPTH:] -= 1
    assert (minhash.table_keys(sig)[0] == minhash.table_keys(sig)[1]).all()


# --- 4 ----------------------------------------------------------------------

ODD = ["a  b", " x", "x ", "", "a\n b <|endoftext|> c<|endoftext|>d", "́x y", "Σας ΟΔΟΣ ", "it's 'S don't", "\n\nab\tc d", "İstanbul a1b2 _x_ \x1cq", "a\x85b   c​d", "<|ENDOFTEXT|> x",
       "It'S a. ß. ŒUVRE É. x... y.. 's. (a) a-b don't. ÇA-VA ª. µ İ. Ǆ. 3. 3a. a3. ...", "é. É́. à"]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json", "piece_bpe_32k.model"])
def test_encoder(corpus, name, monkeypatch):
    monkeypatch.setattr(token_counts, "CACHE_ENTRIES", 3000)
    e = token_counts.Encoder(tokenizer_path(name), False)
    texts = ODD + [r[1] or "" for r in corpus]
    want = [np.array(x, np.uint32).tobytes() for x in e.batch(texts)]
    assert [e.ids([t])[0] for t in texts] == want and e.ids(texts) == want
    assert token_counts.Encoder(tokenizer_path(name), True).counts(texts) == [len(x) // 4 for x in want]


def test_token_cache(spark, docs, empty, corpus):
    path, cache = tokenizer_path("byte_bpe_50k.json"), scratch(spark, "cache")
    e = token_counts.Encoder(path, True)
    want = collections.Counter((r[0], len((r[1] or "").encode()), e.counts([r[1] or ""])[0]) for r in corpus)
    assert collections.Counter(rows_of(token_counts.cached_counts(docs.where("doc_id < 100"), path, cache))) == collections.Counter({k: v for k, v in want.items() if k[0] < 100})
    before = spark.read.parquet(cache).count()
    assert collections.Counter(rows_of(token_counts.cached_counts(docs, path, cache))) == want
    after = spark.read.parquet(cache)
    distinct = after.select("digest").distinct().count()
    assert distinct == len({r[1] or "" for r in corpus}) <= after.count() <= distinct + 2 and before <= len({r[1] for r in corpus if r[0] < 100}) + 2
    token_counts.cached_counts(docs, path, cache)
    assert spark.read.parquet(cache).count() == after.count()  # nothing is encoded twice
    assert token_counts.cache_report(spark, cache).count() == 1
    assert rows_of(token_counts.cached_counts(empty, path, scratch(spark, "cache"))) == []


# --- 5 ----------------------------------------------------------------------

def text_rows(spark, rows):
    return spark.createDataFrame([(d, " ".join(w)) for d, w in rows], "doc_id long, text string")


def test_chains_are_best():
    rng = random.Random(1)
    for _ in range(60):
        n = rng.randrange(1, 12)
        pts = list({(rng.randrange(20), rng.randrange(20)) for _ in range(n)})
        x, y = (np.array(c) for c in zip(*pts, strict=True))
        found = chaining.chains(x, y, 5, 0.3)
        order = sorted(pts)
        best = {}
        for p in order:
            best[p] = 5 + max([0, *[best[q] - 0.3 * (p[0] - q[0] + p[1] - q[1]) for q in best if q[0] < p[0] and q[1] < p[1]]])
        score = lambda c: 5 * len(c) - 0.3 * sum((x[b] - x[a]) + (y[b] - y[a]) for a, b in zip(c, c[1:], strict=False))
        assert abs(score(found[0].tolist()) - max(best.values())) < 1e-9
        assert sorted(i for c in found for i in c.tolist()) == list(range(len(pts)))
        assert all((np.diff(x[c]) > 0).all() and (np.diff(y[c]) > 0).all() for c in found)


def test_alignment():
    a = np.arange(100, dtype=np.uint32)
    b = np.concatenate([np.arange(900, 910), a[5:40], a[43:60], [7777, 7778], a[60:90]]).astype(np.uint32)
    i, j, eq = chaining.align(a, b, np.array([8, 50, 70]), np.array([13, 52, 74]))
    assert eq.sum() == 35 + 17 + 30
    (s, e), = chaining.passages(eq, 50, 80)
    assert i[s:e][i[s:e] >= 0].min() == 5 and i[s:e].max() == 89


def test_passages_beside_better_short_runs():
    off = np.zeros(30, bool)
    late = np.ones(60, bool)
    late[[10, 19, 28, 37, 46]] = False
    (s, e), = chaining.passages(np.concatenate([off, np.ones(45, bool), off, late, off]), 50, 80)
    assert (s, e) == (105, 165)
    rng = np.random.default_rng(3)
    assert chaining.passages(np.concatenate([off, np.ones(45, bool), off]), 50, 80) == []  # unrelated words beside a run are no part of it
    for _ in range(200):  # wherever a stretch is long and alike enough, and no end of it is mostly unlike, one is found
        eq = rng.random(110) < rng.choice([0.5, 0.7, 0.75, 0.8, 0.85, 0.95])
        score, same = (np.concatenate([[0], np.cumsum(np.where(eq, *w))]) for w in ((1, -chaining.MISMATCH), (1, 0)))
        some = any(100 * (same[j] - same[i]) >= 80 * (j - i) and score[i] == score[i:j + 1].min() and score[j] == score[i:j + 1].max() for i in range(61) for j in range(i + 50, 111))
        found = chaining.passages(eq, 50, 80)
        assert (found or not some) and all(j - i >= 50 and 100 * eq[i:j].sum() >= 80 * (j - i) for i, j in found)


def test_passages_with_changed_words(spark):
    rng = random.Random(12)
    some = lambda n: [f"v{rng.randrange(50000)}" for _ in range(n)]
    rows, n = [], 100
    for i in range(n):
        p = some(80)
        q = list(p)
        for at in rng.sample(range(80), 12):  # 85 % alike
            q[at] = some(1)[0]
        rows += [(i, some(40) + p + some(40)), (n + i, some(40) + q + some(40))]
    got = rows_of(chaining.shared_passages(text_rows(spark, rows)))
    assert all(r[0] == n + r[3] for r in got) and len({r[0] for r in got}) >= 0.98 * n


def test_passages(docs, empty, corpus):
    rows = rows_of(chaining.shared_passages(docs))
    owners = {}
    for d, *_ in sorted(r for r in corpus if r[0] < 160 and r[0] % 4 == 0 and r[0] % 5 != 1):
        owners.setdefault(d // 4 % 4, []).append(d)
    want = {d for ids in owners.values() for d in ids[1:]}
    got = {r[0] for r in rows}
    clean = {d for d, t, *_ in corpus if d < 160 and d % 4 and d % 5 != 1} - {3}
    assert want <= got and not clean & got and {207, 208} <= got
    text = {r[0]: words(r[1]) for r in corpus}
    for d, a, n, o, b, m, same in rows:
        assert o < d and n >= 50 and a + n <= len(text[d]) and b + m <= len(text[o]) and same >= 0.8 * n
        assert len(set(text[d][a:a + n]) & set(text[o][b:b + m])) >= 0.7 * len(set(text[d][a:a + n]))
    cut = chaining.without_passages(folded(docs, ["doc_id", "text"]), chaining.shared_passages(docs))
    assert cut.columns == ["doc_id", "text", "_rest", "_cut"] and cut.count() == len(corpus)
    left = {r["doc_id"]: r["text"] for r in cut.collect()}
    assert all(left[d] == t for d, t, *_ in corpus if d in clean or not t) and left[207] == ""
    assert all(len(words(left[d])) < len(text[d]) - 49 for d in want)
    assert rows_of(chaining.shared_passages(empty)) == []


def test_passage_met_each_time(spark):
    rng = random.Random(8)
    some = lambda n: [f"v{rng.randrange(50000)}" for _ in range(n)]
    p, stray = some(70), some(30)
    rows = [(1, some(30) + p + some(30)), (2, some(20) + p + some(90) + p + some(10)), (3, stray[:12] * 30), (4, some(9) + stray[:12] * 20)]
    got = rows_of(chaining.shared_passages(text_rows(spark, rows)))
    assert {r[1] for r in got if r[0] == 2 and r[2] >= 65} == {20, 180}
    assert any(r[0] == 4 and r[3] == 3 and r[2] >= 230 for r in got)  # periodic text meets periodic text whole


def test_spans_do_not_depend_on_the_batch():
    rng = np.random.default_rng(5)
    at, h = np.cumsum(rng.integers(1, 4, 60)), rng.integers(0, 2**63, 60).astype(np.uint64)
    i, j, mark = chaining.spans(np.zeros(60, np.int64), at, h, 5, 12)
    doc, ats, hs = np.repeat([0, 1], [7, 60]), np.concatenate([at[:7] + 500, at + 30]), np.concatenate([h[7:14], h])
    i2, j2, mark2 = chaining.spans(doc, ats, hs, 5, 12)
    assert len(mark) == len(set(mark.tolist())) > 90 and (at[j] - at[i] + 5 >= 10).all()
    assert sorted(mark2[i2 >= 7].tolist()) == sorted(mark.tolist()) and (doc[i2] == doc[j2]).all()


def test_passages_by_hand(spark):
    """Every ungapped stretch of 50 words that is 85 % alike on some diagonal of two documents is covered, but for a fifth at its ends, and whatever is reported is alike."""
    rng = random.Random(21)
    some = lambda n: [f"v{rng.randrange(9000)}" for _ in range(n)]
    pool, rows = [some(70) for _ in range(4)], []
    for i in range(24):
        w = some(rng.randrange(30))
        for _ in range(rng.randrange(3)):
            p = list(rng.choice(pool))
            for at in rng.sample(range(70), rng.randrange(7)):
                p[at] = some(1)[0]
            w += p + some(rng.randrange(40))
        rows.append((i, w))
    found = rows_of(chaining.shared_passages(text_rows(spark, rows)))
    text = dict(rows)
    covered = {d: {x for r in found if r[0] == d for x in range(r[1], r[1] + r[2])} for d in text}
    need = 0
    for d, a in rows:
        for o, b in rows[:d]:
            for shift in range(-len(b) + 50, len(a) - 49):
                i = max(0, shift)
                eq = [a[x] == b[x - shift] for x in range(i, min(len(a), len(b) + shift))]
                for at in range(len(eq) - 49):
                    if sum(eq[at:at + 50]) >= 43 and eq[at] and eq[at + 49]:
                        need += 1
                        assert sum(i + at + x in covered[d] for x in range(50)) >= 40, (d, o, i + at)
    assert need > 100
    for d, at, n, o, to, m, same in found:
        assert same >= 0.8 * max(n, m) - 1e-9 or same >= 0.8 * n


def test_first_holders(spark, monkeypatch):
    rng = random.Random(3)
    items = [(rng.randrange(300), rng.randrange(2000), rng.randrange(9), rng.choice([5, 2**64 - 1, 77, *[rng.randrange(2**64) for _ in range(40)]])) for _ in range(2500)]
    items += [(7, i, 0, 2**63 + 1) for i in range(20)] + [(7, 3, 0, 11), (2**40, 4, 1, 11)]  # one document's own hash; two far ids
    monkeypatch.setattr(meeting, "BLOCK_ITEMS", 200)
    rows = spark.createDataFrame([(d, a, w, h - 2**64 if h >= 2**63 else h) for d, a, w, h in items], "d long, a int, w int, h long").repartition(3)

    def blocks(batches):
        for b in batches:
            d, a, w, h = (np.asarray(c) for c in b.columns)
            for i in range(0, len(d), 50):
                yield d[i:i + 50], a[i:i + 50], w[i:i + 50], h[i:i + 50].view(np.uint64)

    got = rows_of(meeting.first_holders(rows.mapInArrow(meeting.packer(blocks, 3, 4), meeting.PACKED), 3, "t")[0])
    by = collections.defaultdict(list)
    for d, a, w, h in items:
        by[h].append((d, a, w))
    want = [(d, a, w, h - 2**64 if h >= 2**63 else h, *min(v)[:2]) for h, v in by.items() if len({x[0] for x in v}) > 1 for d, a, w in v]
    assert sorted(got) == sorted(want) and any(len(v) > 50 for v in by.values())
    assert rows_of(meeting.first_holders(rows.limit(0).mapInArrow(meeting.packer(blocks, 3), meeting.PACKED), 3, "t")[0]) == []


def test_passage_of_later_documents(spark):
    rng = random.Random(9)
    some = lambda n: [f"v{rng.randrange(50000)}" for _ in range(n)]
    p = some(80)
    rows = [(1, some(40) + p[:40] + some(40)), (2, some(30) + p[40:] + some(60)), (3, some(20) + p + some(20)), (4, some(50) + p + some(10)), (5, some(9) + p[:40])]
    assert [r[:6] for r in rows_of(chaining.shared_passages(text_rows(spark, rows)))] == [(4, 50, 80, 3, 20, 80)]


# --- 6 ----------------------------------------------------------------------

def counts(text):
    text = text or ""
    w = words(text)
    grams = collections.Counter(tuple(w[i:i + 3]) for i in range(len(w) - 2))
    hit = {j for i in range(len(w) - 2) if grams[tuple(w[i:i + 3])] > 1 for j in (i, i + 1, i + 2)}
    lines = [x for x in text.split("\n") if words(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(hit)


def test_quality(spark, docs, empty, corpus):
    got = rows_of(quality.judge(docs).select("doc_id", "_q.n_words", "_q.word_chars", "_q.n_symbols", "_q.n_dup_lines", "_q.n_repeat_words", "_q.base_failed", "_kept"))
    want = {r[0]: counts(r[1]) for r in corpus}
    assert len(got) == len(corpus)
    for d, *c, failed, kept in got:
        n, *_, rep = want[d]
        assert tuple(c) == want[d] and failed == (n < 50 or 100 * rep > 50 * n) and not (failed and kept)
    judged = {r[0]: r[-1] for r in got}
    assert not judged[209] and sum(judged[d] for d in range(160)) > 100
    assert rows_of(quality.judge(empty)) == []


def test_sketch(spark):
    v = spark.range(5000).selectExpr("id * id as v", f"{quality.bucket('(id * id)')} as b").selectExpr("v", f"{quality.bucket_value('b')} as low", "b")
    for r in v.where("v % 7 = 0").collect():
        assert r["low"] <= r["v"] and (r["v"] - r["low"]) * 32 <= max(1, r["v"])
    # merged sketches are the sketch of all
    sk = spark.range(3000).selectExpr("'en' as lang", "cast(id % 3 as string) as source", "'m' as measure", f"{quality.bucket('id')} as bucket", "1L as n")
    whole = quality.quantiles(sk.groupBy("measure", "bucket").agg(F.sum("n").alias("n")), [], {"q": 0.5}).first()
    parts = quality.quantiles(quality.merge(sk.groupBy("source", "lang", "measure", "bucket").agg(F.sum("n").alias("n")), []), [], {"q": 0.5}).first()
    assert whole == parts and abs(whole["q"] - 1500) < 1500 / 16


# --- 7 ----------------------------------------------------------------------

def removed(rows, length):
    seen = collections.Counter()
    for _, t, *_ in rows:
        b = (t or "").encode()
        seen.update(b[i:i + length] for i in range(len(b) - length + 1))
    out = collections.Counter()
    for d, t, *_ in rows:
        b = (t or "").encode()
        covered = np.zeros(len(b) + 2, bool)
        for i in range(len(b) - length + 1):
            if seen[b[i:i + length]] > 1:
                covered[i + 1:i + length + 1] = True
        kept = np.frombuffer(b, np.uint8)[~covered[1:-1]].tobytes()
        out[d, len(b), int(covered.sum()), int((np.diff(covered.astype(int)) == 1).sum()), hashlib.sha256(kept).hexdigest()] += 1
    return out


def test_index():
    rng = random.Random(2)
    base = [bytes(rng.choice(b"ab") for _ in range(60)) for _ in range(5)]
    texts = [np.frombuffer(rng.choice(base)[rng.randrange(10):][:rng.randrange(30, 50)] + bytes(rng.choice(b"abc") for _ in range(5)), np.uint8) for _ in range(40)]
    seen = collections.Counter(t.tobytes()[i:i + 20] for t in texts for i in range(len(t) - 19))
    want = [[i for i in range(len(t) - 19) if seen[t.tobytes()[i:i + 20]] > 1] for t in texts]
    assert [[i for a, b in g for i in range(a, b + 1)] for g in runlength.repeated(texts, np.arange(40), 20)] == want
    assert [[i for a, b in g for i in range(a, b + 1)] for g in runlength.repeated(texts, np.array([7, 3]), 20)] == [want[7], want[3]]
    index = runlength.RunLengthIndex(texts)
    assert index.runs < index.rows


@pytest.mark.parametrize("options", [{"length": 40, "gram": 20, "wides": (8, 3, 1)}, {"length": 40, "gram": 20, "wides": (8, 3, 1), "core_pieces": 2}, {}])
def test_runlength(docs, corpus, options):
    assert collections.Counter(rows_of(runlength.remove_repeats(docs, **options))) == removed(corpus, options.get("length", 400))


def test_suffix_order():
    rng = np.random.default_rng(4)
    for n, letters in ((1, 3), (50, 2), (700, 2), (700, 90)):
        x = np.concatenate([rng.integers(5, 5 + letters, n), [1], rng.integers(5, 5 + letters, n // 3), [0]])
        want = sorted(range(len(x)), key=lambda i: x[i:].tolist())
        assert runlength.suffix_order(x, len(x)).tolist() == want
    assert runlength.suffix_order(np.zeros(0, np.int64), 1).tolist() == []


def test_index_decides(docs, corpus, monkeypatch):
    """Without the index nothing but repeats inside one document is left."""
    monkeypatch.setattr(runlength, "_indexed", lambda pieces, length: pieces.sparkSession.createDataFrame([], runlength.MATCHED))
    with_out = sum(r[2] for r in rows_of(runlength.remove_repeats(docs)))
    alone = sum(r[2] for r in rows_of(runlength.remove_repeats(docs.where("doc_id in (206, 209, 210)"))))
    assert with_out <= alone + 400


def test_runlength_empty(empty):
    assert rows_of(runlength.remove_repeats(empty)) == []


# --- 8, 9, 10 ---------------------------------------------------------------

def test_first_fit():
    rng = np.random.default_rng(5)
    for n in (0, 1, 2, 7, 200):
        sizes = rng.integers(1, 65, n)
        bins, offsets = packing.first_fit_decreasing(sizes, 64)
        free, slow = [], {}
        for i in np.argsort(-sizes, kind="stable"):
            at = next((b for b, f in enumerate(free) if f >= sizes[i]), len(free))
            free += [64] if at == len(free) else []
            slow[i] = (at, 64 - free[at])
            free[at] -= sizes[i]
        assert [(int(b), int(o)) for b, o in zip(bins, offsets, strict=True)] == [slow[i] for i in range(n)]


def test_packing(spark, docs, empty, corpus):
    path = tokenizer_path("word_bpe_49k.json")
    got = [r.asDict() for r in packing.packed(docs, path, group_pieces=50).collect()]
    e = token_counts.Encoder(path, False)
    ids = {r[0]: e.ids([r[1] or ""])[0] + (1).to_bytes(4, "little") for r in corpus}
    copies = collections.Counter(r[0] for r in corpus)
    by_doc, by_seq = collections.defaultdict(list), collections.defaultdict(list)
    for r in got:
        by_doc[r["doc_id"]].append(r)
        by_seq[r["sequence_id"]].append(r)
        piece = ids[r["doc_id"]][4 * r["start"]:4 * (r["start"] + r["length"])]
        assert r["ids_crc32"] == zlib.crc32(piece) and r["doc_tokens"] == len(ids[r["doc_id"]]) // 4 and 0 < r["length"] <= 2048
    for d, n in copies.items():
        assert sum(r["length"] for r in by_doc[d]) == n * len(ids[d]) // 4
    for rs in by_seq.values():
        at = 0
        for r in sorted(rs, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 2048
    assert rows_of(packing.packed(empty, path)) == []


def test_sharding(docs, empty, corpus):
    rows = docs.select("doc_id", "text")
    got = rows_of(sharding.assign(rows, "doc_id", [1.0] * 24, [1.0] * 25).select("doc_id", "shard", "slot", "grown_shard"))
    assert len(got) == len(corpus)
    by, slots = {}, collections.defaultdict(list)
    for d, s, slot, g in got:
        assert by.setdefault(d, s) == s and g in (s, 24)
        slots[s].append(slot)
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())
    assert rows_of(sharding.assign(empty.select("doc_id", "text"), "doc_id", [1.0] * 24)) == []


def test_sharding_by_hand(docs, corpus):
    """Every draw in plain Python; a caller's columns pass whatever they are called."""
    got = sharding.assign(docs.withColumn("_slice", F.lit("x")).withColumn("_digest", F.lit("y")), "doc_id", [1.0] * 24, [1.0] * 25)
    assert [c for c in got.columns if c not in docs.columns] == ["_slice", "_digest", "slot", "grown_shard"]
    digest = lambda d: hashlib.md5(str(d).encode()).hexdigest()
    offer = lambda d, s: (-math.log((int(hashlib.md5(f"{digest(d)}:{s}".encode()).hexdigest()[:15], 16) + 0.5) / 2**60), s)
    want = {d: (min(offer(d, s) for s in range(24))[1], min(offer(d, s) for s in range(25))[1]) for d, *_ in corpus}
    rows = got.collect()
    assert all((r["shard"], r["grown_shard"]) == want[r["doc_id"]] and r["_slice"] == "x" and r["_digest"] == "y" and r["h"] == "z" for r in rows)
    for s in range(24):
        own = sorted((r["slot"], digest(r["doc_id"])) for r in rows if r["shard"] == s)
        assert [x for x, _ in own] == list(range(len(own))) and [x for _, x in own] == sorted(x for _, x in own)


def test_weighted_sharding(spark):
    keys = spark.range(20000).withColumnRenamed("id", "k")
    a = sharding.assign(keys, "k", [1.0, 2.0, 1.0, 0.0], [1.0, 3.0, 1.0, 0.0]).select("k", "shard", "grown_shard")
    n = {r["shard"]: r["count"] for r in a.groupBy("shard").count().collect()}
    assert abs(n[1] / 10000 - 1) < 0.05 and abs(n[0] / 5000 - 1) < 0.07 and 3 not in n
    assert a.where("shard <> grown_shard and grown_shard <> 1").count() == 0


def fill(sizes, weights=(3, 1, 2), share=1.5, ceiling=2.0):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: float(weights[i % len(weights)]) for i, s in enumerate(names)}
    left, out, todo = share * sum(sizes.values()), {}, set(names)
    while todo:
        level = left / sum(w[s] for s in todo)
        over = {s for s in todo if level * w[s] >= ceiling * sizes[s]}
        if not over:
            return out | {s: level * w[s] for s in todo}
        for s in over:
            out[s] = ceiling * sizes[s]
            left -= out[s]
        todo -= over
    return out


def test_mixing(spark, docs, empty, corpus):
    got = rows_of(mixing.mix(docs, carry=docs.columns).select("doc_id", "source", "_size", "source_size", "target", F.col("_copies")))
    assert len(got) == len(corpus)
    size = collections.Counter()
    for r in corpus:
        size[r[3]] += len(words(r[1]))
    want = fill(size)
    taken = collections.Counter()
    for _, s, n, total, target, copies in got:
        assert total == size[s] and abs(target - want[s]) < 1e-6 * max(1, want[s]) and 0 <= copies <= 2
        taken[s] += n * copies
    longest = {s: max(len(words(r[1])) for r in corpus if r[3] == s) for s in want}
    assert all(abs(taken[s] - want[s]) <= (longest[s] if longest[s] > 10000 else 0.02 * want[s]) for s in want)
    assert sorted(map(str, got)) == sorted(map(str, rows_of(mixing.mix(docs, carry=docs.columns).select("doc_id", "source", "_size", "source_size", "target", "_copies"))))
    assert rows_of(mixing.mix(empty)) == []


def test_mixing_is_close(spark):
    d = spark.range(6000).selectExpr("id as doc_id", "repeat('w ', cast(10 + pmod(xxhash64(id), 200) as int)) as text", "concat('s', id % 5) as source")
    got = mixing.mix(d, carry=["source"]).groupBy("source").agg(F.sum(F.col("_copies") * F.col("_size")).alias("t"), F.first("target").alias("w")).collect()
    assert all(abs(r["t"] / r["w"] - 1) < 0.001 for r in got)


# --- pipeline ---------------------------------------------------------------

def test_near_duplicates_of_rows_without_own_ids(spark):
    import corpus_pipeline as cp

    rng = random.Random(2)
    x, y, z = (" ".join(f"v{rng.randrange(900)}" for _ in range(60)) for _ in range(3))
    kept = lambda rows: sorted(rows_of(cp.near_duplicates(spark, spark.createDataFrame(rows, "doc_id long, text string"), "")), key=str)
    assert kept([(1, x), (None, x), (None, y)]) == [(1, x), (None, y)]
    assert kept([(1, x), (7, x), (7, y)]) == [(1, x), (7, y)]
    assert kept([(None, z), (None, z), (3, y), (None, "")]) == sorted([(None, z), (3, y), (None, "")], key=str)


def test_pipeline(spark, docs, empty, corpus):
    import corpus_pipeline as cp

    d, seen = docs, {}
    for i, (name, stage) in enumerate(cp.STAGES):
        out = stage(spark, d, "").cache()
        seen[name] = out
        if i < 4:
            assert out.columns == docs.columns
        d = out
    ids = lambda n: [r[0] for r in seen[n].select("doc_id").collect()]
    good = {r[0] for r in rows_of(quality.judge(docs, store=False).where("_kept").select("doc_id"))}
    assert set(ids("quality rules")) == good
    groups = links([r for r in corpus if r[0] in good], 5)
    assert sorted(ids("near duplicates")) == sorted(i for i, (_, c) in groups.items() if c == i)
    clean = {x for x in ids("near duplicates") if x < 160 and x % 4 and x % 5 != 1}
    text = {r[0]: r[1] for r in corpus}
    after = {r["doc_id"]: r["text"] for r in seen["shared passages"].collect()}
    assert clean <= set(after) and all(after[x] == text[x] for x in clean)
    assert set(ids("mixing")) <= set(after) and max(collections.Counter(ids("mixing")).values()) <= 2
    assert set(ids("packing")) == set(ids("mixing"))
    e = empty
    for _, stage in cp.STAGES:
        e = stage(spark, e, "")
    assert rows_of(e) == []

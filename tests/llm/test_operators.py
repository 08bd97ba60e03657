"""Each operator against a brute-force version, an exact round trip or SQL, with nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns."""

import hashlib
import random
import zlib

import duckdb
import numpy as np
from kindgraph import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from kindgraph.llm import bpe, brown_lm, common, elias_fano, licences, mixing, quality, shards, simhash, tsmedia, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long, TEXT_ID string, fp string, row int"
RANKS, WORDS = P.path("byte_bpe_50k.tiktoken"), P.path("word_bpe_49k.json")


def make(spark, texts, ids=None, langs=None, sources=None):
    n = len(texts)
    return spark.createDataFrame([(ids[i] if ids else i, t, langs[i] if langs else "en", sources[i] if sources else "s", None if t is None else len(t), "x", "y", 1) for i, t in enumerate(texts)], DOCS)


def words(rng, n):
    return " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 6))) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Null id, null text, empty and blank texts, a long one, repeated rows, characters of many kinds."""
    rng = random.Random(5)
    texts = ["plain words here and there", None, "", " \n\t ", words(rng, 9000), "Ünïcode 日本 😀 'll don't 123  x", "plain words here and there", "a", "x" * 3000, "  lead\n\n\ntail  "]
    return make(spark, [*texts, texts[0]], [*range(len(texts)), 0]), [*texts, texts[0]]


def test_bpe_round_trip_and_seams(spark, odd):
    df, texts = odd
    enc, _ = bpe.codec(RANKS, P.PATTERN)
    got = sorted((r.doc_id, tuple(r.ids), bytes(r.raw)) for r in bpe.decode(bpe.encode(df, RANKS, P.PATTERN, chunk=500, overlap=40), RANKS, P.PATTERN).collect())
    ids = [*range(len(texts) - 1), 0]
    assert got == sorted((i, tuple(enc.encode_ordinary(t or "")), (t or "").encode()) for i, t in zip(ids, texts))
    rng = random.Random(1)
    parts = ["a", "b", " ", "  ", "\n", "'s", "'ll", "é", "1", "!!", " x", "word", "\t", "日本"]
    for _ in range(60):
        t = "".join(rng.choice(parts) for _ in range(rng.randint(0, 300))) + " " * rng.randint(0, 99) + "z"
        assert bpe.encode_text(t, RANKS, P.PATTERN, 40, 8) == enc.encode_ordinary(t)
    assert bpe.digests(make(spark, []), RANKS, P.PATTERN).count() == 0


def test_elias_fano_files(spark, odd, tmp_path):
    df, texts = odd
    root = f"file://{tmp_path}/ids"
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(WORDS)
    m = elias_fano.write(df, WORDS, root, files=3, block_bytes=2000)
    got = sorted((r.start, r.doc_id, np.frombuffer(r.ids, "<u4").tolist()) for r in elias_fano.read(m, root).collect())
    want, at = [], 0
    for i, x in sorted(zip([*range(len(texts) - 1), 0], texts), key=lambda p: (p[0], p[1] or "")):
        own = [*t.encode(x or "", add_special_tokens=False).ids, 1]
        want.append((at, i, own))
        at += len(own)
    assert got == want
    crc = {(r.doc_id, r.start): r.ids_crc32 for r in elias_fano.digests(df, WORDS, files=2).collect()}
    assert crc == {(i, s): zlib.crc32(np.array(x, "<u4").tobytes()) for s, i, x in want}
    assert elias_fano.digests(make(spark, []), WORDS).count() == 0


def test_elias_fano_added_tokens():
    from tokenizers import Tokenizer

    t, e = Tokenizer.from_file(WORDS), elias_fano.WordEncoder(WORDS, 2)
    for x in ("a page with <|endoftext|> in it", "<|startoftext|><|endoftext|>", "one<|endoftext|>two  \n 日本", "<|EndOfText|> <|endof text|>", "plain"):
        assert np.frombuffer(e.encode(x.encode()), "<u2").tolist() == t.encode(x, add_special_tokens=False).ids


def test_elias_fano_boundaries():
    rng = np.random.default_rng(0)
    for n, most in ((1, 0), (5, 0), (1000, 3), (3000, 2000)):
        c = rng.integers(0, most + 1, n)
        r = elias_fano.Reader(elias_fano.pack(c.tolist(), 2) + b"\0\0" * int(c.sum()))
        at = np.concatenate([[0], np.cumsum(c)])
        assert [r.bounds.get(k) for k in range(n + 1)] == at.tolist() and [r.name(k) for k in range(n)] == r.name_run(0, n) == list(range(n))
        for i in range(0, n + 1, 251):
            for j in (i, i + 1, i + 256, i + 700, n + 1):
                assert r.bounds.run(i, j).tolist() == at[i:j].tolist()
    names = [None, None, -(1 << 63), -5, -5, 0, 7, (1 << 63) - 1]
    r = elias_fano.Reader(elias_fano.pack([1] * 8, 2, names) + b"\0\0" * 8)
    assert [r.name(k) for k in range(8)] == names == r.name_run(0, 8) and r.name_run(1, 4) == names[1:4]
    r = elias_fano.Reader(elias_fano.pack([1, 2], 4, [None, None]) + b"\0" * 12)
    assert r.name_run(0, 2) == [None, None] and r.bounds.run(0, 3).tolist() == [0, 1, 3]


def test_elias_fano_other_vocabulary(tmp_path):
    """A tokenizer with other steps takes the library's way as a whole."""
    import json

    from tokenizers import Tokenizer

    d = json.load(open(WORDS))
    d["pre_tokenizer"]["pretokenizers"][0]["behavior"] = "Isolated"
    (tmp_path / "t.json").write_text(json.dumps(d))
    e, t = elias_fano.WordEncoder(str(tmp_path / "t.json"), 2), Tokenizer.from_file(str(tmp_path / "t.json"))
    x = "Some words, isn't it  12 plain\n日本"
    assert not e.by_word and np.frombuffer(e.encode(x.encode()), "<u2").tolist() == t.encode(x, add_special_tokens=False).ids
    assert elias_fano.WordEncoder(WORDS, 2).by_word


def test_transport_stream(spark, odd):
    for n in [*range(0, 700, 23), 9216, 9217, 100_001]:
        p = tsmedia.padded(random.Random(n).randbytes(n))
        g = tsmedia.demux(tsmedia.mux(p))
        assert g["payload"] == p and g["counter_errors"] == g["table_errors"] == g["lost"] == 0 and len(g["points"]) == g["pes"]
    m = bytearray(tsmedia.mux(b"\xff" * 57600))
    del m[188 * 20:188 * 21]
    m[188 + 10] ^= 1
    g = tsmedia.demux(bytes(m))
    assert g["counter_errors"] == 1 and g["table_errors"] == 1
    df, texts = odd
    for r in tsmedia.digests(df).collect():
        raw = (texts[r.doc_id] or "").encode()
        p = raw + b"\xff" * (max(1, -(-len(raw) // 576)) * 576 - len(raw))
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))
    assert tsmedia.digests(make(spark, [])).count() == 0


def brute_components(prints, linked):
    parent = {i: i for i in prints}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in prints:
        for b in prints:
            if a < b and linked(a, b):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in prints}


@pytest.mark.parametrize("dense", [64, 2])
def test_simhash_components(spark, dense):
    rng = random.Random(2)
    base = [words(rng, 60) for _ in range(12)]
    texts = [*base, None, ""]
    for b in base[:4]:
        for _ in range(12):
            w = b.split()
            w[rng.randrange(60)] = "changed" + str(rng.randint(0, 9))
            texts.append(" ".join(w))
    texts += [base[0]] * 5
    df = make(spark, texts)
    fp = {i: simhash.fingerprint((t or "").encode(), 4) for i, t in enumerate(texts)}
    want = brute_components(fp, lambda a, b: (fp[a] ^ fp[b]).bit_count() <= 4 if (fp[a] ^ fp[b]) >= 0 else bin((fp[a] ^ fp[b]) & (1 << 64) - 1).count("1") <= 4)
    got = {r.doc_id: r.component_id for r in simhash.near_duplicates(df, words_per_shingle=4, dense=dense, block=5).collect()}
    assert got == want
    import xxhash

    t = "Some Words in a TEXT of é"
    w = "".join(c.lower() if c.isascii() else c for c in t).split()
    h = [xxhash.xxh64_intdigest(" ".join(w[i:i + 4]), 42) for i in range(len(w) - 3)]
    bits = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    assert simhash.fingerprint(t.encode(), 4) & (1 << 64) - 1 == bits
    assert simhash.near_duplicates(make(spark, [])).count() == 0


def test_one_of_each(spark):
    rng = random.Random(3)
    base = [words(rng, 200) for _ in range(6)]
    near = []
    for b in base[:3]:
        w = b.split()
        w[7] = "changed"
        near.append(" ".join(w))
    texts = [*base, *near, base[5], base[5], None, ""]
    df = common.saved(make(spark, texts, [*range(100, 100 + len(texts) - 1), None]), "test")
    out = simhash.one_of_each(df, dense=1, block=2)
    assert out.columns == df.columns
    assert sorted(r.doc_id for r in out.collect()) == [100, 101, 102, 103, 104, 105, 111]


def edited(rng, text, kind):
    w = text.split()
    n = len(w)
    if kind.startswith("cut"):
        return " ".join(w[:int(n * float(kind[4:]))])
    if kind == "swap":
        i = n * 9 // 10
        return " ".join(w[i:] + w[:i])
    if kind == "end":
        return " ".join(w[:-n // 14] + words(rng, n // 14).split())
    for i in rng.sample(range(n), max(1, n // 60)):
        w[i] = "edit" + words(rng, 1)
    return " ".join(w)


@pytest.mark.parametrize("crowd", [8, 1])
def test_one_of_each_finds_every_kind_of_edit(spark, crowd):
    rng = random.Random(11)
    kinds = ["cut 0.82", "cut 0.86", "cut 0.9", "cut 0.95", "swap", "end", "scattered"]
    pairs = [(t, edited(rng, t, k), k) for k in kinds for t in (words(rng, rng.randint(60, 600)) for _ in range(30))]
    jaccard = []
    for a, b, _ in pairs:
        x, y = (set(zip(*[w[i:] for i in range(5)])) for w in (a.split(), b.split()))
        jaccard.append(len(x & y) / len(x | y))
    df = common.saved(make(spark, [t for a, b, _ in pairs for t in (a, b)]), "test")
    left = {r.doc_id for r in simhash.one_of_each(df, crowd=crowd).collect()}
    missed = [(k, j) for i, ((_, _, k), j) in enumerate(zip(pairs, jaccard)) if j >= 0.8 and 2 * i + 1 in left]
    wrong = [(k, j) for i, ((_, _, k), j) in enumerate(zip(pairs, jaccard)) if j < 0.8 and 2 * i + 1 not in left]
    assert not missed and not wrong
    assert {k for (_, _, k), j in zip(pairs, jaccard) if j >= 0.8} >= {*kinds} - {"cut 0.82"}


@pytest.mark.parametrize("crowd, dense, block", [(32, 64, 2048), (2, 2, 7)])
def test_one_of_each_of_one_large_group(spark, crowd, dense, block):
    """Many near copies of one text, chains of them that drift away, and others: what stays is one row of each component of all pairs at 0.8."""
    rng = random.Random(12)
    base = words(rng, 120).split()
    texts = [" ".join(w if rng.random() > 0.012 else "x" + str(rng.randint(0, 99)) for w in base) for _ in range(60)]
    drift = words(rng, 100).split()
    for i in range(12):
        drift = drift[3:] + words(rng, 3).split()
        texts.append(" ".join(drift))
    texts += [words(rng, 100) for _ in range(8)] + texts[:3] + [None, "", "one two", "one two three four five six"]
    df = common.saved(make(spark, texts), "test")
    sets = {i: set(zip(*[(t or "").split()[k:] for k in range(5)])) if len((t or "").split()) >= 5 else {(t or "",)} for i, t in enumerate(texts)}
    want = brute_components(sets, lambda a, b: 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]))
    got = {r.doc_id for r in simhash.one_of_each(df, crowd=crowd, dense=dense, block=block).collect()}
    assert got == set(want.values())


def test_spans_against_all_pairs():
    rng = np.random.default_rng(3)
    for n in (0, 1, 5, 40, 300):
        fp = rng.integers(0, 1 << 9, n).astype(np.int64)
        node, label = rng.permutation(n).astype(np.int64), rng.integers(0, max(1, n // 3), n).astype(np.int64)
        for tau in (0, 1):
            u, v = simhash.spans(fp, node, label, tau)
            assert not (u == v).any()
            at = {int(x): i for i, x in enumerate(node)}
            same = [("l", int(x)) for x in label]
            want = brute_components({i: 0 for i in range(n)}, lambda a, b: same[a] == same[b] or int(fp[a] ^ fp[b]).bit_count() <= tau)
            pairs = {(min(at[int(x)], at[int(y)]), max(at[int(x)], at[int(y)])) for x, y in zip(u, v)}
            assert brute_components({i: 0 for i in range(n)}, lambda a, b: same[a] == same[b] or (a, b) in pairs) == want


def test_warc_repeated_rows_in_many_files(spark, tmp_path):
    """Rows with equal page id and payload are one response and revisits of it, in whatever files they lie."""
    body, other = "é" * 600, "z" * 1500
    rows = [(5, "u", body)] * 7 + [(2, "v", body)] * 3 + [(None, "n", body)] * 2 + [(9, "b", other), (9, "a", other), (4, "s", "small")] + [(4, "s", "small")]
    for i, r in enumerate(rows):
        spark.createDataFrame([r], "page_id long, url string, html string").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    pages = spark.read.parquet(f"{tmp_path}/in")
    root = f"file://{tmp_path}/w"
    got = warc.read(warc.write(pages, root), root).collect()
    by = {}
    for r in got:
        by.setdefault(r.page_id, []).append((r.record_type, r.url))
    assert sorted(by[5]) == [("response", "u")] + [("revisit", "u")] * 6
    assert by[2] == [("revisit", "v")] * 3 and by[None] == [("revisit", "n")] * 2
    assert sorted(by[9]) == [("response", "a"), ("revisit", "b")] and by[4] == [("response", "s")] * 2
    assert sorted((r.page_id or 0, r.refers_to) for r in warc.resolve(warc.read(warc.write(pages, root + "2"), root + "2")).collect() if r.record_type == "revisit") == [(0, 5)] * 2 + [(2, 5)] * 3 + [(5, 5)] * 6 + [(9, 9)]


def test_warc_rewrites_any_bytes(spark, tmp_path):
    raw = bytes(range(256)) * 8
    rec = spark.createDataFrame([(1, "u", "response", "<a>", None, bytearray(raw)), (2, "v", "response", "<b>", None, bytearray(raw))], "page_id long, url string, record_type string, record_id string, refers_id string, payload binary")
    root = f"file://{tmp_path}/w"
    got = warc.read(warc.rewrite(rec, root), root, payloads=True).collect()
    assert sorted((r.page_id, r.record_type, r.digest) for r in got) == [(i, k, hashlib.sha1(raw).hexdigest()) for i, k in ((1, "revisit"), (2, "response"))]
    assert [bytes(r.payload) for r in got if r.record_type == "response"] == [raw]


def test_warc(spark, tmp_path):
    body = "é" * 600
    pages = spark.createDataFrame([(1, "http://a", body), (2, "http://b c\n", body), (3, None, body), (4, "u", "short"), (5, "u", "short"), (6, "u", None), (3, None, body), (None, "n", body), (7, "u", "y" * 1000)], "page_id long, url string, html string")
    got = sorted(warc.resolve(warc.read(warc.write(pages, f"file://{tmp_path}/w", file_bytes=500), f"file://{tmp_path}/w")).collect(), key=str)
    by = {}
    for r in got:
        by.setdefault(r.page_id, []).append((r.record_type, r.refers_to, r.payload_bytes))
    assert sorted(by[3], key=str) == [("response", None, 1200), ("revisit", 3, 1200)]
    assert by[1] == by[2] == by[None] == [("revisit", 3, 1200)]
    assert all(by[k] == [("response", None, n)] for k, n in ((4, 5), (5, 5), (6, 0), (7, 1000)))
    assert all(r.payload_digest == hashlib.sha1(body.encode()).hexdigest() for r in got if r.payload_bytes == 1200)
    root = f"file://{tmp_path}/w"
    rec = warc.read(warc.write(pages.where("page_id < 5").dropDuplicates(["page_id"]), root + "2"), root + "2", payloads=True)
    again = warc.rewrite(rec, root + "3")
    assert sorted((r.page_id, r.record_type) for r in warc.read(again, root + "3").collect()) == [(1, "revisit"), (2, "revisit"), (3, "response"), (4, "response")]
    assert warc.resolve(warc.read(warc.write(pages.limit(0), root + "4"), root + "4")).count() == 0


def brute_repeats(w):
    from collections import Counter

    win = [tuple(w[i:i + 8]) for i in range(len(w) - 7)]
    c = Counter(win)
    return len({i + j for i, x in enumerate(win) if c[x] > 1 for j in range(8)})


def test_quality(spark):
    rng = random.Random(4)
    texts = [words(rng, rng.randint(40, 200)) for _ in range(300)] + [" ".join("#%$ " + w for w in words(rng, 80).split()) for _ in range(6)] + ["same line of words here\n" * 30, None, "", "few words"]
    df = make(spark, texts, langs=[None if i < 300 and i % 50 == 1 else "en" for i in range(len(texts))])
    out = {r.doc_id: r for r in quality.judged(df).collect()}
    assert len(out) == len(texts)
    for i, t in enumerate(texts):
        w, r = (t or "").split(), out[i]
        lines = [x for x in (t or "").split("\n") if x.split()]
        assert (r.n_words, r.word_chars, r.n_symbols) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t or ""))
        assert r.n_dup_lines == len(lines) - len(set(lines)) and r.n_repeat_words == brute_repeats(w)
        assert r.base_failed == (len(w) < 20 or 100 * brute_repeats(w) > 30 * len(w))
    assert all(out[i].kept for i in range(300)) and not any(out[i].kept for i in range(300, len(texts)))
    assert quality.judged(make(spark, [])).count() == 0
    assert abs(quality.chi2_cdf(quality.chi2_quantile(0.975, 6), 6) - 0.975) < 1e-9


def test_quality_determinant_against_all_subsets(spark):
    """The estimate taken has the least determinant of the starts, close to the least of all subsets of that size, and leaves planted outliers out."""
    from itertools import combinations

    rng = np.random.default_rng(7)
    x = rng.normal(0, 300, (13, quality.P)) @ np.triu(np.ones((quality.P, quality.P)))
    x[10:] += 9000
    x = x.round().astype(int)
    cols = ", ".join(f"{f} long" for f in quality.FEATURES)
    rows = spark.createDataFrame([("en", "s", i % 4, *map(int, r)) for i, r in enumerate(x)], f"lang string, source string, salt int, {cols}")
    moments, fit = quality.estimates(rows, share=10 / 13)
    found = [r for r in fit.where("grp = '[]'").collect()]
    taken = [r for r in found if r.taken]
    assert len(found) == 4 and len(taken) == 1 and taken[0].logdet == min(r.logdet for r in found)
    factor = (10 / 13) / quality.chi2_cdf(quality.chi2_quantile(10 / 13, quality.P), quality.P + 2)
    best = min(np.linalg.slogdet(np.cov(x[list(c)].T / 1000) * factor + quality._FLOOR)[1] for c in combinations(range(13), 10))
    assert abs(taken[0].logdet - best) < 0.05 and np.abs(np.array(taken[0].center) - x[:10].mean(axis=0) / 1000).max() < 1e-6
    assert {r.grp: r.n for r in moments.collect()} == {g: 10 for g in ("[]", '["en"]', '["en","s"]')}


def test_quality_of_groups_of_every_size(spark):
    """Groups of one row, two, and more than any limit that was are judged, and a group's size alone changes no verdict of plain texts."""
    rng = random.Random(14)
    texts, sources = [], []
    for k, n in (("one", 1), ("two", 2), ("dozen", 12), ("many", 230)):
        texts += [words(rng, rng.randint(60, 150)) for _ in range(n)]
        sources += [k] * n
    junk = " ".join("#%$ " + w for w in words(rng, 80).split())
    texts += [junk, junk, None, words(rng, 40_000)]
    sources += ["dozen", "fresh", None, "two"]
    df = make(spark, texts, ids=[None, *range(1, len(texts))], sources=sources)
    out = {r.doc_id: r for r in quality.judged(df.unionByName(df)).collect()}
    plain = len(texts) - 4
    assert all(out[i].kept for i in [None, *range(1, plain)]) and not out[plain].kept and not out[plain + 1].kept and not out[plain + 2].kept
    assert out[plain].distance2 is not None and out[plain + 1].distance2 is not None and out[plain + 3].n_words == 40_000
    assert quality.judged(df.unionByName(df)).count() == 2 * len(texts)


def test_brown_words_beyond_the_units():
    """best_following against the likelihood itself, and every class's words and what follows a class sum to one."""
    rng = np.random.default_rng(2)
    k, n = 4, 9
    m = rng.integers(0, 4, (k, n)).astype(float)  # how often word w follows class k
    m[0, m.sum(0) == 0] = 1
    of = rng.integers(0, k, n)
    joint = lambda of: np.stack([m[:, of == c].sum(1) for c in range(k)], axis=1)
    value = lambda j: brown_lm.xlogx(j).sum() - brown_lm.xlogx(j.sum(0)).sum()
    w, kk = np.nonzero(m.T)
    got = brown_lm.best_following(of, w, kk, m.T[w, kk], joint(of))
    for i in range(n):
        each = [value(joint(np.where(np.arange(n) == i, c, of))) for c in range(k)]
        assert each[got[i]] >= max(each) - 1e-9


def test_brown_model_is_a_distribution(spark):
    rng = random.Random(15)
    texts = [words(rng, 60) for _ in range(40)] + [None, "", "a b", "a b"]
    df = brown_lm.with_fold(make(spark, texts, ids=[None if i == 5 else i % 41 for i in range(len(texts))]))
    model = brown_lm.train(df.where("not held_out"), units=20, suffixes=6, head=30, classes=5)
    c = {bytes(r.word): (r.c, r["class"]) for r in model["counts"].collect()}
    x = model["lexicon"].value
    for i, w in enumerate(x.words[:x.clustered]):
        c[bytes(w)] = (int(x.counts[i]), int(model["class_of"][i]))
    assert len(c) == model["v"] and sum(n for n, _ in c.values()) == model["n"]
    for k in range(5):
        of_class = [n + 1 for n, own in c.values() if own == k]
        assert abs((sum(of_class) + 1) / 10 ** model["log_size"][k] - 1) < 1e-9 and abs(10.0 ** model["move"][k] @ np.ones(5) - 1) < 1e-9
    tok = lambda t: [*(t or "").lower().encode().split(), b""]
    units = {bytes(w): i for i, w in enumerate(x.words[:x.clustered])}
    context = lambda w: int(model["class_of"][units.get(w, x.clustered + brown_lm.suffix_of(w, 6))])
    want = []
    for t in texts:
        before, total = context(b""), 0.0
        for w in tok(t):
            n, own = c.get(w, (0, context(w)))
            total += model["move"][before, own] + np.log10(n + 1) - model["log_size"][own]
            before = context(w)
        want.append(round(total, 6))
    assert sorted(want) == sorted(round(r.score, 6) for r in brown_lm.score(df, model).collect())


def test_brown_lm(spark):
    rng = random.Random(6)
    left, right = [words(rng, 1) for _ in range(20)], [words(rng, 1).upper() for _ in range(20)]
    texts = [" ".join(rng.choice(left) + " " + rng.choice(right) for _ in range(30)) for _ in range(80)] + [None, "", "never seen words"]
    df = brown_lm.with_fold(make(spark, texts))
    model = brown_lm.train(df.where("not held_out"), units=30, suffixes=8, head=25, classes=6, rounds=24)
    assert model["trace"] == sorted(model["trace"])
    out = {r.doc_id: r for r in brown_lm.score(df, model).collect()}
    from collections import Counter

    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in range(len(texts))}
    tok = {i: [*(t or "").lower().split(), ""] for i, t in enumerate(texts)}
    c = Counter(w for i in tok if not held[i] for w in tok[i])
    n, v = sum(c.values()), len(c)
    assert (model["n"], model["v"]) == (n, v)
    for i in tok:
        assert (out[i].held_out, out[i].n_tokens, out[i].n_known) == (held[i], len(tok[i]), sum(c[w] > 0 for w in tok[i]))
        assert abs(out[i].base_score - sum(np.log10((c[w] + 1) / (n + v + 1)) for w in tok[i])) < 1e-6
    p = {r.held_out: r for r in brown_lm.perplexity(brown_lm.score(df, model)).collect()}
    assert p[True].perplexity < 0.85 * p[True].base_perplexity
    empty = brown_lm.with_fold(make(spark, []))
    assert brown_lm.score(empty, brown_lm.train(empty)).count() == 0


def test_exchange_gain_is_the_likelihood():
    rng = np.random.default_rng(1)
    n, k = 12, 4
    m = rng.integers(0, 5, (n, n)).astype(float)
    of = np.arange(n) % k

    def joint(of):
        j = np.zeros((k, k))
        for a in range(n):
            for b in range(n):
                j[of[a], of[b]] += m[a, b]
        return j

    for u in range(n):
        after, before = np.bincount(of, m[u] * (np.arange(n) != u), k), np.bincount(of, m[:, u] * (np.arange(n) != u), k)
        got = brown_lm.best_class(int(of[u]), after, before, m[u, u], joint(of))
        values = [brown_lm.likelihood(joint(np.where(np.arange(n) == u, c, of))) for c in range(k)]
        assert values[got] >= max(values) - 1e-6


def test_licences(spark):
    mit = licences.TEMPLATES["MIT"]
    texts = ["Released under the MIT License.", "intro words\n" + mit.upper() + "\nthe end", mit.replace("charge", "cost"), "Licensed under something of the kind", None, "", "one"]
    rows = {r.doc_id: r.matches for r in licences.scanned(make(spark, texts)).collect()}
    best = {i: sorted({(m.licence, round(m.dice, 3)) for m in x}) for i, x in rows.items()}
    assert best[0] == [("MIT-line", 1.0)] and ("MIT", 1.0) in best[1] and best[2][0][0] == "MIT" and best[2][0][1] > 0.9
    assert all(best[i] == [] for i in range(3, 7))
    assert licences.scanned(make(spark, [])).count() == 0 and licences.scanned(make(spark, texts), {}).where("size(matches) > 0").count() == 0


def test_licences_in_full(spark):
    """The ends of two texts, which shorter templates lack, belong to them."""
    import textwrap

    ends = {"BSD-2-Clause": "EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.", "Unlicense": "please refer to <https://unlicense.org>"}
    assert all(licences.TEMPLATES[k].endswith(v) for k, v in ends.items())
    full = {k: v for k, v in licences.TEMPLATES.items() if not k.endswith(("-line", "-notice"))}
    df = make(spark, [textwrap.fill(v, 72) for v in full.values()])
    got = {r.doc_id: r.matches[0] for r in licences.scanned(df).collect()}
    assert [(got[i].unit, got[i].licence, got[i].dice) for i in range(len(full))] == [(0, k, 1.0) for k in full]


def test_licences_within_longer_texts(spark):
    """Wrapped notices, with comment signs or several paragraphs, between many other lines, as the SQL finds them."""
    import textwrap

    rng = random.Random(13)
    full = {k: v for k, v in licences.TEMPLATES.items() if not k.endswith("-line")}
    around = lambda: "\n".join(words(rng, 9) for _ in range(200))
    texts = [around() + "\n\n" + "\n".join(rng.choice(["", "# ", " * "]) + x + rng.choice(["", "\n", "\n  "]) for x in textwrap.wrap(v, rng.choice([40, 72]))) + "\n\n" + around() for v in full.values()]
    texts += [None, "", "\n\n", "the\nlicense\nthe", "Released under\nthe MIT License.", texts[0], words(rng, 30_000) + "\n" + licences.TEMPLATES["ISC"]]
    df = make(spark, texts)
    got = {r.doc_id: r.matches for r in licences.scanned(df).collect()}
    for i, k in enumerate(full):
        assert k in {m.licence for m in got[i]} and max(m.dice for m in got[i]) > 0.95
    assert got[len(full) + 5] == got[0] and [m.licence for m in got[len(full) + 4]] == ["MIT-line", "MIT-line"]
    con = duckdb.connect()
    con.register("documents", df.select("doc_id", "text").toPandas())
    want = sorted(con.sql(licences.sql()).fetchall(), key=str)
    df.createOrReplaceTempView("licence_documents")
    mine = sorted(((r.doc_id, r.licence, r.dice, r.n_units) for r in licences.best(licences.scanned(df)).collect()), key=str)
    assert mine == want


def test_shards_of_odd_arrivals(spark, tmp_path):
    df = make(spark, [None, "", "x" * 100_000, "a", "a", "b"]).withColumn("Arrival_of_shard", F.lit(7)).withColumn("when", F.expr("case doc_id when 0 then null when 1 then -3 else 4 end").cast("int"))
    s = shards.ShardStore(spark, f"file://{tmp_path}/store", target_bytes=60_000, fan_in=2, least_bytes=2000)
    s.append(df.unionByName(df).coalesce(2), "when")
    assert {r.arrival for r in s.manifest().collect()} == {None, -3, 4}
    while s.compact() is not None:
        pass
    key = lambda x: sorted(map(str, x.collect()))
    assert key(s.read()) == key(df.unionByName(df))


def test_shards_of_two_writers(spark, tmp_path):
    """Of writers that both saw the same version, one commits and the other hears of it; neither's rows are lost."""
    from concurrent.futures import ThreadPoolExecutor

    store = lambda: shards.ShardStore(spark, f"file://{tmp_path}/store")
    df = make(spark, ["a", "b"]).withColumn("when", F.lit(1))
    store().append(df, "when")
    listed = store().manifest()

    def race(_):
        try:
            return store().commit(listed, 1)
        except shards.Conflict:
            return None

    with ThreadPoolExecutor(6) as pool:
        assert sorted(map(str, pool.map(race, range(6)))) == ["2"] + ["None"] * 5
        done = list(pool.map(lambda _: store().append(df, "when", tries=20), range(4)))
    assert sorted(done) == [3, 4, 5, 6] and store().read().count() == 10
    s = store()
    ready, final = (s.path(f"{s.root}/versions/{n}") for n in ("_x", "v000000003"))
    s.fs.create(ready, False).close()
    none = spark.sparkContext._gateway.new_array(getattr(spark._jvm.org.apache.hadoop.fs, "Options$Rename"), 0)
    with pytest.raises(Exception, match="AlreadyExists"):  # what other file systems are asked for
        spark._jvm.org.apache.hadoop.fs.FileContext.getFileContext(s.fs.makeQualified(final).toUri(), spark._jsc.hadoopConfiguration()).rename(s.fs.makeQualified(ready), s.fs.makeQualified(final), none)


def test_shards(spark, tmp_path):
    df = make(spark, [f"text {i}" for i in range(400)]).withColumn("when", (F.col("doc_id") % 10).cast("int"))
    s = shards.ShardStore(spark, f"file://{tmp_path}/store", target_bytes=60_000, fan_in=3, least_bytes=2000)
    assert s.version() == 0 and s.read().count() == 0
    s.append(df.repartition(6), "when")
    before = s.manifest().count()
    assert s.append(df.limit(0), "when") == 2 and s.manifest().count() == before
    while s.compact() is not None:
        pass
    assert s.manifest().count() < before / 3 and s.version() > 2
    key = lambda x: sorted(map(str, x.collect()))
    assert key(s.read()) == key(df) and key(s.read(1)) == key(df)
    with pytest.raises(shards.Conflict):
        s.commit(s.manifest(), 1)
    assert s.vacuum() > 0 and key(s.read()) == key(df)


def brute_share(children, budget):
    """children {name: (weight, capacity)}: proportional filling, one saturated child after another."""
    got, open_, left = {}, {k: v for k, v in children.items() if v[0] > 0}, budget
    while open_:
        total = sum(w for w, _ in open_.values())
        k, (w, cap) = min(open_.items(), key=lambda x: (x[1][1] / x[1][0], x[0]))
        if left * w >= cap * total:
            got[k] = cap
            left -= cap
            del open_[k]
        else:
            break
    total = sum(w for w, _ in open_.values())
    for k, (w, cap) in open_.items():
        got[k] = min(cap, left * w // total)
    over = left - sum(got[k] for k in open_)
    for k, (w, cap) in sorted(open_.items(), key=lambda x: (x[1][1] / x[1][0], x[0])):
        if over > 0 and got[k] < cap:
            got[k] += 1
            over -= 1
    return {k: got.get(k, 0) for k in children}


def test_mixing(spark):
    rng = random.Random(8)
    for trial in range(3):
        kids = {f"k{i}": (rng.randint(0, 5), rng.randint(0, 100)) for i in range(7)}
        x = spark.createDataFrame([("p", k, w, c, 150) for k, (w, c) in kids.items()], "top string, name string, weight long, capacity long, budget long").select("top", "name", *[F.col(c).cast("decimal(38,0)").alias(c) for c in ("weight", "capacity", "budget")])
        assert {r.name: int(r.got) for r in mixing.share_out(x, ["top"], "name").collect()} == brute_share(kids, 150)
    texts = [words(rng, rng.randint(1, 40)) for _ in range(300)] + [None, ""]
    df = make(spark, texts, langs=[rng.choice(["en", "de", None]) for _ in texts], sources=["hot" if i % 3 else f"s{i % 5}" for i in range(len(texts))])
    out = mixing.mixed(df, mixing.domain_of(F.coalesce("source", F.lit(""))), share_percent=90, epochs=3, digits=1).collect()
    rows = {r.doc_id: r for r in df.collect()}
    leaf = lambda r: (f"d{zlib.crc32(r.source.encode()) % 3}", r.lang or "", r.source)
    n = {i: len((r.text or "").split()) for i, r in rows.items()}
    leaves = {}
    for i, r in rows.items():
        leaves.setdefault(leaf(r), []).append(i)
    plan = {(""): sum(n.values()) * 90 // 100}
    for depth in (1, 2, 3):
        nxt = {}
        for path, b in plan.items():
            cap = {}
            for k, ids in leaves.items():
                if k[:depth - 1] == (path or ()):
                    cap[k[depth - 1]] = cap.get(k[depth - 1], 0) + 3 * sum(n[i] for i in ids)
            for k, g in brute_share({k: (1, c) for k, c in cap.items()}, b).items():
                nxt[(*(path or ()), k)] = g
        plan = nxt
    want = {}
    for k, ids in leaves.items():
        total = sum(n[i] for i in ids)
        epoch, need = divmod(plan[k], total) if total else (0, 0)
        at = 0
        for i in sorted(ids, key=lambda i: hashlib.md5(f"7:{epoch}:{i}".encode()).hexdigest()):
            want[i] = epoch + (at < need)
            at += n[i]
    assert {r.doc_id: r.copies for r in out} == {i: c for i, c in want.items() if c}
    assert mixing.mixed(make(spark, []), F.lit("d")).count() == 0


def test_registered(spark):
    import corpus_pipeline
    from kindgraph.llm import queries

    assert sorted(int(k[2:].split("_")[0]) for k in queries.QUERIES) == list(range(1, 11)) and len(corpus_pipeline.STAGES) == 4
    con = duckdb.connect()
    d = "/root/testdata/sf0.001"
    for t in ("documents", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    for name, sql in queries.SQL.items():
        df = queries.QUERIES[name](spark, d)
        rel = con.sql(sql)
        names = list(rel.columns)
        assert sorted(names) == sorted(df.columns)
        assert sorted(str(tuple(r[c] for c in names)) for r in df.collect()) == sorted(str(tuple(r)) for r in rel.fetchall())


def test_small_batches():
    import pyarrow as pa

    b = pa.RecordBatch.from_arrays([pa.array(["x" * 1000] * 100)], names=["t"])
    assert sum(x.num_rows for x in common.small(iter([b]), 5000)) == 100

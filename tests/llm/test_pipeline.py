"""The corpus pipeline's stages on odd inputs, and the joins by scan partition they share."""

import hashlib
import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from kindgraph.llm import common, simhash

from test_operators import words

DOCS = "doc_id long, text string, lang string, source string, n_chars long, row int, _row int, copies int, Text_digest string"


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and very long texts, repeated rows, near copies, columns whose names the stages would use."""
    rng = random.Random(21)
    base = [words(rng, rng.randint(60, 120)) for _ in range(40)]
    near = [b + " " + words(rng, 3) for b in base[:8]]
    texts = [*base, *near, *base[:5], words(rng, 30_000), None, "", " \n ", "few words", "same line of words\n" * 40]
    rows = [(i, t, rng.choice(["en", "de"]), f"s{i % 3}", len(t or ""), 1, 2, 3, "x") for i, t in enumerate(texts)]
    rows += [(None, base[20], None, None, None, None, None, None, None), rows[0], rows[0]]
    for i in range(3):
        spark.createDataFrame(rows[i::3], DOCS).coalesce(1).write.mode("append").parquet(path := common.scratch(spark, "odd") if not i else path)
    return spark.read.parquet(path)


def rows_of(df):
    return sorted(map(str, df.collect()))


def test_stages_in_order(spark, odd):
    docs, counts = odd, [odd.count()]
    for name, stage in corpus_pipeline.STAGES[:3]:
        out = common.saved(stage(spark, docs, ""), "stage")
        assert out.columns == odd.columns, name
        assert set(rows_of(out)) <= set(rows_of(docs)), name
        docs = out
        counts.append(out.count())
    assert counts == sorted(counts, reverse=True) and counts[-1] > 10
    kept = [r.text for r in docs.collect()]
    assert len(kept) == len(set(kept)) and None not in kept and "few words" not in kept
    last = corpus_pipeline.STAGES[3][1](spark, docs, "").collect()
    assert sorted(r.decoded_sha256 for r in last) == sorted(hashlib.sha256(t.encode()).hexdigest() for t in kept)


def test_quality_and_duplicates_keep_clean_documents(spark, odd):
    kept = corpus_pipeline.quality_rules(spark, odd, "")
    ids = {r.doc_id for r in kept.collect()}
    assert ids >= set(range(53)) and not ids & set(range(54, 59))
    left = corpus_pipeline.near_duplicates(spark, common.saved(kept, "kept"), "")
    assert {r.doc_id for r in left.collect()} - {53} == set(range(40))  # one of each copy and near copy; the null id's text is document 20's


@pytest.mark.parametrize("k", range(4))
def test_stage_on_an_empty_table(spark, odd, k):
    out = corpus_pipeline.STAGES[k][1](spark, common.saved(odd.limit(0), "empty"), "")
    assert out.count() == 0 and (k == 3 or out.columns == odd.columns)


def test_picked_rows(spark, odd):
    rows = odd.withColumn("_n", F.monotonically_increasing_id())
    numbers = [r._n for r in rows.select("_n").collect()]
    times = {n: k % 4 for k, n in enumerate(numbers)}
    chosen = spark.createDataFrame([(n, k) for n, k in times.items() if k] + [(5 << 40, 1)], "node long, copies int")
    want = sorted(n for n, k in times.items() for _ in range(k))
    assert sorted(r._n for r in common.picked(rows, "_n", chosen, "copies").collect()) == want
    assert sorted(r._n for r in common.picked(rows, "_n", chosen).collect()) == sorted(set(want))
    assert common.picked(rows, "_n", chosen.limit(0)).count() == 0


def test_texts_of_the_same_words_list_few_pairs(spark, monkeypatch):
    """Sixty orders of the same words have equal fingerprints and no shingle set alike: they are compared within tasks, not listed as 1,770 pairs of which none agree; the near copy among them is found."""
    rng = random.Random(5)
    own = [f"w{i}" for i in range(120)]
    texts = [" ".join(rng.sample(own, len(own))) for _ in range(60)]
    texts.append(texts[7] + " w0 w1")
    listed, agreeing = [], simhash.agreeing

    def counted(pairs, *rest):
        listed.append(pairs.count())
        return agreeing(pairs, *rest)

    monkeypatch.setattr(simhash, "agreeing", counted)
    docs = common.saved(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), "same-words")
    assert sorted(r.doc_id for r in simhash.one_of_each(docs).collect()) == list(range(60))
    assert sum(listed) <= 2 * 8 * len(texts)


def test_near_copies_that_do_not_link_list_few_pairs(spark, monkeypatch):
    """Sixty edits of one text share bands by about 22 but no two have a coefficient of 0.8: pairs are compared within tasks where many share a band, not listed as most of 1,770; the copy of one with two more words is found."""
    rng = random.Random(6)
    base = [f"w{rng.randrange(10_000)}" for _ in range(600)]
    texts = []
    for i in range(60):
        own = list(base)
        for at in rng.sample(range(2, 600, 5), 10):
            own[at] = f"x{i}y{at}"
        texts.append(" ".join(own))
    sets = [simhash.shingle_set(t.encode().split(), 5) for t in texts]
    assert not any(simhash.alike_sets(p, q, 0.8) for i, p in enumerate(sets) for q in sets[:i])
    texts.append(texts[7] + " z0 z1")
    listed, agreeing = [], simhash.agreeing

    def counted(pairs, *rest):
        listed.append(pairs.count())
        return agreeing(pairs, *rest)

    monkeypatch.setattr(simhash, "agreeing", counted)
    docs = common.saved(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), "edits")
    assert sorted(r.doc_id for r in simhash.one_of_each(docs).collect()) == list(range(60))
    assert listed[2] <= 15 * len(texts), listed


def test_spans_count_the_sign_bit():
    """Fingerprints that differ in the top bit and another are two bits apart, not 63."""
    fp = np.array([0, 1 - 2**63], np.int64)
    assert [x.tolist() for x in simhash.spans(fp, np.array([3, 4]), np.array([3, 4]), 4)] == [[4], [3]]


@pytest.mark.parametrize("batch", [3, 10_000])
def test_runs_of_a_key_meet_over_batches(spark, batch):
    """Every pair with a home of the key is found once, whatever batches a key is cut into."""
    rng = random.Random(8)
    rows = [(k, 100 * k + i, rng.getrandbits(3) - (2**63 if i % 2 else 0), 100 * k + i, i < 9, bytes(512)) for k in range(3) for i in range(25)]
    df = spark.createDataFrame(rows, "key long, node long, fp long, label long, home boolean, sig binary")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
    try:
        got = simhash.met_in_runs(df.drop("sig"), df.select("node", "sig"), 2, 0.68).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    true = {(x[1], y[1]) for x in rows for y in rows if x[0] == y[0] and x[1] < y[1] and x[4] and ((x[2] ^ y[2]) & (2**64 - 1)).bit_count() <= 2}
    assert len(got) == len(true) and {(r.a, r.b) for r in got} == true


def test_freed_memory_goes_back():
    """A Python worker lives on from stage to stage: what it has freed below memory still in use is given back, too."""
    import subprocess
    import sys

    code = """
import os
from kindgraph.llm.common import give_back
size = lambda: int(open("/proc/self/statm").read().split()[1]) * os.sysconf("SC_PAGE_SIZE") >> 20
start = size()
texts = [bytes(b"x" * 100_000) for _ in range(2000)]
last = texts[-1]
del texts
held = size() - start
give_back()
print(held, size() - start)
"""
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))), check=True).stdout.split()
    assert int(out[1]) < 50, out

"""Queries that once made their data up read a given table, as their SQL does."""

import duckdb
import pytest

import __spark_entry__ as entry
from kindgraph.operators import partition
from kindgraph.plans import workloads as W
from kindgraph.sources import triples

D = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["k3_anchors", "k5_catalog", "m5_rank_table", "x15_relevance", "x4_tokens", "x6_type_similarity"])
def test_reads_a_table(spark, name):
    df = entry.queries()[name](spark, D)
    assert df.inputFiles()
    con = duckdb.connect()
    for t in "customer supplier part orders lineitem nation region documents".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    rel = con.sql(entry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert sorted(rel.columns) == cols
    pick = lambda row, names: tuple(str(dict(zip(names, row))[c]) for c in cols)
    assert sorted(pick(tuple(r), df.columns) for r in df.collect()) == sorted(pick(r, rel.columns) for r in rel.fetchall())


def test_classes_of_nodes_without_those_of_literals(spark):
    t = [("a", "rdf:type", "K", "resource"), ("a", "p", "1", "literal"), ("b", "p", "1", "literal"), ("b", "q", "a", "resource"), ("c", "q", "b", "resource"), ("c", "z", "2", "literal")]
    g = triples.from_triples(spark.createDataFrame(t, "s string, p string, o string, o_kind string"))
    both = [{r.node_id: r.coll for r in partition.typed_cliques(g, literals=x).collect()} for x in (True, False)]
    assert {k: v for k, v in both[0].items() if k.startswith("r:")} == both[1] and len(both[1]) == 3


def test_pairs_of_names_are_not_shuffled(spark):
    from kindgraph.functions import similarity

    v = spark.createDataFrame([("x", [3.0, 4.0]), ("y", [4.0, 3.0]), ("zero", [0.0, 0.0])], "word string, vector array<float>")
    a = spark.createDataFrame([("a", ["x", "y"]), ("b", ["zero", "unknown"]), ("c", [])], "name string, words array<string>")
    b = spark.createDataFrame([("d", ["x"]), ("e", ["zero", "y"]), ("f", ["unknown"])], "name string, words array<string>")
    found = similarity.words(a, b, v)
    assert {(r.a, r.b): round(r.sim, 6) for r in found.collect()} == {("a", "d"): 1.96, ("a", "e"): 1.96, ("a", "f"): 0.0, ("b", "d"): 0.0, ("b", "e"): 1.0, ("b", "f"): 1.0}
    assert {(r.a, r.b): round(r.sim, 6) for r in similarity.words(a, b, v, "mean", False).collect()}["a", "e"] == 0.49
    text = found._jdf.queryExecution().optimizedPlan().toString()
    assert text.index("Join Cross") < text.index("Aggregate") if "Join Cross" in text else text.index("Join Inner") < text.index("Aggregate")


def test_harvest_groups_once(spark):
    from kindgraph.operators import semantics

    t = spark.createDataFrame([("a", "rdf:type", "A"), ("a", "p", "1"), ("a", "p", "2"), ("b", "rdf:type", "B"), ("b", "q", "a")], "s string, p string, o string")
    found = semantics.harvest(t)
    assert sorted(map(tuple, found.collect())) == [("A", "p"), ("B", "q")]
    assert found._jdf.queryExecution().optimizedPlan().toString().count("Aggregate") == 1


def agrees(spark, folder, name, tables):
    """The rows of a query, which are those of its SQL over the folder's tables."""
    df = entry.queries()[name](spark, str(folder))
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    rel = con.sql(entry.oracle_sql()[name])
    assert sorted(rel.columns) == sorted(df.columns)
    found = df.select(*rel.columns).collect()
    assert sorted(map(tuple, found)) == sorted(rel.fetchall())
    return found


def test_a_profile_counts_the_mentions_of_its_texts(spark, tmp_path):
    duckdb.sql("SELECT * FROM (VALUES (0, 'write a@b.org or c@d.net', 0), (1, 'on 2024-01-31', 0), (2, NULL, 1), (3, 'plain', 1)) v(n_nationkey, n_name, n_regionkey)").write_parquet(str(tmp_path / "nation.parquet"))
    found = {(r.n_regionkey, r.etype): (r.n, r["len"], r.length) for r in agrees(spark, tmp_path, "x2_profile", ["nation"])}
    assert found[0, "Email"] == (2, 14, 37) and found[0, "Date"] == (1, 10, 37) and found[1, "Email"] == (0, 0, 5)
    assert len(found) == 10
    assert len(agrees(spark, D, "x2_profile", ["nation"])) == 25


def test_all_words_are_compared(spark, tmp_path, monkeypatch):
    from kindgraph.functions import similarity

    monkeypatch.setattr(similarity, "BLOCK", 7)
    duckdb.sql("SELECT i AS vec_id, [sin(i), cos(3 * i), (i % 5)::DOUBLE]::FLOAT[] AS embedding FROM range(1, 33) r(i)").write_parquet(str(tmp_path / "embeddings.parquet"))
    assert len(agrees(spark, tmp_path, "x5_word_similarity", ["embeddings"])) == 32 * 32

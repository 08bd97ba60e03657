"""Edges that nodes hold: the same statistics as from joined edges; ids of rows without a shuffle; classes without a join."""

import pytest
from pyspark.sql import functions as F

from kindgraph.graph import held
from kindgraph.operators import lift, partition
from kindgraph.plans import experiments
from kindgraph.plans import workloads as W
from kindgraph.sources import tables, trees, triples

D = "/root/testdata/sf0.001"


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def joined(g, m):
    return lift.statistics(g, *lift.lifted(g, m.select("node_id", "coll")))


def same(g, m):
    assert (h := lift.held_statistics(g, m)) is not None
    assert sorted(map(str, h.collect())) == sorted(map(str, joined(g, m).select(h.columns).collect()))


@pytest.mark.parametrize("inverse", [False, True])
def test_tables_hold_their_edges(spark, inverse):
    same(*W.star_graph(spark, D, inverse))


def test_a_property_graph_holds_its_edges(spark):
    g, m = experiments.DATASETS["property graph"](spark, D)
    same(g, m)
    key = lambda df: sorted(map(str, df.select("src", "dst", "label").collect()))
    assert key(held(g.nodes)) == key(g.edges)


def test_dangling_null_and_equal_references(spark):
    p = spark.createDataFrame([(1, "a"), (2, None)], "id int, x string")
    c = spark.createDataFrame([(1, 1, "u"), (1, 1, "u"), (2, None, "v"), (9, 2, None)], "p int, q int, y string")
    for inverse in (False, True):
        g = tables.from_tables(tables.Schema({"p": p, "c": c}, {"p": ("id",)}, [("c", "p", "p", "id"), ("c", "q", "p", "id")], inverse))
        same(g, partition.by_relation(g))


def test_links_of_one_name_are_counted_from_the_edges(spark):
    """Two tables whose references give one inverse link: its ends do not add up, so the edges are joined."""
    p, a = spark.createDataFrame([(1,), (2,)], "id int"), spark.createDataFrame([(1,), (1,), (2,)], "r int")
    g = tables.from_tables(tables.Schema({"p": p, "a": a, "b": a}, {"p": ("id",)}, [("a", "r", "p", "id"), ("b", "r", "p", "id")], True))
    m = partition.by_relation(g)
    assert lift.held_statistics(g, m) is None
    e = lift.collection_graph(g, m).edges["p", "p.inv_r"]
    assert (e.n_edges, e.n_src, e.max_out) == (6, 2, 4)


def test_rows_of_a_scan_are_numbered_without_a_shuffle(spark, tmp_path):
    df = spark.createDataFrame([(1, "x")] * 5 + [(2, None)], "a int, b string")
    df.repartition(3).write.parquet(str(tmp_path / "t"))
    read = spark.read.parquet(str(tmp_path / "t"))
    x, rid = tables.row_id("t", read.select("a", "b"), ())
    assert "Exchange" not in plan(x.select(rid.alias("i"))) and x.select(rid.alias("i")).distinct().count() == 6
    twice, rid = tables.row_id("t", read.unionByName(read), ())  # a row stands twice: it is no row of one scan
    assert twice.select(rid.alias("i")).distinct().count() == 12
    twice, rid = tables.row_id("t", read.select("a", F.explode(F.array(F.lit(1), F.lit(2))).alias("c")), ())
    assert twice.select(rid.alias("i")).distinct().count() == 12


def test_label_sets_without_a_join(spark):
    g = triples.from_property_graph(*W.property_graph(spark, D))
    assert "Join" not in plan(partition.by_label_set(g).groupBy("coll").count())
    v = spark.createDataFrame([("a", ["X"], {"k": "1"}), ("b", [], {"k": "1"})], "id string, labels array<string>, props map<string,string>")
    e = spark.createDataFrame([("e", "a", "b", ["R"], {"k": "2"})], "id string, src string, dst string, labels array<string>, props map<string,string>")
    g = triples.from_property_graph(v, e)  # a vertex without a label has its clique
    assert {r.node_id: r.coll for r in partition.by_label_set(g).collect()} == {"v:a": "X", "v:b": "out:k/in:", "e:e": "R"}


@pytest.mark.parametrize("name", ["order documents", "conversations", "events", "keyed documents", "pages"])
def test_trees_are_lifted_without_a_join(spark, name):
    g, m = experiments.DATASETS[name](spark, D)
    plain = m.select("node_id", "coll")
    key = lambda df: sorted(map(str, df.collect()))
    assert (h := lift.tree_statistics(g, m)) is not None
    assert key(h) == key(lift.statistics(g, *lift.lifted(g, plain)).select(h.columns))
    nodes, edges = lift.lifted(g, m)
    assert "SortMergeJoin" not in plan(nodes) + plan(edges)
    for x, y in zip((nodes, edges), lift.lifted(g, plain)):
        assert key(x) == key(y.select(x.columns))


def test_odd_trees(spark):
    """Mixed arrays, an empty key, a key that is a value here and a map there, no JSON, and paths that are one class."""
    docs = ['{"a": {"x": 1}, "b": [{"x": 2}, [1, 2], {"x": null}], "": {"y": 3}}', '{"a": 5, "b": []}', "[1, [2], {}]", "7", "no json", None]
    g = trees.from_json(spark.createDataFrame(list(enumerate(docs)), "k int, doc string"), "k", "doc")
    for m in (partition.by_path(g), partition.by_path_fused(g), partition.by_relation(g)):
        h = lift.tree_statistics(g, m)
        assert sorted(map(str, h.collect())) == sorted(map(str, joined(g, m).select(h.columns).collect()))

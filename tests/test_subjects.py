"""Triples grouped by subject: the graph, classes and statistics of the triples as they are."""

import pytest

from kindgraph.graph import saturate_types, written
from kindgraph.operators import lift, partition
from kindgraph.plans import experiments
from kindgraph.plans import workloads as W
from kindgraph.sources import triples

D = "/root/testdata/sf0.001"
ODD = [
    ("a", "rdf:type", "K", "resource"), ("a", "rdf:type", "L", "resource"), ("b", "rdf:type", "K", "resource"), ("c", "rdf:type", "M", "resource"), ("c", "rdf:type", "M", "resource"),
    ("a", "p", "1", "literal"), ("a", "p", "2", "literal"), ("a", "p", "1", "literal"), ("b", "p", "1", "literal"), ("c", "q", "1", "literal"), ("c", "q", "3", "literal"), ("c", "z", "9", "literal"),
    ("a", "r", "b", "resource"), ("a", "r", "c", "resource"), ("b", "r", "c", "resource"), ("b", "r", "b", "resource"), ("c", "s", "a", "resource"), ("c", "s", "b", "resource"),
]


def rows(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize("which", ["star", "odd"])
def test_the_same_as_joined_triples(spark, which):
    t = W.star_triples(spark, D) if which == "star" else spark.createDataFrame(ODD, "s string, p string, o string, o_kind string").repartition(3)
    dag = W.type_order(spark, D) if which == "star" else spark.createDataFrame([("L", "K"), ("M", "N")], "sub string, super string")
    old = saturate_types(triples.from_triples(t), dag)
    new = triples.from_subjects(written(saturate_types(triples.Graph(triples.subjects(t), None), dag).nodes, "subjects"))
    assert rows(new.nodes) == rows(old.nodes.select(new.nodes.columns)) and rows(new.edges) == rows(old.edges.select(new.edges.columns))
    m, n = partition.by_types(old, dag), partition.by_types(new, dag)
    assert rows(n.select("node_id", "coll")) == rows(m.select("node_id", "coll"))
    h = lift.subject_statistics(new, n)
    assert rows(h) == rows(lift.statistics(old, *lift.lifted(old, m)).select(h.columns))
    plans = [x._jdf.queryExecution().optimizedPlan().toString() for x in lift.lifted(new, n)]
    assert all(plans)


def test_a_resource_without_rows_is_a_node(spark):
    t = spark.createDataFrame([("a", "rdf:type", "K", "resource"), ("a", "p", "far", "resource"), ("u", "q", "1", "literal")], "s string, p string, o string, o_kind string")
    old, new = triples.from_triples(t), triples.from_subjects(written(triples.subjects(t), "subjects"))
    assert rows(new.nodes) == rows(old.nodes.select(new.nodes.columns))
    n = partition.by_types(new)
    assert rows(n.select("node_id", "coll")) == rows(partition.by_types(old).select("node_id", "coll"))
    assert lift.subject_statistics(new, n) is None


def test_the_triples_are_shuffled_once(spark):
    plan = triples.subjects(W.star_triples(spark, D))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1
    assert experiments.DATASETS["triples"](spark, D)[0].subjects is not None

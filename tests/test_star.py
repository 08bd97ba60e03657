"""Statistics of the star tables, two ways; the elected entities; streaming."""

import pytest

from kindgraph.operators import elect, lift, partition, relate
from kindgraph.plans import experiments, planner
from kindgraph.plans import workloads as W
from kindgraph.sources import tables
from kindgraph.streaming import windows

D = "/root/testdata/sf0.001"


@pytest.mark.parametrize("inverse", [False, True])
def test_columns_and_rows_agree(spark, inverse):
    s = W.star(spark, D, inverse)
    a = lift.collected(lift.table_statistics(s))
    g = tables.from_tables(s)
    b = lift.collection_graph(g, partition.by_relation(g))
    assert (a.size, a.edges, a.own_weight, a.role) == (b.size, b.edges, b.own_weight, b.role)
    assert len(a.size) == (81 if inverse else 74) and len(a.edges) == (88 if inverse else 74)


def test_two_way_star(spark):
    assert "column aggregates" in planner.plan(W.star(spark, D, True)).explain()
    r = planner.abstraction(W.star(spark, D, True), e_max=2)
    assert [e.root for e in r.entities] == ["lineitem", "orders"]
    roots = ["lineitem", "orders", "part", "customer", "supplier"]
    rel, cut = relate.paths(r.graph, roots, include_self=False)
    assert len(rel) == 10 and not cut and relate.promoted(r.graph, rel, roots) == ["nation"]


@pytest.mark.parametrize("name", ["order documents", "pages", "auction", "property graph", "triples"])
def test_masking_by_collections_and_by_data(spark, name):
    g, m = experiments.DATASETS[name](spark, D)
    a, b = (elect.greedy(g, m, cov_min=2.0, e_max=3, mask_last=True, by_data=x) for x in (False, True))
    assert a.entities and [(e.root, e.size, round(e.coverage, 9)) for e in a.entities] == [(e.root, e.size, round(e.coverage, 9)) for e in b.entities]
    live = lambda cg: ({c: (n, cg.own_weight[c]) for c, n in cg.size.items() if n}, {k: e for k, e in cg.edges.items() if e.n_edges})
    assert [live(x) for x in a.residual] == [live(y) for y in b.residual]


def test_documents(spark):
    g, m = W.json_graph(W.order_documents(spark, D), False)
    from kindgraph.graph import sizes

    s = sizes(g).first()
    assert (s.n, s.e) == (210048, 209898)
    assert len(lift.collection_graph(g, m).size) == 70
    assert len(lift.collection_graph(g, partition.by_path_fused(g)).size) == 49


def test_stream_equals_batch(spark, tmp_path):
    e = W.table(spark, D, "events")
    e.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(e.schema).parquet(str(tmp_path / "in"))
    q = windows.event_windows(stream).writeStream.outputMode("complete").format("memory").queryName("w").start()
    q.processAllAvailable()
    q.stop()
    assert sorted(map(tuple, spark.table("w").collect())) == sorted(map(tuple, windows.event_windows(e).collect()))
    q = windows.maintain(stream, ["event_type"], str(tmp_path / "out"), str(tmp_path / "ck"))
    q.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out")).groupBy("event_type").sum("n").collect()
    assert dict(map(tuple, got)) == {r[0]: r[1] for r in e.groupBy("event_type").count().collect()}


def test_report_is_of_the_whole_tables(spark):
    import json

    import __spark_entry__ as entry

    docs = {r.format: r.document for r in entry.queries()["r5_report"](spark, D).collect()}
    sizes = {e["root"]: e["size"] for e in json.loads(docs["json"])["entities"] if e["root"] in W.STAR}
    assert sizes and sizes == {t: W.table(spark, D, t).count() for t in sizes}

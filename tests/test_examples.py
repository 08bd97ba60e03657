"""The worked examples: the toy bibliography, cliques, paths, text profiles."""

import pytest
from pyspark.sql import functions as F

from kindgraph.functions import similarity, text
from kindgraph.graph import EDGES, NODES, Graph, normalized, sizes
from kindgraph.operators import boundary, classify, elect, lift, measure, partition, relate, report, score, semantics
from kindgraph.sources import tables, trees, triples

PAPERS = {"paper": {"p1": "title year abstract", "p2": "title year abstract", "p3": ""}, "author": {"a1": "name mail", "a2": "name mail", "a3": "name mail"}, "conf": {"c1": "name", "c2": "name"}}
LINKS = "p1:a1:wb p1:a2:wb p2:a2:wb p2:a3:wb a1:p1:hw a2:p1:hw a2:p2:hw a3:p3:hw p1:c1:pin p2:c1:pin p3:c2:pin c1:a1:inv"


@pytest.fixture(scope="module")
def toy(spark):
    nodes = [(x, [k], None, False, None, a.split()) for k, rows in PAPERS.items() for x, a in rows.items()]
    g = Graph(spark.createDataFrame(nodes, NODES), spark.createDataFrame([tuple(x.split(":")) for x in LINKS.split()], EDGES), "label")
    return g, partition.by_relation(g)


def test_sizes_and_normalization(toy):
    g, _ = toy
    s = sizes(g).first()
    assert (s.n0, s.e0, s.n, s.e) == (22, 26, 48, 52)
    n, e = normalized(g)
    assert (n.count(), e.count()) == (48, 52)


def test_weights_and_ranks(toy):
    cg = lift.collection_graph(*toy)
    assert len(cg.size) == 17 and len(cg.edges) == 19
    assert [cg.own_weight[c] for c in ("title#", "name#", "mail#")] == [2, 5, 3]
    assert cg.transfer("author", "name") == 3 / 5 and cg.transfer("conf", "name") == 2 / 5
    w = score.dag_weight(cg)
    assert [round(w[c], 9) for c in ("paper", "author", "conf")] == [6, 6, 2]
    assert [round(score.pagerank(cg)[c], 6) for c in ("paper", "author", "conf")] == [0.191422, 0.175438, 0.086638]
    assert [round(score.data_pagerank(cg)[c], 6) for c in ("paper", "author", "conf")] == [0.212126, 0.191785, 0.049586]
    assert abs(sum(score.data_pagerank(cg).values()) - 1) < 1e-9
    assert sorted(c for c in cg.size if cg.eligible(c)) == ["author", "conf", "paper"]
    assert not any(score.k_leaf(cg, 1)[c] for c in cg.size if cg.eligible(c))


def test_rank_does_not_depend_on_order(toy):
    cg = lift.collection_graph(*toy)
    turned = lift.CollectionGraph(dict(reversed(cg.size.items())), cg.own_weight, cg.role, dict(reversed(cg.edges.items())))
    a, b = score.data_pagerank(cg), score.data_pagerank(turned)
    assert all(abs(a[c] - b[c]) < 1e-9 for c in a)


def test_election_and_relations(toy):
    r = elect.greedy(*toy)
    assert [(e.root, round(e.coverage, 4)) for e in r.entities] == [("paper", 0.4286), ("author", 1.0)]
    label = lambda roots: sorted((x.src, x.label, x.dst) for x in relate.paths(r.graph, roots)[0])
    assert label(["paper", "author"]) == [("author", "hw", "paper"), ("paper", "pin.conf.inv", "author"), ("paper", "wb", "author")]
    assert label(["paper", "author", "conf"]) == [("author", "hw", "paper"), ("conf", "inv", "author"), ("paper", "pin", "conf"), ("paper", "wb", "author")]
    assert '"root": "author"' in report.to_json(r, []) and "erDiagram" in report.to_mermaid(r, []) and "<h2>paper" in report.to_html(r, [])


def test_masking_leaves_what_the_root_does_not_reach(toy):
    r = elect.greedy(*toy, e_max=2, cov_min=2.0, mask_last=True)
    assert [x.own_weight["name#"] for x in r.residual] == [5, 2]
    assert r.residual[1].size["author"] == 0 and r.residual[1].size["conf"] == 2


def test_boundaries_nest(toy):
    cg = lift.collection_graph(*toy)
    for c in cg.size:
        assert boundary.flood(cg, c, acyclic=True)[0] <= boundary.flood(cg, c)[0]
        assert boundary.leaf(cg, c, 2)[0] <= boundary.desc(cg, c, 2)[0]
    assert boundary.flood(cg, "conf", acyclic=True)[0] == {"conf", "name", "name#"}
    assert boundary.overlaps({"author": boundary.dag(cg, "author")[0], "conf": boundary.dag(cg, "conf")[0]}) == {"name": ["author", "conf"], "name#": ["author", "conf"]}


def test_cliques(spark):
    t = [("n1", "title"), ("n1", "author"), ("n2", "title"), ("n2", "abstract"), ("n3", "abstract"), ("n3", "year"), ("z", "comment"), ("n1", "comment")]
    g = triples.from_triples(spark.createDataFrame([(s, p, f"{s}{p}", "literal") for s, p in t], "s string, p string, o string, o_kind string"))
    m = {r.node_id: r.coll for r in partition.by_cliques(g, ("comment",)).collect()}
    assert m["r:n1"] == m["r:n2"] == m["r:n3"] != m["r:z"]
    m = {r.node_id: r.coll for r in partition.by_cliques(g).collect()}
    assert m["r:n1"] == m["r:z"]
    v = partition.validate(g, partition.by_cliques(g)).first()
    assert v.n_nodes == v.n_assigned and v.n_multi == 0


def test_types(spark):
    t = [("x", "rdf:type", k, "resource") for k in ("Citizen", "Student", "PhDStudent")]
    g = triples.from_triples(spark.createDataFrame(t, "s string, p string, o string, o_kind string"))
    dag = spark.createDataFrame([("PhDStudent", "Student")], "sub string, super string")
    got = {k: partition.top_kinds(g, dag, k).first().kinds for k in ("top", "leaf", "all")}
    assert got == {"top": ["Citizen", "Student"], "leaf": ["Citizen", "PhDStudent"], "all": ["Citizen", "PhDStudent", "Student"]}


def test_json_fusion_makes_a_cycle(spark):
    doc = '{"name": "a", "age": 1, "friends": [{"name": "b", "age": 2, "friends": []}, {"name": "c", "age": 3, "friends": []}]}'
    g = trees.from_json(spark.createDataFrame([("1", doc)], "k string, doc string"), "k", "doc")
    cg = lift.collection_graph(g, partition.by_path_fused(g))
    assert cg.size["map"] == 3 and any(e.in_cycle for e in cg.edges.values())
    assert not any(e.in_cycle for e in lift.collection_graph(g, partition.by_path(g)).edges.values())


def test_xml_references_and_nesting(spark):
    doc = '<r><paper id="p" wB="a1 a2"/><author id="a1"/><author id="a2"/><item><list><item><list/></item></list></item></r>'
    df = spark.createDataFrame([("1", doc)], "k string, doc string")
    g, values = trees.markup_with_values(df, "k", "doc", ("id", "wB"))
    g = trees.link_ids(g, [("paper", "wB", "author", "id")], values)
    assert g.edges.where("label = 'wB'").count() == 2
    cg = lift.collection_graph(g, partition.by_element(g))
    assert cg.edges["list", "item"].in_cycle and cg.edges["item", "list"].in_cycle and "paper@id#" in cg.size


def test_xml_names_runs_and_types(spark):
    """Names differ by case; each run of text between tags is a value; what is not well-formed is one node; a schema tells elements of one name apart."""
    docs = ['<r><Item>a</Item><item>one<b>x</b>two<!-- c -->three<b/><![CDATA[<four>]]></item></r>', "<r><open></r>", None, '<!DOCTYPE r [<!ENTITY e "x">]><r>&e;</r>', '<p><name/><q><name/></q></p>']
    g = trees.from_markup(spark.createDataFrame(list(enumerate(docs)), "k long, doc string"), "k", "doc")
    rows = {r.node_id: r for r in g.nodes.collect()}
    assert sorted(r.kinds[0] for k, r in rows.items() if k[0] == "0") == ["Item", "b", "b", "item", "r"]
    assert {tuple(r.attrs) for r in rows.values() if r.kinds == ["item"]} == {("", "", "")}
    assert [r.kinds[0] for k, r in rows.items() if k[0] in "123"] == ["malformed", "malformed"]
    m = partition.by_schema_type(g, trees.schema_types(g, {("p", "name"): "PName", ("q", "name"): "QName"}))
    assert {r.coll for r in m.collect()} >= {"PName", "QName", "p", "q"} and partition.validate(g, m).first().n_multi == 0


def test_json_of_any_text(spark):
    docs = ['{"a": [1, null, {"b": {}}], "c": []}', "no json", None, "3", "[]", ""]
    g = trees.from_json(spark.createDataFrame(list(enumerate(docs)), "k long, doc string"), "k", "doc")
    by = {}
    for r in g.nodes.collect():
        by.setdefault(r.node_id[0], []).append((r.path, r.attrs))
    assert sorted(by["0"]) == [("map", []), ("map.a.array", [""]), ("map.a.array.map", []), ("map.a.array.map.b.map", []), ("map.c.array", [])]
    assert by["1"] == by["5"] == [("malformed", [""])] and "2" not in by and by["3"] == [("array", [""])] and by["4"] == [("array", [])]


@pytest.mark.parametrize("pair", ["dag", "pagerank+flood", "data+flood", "data+acyclic"])
def test_collection_graph_tells_what_masking_leaves(toy, pair):
    """Rounds that take whole collections give what masking the data gives."""
    a, b = (elect.greedy(*toy, pair, e_max=3, cov_min=2.0, mask_last=True, by_data=x) for x in (False, True))
    assert [(e.root, e.size, round(e.coverage, 9)) for e in a.entities] == [(e.root, e.size, round(e.coverage, 9)) for e in b.entities]
    for x, y in zip(a.residual, b.residual):
        live = lambda cg: ({c: (n, cg.own_weight[c]) for c, n in cg.size.items() if n}, {k: e for k, e in cg.edges.items() if e.n_edges})
        assert live(x) == live(y)


def test_html_is_forgiving(spark):
    doc = '<html><body><p><b>x<p>y</b><br><script>var t="</p>";</script></body></html>'
    g = trees.from_markup(spark.createDataFrame([("1", doc)], "k string, doc string"), "k", "doc", html=True)
    assert sorted(r.kinds[0] for r in g.nodes.collect()) == ["b", "body", "br", "html", "p", "p", "script"]


def test_eligibility_of_containers():
    cg = lift.CollectionGraph({"top": 1, "page": 4, "result": 9, "f": 9, "f#": 9}, {"f#": 9}, {"top": "object", "page": "object", "result": "object", "f": "object", "f#": "value"})
    cg.own_weight = {c: 9 * (c == "f#") for c in cg.size}
    cg.edges = {k: lift.Edge(n, n, n, 3) for k, n in ((("top", "page"), 4), (("page", "result"), 9), (("result", "f"), 9), (("f", "f#"), 9))}
    cg.mark_cycles()
    assert [c for c in cg.size if cg.eligible(c)] == ["result"]


def test_text_profile(spark):
    s = "France and Germany are part of NATO"
    x = spark.createDataFrame([(s,), (None,)], "s string").select(text.profile(F.col("s"), {"Location": text.dictionary_pattern(["France", "Germany"]), "Organization": "NATO"}).alias("p")).collect()
    assert x[0].p.length == 35 and x[0].p["count"] == {"Location": 2, "Organization": 1} and x[0].p.total == {"Location": 13, "Organization": 4}
    assert x[1].p.length == 0 and x[1].p.total == {}
    m = text.mentions(spark.createDataFrame([("k", s)], "k string, s string"), "k", "s", {"A": "France and", "B": "and Germany"}).collect()
    assert [(r.etype, r.start, r.len) for r in m] == [("B", 7, 11)]


def test_votes_and_ties(spark):
    one = spark.createDataFrame([("e", "birthday", 0.5, 10, {"Date": 10})], "entity string, property string, supp double, total long, lengths map<string,long>")
    known = spark.createDataFrame([("birthday", ["A", "B", "C"], ["Date"], "user")], semantics.PROPERTIES)
    v = classify.votes(classify.pair_score(one, known, similarity.lexicon(spark))).collect()
    assert {r["class"]: round(r.score, 6) for r in v} == {c: round(0.5 / 3, 6) for c in "ABC"}
    total = spark.createDataFrame([("e", "Human", 1.0), ("e", "Being", 1.0), ("f", "X", 0.1), ("g", "Person", 1.0), ("g", "Place", 1.0)], "entity string, class string, score double")
    order = spark.createDataFrame([("Human", "Being")], "sub string, super string")
    ident = spark.createDataFrame([("g", "name", ["Person"])], "entity string, property string, etypes array<string>")
    assert {r.entity: r.classes for r in classify.decide(total, order, ident).collect()} == {"e": ["Human"], "g": ["Person"]}
    assert {r.entity: r.classes for r in classify.decide(total, order).collect()} == {"e": ["Human"], "g": ["Person", "Place"]}


def test_measures(spark):
    assert measure.accuracy("ab", "abcd") == {"precision": 1.0, "recall": 0.5, "f1": 2 / 3}
    assert abs(measure.scaling_slope([(1, 2), (10, 20), (100, 200)]) - 1) < 1e-9
    assert measure.agreement({"x": ["a", "b"], "y": ["b"]}) == [("x", "y", 0.5)]


def test_empty_and_null_tables(spark):
    s = tables.Schema({"t": spark.createDataFrame([], "a int, b string")}, {}, [])
    assert sizes(tables.from_tables(s)).first().n0 == 0
    assert elect.greedy(tables.from_tables(s), partition.by_relation(tables.from_tables(s))).entities == []
    s = tables.Schema({"t": spark.createDataFrame([(1, None), (1, None), (2, "x")], "a int, b string")}, {}, [])
    g = tables.from_tables(s)
    x = sizes(g).first()
    assert (x.n0, x.leaves) == (7, 4)  # equal rows are two nodes, null cells are none
    a, b = lift.collected(lift.table_statistics(s)), lift.collection_graph(g, partition.by_relation(g))
    assert (a.size, a.edges) == (b.size, b.edges)


def test_ntriples(spark, tmp_path):
    lines = ['<s> <p> "a \\"b\\" \\u00e9"@en .', "<s> <q> <o> . # said", "# no triple", "", '<s> <p> "5"^^<int> .', '<s> <p> "5" .', *(f'<n{i}> <p> "{"x" * (i % 7)}" .' for i in range(50))]
    (tmp_path / "in").mkdir()
    (tmp_path / "in" / "a.nt").write_text("\n".join(lines) + "\n")
    spark.dataSource.register(triples.NTriples)
    whole = sorted(map(tuple, spark.read.format("ntriples").load(str(tmp_path / "in")).collect()))
    assert whole[-4:] == [("s", "p", "5", "literal", ""), ("s", "p", "5", "literal", "int"), ("s", "p", 'a "b" \u00e9', "literal", "@en"), ("s", "q", "o", "resource", "")] and len(whole) == 54
    for block in (1, 17, 40):
        assert sorted(map(tuple, spark.read.format("ntriples").option("blockBytes", block).load(str(tmp_path / "in")).collect())) == whole
    g = triples.from_triples(spark.read.format("ntriples").load(str(tmp_path / "in")).where("s = 's'"))
    assert g.nodes.where("is_leaf").count() == 3
    (tmp_path / "bad.nt").write_text("<s> <p> .\n<s> <p> <o> .\n")
    assert spark.read.format("ntriples").option("malformed", "skip").load(str(tmp_path / "bad.nt")).count() == 1
    with pytest.raises(Exception, match="no triple"):
        spark.read.format("ntriples").load(str(tmp_path / "bad.nt")).count()


def test_csv_with_and_without_header(spark, tmp_path):
    (tmp_path / "a.csv").write_text('id,name\n1,"a,b"\n2,\n')
    with_names = tables.from_csv(spark, str(tmp_path / "a.csv"), "t", True)
    assert sorted(r.attrs for r in with_names.nodes.collect()) == [["id"], ["id", "name"]]
    without = tables.from_csv(spark, str(tmp_path / "a.csv"), "t")
    assert sorted(r.attrs for r in without.nodes.collect()) == [["attr1"], ["attr1", "attr2"], ["attr1", "attr2"]]


def test_names_are_taken_apart(spark):
    x = spark.createDataFrame([("o_orderstatus",), ("customers",), ("acctbal",), ("totalPrices",)], "name string")
    got = {r.name: r.w for r in x.select("name", similarity.segments(text.tokens(F.col("name"))).alias("w")).collect()}
    assert got == {"o_orderstatus": ["o", "order", "status"], "customers": ["customer"], "acctbal": ["acctbal"], "totalPrices": ["total", "price"]}


def test_identifiers_and_kinds_of_resources(spark):
    p = spark.createDataFrame([("e", "c_name", 1.0, 10, {"Place": 5, "Email": 0}), ("e", "size", 1.0, 3, {"Number": 3})], "entity string, property string, supp double, total long, lengths map<string,long>")
    assert [tuple(r) for r in classify.identifiers(p).collect()] == [("e", "c_name", ["Place"])]


def test_mentions_of_a_text_with_many(spark):
    s = " ".join(f"a{i}@b.org" for i in range(3000))
    m = text.mentions(spark.createDataFrame([("k", s), ("n", None)], "k string, s string"), "k", "s", {"Email": text.PATTERNS["Email"], "Host": r"b\.org"}).collect()
    assert len(m) == 3000 and {r.etype for r in m} == {"Email"} and [r.start for r in m] == sorted(r.start for r in m)

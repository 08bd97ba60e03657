"""Named queries, one or more for each method, and their SQL where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import similarity, text
from ..graph import closure, normalized, saturate_types, scratch, sizes, stored, written
from ..operators import boundary, classify, elect, lift, measure, partition, relate, report, score, semantics
from ..sources import tables, trees, triples
from ..streaming import windows
from . import experiments
from . import oracles as O
from . import planner
from . import workloads as W

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def star_cg(spark: SparkSession, d: str, inverse: bool) -> lift.CollectionGraph:
    return lift.collected(lift.table_statistics(W.star(spark, d, inverse)))


def rows(spark: SparkSession, data: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(data, schema)


def scores(spark: SparkSession, s: dict[str, float]) -> DataFrame:
    return rows(spark, [(c, round(v, 6)) for c, v in sorted(s.items())], "collection string, score double")


# ---------------------------------------------------------------- graphs

CELLS = {t: " + ".join(f"count({c})" for c in cols if (t, c) not in O.FK_OF) for t, cols in W.STAR.items()}
LINKS = {t: " + ".join(f"count({c})" for c in cols if (t, c) in O.FK_OF) or "0" for t, cols in W.STAR.items()}
SIZES = "WITH s AS (" + " UNION ALL ".join(f"SELECT count(*) AS r, {CELLS[t]} AS a, {LINKS[t]} AS e FROM {t}" for t in W.STAR) + ") SELECT CAST(sum(r + a) AS BIGINT) AS n0, CAST(sum(a + e) AS BIGINT) AS e0, CAST(sum(r + a + a + e) AS BIGINT) AS n, CAST(2 * sum(a + e) AS BIGINT) AS e, CAST(sum(a) AS BIGINT) AS leaves FROM s"


@query("g1_star_sizes", SIZES)
def _(spark, d):
    return sizes(tables.from_tables(W.star(spark, d)))


def csv_of(spark, d, name: str, header: bool) -> str:
    """A table's CSV files in the shared folder."""
    path = scratch(spark, f"csv-{name}")
    W.table(spark, d, name).write.option("timestampNTZFormat", "yyyy-MM-dd HH:mm:ss.SSSSSS").csv(path, header=header, escape='"')
    return path


for _name, _header, _attrs in (("g2_csv_headerless_sizes", False, ("attr1", "attr2", "attr3")), ("g2_csv_header_sizes", True, ("doc_id", "quality", "toxic"))):

    @query(_name, " UNION ALL ".join(f"SELECT '{a}' AS attr, count({c}) AS n_values FROM labels" for a, c in zip(_attrs, ("doc_id", "quality", "toxic"))))
    def _(spark, d, header=_header):
        g = tables.from_csv(spark, csv_of(spark, d, "labels", header), "labels", header)
        return g.nodes.select(F.explode("attrs").alias("attr")).groupBy("attr").agg(F.count("*").alias("n_values"))


@query("g3_csv_types", "SELECT column_name, CASE column_type WHEN 'BIGINT' THEN 'bigint' WHEN 'DOUBLE' THEN 'double' WHEN 'TIMESTAMP' THEN 'timestamp' ELSE 'string' END AS inferred_type FROM (DESCRIBE SELECT * FROM events)")
def _(spark, d):
    return tables.value_types(tables.csv_table(spark, csv_of(spark, d, "events", True), True, escape='"'))


@query("g4_json_conversation_nodes", "SELECT * FROM (SELECT 'map' AS path, count(DISTINCT conv_id) AS n FROM conversations UNION ALL SELECT 'map.turns.array', count(DISTINCT conv_id) FROM conversations UNION ALL SELECT 'map.turns.array.map', count(*) FROM conversations)")
def _(spark, d):
    return trees.from_json(W.conversation_documents(spark, d), "k", "doc").nodes.groupBy("path").agg(F.count("*").alias("n"))


@query("g4_json_event_nodes", "SELECT * FROM (SELECT 'map' AS path, count(*) AS n FROM events UNION ALL SELECT 'map.props', count(*) FROM events)".replace("map.props", "map.props.map"))
def _(spark, d):
    return trees.from_json(W.event_documents(spark, d), "k", "doc").nodes.groupBy("path").agg(F.count("*").alias("n"))


@query("g4_json_order_nodes", O.order_paths(False).replace("path AS path_class", "path"))
def _(spark, d):
    return trees.from_json(W.order_documents(spark, d), "k", "doc").nodes.groupBy("path").agg(F.count("*").alias("n"))


@query("g5_html_tag_counts", r"""WITH p AS (SELECT regexp_replace(regexp_replace(html, '<!--.*?-->', '', 'gs'), '<(script|style)>.*?</(script|style)>', '<\1>', 'gs') AS h FROM pages)
SELECT tag, count(*) AS n FROM (SELECT unnest(regexp_extract_all(h, '<([a-z][a-z0-9]*)', 1)) AS tag FROM p) GROUP BY 1""")
def _(spark, d):
    g, _ = W.page_graph(spark, d)
    return g.nodes.select(F.element_at("kinds", 1).alias("tag")).groupBy("tag").agg(F.count("*").alias("n"))


@query("g6_auction_idrefs", "WITH n AS (SELECT count(*) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey) SELECT 'buyer' AS src, 'person' AS label, 'person' AS dst, n FROM n UNION ALL SELECT 'itemref', 'item', 'item', n FROM n")
def _(spark, d):
    g, m = W.auction_graph(spark, d)
    _, e = lift.lifted(g, m)
    return e.where("link is not null").groupBy(F.col("src_coll").alias("src"), F.regexp_extract("link", "([^.@]+)$", 1).alias("label"), F.col("dst_coll").alias("dst")).agg(F.count("*").alias("n"))


def _inclusion_sql() -> str:
    cols = [(t, c) for t, cs in (("nation", ["n_nationkey", "n_regionkey"]), ("region", ["r_regionkey"]), ("customer", ["c_custkey", "c_nationkey"]), ("orders", ["o_orderkey", "o_custkey"]), ("events", ["event_id", "user_id"])) for c in cs]
    v = " UNION ALL ".join(f"SELECT '{t}.{c}' AS c, {c}::BIGINT AS v, count(*) AS n FROM {t} WHERE {c} IS NOT NULL GROUP BY 2" for t, c in cols)
    return f"""WITH v AS MATERIALIZED ({v}), s AS (SELECT c, count(*) AS d, max(n) AS most FROM v GROUP BY 1),
m AS (SELECT x.c AS child, y.c AS parent, count(*) AS k FROM v x JOIN v y ON x.v = y.v AND x.c <> y.c JOIN s ON s.c = y.c AND s.most = 1 GROUP BY 1, 2)
SELECT child, parent, round(k::DOUBLE / a.d, 6) AS inclusion, round(k::DOUBLE / b.d, 6) AS parent_coverage, regexp_extract(child, '([^._]+)$', 1) = regexp_extract(parent, '([^._]+)$', 1) AS name_match
FROM m JOIN s a ON a.c = child JOIN s b ON b.c = parent WHERE round(k::DOUBLE / a.d, 6) >= 1"""


@query("g7_inclusion_candidates", _inclusion_sql())
def _(spark, d):
    t = {"nation": ("n_nationkey", "n_regionkey"), "region": ("r_regionkey",), "customer": ("c_custkey", "c_nationkey"), "orders": ("o_orderkey", "o_custkey"), "events": ("event_id", "user_id")}
    return tables.inclusion_pairs({k: W.table(spark, d, k).select(*c) for k, c in t.items()})


@query("g8_triples_sizes", O.triples() + "r AS (SELECT s AS x FROM t UNION SELECT o FROM t WHERE p <> 'rdf:type' AND k = 'resource') SELECT (SELECT count(*) FROM r) + (SELECT count(DISTINCT o) FROM t WHERE k = 'literal') AS n_nodes, (SELECT count(*) FROM t WHERE p <> 'rdf:type') AS n_edges, (SELECT count(*) FROM t WHERE p = 'rdf:type') AS n_type_edges")
def _(spark, d):
    t = W.star_triples(spark, d)
    g = triples.from_triples(t)
    n = g.nodes.agg(F.count("*").alias("n_nodes"))
    return n.crossJoin(g.edges.agg(F.count("*").alias("n_edges"))).crossJoin(t.where("p = 'rdf:type'").distinct().agg(F.count("*").alias("n_type_edges")))


@query("g9_pg_sizes", "SELECT * FROM (SELECT 'vertex' AS role, (SELECT count(*) FROM customer) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM part) + (SELECT count(*) FROM orders) + (SELECT count(*) FROM nation) AS n UNION ALL SELECT 'edge', (SELECT count(*) FROM lineitem) + (SELECT count(*) FROM orders) + (SELECT count(*) FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem)))")
def _(spark, d):
    g = triples.from_property_graph(*W.property_graph(spark, d))
    return g.nodes.groupBy(F.when(F.col("node_id").startswith("e:"), "edge").otherwise("vertex").alias("role")).agg(F.count("*").alias("n"))


@query("g10_normalized_counts", f"SELECT n, e FROM ({SIZES})")
def _(spark, d):
    n, e = normalized(tables.from_tables(W.star(spark, d)))
    return n.agg(F.count("*").alias("n")).crossJoin(e.agg(F.count("*").alias("e")))


@query("g11_virtual_counts", f"SELECT n, e FROM ({SIZES})")
def _(spark, d):
    return sizes(tables.from_tables(W.star(spark, d))).select("n", "e")


UP = "CASE WHEN o LIKE 'Part~_%' ESCAPE '~' THEN 'Part' WHEN o IN ('Customer', 'Supplier') THEN 'Party' END"


@query("g12_saturated_types", O.triples() + f"k AS (SELECT DISTINCT s, o FROM t WHERE p = 'rdf:type'), a AS (SELECT s, o FROM k UNION SELECT s, {UP} FROM k) SELECT o AS type, count(*) AS n FROM a WHERE o IS NOT NULL GROUP BY 1")
def _(spark, d):
    g = saturate_types(triples.from_triples(W.star_triples(spark, d)), W.type_order(spark, d))
    return g.nodes.select(F.explode("kinds").alias("type")).groupBy("type").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- partitions


@query("p1_star_collections", O.star(False).rstrip(",\n") + " SELECT coll AS collection, size AS n FROM co")
def _(spark, d):
    return lift.table_statistics(W.star(spark, d)).where("kind = 'coll'").select(F.col("src").alias("collection"), "n")


@query("p2_element_classes", SQL["g5_html_tag_counts"].replace("SELECT tag,", "SELECT tag AS class,"))
def _(spark, d):
    g, m = W.page_graph(spark, d)
    return m.groupBy(F.col("coll").alias("class")).agg(F.count("*").alias("n"))


@query("p2_schema_type_classes", "WITH n AS (SELECT count(*) AS c FROM customer), p AS (SELECT count(*) AS c FROM part), i AS (SELECT count(*) AS c FROM lineitem JOIN orders ON o_orderkey = l_orderkey), s AS (SELECT (SELECT count(DISTINCT c_nationkey) FROM customer) AS a, (SELECT count(DISTINCT p_brand) FROM part) AS b, (SELECT count(DISTINCT l_suppkey) FROM lineitem) AS k) SELECT 'site' AS class, a + b + k AS n FROM s UNION ALL SELECT 'people', a FROM s UNION ALL SELECT 'items', b FROM s UNION ALL SELECT 'closed', k FROM s UNION ALL SELECT unnest(['person', 'PersonName', 'nation']), c FROM n UNION ALL SELECT unnest(['item', 'ItemName', 'type']), c FROM p UNION ALL SELECT unnest(['sale', 'buyer', 'itemref', 'price']), c FROM i")
def _(spark, d):
    g, _ = W.auction_graph(spark, d)
    m = partition.by_schema_type(g, trees.schema_types(g, {("person", "name"): "PersonName", ("item", "name"): "ItemName"}))
    return m.groupBy(F.col("coll").alias("class")).agg(F.count("*").alias("n"))


def _saturated(spark, d):
    return stored(saturate_types(triples.from_triples(W.star_triples(spark, d)), W.type_order(spark, d)))


KINDS = O.triples() + f"k AS (SELECT DISTINCT s, o FROM t WHERE p = 'rdf:type'), a AS (SELECT s, o FROM k UNION SELECT s, {UP} FROM k) "
for _name, _level, _expr in (("p3_top_types", "top", "max(CASE WHEN o IN ('Part', 'Party') OR o NOT LIKE 'Part~_%' ESCAPE '~' AND o NOT IN ('Customer', 'Supplier') THEN o END)"), ("p4_full_types", "all", "string_agg(o, '+' ORDER BY o)"), ("p5_leaf_types", "leaf", "max(CASE WHEN o NOT IN ('Part', 'Party') THEN o END)")):

    @query(_name, KINDS + f"SELECT class, count(*) AS n FROM (SELECT s, {_expr} AS class FROM a WHERE o IS NOT NULL GROUP BY s) GROUP BY 1")
    def _(spark, d, level=_level):
        g = _saturated(spark, d)
        k = partition.top_kinds(g, W.type_order(spark, d), level, ignore=("Thing",)).where(F.size("kinds") > 0)
        return k.groupBy(F.array_join("kinds", "+").alias("class")).agg(F.count("*").alias("n"))


for _name, _side, _node in (("p7_out_cliques", True, "s"), ("p8_in_cliques", False, "CASE WHEN k = 'literal' THEN 'l:' ELSE 'r:' END || o")):

    @query(_name, O.triples() + f"s AS MATERIALIZED (SELECT {_node} AS node, p AS label FROM t WHERE p <> 'rdf:type'),\n" + O.CLIQUES + "SELECT clique, label FROM clique")
    def _(spark, d, out=_side):
        g = triples.from_triples(W.star_triples(spark, d))
        return partition.label_cliques(partition.label_sets(g, out)).select("clique", "label")


@query("p7_generic_cliques", O.DOCUMENT_TRIPLES + "s AS MATERIALIZED (SELECT s AS node, p AS label FROM t WHERE p NOT IN ('lang', 'source', 'n_chars')),\n" + O.CLIQUES + "SELECT clique, label FROM clique")
def _(spark, d):
    g = triples.from_triples(W.document_triples(spark, d))
    return partition.label_cliques(partition.label_sets(g, True, ("lang", "source", "n_chars"))).select("clique", "label")


@query("p9_untyped_classes", "SELECT 'out:lang/in:' AS class, count(*) AS n FROM documents")
def _(spark, d):
    m = partition.clique_classes(triples.from_triples(W.document_triples(spark, d)))
    return m.groupBy(F.col("coll").alias("class")).agg(F.count("*").alias("n"))


TOP = "SELECT class, count(*) AS n FROM (SELECT s, max(CASE WHEN o LIKE 'Part~_%' ESCAPE '~' THEN o ELSE o END) AS class FROM (SELECT DISTINCT s, o FROM t WHERE p = 'rdf:type') GROUP BY s) GROUP BY 1"


@query("p10_typed_cliques", O.triples().rstrip(",\n") + f" {TOP} UNION ALL SELECT 'out:lang/in:', count(*) FROM documents")
def _(spark, d):
    g = triples.from_triples(W.star_triples(spark, d).unionByName(W.document_triples(spark, d)))
    m = partition.typed_cliques(g, None, "all", literals=False)
    return m.groupBy(F.col("coll").alias("class")).agg(F.count("*").alias("n"))


@query("p11_pg_label_sets", "SELECT * FROM (SELECT 'Customer+Party' AS labels, count(*) AS n FROM customer UNION ALL SELECT 'Party+Supplier', count(*) FROM supplier UNION ALL SELECT 'Part', count(*) FROM part UNION ALL SELECT 'Order', count(*) FROM orders UNION ALL SELECT 'Nation', count(*) FROM nation UNION ALL SELECT 'lineitem', count(*) FROM lineitem UNION ALL SELECT 'placed_by', count(*) FROM orders UNION ALL SELECT 'supplied_by', count(*) FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem))")
def _(spark, d):
    m = partition.by_label_set(triples.from_property_graph(*W.property_graph(spark, d)))
    return m.groupBy(F.col("coll").alias("labels")).agg(F.count("*").alias("n"))


for _name, _fused in (("p12_json_paths", False), ("p13_json_fused", True)):

    @query(_name, O.order_paths(_fused))
    def _(spark, d, fused=_fused):
        _, m = W.json_graph(W.order_documents(spark, d), fused)
        return m.groupBy(F.col("coll").alias("path_class")).agg(F.count("*").alias("n"))


@query("p14_json_similar")
def _(spark, d):
    g = trees.from_json(W.order_documents(spark, d, peers=True), "k", "doc")
    return partition.by_path_fused(g, 0.8).groupBy(F.col("coll").alias("path_class")).agg(F.count("*").alias("n"))


@query("p15_property_sets", "SELECT CASE WHEN quality IS NULL THEN 'lang+n_chars+source' ELSE 'lang+n_chars+quality+source+toxic' END AS class, count(*) AS n FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id GROUP BY 1")
def _(spark, d):
    g = triples.from_triples(W.document_triples(spark, d))
    m = partition.by_property_set(g).join(g.nodes.where("not is_leaf").select("node_id"), "node_id", "left_semi")
    return m.groupBy(F.col("coll").alias("class")).agg(F.count("*").alias("n"))


@query("p16_merged_classes", "SELECT 'lang+n_chars+quality+source+toxic' AS class, count(*) AS n FROM documents")
def _(spark, d):
    g = triples.from_triples(W.document_triples(spark, d))
    m = partition.merge_to(g, 1).join(g.nodes.where("not is_leaf").select("node_id"), "node_id", "left_semi")
    return m.groupBy(F.col("coll").alias("class")).agg(F.count("*").alias("n"))


@query("p17_partition_check", "SELECT n AS n_nodes, n AS n_assigned, 0::BIGINT AS n_multi FROM (SELECT " + " + ".join(f"(SELECT count(*) FROM {t})" for t in W.STAR) + " AS n)")
def _(spark, d):
    return partition.validate(*W.star_graph(spark, d, True))


# ---------------------------------------------------------------- collection graph

for _w, _inv in (("", False), ("_two_way", True)):

    @query(f"c1_star_edges{_w}", O.star(_inv).rstrip(",\n") + " SELECT src, dst, n_edges FROM ce")
    def _(spark, d, inv=_inv):
        return lift.table_statistics(W.star(spark, d, inv)).where("kind = 'edge'").select("src", "dst", F.col("n").alias("n_edges"))

    @query(f"c4_transfer{_w}", O.star(_inv).rstrip(",\n") + " SELECT src, dst, round(n_dst::DOUBLE / size, 6) AS transfer FROM ce JOIN co ON coll = dst")
    def _(spark, d, inv=_inv):
        s = lift.table_statistics(W.star(spark, d, inv))
        size = s.where("kind = 'coll'").select(F.col("src").alias("dst"), F.col("n").alias("size"))
        return s.where("kind = 'edge'").join(size, "dst").select("src", "dst", F.round(F.col("n_dst") / F.col("size"), 6).alias("transfer"))


@query("c1_generic_edges", O.star(False).rstrip(",\n") + " SELECT src, dst, n_edges, n_src, n_dst, max_out::BIGINT AS max_out FROM ce")
def _(spark, d):
    g, m = W.star_graph(spark, d)
    return lift.graph_statistics(g, m).where("kind = 'edge'").select("src", "dst", F.col("n").alias("n_edges"), "n_src", "n_dst", "max_out")


@query("c3_own_weight", O.star(False).rstrip(",\n") + " SELECT coll AS collection, size AS ow FROM co WHERE role = 'value'")
def _(spark, d):
    cg = star_cg(spark, d, False)
    return rows(spark, [(c, w) for c, w in cg.own_weight.items() if cg.is_leaf(c)], "collection string, ow long")


@query("c3_own_weight_shared", O.triples().rstrip(",\n") + " SELECT o AS value, count(*) AS ow FROM t WHERE k = 'literal' GROUP BY 1")
def _(spark, d):
    g = triples.from_triples(W.star_triples(spark, d))
    return g.edges.join(g.nodes.where("is_leaf").select(F.col("node_id").alias("dst"), "value"), "dst").groupBy("value").agg(F.count("*").alias("ow"))


@query("c5_at_most_one", O.star(True).rstrip(",\n") + " SELECT src, dst, max_out <= 1 AS flag FROM ce")
def _(spark, d):
    return lift.as_frames(spark, star_cg(spark, d, True))[1].select("src", "dst", F.col("at_most_one").alias("flag"))


@query("c6_strong", O.star(True).rstrip(",\n") + " SELECT src, dst, n_dst::DOUBLE / size >= 0.5 AS flag FROM ce JOIN co ON coll = dst")
def _(spark, d):
    return lift.as_frames(spark, star_cg(spark, d, True))[1].select("src", "dst", (F.col("transfer") >= 0.5).alias("flag"))


@query("c7_cycle_edges", O.star(True) + O.REACH.rstrip(",\n") + " SELECT src, dst, cyc AS in_cycle FROM fe")
def _(spark, d):
    return lift.as_frames(spark, star_cg(spark, d, True))[1].select("src", "dst", "in_cycle")


@query("c7_page_cycles", "SELECT * FROM (VALUES ('b', 'p'), ('p', 'b')) v(src, dst)")
def _(spark, d):
    cg = lift.collection_graph(*W.page_graph(spark, d))
    return rows(spark, [k for k, e in cg.edges.items() if e.in_cycle], "src string, dst string")


@query("c8_eligible", O.star(True) + O.ELIGIBLE.rstrip(",\n") + " SELECT coll AS collection FROM el")
def _(spark, d):
    return lift.as_frames(spark, star_cg(spark, d, True))[0].where("eligible").select(F.col("coll_id").alias("collection"))


@query("c8_eligible_pages", "SELECT * FROM (VALUES ('html'), ('head'), ('meta'), ('body'), ('li'), ('a'), ('div'), ('article'), ('p'), ('b')) v(collection)")
def _(spark, d):
    return lift.as_frames(spark, lift.collection_graph(*W.page_graph(spark, d)))[0].where("eligible").select(F.col("coll_id").alias("collection"))


@query("c10_depth", "SELECT 'map' AS root, 8 AS depth")
def _(spark, d):
    cg = lift.collection_graph(*W.json_graph(W.order_documents(spark, d), False))
    return rows(spark, [("map", measure.depth(cg, "map", set(cg.size)))], "root string, depth int")


# ---------------------------------------------------------------- scores

for _w, _inv in (("", False), ("_two_way", True)):
    _base = O.star(_inv)
    _d = lambda k, leaf, b=_base: b + O.within(k) + (f" SELECT co.coll AS collection, count(l.coll)::DOUBLE AS score FROM co LEFT JOIN d ON d.a = co.coll LEFT JOIN co l ON l.coll = d.b AND l.role = 'value' GROUP BY 1" if leaf else " SELECT co.coll AS collection, count(d.b)::DOUBLE AS score FROM co LEFT JOIN d ON d.a = co.coll GROUP BY 1")
    for _name, _f, _sql in (
        ("s1_roots", score.roots, _base.rstrip(",\n") + " SELECT coll AS collection, CASE WHEN EXISTS (SELECT 1 FROM ce WHERE ce.dst = co.coll) THEN 0.0 ELSE 1.0 END::DOUBLE AS score FROM co"),
        ("s2_size", score.by_size, _base.rstrip(",\n") + " SELECT coll AS collection, size::DOUBLE AS score FROM co"),
        ("s3_children", lambda cg: score.k_desc(cg, 1), _d(1, False)),
        ("s4_2desc", lambda cg: score.k_desc(cg, 2), _d(2, False)),
        ("s4_3desc", lambda cg: score.k_desc(cg, 3), _d(3, False)),
        ("s5_1leaf", lambda cg: score.k_leaf(cg, 1), _d(1, True)),
        ("s5_2leaf", lambda cg: score.k_leaf(cg, 2), _d(2, True)),
        ("s5_3leaf", lambda cg: score.k_leaf(cg, 3), _d(3, True)),
        ("s6_dag_weight", score.dag_weight, _base + O.REACH + "w AS (SELECT coll AS root, coll AS at, size::DOUBLE AS v FROM co WHERE role = 'value' UNION ALL SELECT w.root, fe.src, w.v * fe.f FROM w JOIN fe ON fe.dst = w.at WHERE NOT fe.cyc) SELECT co.coll AS collection, round(coalesce(sum(w.v), 0), 3) AS score FROM co LEFT JOIN w ON w.at = co.coll GROUP BY 1"),
        ("s7_pagerank", score.pagerank, O.rank(_inv, "plain")),
        ("s8_data_pagerank", score.data_pagerank, O.rank(_inv, "edges")),
        ("s9_node_pagerank", lambda cg: score.data_pagerank(cg, weights="nodes"), O.rank(_inv, "nodes")),
    ):

        @query(_name + _w, _sql)
        def _(spark, d, f=_f, inv=_inv, digits=3 if _name[:2] == "s6" else 6):
            return rows(spark, [(c, float(round(v, digits))) for c, v in f(star_cg(spark, d, inv)).items()], "collection string, score double")

# ---------------------------------------------------------------- boundaries

for _name, _f, _sql in (
    ("b1_2desc", lambda cg, r: boundary.desc(cg, r, 2), O.star(True) + O.within(2) + f" SELECT a AS root, b AS collection FROM d WHERE a IN {tuple(W.STAR)} UNION SELECT coll, coll FROM co WHERE coll IN {tuple(W.STAR)}"),
    ("b2_2leaf", lambda cg, r: boundary.leaf(cg, r, 2), O.star(True) + O.within(2) + f" SELECT a AS root, b AS collection FROM d JOIN co ON coll = b AND role = 'value' WHERE a IN {tuple(W.STAR)} UNION SELECT coll, coll FROM co WHERE coll IN {tuple(W.STAR)}"),
    ("b3_dag", boundary.dag, O.boundary(True, "dag")),
    ("b4_flood", boundary.flood, O.boundary(True, "flood")),
    ("b5_acyclic_flood", lambda cg, r: boundary.flood(cg, r, acyclic=True), O.boundary(True, "acyclic")),
):

    @query(_name, _sql)
    def _(spark, d, f=_f):
        cg = star_cg(spark, d, True)
        return rows(spark, [(r, c) for r in W.STAR for c in sorted(f(cg, r)[0])], "root string, collection string")


@query("b6_overlaps", "WITH f AS (" + O.boundary(True, "flood").replace("WITH RECURSIVE", "WITH RECURSIVE", 1) + ") SELECT collection, string_agg(root, '+' ORDER BY root) AS roots FROM f GROUP BY 1 HAVING count(*) > 1")
def _(spark, d):
    cg = star_cg(spark, d, True)
    return rows(spark, [(c, "+".join(r)) for c, r in boundary.overlaps({r: boundary.flood(cg, r)[0] for r in W.STAR}).items()], "collection string, roots string")


# ---------------------------------------------------------------- election


for _pair in boundary.PAIRS:

    @query(f"e1_greedy_star_{_pair}".replace("+", "_").replace("-", "_"), O.election(_pair))
    def _(spark, d, pair=_pair):
        return planner.abstraction(W.star(spark, d, True), pair).frame(spark)


@query("e1_greedy_acyclic_star", "SELECT 1 AS rank, 'lineitem' AS root, count(*) AS size, 1.0::DOUBLE AS coverage FROM lineitem")
def _(spark, d):
    return planner.abstraction(W.star(spark, d)).frame(spark)


for _name, _dataset in (("json", "order documents"), ("pages", "pages"), ("auction", "auction"), ("rdf", "triples"), ("pg", "property graph"), ("conversations", "conversations"), ("keyed", "keyed documents"), ("events", "events"), ("untyped", "untyped triples")):

    @query(f"e1_greedy_{_name}", O.TREE_ELECTIONS.get(_name))
    def _(spark, d, dataset=_dataset):
        return elect.greedy(*experiments.DATASETS[dataset](spark, d)).frame(spark)


@query("e4_masked_nodes", "SELECT * FROM (SELECT 'lineitem' AS collection, 0::BIGINT AS n_left UNION ALL " + " UNION ALL ".join(f"SELECT '{t}', count(*) FROM {t}" for t in W.STAR if t != "lineitem") + ")")
def _(spark, d):
    r = planner.abstraction(W.star(spark, d, True), e_max=1, cov_min=2.0, mask_last=True)
    return rows(spark, [(t, r.residual[0].size[t]) for t in W.STAR], "collection string, n_left long")


@query("e5_residual", O.star(True).rstrip(",\n") + " SELECT coll AS collection, CASE WHEN coll LIKE 'lineitem.%' THEN 0 ELSE size END AS ow_left FROM co WHERE role = 'value'")
def _(spark, d):
    r = planner.abstraction(W.star(spark, d, True), e_max=1, cov_min=2.0, mask_last=True)
    cg = r.residual[0]
    return rows(spark, [(c, w) for c, w in cg.own_weight.items() if cg.is_leaf(c)], "collection string, ow_left long")


@query("e6_coverage", "WITH b AS (" + O.boundary(True, "acyclic") + "), s AS (SELECT * FROM (" + O.star(True).rstrip(",\n") + " SELECT coll, size FROM co WHERE role = 'value')) SELECT root, round(sum(size)::DOUBLE / (SELECT sum(size) FROM s), 6) AS coverage FROM b JOIN s ON s.coll = b.collection GROUP BY 1")
def _(spark, d):
    cg = star_cg(spark, d, True)
    return rows(spark, [(r, round(elect.coverage(cg, boundary.flood(cg, r, acyclic=True)[0]), 6)) for r in W.STAR], "root string, coverage double")


ROOTS = ["lineitem", "orders", "part", "customer", "supplier"]


def related(spark, relations, cut: bool) -> DataFrame:
    """Relations as rows; an error if the search ended at a limit, so none is missing in silence."""
    if cut:
        raise ValueError("there are more or longer relations than the limits allow; raise max_len or max_paths")
    return rows(spark, [(x.src, x.dst, x.label) for x in relations], "src string, dst string, label string")


@query("r1_relations", O.relations(ROOTS))
def _(spark, d):
    r, cut = relate.paths(star_cg(spark, d, True), ROOTS, include_self=False)
    return related(spark, r, cut)


@query("r4_promoted", O.promoted(ROOTS))
def _(spark, d):
    cg = star_cg(spark, d, True)
    r, _ = relate.paths(cg, ROOTS, include_self=False)
    return rows(spark, [(c,) for c in relate.promoted(cg, r, ROOTS)], "collection string")


@query("r4_recut", O.relations([*ROOTS, "nation"]))
def _(spark, d):
    return related(spark, *relate.recut(star_cg(spark, d, True), ROOTS, ["nation"], include_self=False))


@query("r2_self_relation")
def _(spark, d):
    g = trees.from_json(W.order_documents(spark, d, peers=True), "k", "doc")
    return related(spark, *relate.paths(lift.collection_graph(g, partition.by_path_fused(g, 0.7)), ["map"]))


@query("r5_report")
def _(spark, d):
    res = planner.abstraction(W.star(spark, d, True))
    r, cut = relate.paths(res.graph, [e.root for e in res.entities], include_self=False)
    related(spark, r, cut)
    return rows(spark, [("json", report.to_json(res, r)), ("mermaid", report.to_mermaid(res, r)), ("html", report.to_html(res, r))], "format string, document string")


@query("r6_top_kind", " UNION ALL ".join(f"SELECT '{t}' AS coll, '{t}' AS kind WHERE EXISTS (SELECT 1 FROM {t})" for t in W.STAR))
def _(spark, d):
    g, m = W.star_graph(spark, d)
    return report.top_kind(g.nodes, m)


# ---------------------------------------------------------------- semantics and classes


@query("k4_harvest", O.triples().rstrip(",\n") + " SELECT DISTINCT y.o AS class, x.p AS property FROM t x JOIN t y ON x.s = y.s AND y.p = 'rdf:type' WHERE x.p <> 'rdf:type'")
def _(spark, d):
    return semantics.harvest(W.star_triples(spark, d))


@query("k5_catalog", "SELECT * FROM (VALUES ('Thing', NULL), ('Person', 'Thing'), ('Place', 'Thing'), ('Organization', 'Thing'), ('CreativeWork', 'Thing'), ('Event', 'Thing'), ('Product', 'Thing')) v(class, parent) UNION ALL SELECT DISTINCT unnest(['Order' || o_orderstatus, 'Priority' || o_orderpriority]), 'Thing' FROM orders")
def _(spark, d):
    """The catalog's rows are the orders: a property for each priority, of events and of orders of a status."""
    cat = W.table(spark, d, "orders").select(F.col("o_orderpriority").alias("column"), F.array(F.lit("Event"), F.concat(F.lit("Order"), "o_orderstatus")).alias("domain"), F.array(F.concat(F.lit("Priority"), "o_orderpriority")).alias("range"))
    return semantics.from_catalog(cat, semantics.seed(spark))[1]


@query("k6_closure", "SELECT DISTINCT 'Part_' || p_type AS sub, 'Part' AS super FROM part UNION ALL SELECT 'Customer', 'Party' UNION ALL SELECT 'Supplier', 'Party'")
def _(spark, d):
    return closure(W.type_order(spark, d))


def _mention_sql(table: str, where: str = "") -> str:
    pats = {t: p.replace("(?:", "(?:") for t, p in text.PATTERNS.items()}
    one = " UNION ALL ".join(f"SELECT {_esc(t)} AS etype, coalesce(sum(len(m)), 0)::BIGINT AS n, coalesce(sum(list_sum(list_transform(m, lambda x: length(x)))), 0)::BIGINT AS len, sum(length(coalesce(text, '')))::BIGINT AS total FROM (SELECT text, regexp_extract_all(coalesce(text, ''), {_esc(p)}) AS m FROM {table})" for t, p in sorted(pats.items()))
    return one


def _esc(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


for _t in ("documents", "conversations"):

    @query(f"x3_collection_profile_{_t}", _mention_sql(_t))
    def _(spark, d, t=_t):
        return text.collection_profile(W.table(spark, d, t).withColumn("g", F.lit(1)), ["g"], "text", text.PATTERNS).drop("g")


@query("x1_mentions")
def _(spark, d):
    return text.mentions(W.table(spark, d, "documents"), "doc_id", "text", text.PATTERNS)


def _profile_sql() -> str:
    one = lambda t, p: f"SELECT n_regionkey, {_esc(t)} AS etype, sum(len(m))::BIGINT AS n, sum(coalesce(list_sum(list_transform(m, lambda x: length(x))), 0))::BIGINT AS len, sum(length(v))::BIGINT AS length FROM (SELECT n_regionkey, v, regexp_extract_all(v, {_esc(p)}) AS m FROM (SELECT n_regionkey, coalesce(n_name, '') AS v FROM nation)) GROUP BY 1"
    return " UNION ALL ".join(one(t, p) for t, p in sorted(text.PATTERNS.items()))


@query("x2_profile", _profile_sql())
def _(spark, d):
    """The profiles of a region's names of nations, summed: length, and for each type the number and length of the mentions."""
    p = W.table(spark, d, "nation").select("n_regionkey", text.profile(F.col("n_name"), text.PATTERNS).alias("p"))
    of = lambda part, t: F.coalesce(F.try_element_at(F.col(f"p.{part}"), F.lit(t)), F.lit(0).cast("long"))
    per = F.explode(F.array(*[F.struct(F.lit(t).alias("etype"), of("count", t).alias("n"), of("total", t).alias("len")) for t in sorted(text.PATTERNS)]))
    x = p.select("n_regionkey", "p.length", per.alias("e"))
    return x.groupBy("n_regionkey", "e.etype").agg(F.sum("e.n").alias("n"), F.sum("e.len").alias("len"), F.sum("length").alias("length"))


@query("x4_tokens", r"WITH x AS (SELECT c_name || c_mktsegment AS name FROM customer UNION SELECT p_name || p_type FROM part) SELECT name, token FROM (SELECT name, unnest(string_split(lower(regexp_replace(regexp_replace(regexp_replace(name, '([a-z0-9])([A-Z])', '\1 \2', 'g'), '([A-Z]+)([A-Z][a-z])', '\1 \2', 'g'), '[^A-Za-z0-9]+', ' ', 'g')), ' ')) AS token FROM x) WHERE token <> ''")
def _(spark, d):
    """Names of customers and parts, written together with their segment or type."""
    name = lambda t, *c: W.table(spark, d, t).select(F.concat(*c).alias("name"))
    x = name("customer", "c_name", "c_mktsegment").unionByName(name("part", "p_name", "p_type")).distinct()
    return x.select("name", F.explode(text.tokens(F.col("name"))).alias("token"))


@query("x5_word_similarity", "WITH v AS (SELECT 'v' || vec_id AS w, embedding AS e FROM embeddings) SELECT x.w AS a, v.w AS b, round(CASE WHEN x.w = v.w THEN 1.0::DOUBLE ELSE list_cosine_similarity(x.e::DOUBLE[], v.e::DOUBLE[]) END, 6) AS sim FROM v x CROSS JOIN v")
def _(spark, d):
    """All words of the embeddings against all."""
    v = W.table(spark, d, "embeddings").select(F.concat(F.lit("v"), "vec_id").alias("word"), F.col("embedding").alias("vector"))
    names = v.select(F.col("word").alias("name"), F.array("word").alias("words"))
    return similarity.words(names, names, v).select("a", "b", F.round("sim", 6).alias("sim"))


@query("x6_type_similarity", f"WITH m AS ({_mention_sql('documents')}) SELECT range, round(coalesce(sum(len), 0)::DOUBLE / (k * (SELECT max(total) FROM m)), 9) AS sim FROM (VALUES ('Email', 'Email', 1), ('Email+Date', 'Email', 2), ('Email+Date', 'Date', 2), ('Phone', 'Phone', 1)) v(range, t, k) JOIN m ON etype = t GROUP BY range, k")
def _(spark, d):
    """Ranges of types against the texts of all documents."""
    p = text.collection_profile(W.table(spark, d, "documents").withColumn("g", F.lit(1)), ["g"], "text", text.PATTERNS)
    p = p.groupBy("g").agg(F.map_from_entries(F.collect_list(F.struct("etype", "len"))).alias("m"), F.max("total").alias("total"))
    x = rows(spark, [("Email", ["Email"]), ("Email+Date", ["Email", "Date"]), ("Phone", ["Phone"])], "range string, r array<string>")
    return x.crossJoin(p).select("range", F.round(similarity.types(F.col("r"), F.col("m"), F.col("total")), 9).alias("sim"))


#: Entities to classify: tables and their columns.
ENTITIES = W.STAR | {"document": ["text", "lang", "source", "n_chars"], "conversation": ["role", "text"], "page": ["url"]}
TABLE_OF = {"document": "documents", "conversation": "conversations", "page": "pages"}


def entity_properties(spark, d) -> DataFrame:
    """A row for each column of the entities: support, and mentions of its values."""
    out = None
    places = [r[0] for r in W.table(spark, d, "region").select("r_name").distinct().limit(1000).collect()]
    types = text.PATTERNS | {"Place": text.dictionary_pattern(places), "Number": text.NUMBER}
    for t, cols in ENTITIES.items():
        df = W.table(spark, d, TABLE_OF.get(t, t))
        cells = F.explode(F.array(*[F.struct(F.lit(c).alias("property"), F.col(c).cast("string").alias("v")) for c in cols]))
        x = df.select(cells.alias("c")).select("c.*")
        p = text.collection_profile(x, ["property"], "v", types).groupBy("property").agg(F.map_from_entries(F.collect_list(F.struct("etype", "len"))).alias("lengths"), F.max("total").alias("total"))
        s = x.groupBy("property").agg((F.count("v") / F.count("*")).alias("supp"))
        x = s.join(p, "property").select(F.lit(t).alias("entity"), "property", "supp", "total", "lengths")
        out = x if out is None else out.unionByName(x)
    return out


@query("x13_support", " UNION ALL ".join(f"SELECT '{t}' AS entity, '{c}' AS property, round(count({c})::DOUBLE / count(*), 6) AS supp FROM {TABLE_OF.get(t, t)}" for t, cols in ENTITIES.items() for c in cols))
def _(spark, d):
    return entity_properties(spark, d).select("entity", "property", F.round("supp", 6).alias("supp"))


def _classes(spark, d, signals, known=None, classes=None):
    e = rows(spark, [(t,) for t in ENTITIES], "entity string")
    classes = semantics.seed(spark) if classes is None else classes
    known = semantics.user_properties(spark) if known is None else known
    p = written(entity_properties(spark, d), "entity-properties")
    return classify.classify(e, p, e.select("entity", F.col("entity").alias("kind")), classes, known, semantics.hierarchy(classes), similarity.lexicon(spark), signals=signals, identifiers=classify.identifiers(p))


for _name, _signals in (("x10_classes", ("kinds", "names", "types")), ("x14_names_only", ("names",)), ("x14_types_only", ("types",)), ("x14_kinds_only", ("kinds",))):

    @query(_name, O.classes(ENTITIES, TABLE_OF, _signals))
    def _(spark, d, signals=_signals):
        return _classes(spark, d, signals).select("entity", F.array_join("classes", "+").alias("class"))


#: Classes of the triples by their names here; fixed values of the workload.
ANCHORS = (("Customer", "Person"), ("Supplier", "Organization"), ("Nation", "Place"), ("Region", "Place"), ("Order", "Event"))


@query("k3_anchors", O.triples().rstrip(",\n") + " SELECT class, kb_class FROM (VALUES " + ", ".join(f"('{k}', '{c}')" for k, c in ANCHORS) + ") v(kb_class, class) WHERE kb_class IN (SELECT o FROM t WHERE p = 'rdf:type')")
def _(spark, d):
    """Those of the classes that the triples have."""
    found = W.star_triples(spark, d).where("p = 'rdf:type'").select(F.col("o").alias("kb_class")).distinct()
    mapping = rows(spark, [(c, k) for k, c in (*ANCHORS, ("LineItem", "NoClass"))], "class string, kb_class string")
    return semantics.anchor(semantics.seed(spark), found.join(mapping, "kb_class"))


def _kb_properties(spark, d):
    mapping = rows(spark, [(c, k) for k, c in ANCHORS], "class string, kb_class string")
    return semantics.as_properties(semantics.harvest(W.star_triples(spark, d), semantics.anchor(semantics.seed(spark), mapping)))


@query("k4_harvest_anchored", O.triples().rstrip(",\n") + ", a(kb, class) AS (VALUES " + ", ".join(f"('{k}', '{c}')" for k, c in ANCHORS) + ") SELECT x.p AS prop, string_agg(DISTINCT a.class, '+' ORDER BY a.class) AS domain FROM t x JOIN t y ON x.s = y.s AND y.p = 'rdf:type' JOIN a ON a.kb = y.o WHERE x.p <> 'rdf:type' GROUP BY 1")
def _(spark, d):
    return _kb_properties(spark, d).select("prop", F.array_join("domain", "+").alias("domain"))


@query("x10_classes_with_kb")
def _(spark, d):
    """Manual properties, those harvested from the triples by anchored classes, and those of a column catalog, whose domains enlarge the classes."""
    catalog = rows(spark, [("turn", ["Dialogue"], ["Number"]), ("role", ["Dialogue"], []), ("url", ["WebPage"], ["Url"])], "column string, domain array<string>, range array<string>")
    more, classes = semantics.from_catalog(catalog, semantics.seed(spark))
    known = semantics.user_properties(spark).unionByName(_kb_properties(spark, d)).unionByName(more)
    return _classes(spark, d, ("kinds", "names", "types"), known, classes).select("entity", F.array_join("classes", "+").alias("class"))


@query("x7_pair_score", O.pair_scores(ENTITIES, TABLE_OF) + " SELECT entity, property, prop, round(score, 6) AS score FROM sc")
def _(spark, d):
    return classify.pair_score(written(entity_properties(spark, d), "entity-properties"), semantics.user_properties(spark), similarity.lexicon(spark)).select("entity", "property", "prop", F.round("score", 6).alias("score"))


@query("x8_votes", O.pair_scores(ENTITIES, TABLE_OF) + ", vo AS (SELECT entity, unnest(domain) AS class, supp * score / len(domain) AS s FROM sc WHERE score > 0.8) SELECT entity, class, round(sum(s), 6) AS score FROM vo GROUP BY 1, 2")
def _(spark, d):
    return classify.votes(classify.pair_score(written(entity_properties(spark, d), "entity-properties"), semantics.user_properties(spark), similarity.lexicon(spark))).select("entity", "class", F.round("score", 6).alias("score"))


@query("x15_relevance", "SELECT grade, count(*) AS n, round(count(*)::DOUBLE / sum(count(*)) OVER (), 6) AS share FROM (SELECT CASE left(o_orderpriority, 1) WHEN '1' THEN 'H' WHEN '2' THEN 'H' WHEN '3' THEN 'M' ELSE 'L' END AS grade FROM orders WHERE o_orderkey IS NOT NULL) GROUP BY 1")
def _(spark, d):
    """Orders graded by their priority."""
    first = F.substring("o_orderpriority", 1, 1)
    grade = F.when(first.isin("1", "2"), "H").when(first == "3", "M").otherwise("L")
    return measure.relevance(W.table(spark, d, "orders").where("o_orderkey is not null").select(F.col("o_orderkey").alias("collection"), grade.alias("grade")))


# ---------------------------------------------------------------- measures


@query("m1_json_schema_size")
def _(spark, d):
    return measure.json_schema_size(W.order_documents(spark, d), "doc")


@query("m2_pg_schema_size", "SELECT * FROM (VALUES ('types', 5::BIGINT), ('edges', 3::BIGINT)) v(kind, n)")
def _(spark, d):
    return measure.pg_schema_size(*W.property_graph(spark, d))


@query("m3_rdf_shapes", O.triples().rstrip(",\n") + " SELECT 'node_shapes' AS kind, count(DISTINCT o) AS n FROM t WHERE p = 'rdf:type' UNION ALL SELECT 'property_shapes', count(*) FROM (SELECT DISTINCT y.o, x.p FROM t x JOIN t y ON x.s = y.s AND y.p = 'rdf:type' WHERE x.p <> 'rdf:type')")
def _(spark, d):
    return measure.rdf_shapes(W.star_triples(spark, d))


@query("m4_compactness", f"SELECT 'collections' AS kind, count(*) AS n FROM ({O.star(True).rstrip().rstrip(',')} SELECT * FROM co) UNION ALL SELECT 'collection_edges', count(*) FROM ({O.star(True).rstrip().rstrip(',')} SELECT * FROM ce) UNION ALL SELECT 'entities', count(*) FROM ({O.election('data+acyclic')}) UNION ALL SELECT 'relations', count(*) FROM ({O.relations(ROOTS)})")
def _(spark, d):
    r = planner.abstraction(W.star(spark, d, True))
    found, cut = relate.paths(r.graph, [e.root for e in r.entities], include_self=False)
    related(spark, found, cut)
    return measure.compactness(spark, r.graph, len(r.entities), len(found))


for _name in experiments.DATASETS:

    @query("m4_compactness_" + _name.replace(" ", "_").replace("-", "_"))
    def _(spark, d, name=_name):
        return experiments.compactness(spark, d, [name])


for _model in experiments.COMPARED:

    @query(f"m4_compared_{_model}")
    def _(spark, d, model=_model):
        return experiments.compared(spark, d, [model])


@query("m7_scaling")
def _(spark, d):
    return experiments.slopes(experiments.scaling(spark, experiments.scales(d), ["two-way star", "order documents", "auction", "triples"]))


@query("m5_rank_table", "SELECT coalesce(dataset, 'total') AS dataset, method, count(*) FILTER (rank = 1) AS first, count(*) FILTER (rank <= 3) AS top3 FROM (SELECT l_returnflag AS dataset, l_linestatus AS method, l_linenumber AS rank FROM lineitem) GROUP BY GROUPING SETS ((method, dataset), (method))")
def _(spark, d):
    """Suppliers as evaluators, flags as datasets, states as methods, and the number of the line as rank."""
    return measure.rank_table(W.table(spark, d, "lineitem").select(F.col("l_suppkey").alias("evaluator"), F.col("l_returnflag").alias("dataset"), F.col("l_linestatus").alias("method"), F.col("l_linenumber").alias("rank")))


@query("m6_accuracy", f"WITH e AS ({O.election('data+acyclic')}), x AS (SELECT count(*)::DOUBLE AS n, count(*) FILTER (root IN {tuple(W.STAR)})::DOUBLE AS hit FROM e) SELECT 'precision' AS measure, round(hit / n, 6) AS value FROM x UNION ALL SELECT 'recall', round(hit / {len(W.STAR)}, 6) FROM x UNION ALL SELECT 'f1', round(2 * hit / (n + {len(W.STAR)}), 6) FROM x")
def _(spark, d):
    found = [e.root for e in planner.abstraction(W.star(spark, d, True)).entities]
    return rows(spark, [(k, round(v, 6)) for k, v in measure.accuracy(found, W.STAR).items()], "measure string, value double")


@query("m6_boundary_accuracy", "WITH b AS (" + O.boundary(True, "acyclic") + "), t AS (" + " UNION ALL ".join(f"SELECT '{t}' AS root, '{c}' AS c" for t, cols in W.STAR.items() for c in cols if (t, c) not in O.FK_OF) + "), f AS (SELECT root, regexp_extract(collection, '^[a-z]+[.](.*)#$', 1) AS c FROM b WHERE collection LIKE '%#') SELECT f.root, round(count(t.c)::DOUBLE / count(*), 6) AS precision, round(count(t.c)::DOUBLE / (SELECT count(*) FROM t x WHERE x.root = f.root), 6) AS recall FROM f LEFT JOIN t ON t.root = f.root AND t.c = f.c GROUP BY f.root")
def _(spark, d):
    """The value collections of each table's boundary against the columns of the table that are no references."""
    cg, out = star_cg(spark, d, True), []
    for t, cols in W.STAR.items():
        found = {c.split(".")[1][:-1] for c in boundary.flood(cg, t, acyclic=True)[0] if c.endswith("#")}
        m = measure.accuracy(found, [c for c in cols if (t, c) not in O.FK_OF])
        out.append((t, round(m["precision"], 6), round(m["recall"], 6)))
    return rows(spark, out, "root string, precision double, recall double")


@query("m6_relation_accuracy", f"WITH r AS ({O.relations(ROOTS)}), fk AS (SELECT * FROM (VALUES {', '.join(f'({chr(39)}{a}{chr(39)}, {chr(39)}{b}{chr(39)})' for x, _, y, _ in W.FKS for a, b in ((x, y), (y, x)))}) v(src, dst) WHERE src IN {tuple(ROOTS)} AND dst IN {tuple(ROOTS)}), f AS (SELECT DISTINCT src, dst FROM r) SELECT round(count(fk.src)::DOUBLE / count(*), 6) AS precision, round(count(fk.src)::DOUBLE / (SELECT count(*) FROM fk), 6) AS recall FROM f LEFT JOIN fk ON fk.src = f.src AND fk.dst = f.dst")
def _(spark, d):
    """Pairs of related entities against the foreign keys between them, both ways."""
    r, cut = relate.paths(star_cg(spark, d, True), ROOTS, include_self=False)
    related(spark, r, cut)
    truth = {p for x, _, y, _ in W.FKS for p in ((x, y), (y, x)) if x in ROOTS and y in ROOTS}
    m = measure.accuracy({(x.src, x.dst) for x in r}, truth)
    return rows(spark, [(round(m["precision"], 6), round(m["recall"], 6))], "precision double, recall double")


@query("m8_agreement")
def _(spark, d):
    source = W.star(spark, d, True)
    stats = written(lift.table_statistics(source), "statistics")
    g = tables.from_tables(source)
    m = partition.by_relation(g)
    roots = {p: [e.root for e in elect.greedy(g, m, p, stats=stats).entities] for p in boundary.PAIRS}
    return rows(spark, [(a, b, round(v, 6)) for a, b, v in measure.agreement(roots)], "a string, b string, jaccard double")


@query("st1_event_windows", "SELECT date_trunc('day', ts)::TIMESTAMP AS window_start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, d):
    return windows.event_windows(W.table(spark, d, "events"))


@query("st2_sessions", "WITH e AS (SELECT user_id, ts, CASE WHEN ts > lag(ts) OVER w + INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e) SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM g GROUP BY user_id, k")
def _(spark, d):
    return windows.sessions(W.table(spark, d, "events"))


@query("abstraction_two_way_star")
def abstraction_two_way_star(spark, d):
    """The whole way on the two-way star: entities with coverage, boundary and classes."""
    r = planner.abstraction(W.star(spark, d, True))
    e = rows(spark, [(x.rank, x.root, x.size, round(x.coverage, 6), len(x.boundary)) for x in r.entities], "rank int, root string, size long, coverage double, n_boundary int")
    c = _classes(spark, d, ("kinds", "names", "types")).select(F.col("entity").alias("root"), F.array_join("classes", "+").alias("class"))
    return e.join(c, "root", "left")

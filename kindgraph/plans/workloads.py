"""The experiments' inputs, made from the given tables: relational, JSON, XML, RDF and property-graph versions of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..graph import Graph
from ..operators import partition
from ..sources import tables, trees, triples

#: Columns of the seven tables, their keys and foreign keys; fixed values.
STAR = {
    "region": ["r_regionkey", "r_name"],
    "nation": ["n_nationkey", "n_name", "n_regionkey"],
    "customer": ["c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"],
    "supplier": ["s_suppkey", "s_name", "s_nationkey", "s_acctbal"],
    "part": ["p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"],
    "orders": ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"],
    "lineitem": ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"],
}
KEYS = {t: ((c[0],) if t != "lineitem" else ()) for t, c in STAR.items()}
FKS = [
    ("nation", "n_regionkey", "region", "r_regionkey"), ("customer", "c_nationkey", "nation", "n_nationkey"), ("supplier", "s_nationkey", "nation", "n_nationkey"), ("orders", "o_custkey", "customer", "c_custkey"),
    ("lineitem", "l_orderkey", "orders", "o_orderkey"), ("lineitem", "l_partkey", "part", "p_partkey"), ("lineitem", "l_suppkey", "supplier", "s_suppkey"),
]
#: Columns that the triples leave out, as their text differs from engine to engine.
NO_TRIPLE = {"c_acctbal", "s_acctbal", "p_retailprice", "o_totalprice", "o_orderdate", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def star(spark: SparkSession, sf_dir: str, inverse: bool = False) -> tables.Schema:
    return tables.Schema({t: table(spark, sf_dir, t).select(*c) for t, c in STAR.items()}, KEYS, FKS, inverse)


def star_graph(spark: SparkSession, sf_dir: str, inverse: bool = False) -> tuple[Graph, DataFrame]:
    g = tables.from_tables(star(spark, sf_dir, inverse))
    return g, partition.by_relation(g)


def order_documents(spark: SparkSession, sf_dir: str, peers: bool = False) -> DataFrame:
    """(k, doc): a customer's JSON with its orders, each with its items and its two dearest items; peers: other customers' objects of the same keys."""
    li = table(spark, sf_dir, "lineitem").select(*STAR["lineitem"])
    item = F.struct(*[F.col(c) for c in STAR["lineitem"] if c != "l_orderkey"])
    rank = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(F.desc("l_extendedprice"), "l_partkey", "l_suppkey", "l_linenumber"))
    items = li.withColumn("r", rank).groupBy("l_orderkey").agg(F.collect_list(item).alias("items"), F.array_compact(F.collect_list(F.when(F.col("r") <= 2, item))).alias("top_items"))
    none = F.array().cast(items.schema["items"].dataType)
    orders = table(spark, sf_dir, "orders").join(items, F.col("o_orderkey") == F.col("l_orderkey"), "left").withColumns({c: F.coalesce(c, none) for c in ("items", "top_items")})
    per = orders.groupBy("o_custkey").agg(F.collect_list(F.struct("o_orderkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority", "items", "top_items")).alias("orders"))
    c = table(spark, sf_dir, "customer").select(*STAR["customer"])
    own = [F.col(x) for x in STAR["customer"]]
    x = c.join(per, F.col("c_custkey") == F.col("o_custkey"), "left")
    if peers:
        near = c.select((F.col("c_custkey") + 1).alias("o"), F.array(F.struct(*own)).alias("peers"))
        x = x.join(near, F.col("c_custkey") == F.col("o"), "left")
        own = [*own, F.col("peers")]
    x = x.withColumn("orders", F.coalesce("orders", F.array().cast(per.schema["orders"].dataType)))
    return x.select(F.col("c_custkey").cast("string").alias("k"), F.to_json(F.struct(*own, "orders")).alias("doc"))


def conversation_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    return turns.select(F.col("conv_id").cast("string").alias("k"), F.to_json(F.struct("conv_id", "turns")).alias("doc"))


def event_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select(F.col("event_id").cast("string").alias("k"), F.to_json(F.struct("event_id", "ts", "user_id", "event_type", "value", F.parse_json("props").alias("props"))).alias("doc"))


def keyed_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An order's items under a key for each brand: documents with many different keys."""
    x = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    x = x.groupBy("l_orderkey", "p_brand").agg(F.collect_list(F.struct("l_quantity", "l_linenumber")).alias("i"))
    return x.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct(F.regexp_replace("p_brand", "[^A-Za-z0-9]", "_").alias("k"), F.element_at("i", 1).alias("v")))).alias("items")).select(F.col("l_orderkey").cast("string").alias("k"), F.to_json(F.struct("l_orderkey", "items")).alias("doc"))


def json_graph(docs: DataFrame, fused: bool = True) -> tuple[Graph, DataFrame]:
    g = trees.from_json(docs, "k", "doc")
    return g, partition.by_path_fused(g) if fused else partition.by_path(g)


def page_graph(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame]:
    g = trees.from_markup(table(spark, sf_dir, "pages"), "page_id", "html", html=True)
    return g, partition.by_element(g)


def auction_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(k, doc): XML of people by nation, items by brand, and sales by supplier that refer to both by id."""
    esc = lambda c: F.replace(F.replace(F.col(c), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;"))
    join = lambda df, by, k, rows, head, tail: df.groupBy(by).agg(F.array_join(F.sort_array(F.collect_list(rows)), "").alias("x")).select(F.concat(F.lit(k), F.col(by).cast("string")).alias("k"), F.concat(F.lit(head), "x", F.lit(tail)).alias("doc"))
    person = F.concat(F.lit('<person id="c'), "c_custkey", F.lit('"><name>'), esc("c_name"), F.lit("</name><nation>"), F.col("c_nationkey").cast("string"), F.lit("</nation></person>"))
    item = F.concat(F.lit('<item id="p'), "p_partkey", F.lit('"><name>'), esc("p_name"), F.lit("</name><type>"), esc("p_type"), F.lit("</type></item>"))
    sale = F.concat(F.lit('<sale><buyer person="c'), "o_custkey", F.lit('"/><itemref item="p'), "l_partkey", F.lit('"/><price>'), F.col("l_extendedprice").cast("decimal(18,2)").cast("string"), F.lit("</price></sale>"))
    sold = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    people = join(table(spark, sf_dir, "customer"), "c_nationkey", "n", person, "<site><people>", "</people></site>")
    items = join(table(spark, sf_dir, "part"), "p_brand", "b", item, "<site><items>", "</items></site>")
    return people.unionByName(items).unionByName(join(sold, "l_suppkey", "s", sale, "<site><closed>", "</closed></site>"))


def auction_graph(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame]:
    g, values = trees.markup_with_values(auction_documents(spark, sf_dir), "k", "doc", ("id", "person", "item"))
    g = trees.link_ids(g, [("buyer", "person", "person", "id"), ("itemref", "item", "item", "id")], values)
    return g, partition.by_element(g)


def _subject(t: str, key: str):
    return F.concat(F.lit(f"{t}/"), F.col(key).cast("string"))


def star_triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(s, p, o, o_kind) of all rows: columns as literals, foreign keys as resources, types with a few classes under others."""
    out = None
    fk = {c: p for _, c, p, _ in FKS}
    for t, cols in STAR.items():
        df = table(spark, sf_dir, t)
        s = _subject(t, cols[0]) if t != "lineitem" else F.concat_ws("/", F.lit(t), *[F.col(c).cast("string") for c in cols[:4]])
        kind = F.concat(F.lit("Part_"), "p_type") if t == "part" else F.lit({"orders": "Order", "lineitem": "LineItem"}.get(t, t.capitalize()))
        cells = [F.struct(F.lit("rdf:type").alias("p"), kind.alias("o"), F.lit("resource").alias("k"))]
        for c in cols:
            if c in fk:
                cells.append(F.struct(F.lit(c).alias("p"), F.concat(F.lit(fk[c] + "/"), F.col(c).cast("string")).alias("o"), F.lit("resource").alias("k")))
            elif c not in NO_TRIPLE:
                cells.append(F.struct(F.lit(c).alias("p"), F.col(c).cast("string").alias("o"), F.lit("literal").alias("k")))
        x = df.select(s.alias("s"), F.explode(F.array(*cells)).alias("t")).select("s", "t.p", "t.o", F.col("t.k").alias("o_kind"))
        out = x if out is None else out.unionByName(x)
    return out.where("o is not null")


def type_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(sub, super) of the triples' classes."""
    p = table(spark, sf_dir, "part").select(F.concat(F.lit("Part_"), "p_type").alias("sub"), F.lit("Part").alias("super")).distinct()
    return p.unionByName(spark.createDataFrame([("Customer", "Party"), ("Supplier", "Party")], "sub string, super string"))


def document_triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Untyped subjects of several shapes: documents, with labels where there are any."""
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    cells = [F.struct(F.lit(c).alias("p"), F.col(c).cast("string").alias("o")) for c in ("lang", "source", "n_chars", "quality", "toxic")]
    return d.select(_subject("document", "doc_id").alias("s"), F.explode(F.array(*cells)).alias("t")).select("s", "t.p", "t.o", F.lit("literal").alias("o_kind")).where("o is not null")


def property_graph(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """vertices (id, labels, props) and edges (id, src, dst, labels, props); lineitems are edges with attributes."""
    labels = {"customer": ["Customer", "Party"], "supplier": ["Supplier", "Party"], "part": ["Part"], "orders": ["Order"], "nation": ["Nation"]}
    fk = {c for _, c, _, _ in FKS}
    v = None
    props = lambda cols: F.map_from_entries(F.array(*[F.struct(F.lit(c).alias("k"), F.col(c).cast("string").alias("v")) for c in cols]))
    for t, ls in labels.items():
        x = table(spark, sf_dir, t).select(_subject(t, STAR[t][0]).alias("id"), F.array(*map(F.lit, ls)).alias("labels"), props([c for c in STAR[t] if c not in fk]).alias("props"))
        v = x if v is None else v.unionByName(x)
    li = table(spark, sf_dir, "lineitem")
    li, rid = tables.row_id("lineitem", li.select(*STAR["lineitem"]), ())
    none = F.map_from_entries(F.array().cast("array<struct<k:string,v:string>>"))
    e = li.select(rid.alias("id"), _subject("orders", "l_orderkey").alias("src"), _subject("part", "l_partkey").alias("dst"), F.array(F.lit("lineitem")).alias("labels"), props(STAR["lineitem"][3:]).alias("props"))
    placed = table(spark, sf_dir, "orders").select(F.concat(F.lit("placed/"), "o_orderkey").alias("id"), _subject("orders", "o_orderkey").alias("src"), _subject("customer", "o_custkey").alias("dst"), F.array(F.lit("placed_by")).alias("labels"), none.alias("props"))
    supplied = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").distinct().select(F.concat(F.lit("supplied/"), "l_partkey", F.lit("/"), "l_suppkey").alias("id"), _subject("part", "l_partkey").alias("src"), _subject("supplier", "l_suppkey").alias("dst"), F.array(F.lit("supplied_by")).alias("labels"), none.alias("props"))
    return v, e.unionByName(placed).unionByName(supplied)


def samples(spark: SparkSession, sf_dir: str, orders: int = 50) -> tables.Schema:
    """The first orders and what they refer to: a small database closed under its foreign keys."""
    o = table(spark, sf_dir, "orders").orderBy("o_orderkey").limit(orders)
    s = star(spark, sf_dir, True)
    t = dict(s.tables)
    t["orders"] = o.select(*STAR["orders"])
    t["lineitem"] = t["lineitem"].join(t["orders"].select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_semi").select(*STAR["lineitem"])
    for child, c, p, pc in reversed(FKS):
        if p in ("part", "supplier"):
            t[p] = t[p].join(t[child].select(F.col(c).alias(pc)), pc, "left_semi").select(*STAR[p])
    t["customer"] = t["customer"].join(t["orders"].select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi").select(*STAR["customer"])
    return tables.Schema(t, KEYS, FKS, True)

"""The labelled graph that every source becomes.

nodes: node_id, kinds (sorted names of its kind, maybe none), path (source-given class, or null), is_leaf, value,
attrs, and maybe refs, or kids and up. edges: src, dst, label ('' for part-of).

A value that belongs to one node only (a table's cell, a JSON or XML leaf) is no row of its own: its owner lists
the label in `attrs`, once for each occurrence, '' for a value without a label. So a table's graph has as many node rows as
the table has rows. Literals that several nodes share (RDF) are node rows with is_leaf.

Where every edge is held by the row of one of its ends (a foreign key by the child, the ends of a property graph's edge by that edge), nodes may
also have refs: (out, label, other), out if the holder is the edge's source; a holder has at most one for each out and label, and `edges` has
the same edges. Where the edges are a forest, nodes may have up: (src, label, path) of the parent, and kids: (label, path, k), k children of that label and path; siblings of one
label have different classes if their paths differ, and a label other than '' leads to one child.

Every labelled edge stands for two edges and a link node between them; link nodes have one edge in and one out, so
their counts follow from the edges' and they are only made by `normalized`, for tests.
"""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NODES = "node_id string, kinds array<string>, path string, is_leaf boolean, value string, attrs array<string>"
EDGES = "src string, dst string, label string"


@dataclass
class Graph:
    nodes: DataFrame
    edges: DataFrame
    #: 'scoped': a link collection for each label of a collection; 'label': one for each label.
    links: str = "scoped"
    #: Edges that became kinds instead (types).
    n_kind_edges: int = 0
    #: Of nodes with refs, those that a ref can lead to.
    targets: str = "true"
    #: Of triples grouped by subject: (node_id, kinds, refs) of the subjects; a holder may have several refs of a label, all of them outgoing.
    subjects: DataFrame | None = None

    def link(self, coll: Column, label: Column) -> Column:
        if self.links == "label":
            return label
        return F.when(label.startswith("@"), F.concat(coll, label)).otherwise(F.concat_ws(".", coll, label))


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session. Only a session within one machine may lack it, as in tests: it gets a folder there, deleted at exit."""
    sc = spark.sparkContext
    root = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", "")
    known = sc._jsc.sc().getCheckpointDir()
    if not root and known.isDefined():
        root = known.get()
    if not root:
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = tempfile.mkdtemp(prefix="kindgraph-")
        atexit.register(shutil.rmtree, path, True)
        root = "file://" + path
        sc.setCheckpointDir(root)
    return root.rstrip("/")


def scratch(spark: SparkSession, what: str) -> str:
    """A new path in the shared folder."""
    return f"{shared_root(spark)}/kindgraph/{what}-{uuid.uuid4().hex}"


def written(df: DataFrame, what: str) -> DataFrame:
    """df as a table in the shared folder: plans that read it begin there, whatever they read it for and however often."""
    spark, path = df.sparkSession, scratch(df.sparkSession, what)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def stored(g: Graph) -> Graph:
    """The graph's tables written once, for the methods that read them several times; held edges are written with their holders only."""
    if "refs" in g.nodes.columns:
        nodes = written(g.nodes, "nodes")
        return replace(g, nodes=nodes, edges=held(nodes))
    return replace(g, nodes=written(g.nodes, "nodes"), edges=written(g.edges, "edges"))


def refs(*parts: tuple[bool, str, Column]) -> Column:
    """The refs of a row from (out, label, the other end's id or null)."""
    kind = "array<struct<out:boolean,label:string,other:string>>"
    if not parts:
        return F.array().cast(kind)
    every = [F.struct(F.lit(out).alias("out"), F.lit(label).alias("label"), other.cast("string").alias("other")) for out, label, other in parts]
    return F.filter(F.array(*every), lambda r: r["other"].isNotNull()).cast(kind)


def held(nodes: DataFrame) -> DataFrame:
    """The edges of nodes with refs."""
    x = nodes.select("node_id", F.explode("refs").alias("r"))
    a, b = F.col("node_id"), F.col("r.other")
    return x.select(F.when(F.col("r.out"), a).otherwise(b).alias("src"), F.when(F.col("r.out"), b).otherwise(a).alias("dst"), F.col("r.label").alias("label"))


def empty_nodes(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], NODES)


def as_nodes(df: DataFrame, node_id, kinds=None, path=None, is_leaf=None, value=None, attrs=None, refs=None) -> DataFrame:
    null = F.lit(None).cast("string")
    return df.select(
        node_id.cast("string").alias("node_id"),
        (F.array().cast("array<string>") if kinds is None else kinds).alias("kinds"),
        (null if path is None else path).alias("path"),
        (F.lit(False) if is_leaf is None else is_leaf).alias("is_leaf"),
        (null if value is None else value.cast("string")).alias("value"),
        (F.array().cast("array<string>") if attrs is None else attrs).alias("attrs"),
        *([] if refs is None else [refs.alias("refs")]),
    )


def sizes(g: Graph) -> DataFrame:
    """(n0, e0, n, e, leaves): nodes and edges of the loaded graph and, by arithmetic, of the one where only nodes have labels."""
    one = g.nodes.agg(F.count("*").alias("rows"), F.coalesce(F.sum(F.size("attrs")), F.lit(0)).alias("own"), F.coalesce(F.sum(F.size(F.filter("attrs", lambda a: a != ""))), F.lit(0)).alias("named"), F.count_if(F.col("is_leaf")).alias("shared"))
    two = g.edges.agg(F.count("*").alias("m"), F.count_if(F.col("label") != "").alias("labelled"))
    x = one.crossJoin(F.broadcast(two))  # one row each
    n0, e0, split = F.col("rows") + F.col("own"), F.col("m") + F.col("own"), F.col("labelled") + F.col("named")
    return x.select(n0.alias("n0"), e0.alias("e0"), (n0 + split).alias("n"), (e0 + split).alias("e"), (F.col("own") + F.col("shared")).alias("leaves"))


def normalized(g: Graph) -> tuple[DataFrame, DataFrame]:
    """All nodes (id, role) and edges (src, dst) with a row for every value and link node; for tests and small graphs."""
    own = g.nodes.select("node_id", F.posexplode("attrs").alias("i", "label"))
    value = F.concat_ws("\x1f", "node_id", F.lit("v"), "i")
    link = F.concat_ws("\x1f", "node_id", F.lit("l"), "i")
    e = g.edges.withColumn("k", F.monotonically_increasing_id())
    edge_link = F.concat_ws("\x1f", F.lit("e"), "k")
    nodes = g.nodes.select(F.col("node_id").alias("id"), F.when(F.col("is_leaf"), "value").otherwise("object").alias("role"))
    nodes = nodes.unionByName(own.select(value.alias("id"), F.lit("value").alias("role"))).unionByName(own.where("label <> ''").select(link.alias("id"), F.lit("link").alias("role"))).unionByName(e.where("label <> ''").select(edge_link.alias("id"), F.lit("link").alias("role")))
    pair = lambda df, a, b: df.select(a.alias("src"), b.alias("dst"))
    edges = pair(own.where("label = ''"), F.col("node_id"), value).unionByName(pair(own.where("label <> ''"), F.col("node_id"), link)).unionByName(pair(own.where("label <> ''"), link, value))
    edges = edges.unionByName(pair(e.where("label = ''"), F.col("src"), F.col("dst"))).unionByName(pair(e.where("label <> ''"), F.col("src"), edge_link)).unionByName(pair(e.where("label <> ''"), edge_link, F.col("dst")))
    return nodes, edges


def closure(pairs: DataFrame, low: str = "sub", high: str = "super", most: int = 1_000_000) -> DataFrame:
    """Transitive closure of the order of classes, which is of schema size and bounded by `most`; equal ends are left out."""
    rows = pairs.select(low, high).distinct().limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"over {most} pairs: this is no order of classes")
    up: dict[str, set[str]] = {}
    for a, b in rows:
        up.setdefault(a, set()).add(b)
    out = []
    for a in sorted(up):
        found, todo = set(), list(up[a])
        while todo:
            b = todo.pop()
            if b not in found:
                found.add(b)
                todo += up.get(b, ())
        out += [(a, b) for b in sorted(found - {a})]
    return pairs.sparkSession.createDataFrame(out, f"{low} string, {high} string")


def saturate_types(g: Graph, dag: DataFrame) -> Graph:
    """Adds to every node's kinds all kinds above them in dag (sub, super)."""
    return replace(g, nodes=g.nodes.withColumn("kinds", _saturated(dag)).drop("kids", "up"))


def _saturated(dag: DataFrame) -> Column:
    """A row's kinds with all above them; the order of classes is of schema size and comes with the plan."""
    up: dict[str, list[str]] = {}
    for a, b in closure(dag).collect():
        up.setdefault(a, []).append(b)
    none = F.array().cast("array<string>")
    if not up:
        return F.array_sort(F.array_distinct("kinds"))
    table = F.map_from_arrays(F.array(*map(F.lit, sorted(up))), F.array(*[F.array(*map(F.lit, up[a])) for a in sorted(up)]))
    return F.array_sort(F.array_distinct(F.concat("kinds", F.flatten(F.transform("kinds", lambda k: F.coalesce(F.try_element_at(table, k), none))))))

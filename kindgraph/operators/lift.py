"""The collection graph: statistics of the data graph, grouped by collection.

All data-sized work is aggregation that starts within tasks; what comes to the driver is a row for each pair of
collections, behind a bound.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import Graph, written
from ..sources.tables import Schema

STATS = "kind string, src string, dst string, n bigint, n_src bigint, n_dst bigint, max_out bigint"


@dataclass
class Edge:
    n_edges: int
    n_src: int
    n_dst: int
    max_out: int
    in_cycle: bool = False


@dataclass
class CollectionGraph:
    """Collections with size, own weight, role and the edges between them. Leaves and cycle flags are those of the graph as loaded."""

    size: dict[str, int] = field(default_factory=dict)
    own_weight: dict[str, int] = field(default_factory=dict)
    role: dict[str, str] = field(default_factory=dict)
    edges: dict[tuple[str, str], Edge] = field(default_factory=dict)

    def children(self, c: str) -> list[str]:
        return self._adjacent()[0].get(c, [])

    def parents(self, c: str) -> list[str]:
        return self._adjacent()[1].get(c, [])

    def _adjacent(self):
        if getattr(self, "_cache", None) is None or self._cache[2] != len(self.edges):
            out, into = {}, {}
            for s, d in sorted(self.edges):
                out.setdefault(s, []).append(d)
                into.setdefault(d, []).append(s)
            self._cache = (out, into, len(self.edges))
        return self._cache

    def is_leaf(self, c: str) -> bool:
        return self.role[c] == "value"

    def transfer(self, s: str, d: str) -> float:
        return self.edges[s, d].n_dst / self.size[d] if self.size[d] else 0.0

    def at_most_one(self, s: str, d: str) -> bool:
        return self.edges[s, d].max_out <= 1

    def eligible(self, c: str) -> bool:
        """More than one node; and two children, or one that has a leaf child. A link or value collection has neither role."""
        kids = [d for d in self.children(c) if self.size[d]]
        return self.size[c] > 1 and not self.is_leaf(c) and (len(kids) >= 2 or any(self.is_leaf(e) for d in kids if not self.is_leaf(d) for e in self.children(d)))

    def mark_cycles(self) -> None:
        """An edge is in a cycle if both its ends are in one strongly connected component (or it is a loop)."""
        order, seen = [], set()
        for root in sorted(self.size):
            stack = [(root, iter(self.children(root)))] if root not in seen else []
            seen.add(root)
            while stack:
                c, it = stack[-1]
                d = next((x for x in it if x not in seen), None)
                if d is None:
                    order.append(c)
                    stack.pop()
                else:
                    seen.add(d)
                    stack.append((d, iter(self.children(d))))
        part: dict[str, str] = {}
        for root in reversed(order):
            todo = [root] if root not in part else []
            while todo:
                c = todo.pop()
                if c not in part:
                    part[c] = root
                    todo += [p for p in self.parents(c) if p not in part]
        for (s, d), e in self.edges.items():
            e.in_cycle = part[s] == part[d]

    def n_leaves(self) -> int:
        return sum(n for c, n in self.size.items() if self.is_leaf(c))


def collected(stats: DataFrame, most: int = 50_000) -> CollectionGraph:
    """Rows of STATS as a collection graph; over `most` collections is an error, as the partition is then no summary."""
    rows = stats.limit(4 * most + 1).collect()
    if len(rows) > 4 * most:
        raise ValueError(f"over {most} collections: choose a coarser partition")
    cg = CollectionGraph()
    for r in rows:
        if r.kind == "coll":
            cg.size[r.src], cg.role[r.src] = r.n, r.dst
            cg.own_weight.setdefault(r.src, 0)
    for r in rows:
        if r.kind == "edge":
            cg.edges[r.src, r.dst] = Edge(r.n, r.n_src, r.n_dst, r.max_out)
            if cg.role.get(r.dst) == "value":
                cg.own_weight[r.dst] += r.n
    cg.mark_cycles()
    return cg


def _role(c):
    return F.when(c.endswith("#"), "value").otherwise("object")


def lifted(g: Graph, membership: DataFrame) -> tuple[DataFrame, DataFrame]:
    """nodes (node_id, coll, is_leaf, attrs) and edges (src, dst, src_coll, link, dst_coll), link null where there is no label."""
    m = membership.select("node_id", "coll")
    nodes = membership.select("node_id", "coll", "is_leaf", "attrs") if "attrs" in membership.columns else g.nodes.select("node_id", "is_leaf", "attrs").join(m, "node_id")
    if "up" in membership.columns:  # paths are as few as a schema has
        above = membership.select(F.col("path").alias("above"), F.col("coll").alias("src_coll")).distinct()
        e = membership.where("up is not null").select("up.src", F.col("node_id").alias("dst"), "up.label", F.col("up.path").alias("above"), F.col("coll").alias("dst_coll")).join(F.broadcast(above), "above")
        return nodes, e.select("src", "dst", "src_coll", F.when(F.col("label") != "", g.link(F.col("src_coll"), F.col("label"))).alias("link"), "dst_coll")
    e = g.edges.join(m.select(F.col("node_id").alias("src"), F.col("coll").alias("src_coll")), "src").join(m.select(F.col("node_id").alias("dst"), F.col("coll").alias("dst_coll")), "dst")
    return nodes, e.select("src", "dst", "src_coll", F.when(F.col("label") != "", g.link(F.col("src_coll"), F.col("label"))).alias("link"), "dst_coll")


def statistics(g: Graph, nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """STATS of lifted nodes and edges. Edges may have booleans src_alive, link_alive, dst_alive, nodes a boolean alive and an array `orphans`: attributes whose link outlives the node. Without them all count."""
    alive = lambda df, c: F.col(c) if c in df.columns else F.lit(True)
    n = nodes.where(alive(nodes, "alive"))
    colls = n.groupBy("coll").agg(F.count("*").alias("n"), F.max(F.col("is_leaf").cast("int")).alias("leaf"))
    colls = colls.select(F.lit("coll").alias("kind"), F.col("coll").alias("src"), F.when(F.col("leaf") == 1, "value").otherwise("object").alias("dst"), "n")
    # attributes: count in the row, so that no value is a row
    per = n.select("coll", F.transform(F.array_distinct("attrs"), lambda a: F.struct(a.alias("a"), F.size(F.filter("attrs", lambda b: b == a)).alias("k"))).alias("x")).select("coll", F.explode("x").alias("x"))
    own = per.groupBy("coll", F.col("x.a").alias("a")).agg(F.sum("x.k").cast("long").alias("n"), F.count("*").alias("n_src"), F.max("x.k").cast("long").alias("max_out"))
    a_link = F.when(F.col("a") == "", F.col("coll")).otherwise(g.link(F.col("coll"), F.col("a")))
    own = own.withColumn("link", a_link).withColumn("leaf", F.concat("link", F.lit("#")))
    kept = "n", "n_src", "n_dst", "max_out"
    edge = lambda df, s, d, *c: df.select(F.lit("edge").alias("kind"), s.alias("src"), d.alias("dst"), *[x.cast("long").alias(k) for k, x in zip(kept, c)])
    direct = edge(own.where("a = ''"), F.col("coll"), F.col("leaf"), F.col("n"), F.col("n_src"), F.col("n"), F.col("max_out"))
    named = own.where("a <> ''")
    first = edge(named, F.col("coll"), F.col("link"), F.col("n"), F.col("n_src"), F.col("n"), F.col("max_out"))
    second = edge(named, F.col("link"), F.col("leaf"), F.col("n"), F.col("n"), F.col("n"), F.lit(1))
    sa, la, da = alive(edges, "src_alive"), alive(edges, "link_alive"), alive(edges, "dst_alive")
    labelled, plain = edges.where("link is not null"), edges.where("link is null")
    out = labelled.where(sa & la).groupBy("src_coll", "link", "src").agg(F.count("*").alias("k")).groupBy("src_coll", "link").agg(F.sum("k").alias("n"), F.count("*").alias("n_src"), F.max("k").alias("max_out"))
    third = edge(out, F.col("src_coll"), F.col("link"), F.col("n"), F.col("n_src"), F.col("n"), F.col("max_out"))
    into = labelled.where(la & da).groupBy("link", "dst_coll", "dst").agg(F.count("*").alias("k")).groupBy("link", "dst_coll").agg(F.sum("k").alias("n"), F.count("*").alias("n_dst"))
    fourth = edge(into, F.col("link"), F.col("dst_coll"), F.col("n"), F.col("n"), F.col("n_dst"), F.lit(1))
    pair = plain.where(sa & da)
    x = pair.groupBy("src_coll", "dst_coll", "src").agg(F.count("*").alias("k")).groupBy("src_coll", "dst_coll").agg(F.sum("k").alias("n"), F.count("*").alias("n_src"), F.max("k").alias("max_out"))
    y = pair.groupBy("src_coll", "dst_coll", "dst").agg(F.count("*").alias("k")).groupBy("src_coll", "dst_coll").agg(F.count("*").alias("n_dst"))
    fifth = edge(x.join(y, ["src_coll", "dst_coll"]), F.col("src_coll"), F.col("dst_coll"), F.col("n"), F.col("n_src"), F.col("n_dst"), F.col("max_out"))
    stray = own.select("link", "leaf", "n").limit(0)
    if "orphans" in nodes.columns:
        dead = nodes.where(~F.col("alive")).select("coll", F.explode("orphans").alias("a")).groupBy("coll", "a").agg(F.count("*").alias("n")).withColumn("link", a_link).withColumn("leaf", F.concat("link", F.lit("#")))
        second = second.unionByName(edge(dead.where("a <> ''"), F.col("link"), F.col("leaf"), F.col("n"), F.col("n"), F.col("n"), F.lit(1)))
        stray = dead.where("a <> ''").select("link", "leaf", "n")
        loose = dead.where("a = ''").select("leaf", "n")
    else:
        loose = stray.select("leaf", "n")
    links = named.select("link", "n").unionByName(stray.select("link", "n")).unionByName(labelled.where(la).groupBy("link").agg(F.count("*").alias("n"))).groupBy("link").agg(F.sum("n").alias("n"))
    coll = lambda df, c, role: df.select(F.lit("coll").alias("kind"), c.alias("src"), F.lit(role).alias("dst"), F.col("n").cast("long").alias("n"))
    leaves = own.select("leaf", "n").unionByName(stray.select("leaf", "n")).unionByName(loose).groupBy("leaf").agg(F.sum("n").alias("n"))
    every = colls.unionByName(coll(links, F.col("link"), "link")).unionByName(coll(leaves, F.col("leaf"), "value"))
    every = every.groupBy("kind", "src").agg(F.max("dst").alias("dst"), F.sum("n").alias("n"))
    for c in kept[1:]:
        every = every.withColumn(c, F.lit(None).cast("long"))
    edges_all = first.unionByName(second).unionByName(direct).unionByName(third).unionByName(fourth).unionByName(fifth)
    edges_all = edges_all.groupBy("kind", "src", "dst").agg(F.sum("n").alias("n"), F.sum("n_src").alias("n_src"), F.sum("n_dst").alias("n_dst"), F.max("max_out").alias("max_out"))
    return every.select("kind", "src", "dst", "n", "n_src", "n_dst", "max_out").unionByName(edges_all)


def collection_graph(g: Graph, membership: DataFrame) -> CollectionGraph:
    return collected(graph_statistics(g, membership))


def graph_statistics(g: Graph, membership: DataFrame, data=None) -> DataFrame:
    """STATS of a graph and its partition: from the edges that nodes hold where they do, else of the lifted tables, which data() gives or which are written here."""
    if "into" in membership.columns:
        stats = subject_statistics(g, membership)
    else:
        stats = held_statistics(g, membership) if "refs" in membership.columns else tree_statistics(g, membership) if "kids" in membership.columns else None
    if stats is None:
        stats = statistics(g, *(data() if data else (written(x, "lifted") for x in lifted(g, membership))))
    return stats


def held_statistics(g: Graph, membership: DataFrame, most: int = 200_000) -> DataFrame | None:
    """STATS where nodes hold their edges: one pass over the nodes' attributes, and one over their refs, which are counted by their other end before that end's class is joined.

    What is distinct on the holder's side needs no grouping, as a holder has one ref for each label. Rows of schema size come to the driver, bounded by `most`;
    None if several of them make one edge of the collection graph, whose distinct ends do not add up, or if links are not scoped.
    """
    if g.links != "scoped":
        return None
    shapes = membership.groupBy("coll", "is_leaf", "attrs").agg(F.count("*").alias("n"))
    k = membership.select("coll", F.explode("refs").alias("r")).groupBy("coll", "r.out", "r.label", "r.other").agg(F.count("*").alias("k"))
    ends = membership.where(g.targets).select(F.col("node_id").alias("other"), F.col("coll").alias("ocoll"))
    pairs = k.join(ends, "other").groupBy("coll", "out", "label", "ocoll").agg(F.sum("k").alias("n"), F.count("*").alias("n_other"), F.max("k").alias("most"))
    shapes, pairs = (x.limit(most + 1).collect() for x in (shapes, pairs))
    if max(len(shapes), len(pairs)) > most:
        return None
    link, found = _link, _Counts()
    for r in shapes:
        found.shape(r)
    once: dict[tuple, tuple] = {}
    for r in pairs:
        src, dst = (r.coll, r.ocoll) if r.out else (r.ocoll, r.coll)
        n_src, n_dst, max_out = (r.n, r.n_other, 1) if r.out else (r.n_other, r.n, r.most)
        if not r.label:
            parts = [((src, dst), (n_src, n_dst, max_out), r)]
        else:
            at = link(src, r.label)
            found.coll(at, "link", r.n)
            parts = [((src, at), (n_src, r.n, max_out), (r.coll, r.out, r.label) if r.out else r), ((at, dst), (r.n, n_dst, 1), r)]
        for key, (a, b, m), by in parts:
            if once.setdefault(key, by) != by:
                return None
            found.edge(*key, r.n, a, b, m)
    return found.frame(membership.sparkSession)


def subject_statistics(g: Graph, membership: DataFrame, most: int = 200_000) -> DataFrame | None:
    """STATS of triples grouped by subject (partition.subject_types): what leaves a subject is counted in its row, what leads to literals in theirs, and refs to resources by their other end before its class is joined.

    Rows of schema size come to the driver, bounded by `most`; None beyond that, if links are not scoped or two of them have one name, or if a resource has no type.
    """
    if g.links != "scoped":
        return None
    own, literals = membership.where("part = 'subject'"), membership.where("part = 'literal'")
    shapes = own.groupBy("coll", F.col("refs.label").alias("labels")).agg(F.count("*").alias("n"))  # refs are sorted by label
    k = own.select("coll", F.explode(F.filter("refs", lambda r: ~r["other"].startswith("l:"))).alias("r")).groupBy("coll", "r.label", "r.other").agg(F.count("*").alias("k"))
    ends = own.select(F.col("node_id").alias("other"), F.col("coll").alias("ocoll"))
    pairs = k.join(ends, "other", "left").groupBy("coll", "label", "ocoll").agg(F.sum("k").alias("n"), F.count("*").alias("n_other"))
    values = literals.select("coll", F.explode("into").alias("i")).groupBy("i.coll", "i.label", F.col("coll").alias("ocoll")).agg(F.sum("i.k").alias("n"), F.count("*").alias("n_other"))
    sizes = literals.groupBy("coll").agg(F.count("*").alias("n"))
    shapes, pairs, values, sizes = (x.limit(most + 1).collect() for x in (shapes, pairs, values, sizes))
    if max(map(len, (shapes, pairs, values, sizes))) > most or any(r.coll is None for r in shapes) or any(r.ocoll is None for r in pairs):
        return None
    found, names = _Counts(), {}
    for r in shapes:
        found.coll(r.coll, "object", r.n)
        for label, times in Counter(r.labels).items():
            at = _link(r.coll, label)
            if not label or names.setdefault(at, (r.coll, label)) != (r.coll, label):
                return None
            found.coll(at, "link", times * r.n)
            found.edge(r.coll, at, times * r.n, r.n, times * r.n, times)
    for r in sizes:
        found.coll(r.coll, "value", r.n)
    for r in (*pairs, *values):
        found.edge(_link(r.coll, r.label), r.ocoll, r.n, r.n, r.n_other, 1)
    return found.frame(membership.sparkSession)


def tree_statistics(g: Graph, membership: DataFrame, most: int = 200_000) -> DataFrame | None:
    """STATS of a forest whose nodes tell their children's labels and paths: two scans without a join, as every node but a root has one parent.

    Rows of schema size come to the driver, bounded by `most`; None beyond that, if links are not scoped, or if a path's nodes have several classes.
    """
    if g.links != "scoped":
        return None
    shapes = membership.groupBy("path", "coll", "is_leaf", "attrs").agg(F.count("*").alias("n")).limit(most + 1).collect()
    kids = membership.where(F.size("kids") > 0).select("path", F.explode("kids").alias("c"))
    kids = kids.groupBy("path", "c.label", F.col("c.path").alias("below")).agg(F.sum("c.k").alias("n"), F.count("*").alias("n_src"), F.max("c.k").alias("most")).limit(most + 1).collect()
    of = {r.path: r.coll for r in shapes}
    if max(len(shapes), len(kids)) > most or any(of[r.path] != r.coll for r in shapes):
        return None
    found = _Counts()
    for r in shapes:
        found.shape(r)
    for r in kids:
        src, dst = of[r.path], of[r.below]
        if not r.label:
            found.edge(src, dst, r.n, r.n_src, r.n, r.most)
            continue
        at = _link(src, r.label)
        found.coll(at, "link", r.n)
        found.edge(src, at, r.n, r.n_src, r.n, r.most)
        found.edge(at, dst, r.n, r.n, r.n, 1)
    return found.frame(membership.sparkSession)


def _link(c: str, a: str) -> str:
    """Graph.link of scoped links, on the driver."""
    return c + a if a.startswith("@") else f"{c}.{a}"


class _Counts:
    """Rows of STATS in the making, on the driver."""

    def __init__(self):
        self.role: dict[str, str] = {}
        self.size: dict[str, int] = {}
        self.edges: dict[tuple[str, str], tuple] = {}

    def coll(self, c: str, kind: str, n: int) -> None:
        self.role[c], self.size[c] = max(self.role.get(c, ""), kind), self.size.get(c, 0) + n

    def edge(self, s: str, d: str, n: int, n_src: int, n_dst: int, max_out: int) -> None:
        a, b, c, m = self.edges.get((s, d), (0, 0, 0, 0))
        self.edges[s, d] = a + n, b + n_src, c + n_dst, max(m, max_out)

    def shape(self, r) -> None:
        """n nodes of a class with the same attributes."""
        self.coll(r.coll, "value" if r.is_leaf else "object", r.n)
        for a, times in Counter(r.attrs).items():
            at = _link(r.coll, a) if a else r.coll
            n = times * r.n
            self.coll(at + "#", "value", n)
            if a:
                self.coll(at, "link", n)
                self.edge(r.coll, at, n, r.n, n, times)
            self.edge(at, at + "#", n, n if a else r.n, n, 1 if a else times)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([("coll", c, self.role[c], n, None, None, None) for c, n in self.size.items()] + [("edge", *k, *v) for k, v in self.edges.items()], STATS)


def table_statistics(s: Schema) -> DataFrame:
    """STATS of a relational schema from column aggregates: one scan of each table for its columns and one for all its foreign keys. Equal to `statistics` of its graph.

    A row for each table and foreign key comes to the driver, which makes the rows of the collection graph of them.
    """
    parts = []
    for t, df in s.tables.items():
        parts.append(df.agg(F.array(F.count("*"), *[F.count(f"`{c}`") for c in df.columns]).alias("n")).select(F.lit(t).alias("t"), F.lit(None).cast("string").alias("c"), "n"))
        fk = [c for x, c, _, _ in s.fks if x == t]
        if fk:
            cells = df.select(F.explode(F.array(*[F.struct(F.lit(c).alias("c"), F.col(f"`{c}`").cast("string").alias("v")) for c in fk])).alias("x")).where("x.v is not null")
            per = cells.groupBy("x.c", "x.v").agg(F.count("*").alias("k")).groupBy("c").agg(F.array(F.sum("k"), F.count("*"), F.max("k")).alias("n"))
            parts.append(per.select(F.lit(t).alias("t"), "c", "n"))
    spark = next(iter(s.tables.values())).sparkSession
    every = parts[0]
    for x in parts[1:]:
        every = every.unionByName(x)
    found = {(r.t, r.c): r.n for r in every.collect()}
    out: list[tuple] = []
    for t, df in s.tables.items():
        fk = {c: p for x, c, p, _ in s.fks if x == t}
        count = found[t, None]
        out.append(("coll", t, "object", count[0], None, None, None))
        for c, n in zip(df.columns, count[1:]):
            link = f"{t}.{c}"
            if not n:
                continue
            out += [("coll", link, "link", n, None, None, None), ("edge", t, link, n, n, n, 1)]
            if c not in fk:
                out += [("coll", link + "#", "value", n, None, None, None), ("edge", link, link + "#", n, n, n, 1)]
                continue
            p, (n, d, most) = fk[c], found[t, c]
            out.append(("edge", link, p, n, n, d, 1))
            if s.inverse:
                back = f"{p}.inv_{c}"
                out += [("coll", back, "link", n, None, None, None), ("edge", p, back, n, d, n, most), ("edge", back, t, n, n, n, 1)]
    return spark.createDataFrame(out, STATS)


def as_frames(spark: SparkSession, cg: CollectionGraph) -> tuple[DataFrame, DataFrame]:
    """The collection graph as tables: (coll_id, role, size, own_weight, eligible) and (src, dst, n_edges, n_src, n_dst, max_out, transfer, at_most_one, in_cycle)."""
    c = spark.createDataFrame([(k, cg.role[k], n, cg.own_weight[k], cg.eligible(k)) for k, n in sorted(cg.size.items())], "coll_id string, role string, size long, own_weight long, eligible boolean")
    e = spark.createDataFrame([(s, d, x.n_edges, x.n_src, x.n_dst, x.max_out, cg.transfer(s, d), x.max_out <= 1, x.in_cycle) for (s, d), x in sorted(cg.edges.items())], "src string, dst string, n_edges long, n_src long, n_dst long, max_out long, transfer double, at_most_one boolean, in_cycle boolean")
    return c, e

"""Same-kind classes of nodes: each returns (node_id, coll), one row for each node of graph.nodes.

Where a node's own row tells its class and nodes hold their edges (refs, or kids and up), path, is_leaf, attrs and what they hold come along, so that no join is needed to lift them.

Value and link nodes that are not rows follow from their owner's class (Graph.link), so the partition covers them too.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph, closure, written


def _of_rows(g: Graph, coll) -> DataFrame:
    held = [c for c in ("refs", "kids", "up") if c in g.nodes.columns]
    return g.nodes.select("node_id", coll.alias("coll"), *(["path", "is_leaf", "attrs", *held] if held else []))


def by_relation(g: Graph) -> DataFrame:
    """Tables and CSV: the relation's name."""
    return _of_rows(g, F.element_at("kinds", 1))


by_element = by_relation  # XML without a schema: the element's name


def by_schema_type(g: Graph, types: DataFrame) -> DataFrame:
    """XML with a schema: types (node_id, type), and the element's name where there is none."""
    return g.nodes.join(types, "node_id", "left").select("node_id", F.coalesce("type", F.element_at("kinds", 1)).alias("coll"))


def _set_name(kinds):
    return F.array_join(F.array_sort(kinds), "+")


def top_kinds(g: Graph, dag: DataFrame | None, level: str = "top", ignore: tuple[str, ...] = (), *more: str) -> DataFrame:
    """(node_id, kinds), and more columns of the nodes: of each node's kinds the most general ('top'), the most specific ('leaf') or all of them."""
    kinds = F.array_except("kinds", F.array(*map(F.lit, ignore))) if ignore else F.col("kinds")
    nodes = g.nodes.select("node_id", kinds.alias("kinds"), "is_leaf", *more)
    if level == "all" or dag is None:
        return nodes.select("node_id", "kinds", *more)
    full = closure(dag)
    near, far = ("sub", "super") if level == "top" else ("super", "sub")
    # a kind goes if the node also has one that is farther up (down)
    table = full.groupBy(F.col(near).alias("kind")).agg(F.collect_set(far).alias("beyond"))
    packed = table.agg(F.map_from_entries(F.collect_list(F.struct("kind", "beyond"))).alias("m"))  # the type order: small, one row
    x = nodes.crossJoin(F.broadcast(packed))
    return x.select("node_id", F.filter("kinds", lambda k: ~F.coalesce(F.arrays_overlap(F.try_element_at("m", k), F.col("kinds")), F.lit(False))).alias("kinds"), *more)


def by_types(g: Graph, dag: DataFrame | None = None, level: str = "top", ignore: tuple[str, ...] = ()) -> DataFrame:
    """RDF: the set of a node's most general (or all, or most specific) types; literals by the property they are of."""
    if g.subjects is not None:
        return subject_types(g, dag, level, ignore)
    typed = top_kinds(g, dag, level, ignore).select("node_id", F.when(F.size("kinds") > 0, _set_name(F.col("kinds"))).alias("coll"))
    return with_literals(g, typed)


def subject_types(g: Graph, dag: DataFrame | None, level: str, ignore: tuple[str, ...]) -> DataFrame:
    """by_types of triples grouped by subject: (node_id, coll, part, refs, into). The class comes with a subject's row; into is how many refs of a class and label lead to a literal. part tells subjects, resources that are none, and literals apart."""
    own = replace(g, nodes=g.subjects.withColumn("is_leaf", F.lit(False)))
    typed = top_kinds(own, dag, level, ignore, "refs")
    name = F.when(F.size("kinds") > 0, _set_name(F.col("kinds"))).alias("coll")
    own = typed.select("node_id", name, F.lit("subject").alias("part"), "refs")
    into = own.select("coll", F.explode(F.filter("refs", lambda r: r["other"].startswith("l:"))).alias("r")).groupBy(F.col("r.other").alias("node_id"), F.coalesce("coll", F.lit("")).alias("coll"), "r.label").agg(F.count("*").alias("k"))
    into = written(into.groupBy("node_id").agg(F.collect_list(F.struct("coll", "label", "k")).alias("into")), "literals")
    link = lambda i: F.concat(g.link(i["coll"], i["label"]), F.lit("#"))
    of = into.select("node_id", "into", F.array_distinct(F.transform("into", link)).alias("c"), F.array_sort(F.array_distinct("into.label")).alias("labels"))
    cl = label_cliques(of)
    named = of.join(F.broadcast(cl), F.array_min("labels") == cl.label, "left")
    coll = F.when(F.size("c") == 1, F.element_at("c", 1)).otherwise(F.concat(F.lit("in:"), F.coalesce("clique", F.array_min("labels")), F.lit("#")))
    literals = named.select("node_id", coll.alias("coll"), F.lit("literal").alias("part"), F.lit(None).cast(g.subjects.schema["refs"].dataType).alias("refs"), "into")
    own = own.withColumn("into", F.lit(None).cast(into.schema["into"].dataType))
    loose = g.nodes.where("not is_leaf").select("node_id").join(own.select("node_id"), "node_id", "left_anti")
    loose = loose.select("node_id", F.lit(None).cast("string").alias("coll"), F.lit("loose").alias("part"), F.lit(None).cast(g.subjects.schema["refs"].dataType).alias("refs"), F.lit(None).cast(into.schema["into"].dataType).alias("into"))
    return own.unionByName(loose).unionByName(literals)


def with_literals(g: Graph, classes: DataFrame) -> DataFrame:
    """classes, and for shared literals: link name and '#', or if several links share it, the smallest label of its incoming clique and '#'."""
    leaves = g.nodes.where("is_leaf").select("node_id")
    own = classes.join(leaves, "node_id", "left_anti")
    into = g.edges.join(leaves, g.edges.dst == leaves.node_id).select("src", "dst", "label")
    link = g.link(F.coalesce("coll", F.lit("")), F.col("label"))
    of = into.join(own.withColumnRenamed("node_id", "src"), "src").groupBy("dst").agg(F.collect_set(F.concat(link, F.lit("#"))).alias("c"), F.collect_set("label").alias("l"))
    cl = label_cliques(of.select(F.col("l").alias("labels")))
    named = of.join(F.broadcast(cl), F.array_min("l") == cl.label, "left")
    coll = F.when(F.size("c") == 1, F.element_at("c", 1)).otherwise(F.concat(F.lit("in:"), F.coalesce("clique", F.array_min("l")), F.lit("#")))
    return own.unionByName(named.select(F.col("dst").alias("node_id"), coll.alias("coll"))).unionByName(leaves.join(into.select(F.col("dst").alias("node_id")), "node_id", "left_anti").withColumn("coll", F.lit("#")))


def label_sets(g: Graph, out: bool = True, generic: tuple[str, ...] = ()) -> DataFrame:
    """(node_id, labels): each node's distinct outgoing (with its own attributes) or incoming labels, generic ones left out."""
    e = g.edges.select(F.col("src" if out else "dst").alias("node_id"), "label")
    if out:
        e = e.unionByName(g.nodes.select("node_id", F.explode("attrs").alias("label")))
    e = e.where(~F.col("label").isin("", *generic))
    return e.groupBy("node_id").agg(F.array_sort(F.collect_set("label")).alias("labels"))


def label_cliques(sets: DataFrame, most: int = 1_000_000) -> DataFrame:
    """(label, clique): labels that some set holds together, transitively; a clique is named by its smallest label.

    Only distinct sets matter; each is reduced to its labels paired with its smallest one, which are as few as a schema has and bounded by `most`.
    """
    pairs = sets.select("labels").distinct().select(F.explode("labels").alias("label"), F.array_min("labels").alias("least")).distinct().limit(most + 1).collect()
    if len(pairs) > most:
        raise ValueError(f"over {most} pairs of labels: this is no schema")
    parent: dict[str, str] = {}

    def find(x: str) -> str:
        while parent.setdefault(x, x) != x:
            parent[x] = x = parent[parent[x]]
        return x

    for r in pairs:
        a, b = find(r.label), find(r.least)
        parent[max(a, b)] = min(a, b)
    return sets.sparkSession.createDataFrame([(x, find(x)) for x in sorted(parent)], "label string, clique string")


def cliques(g: Graph, generic: tuple[str, ...] = ()) -> DataFrame:
    """(direction, label, clique) of outgoing and incoming property cliques."""
    return label_cliques(label_sets(g, True, generic)).select(F.lit("out").alias("direction"), "label", "clique").unionByName(label_cliques(label_sets(g, False, generic)).select(F.lit("in").alias("direction"), "label", "clique"))


def clique_classes(g: Graph, generic: tuple[str, ...] = (), only: DataFrame | None = None) -> DataFrame:
    """(node_id, coll) of all nodes that are no literals, or of `only` (node_id): the pair of their outgoing and incoming clique, either may be empty. With only, no other node's labels count."""
    nodes = g.nodes.where("not is_leaf").select("node_id") if only is None else only
    side = {}
    for name, out in (("o", True), ("i", False)):
        sets = label_sets(g, out, generic).join(nodes, "node_id", "left_semi")
        side[name] = sets.select("node_id", F.element_at("labels", 1).alias("label")).join(F.broadcast(label_cliques(sets)), "label").select("node_id", F.col("clique").alias(name))
    x = nodes.join(side["o"], "node_id", "left").join(side["i"], "node_id", "left")
    return x.select("node_id", F.concat(F.lit("out:"), F.coalesce("o", F.lit("")), F.lit("/in:"), F.coalesce("i", F.lit(""))).alias("coll"))


def by_cliques(g: Graph, generic: tuple[str, ...] = ()) -> DataFrame:
    return with_literals(g, clique_classes(g, generic))


def typed_cliques(g: Graph, dag: DataFrame | None = None, level: str = "top", generic: tuple[str, ...] = (), ignore: tuple[str, ...] = (), literals: bool = True) -> DataFrame:
    """Typed nodes by their types, the rest by cliques among themselves; without literals only nodes that are none, whose classes are the same."""
    if not literals:  # edges are read for untyped nodes only
        kinds = written(top_kinds(replace(g, nodes=g.nodes.where("not is_leaf")), dag, level, ignore), "kinds")
        rest = written(kinds.where(F.size("kinds") == 0).select("node_id"), "untyped")
        typed = kinds.where(F.size("kinds") > 0).select("node_id", _set_name(F.col("kinds")).alias("coll"))
        return typed.unionByName(clique_classes(g, generic, rest))
    kinds = top_kinds(g, dag, level, ignore)
    untyped = kinds.where(F.size("kinds") == 0).select("node_id").join(g.nodes.where("not is_leaf").select("node_id"), "node_id", "left_semi")
    rest = clique_classes(g, generic, untyped)
    typed = kinds.where(F.size("kinds") > 0).select("node_id", _set_name(F.col("kinds")).alias("coll"))
    return with_literals(g, typed.unionByName(rest))


def by_label_set(g: Graph, generic: tuple[str, ...] = ()) -> DataFrame:
    """Property graphs: the complete set of labels; nodes without labels by cliques."""
    if "refs" in g.nodes.columns and not g.nodes.agg(F.bool_or(F.col("is_leaf") | (F.size("kinds") == 0))).first()[0]:
        return _of_rows(g, _set_name(F.col("kinds")))
    return typed_cliques(g, None, "all", generic)


def by_path(g: Graph) -> DataFrame:
    """JSON: the path of keys from the root."""
    return _of_rows(g, F.col("path"))


def fused_paths(g: Graph, least_jaccard: float = 1.0) -> DataFrame:
    """(path, fused): map paths with equal (or, below 1.0, similar) key sets of their whole class are one, named by the shortest, then first path; paths below follow."""
    if "kids" in g.nodes.columns:
        keys = g.nodes.select("path", F.array_distinct(F.concat("attrs", "kids.label")).alias("labels")).distinct().select("path", F.explode_outer("labels").alias("label"))
    else:
        keys = g.nodes.select("node_id", "path", F.explode_outer("attrs").alias("label")).unionByName(g.nodes.select("node_id", "path").join(g.edges.where("label <> ''").select(F.col("src").alias("node_id"), "label"), "node_id"))
    table = keys.groupBy("path").agg(F.array_sort(F.collect_set("label")).alias("keys"))
    rows = sorted(((r.path, frozenset(k for k in r["keys"] if k)) for r in bounded(table, 50_000, "paths")), key=lambda r: (r[0].count("."), r[0]))
    name: dict[str, str] = {}
    seen: list[tuple[frozenset, str]] = []
    for path, own in rows:
        if path in name:
            continue
        base = max((p for p in name if path.startswith(p + ".")), key=len, default=None)
        now = name[base] + path[len(base):] if base else path
        hit = None
        if own and path.endswith("map"):
            hit = next((q for s, q in seen if own == s or (least_jaccard < 1 and len(own & s) / len(own | s) >= least_jaccard)), None)
            if hit is None:
                seen.append((own, now))
        name[path] = hit or now
    return g.nodes.sparkSession.createDataFrame(list(name.items()) or [], "path string, fused string")


def bounded(df: DataFrame, most: int, what: str) -> list:
    """The rows of a table of schema size, or an error if it has more than a schema could."""
    rows = df.limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"over {most} {what}: keys or labels seem to be data; name those to be ignored, or choose a coarser partition")
    return rows


def by_path_fused(g: Graph, least_jaccard: float = 1.0) -> DataFrame:
    named = replace(g, nodes=g.nodes.join(F.broadcast(fused_paths(g, least_jaccard)), "path"))
    return _of_rows(named, F.col("fused"))


def by_property_set(g: Graph) -> DataFrame:
    """The contrast method: nodes with exactly the same outgoing labels."""
    s = label_sets(g)
    x = g.nodes.where("not is_leaf").select("node_id").join(s, "node_id", "left").select("node_id", F.coalesce(F.array_join("labels", "+"), F.lit("")).alias("coll"))
    return with_literals(g, x)


def merge_to(g: Graph, r: int) -> DataFrame:
    """The contrast method: property-set classes merged, nearest label sets first, down to r classes."""
    s = label_sets(g)
    x = g.nodes.where("not is_leaf").select("node_id").join(s, "node_id", "left").select("node_id", F.coalesce("labels", F.array().cast("array<string>")).alias("labels"))
    sets = [frozenset(row.labels) for row in bounded(x.select("labels").distinct(), 2_000, "property sets")]  # each merge compares all that are left
    groups = [({s}, s) for s in sorted(sets, key=sorted)]
    while len(groups) > max(1, r):
        score = lambda i, j: len(groups[i][1] & groups[j][1]) / max(1, len(groups[i][1] | groups[j][1]))
        i, j = max(((i, j) for i in range(len(groups)) for j in range(i + 1, len(groups))), key=lambda p: (score(*p), -p[0], -p[1]))
        merged = (groups[i][0] | groups[j][0], groups[i][1] | groups[j][1])
        groups = [q for k, q in enumerate(groups) if k not in (i, j)] + [merged]
    table = [("+".join(sorted(s)), "+".join(sorted(all_))) for members, all_ in groups for s in members]
    named = x.sparkSession.createDataFrame(table, "own string, coll string")
    return with_literals(g, x.withColumn("own", F.array_join("labels", "+")).join(F.broadcast(named), "own").select("node_id", "coll"))


def validate(g: Graph, membership: DataFrame) -> DataFrame:
    """(n_nodes, n_assigned, n_multi): a partition has n_assigned = n_nodes and n_multi = 0."""
    m = membership.groupBy("node_id").agg(F.count_distinct("coll").alias("c"))
    x = g.nodes.select("node_id").join(m, "node_id", "left")
    return x.agg(F.count("*").alias("n_nodes"), F.count_if(F.col("c") >= 1).alias("n_assigned"), F.count_if(F.col("c") > 1).alias("n_multi"))

"""JSON and XML/HTML documents as graphs: one pass over each document, Arrow batches in and out, whose rows are written once.

Values are attributes of their owner; nested maps, arrays and elements are nodes. Node ids are the document's key and a
number in document order, so they are the same in every run. XML is read by a case-sensitive parser; each run of text between two tags is a value,
and comments do not end a run. Each row also tells what it hangs below (`up`) and how many children of each label and path it has (`kids`), so classes that follow
from paths are lifted without a join. A text that is no JSON, or no well-formed XML, is one node of kind `malformed` with the text as its value; null texts have no node.
"""

from __future__ import annotations

import json
import re
from html.parser import HTMLParser

from xml.parsers import expat

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import ship
from ..graph import Graph, written

#: Elements that have no end tag, and those whose content is raw text.
VOID = {"meta", "br", "img", "input", "link", "hr"}
RAW = {"script", "style"}
_SCHEMA = "node_id string, parent string, label string, kind string, path string, attrs array<string>, kept map<string,string>, above string, kids array<struct<label:string,path:string,k:bigint>>"


class _Rows:
    def __init__(self):
        self.out: list[tuple] = []

    def add(self, node_id, parent, label, kind, path, attrs, kept=(), above=None, kids=()):
        self.out.append((node_id, parent, label, kind, path, attrs, list(kept), above, kids))

    def malformed(self, key: str) -> None:
        self.add(f"{key}\x1f0", None, None, "malformed", "malformed", [""])


def walk_json(key: str, value, rows: _Rows) -> None:
    """Maps and arrays become nodes; a key's value is an attribute if it is no map or array. Nulls have no node."""
    n = 0

    def visit(x, parent, label, own, above):
        nonlocal n
        me = f"{key}\x1f{n}"
        n += 1
        is_map = isinstance(x, dict)
        attrs, deeper, kids = [], [], {}
        for k, v in x.items() if is_map else (("", v) for v in x):
            if isinstance(v, (dict, list)):
                path = f"{own}.{k}.{_kind(v)}" if k else f"{own}.{_kind(v)}"
                deeper.append((k, v, path))
                kids[k, path] = kids.get((k, path), 0) + 1
            elif v is not None:
                attrs.append(k)
        rows.add(me, parent, label, "map" if is_map else "array", own, attrs, (), above, [(*c, m) for c, m in kids.items()])
        for k, v, path in deeper:
            visit(v, me, k, path, own)

    top = value if isinstance(value, (dict, list)) else [value]
    visit(top, None, None, _kind(top), None)


def _kind(x) -> str:
    return "map" if isinstance(x, dict) else "array"


class _Tree:
    """Elements with their attributes ('@name') and runs of text (''), and the values of the attributes asked for."""

    def __init__(self, key: str, rows: _Rows, keep: tuple[str, ...] = ()):
        self.key, self.rows, self.keep, self.n = key, rows, keep, 0
        self.open: list[tuple] = []
        self.in_run = False

    def begin(self, tag: str, attrs) -> None:
        kept = [(k, v or "") for k, v in dict(attrs).items() if k in self.keep]
        above = self.open[-1] if self.open else None
        if above:
            above[5][tag] = above[5].get(tag, 0) + 1
        self.open.append((f"{self.key}\x1f{self.n}", above and above[0], tag, [f"@{k}" for k, _ in attrs], kept, {}))
        self.n += 1
        self.in_run = False

    def end(self) -> str:
        me, parent, tag, attrs, kept, kids = self.open.pop()
        self.rows.add(me, parent, "", tag, tag, attrs, kept, self.open[-1][2] if self.open else None, [("", c, m) for c, m in kids.items()])
        self.in_run = False
        return tag

    def text(self, data: str) -> None:
        if self.open and data.strip() and not self.in_run:
            self.open[-1][3].append("")
            self.in_run = True


class _Html(HTMLParser):
    """Void elements and raw text are known. An end tag closes up to the nearest open element of its name; one without any is ignored."""

    def __init__(self, tree: _Tree):
        super().__init__(convert_charrefs=True)
        self.tree = tree

    def handle_starttag(self, tag, attrs):
        self.tree.begin(tag, attrs)
        if tag in VOID:
            self.tree.end()

    def handle_startendtag(self, tag, attrs):
        self.tree.begin(tag, attrs)
        self.tree.end()

    def handle_endtag(self, tag):
        if any(x[2] == tag for x in self.tree.open):
            while self.tree.end() != tag:
                pass

    def handle_data(self, data):
        self.tree.text(data)


def walk_html(key: str, text: str, rows: _Rows, keep: tuple[str, ...] = ()) -> None:
    tree = _Tree(key, rows, keep)
    p = _Html(tree)
    p.feed(re.sub(r"<!\[CDATA\[(.*?)\]\]>", lambda m: m[1].replace("&", "&amp;").replace("<", "&lt;"), text, flags=re.S))
    p.close()
    while tree.open:
        tree.end()


def walk_xml(key: str, text: str, rows: _Rows, keep: tuple[str, ...] = ()) -> None:
    own = _Rows()
    tree = _Tree(key, own, keep)
    p = expat.ParserCreate("utf-8")
    p.buffer_text, p.ordered_attributes = True, True
    p.StartElementHandler = lambda tag, a: tree.begin(tag, list(zip(a[::2], a[1::2])))
    p.EndElementHandler = lambda tag: tree.end()
    p.CharacterDataHandler = tree.text
    p.EntityDeclHandler = lambda *a: (_ for _ in ()).throw(ValueError("entities are not declared in documents"))  # they can grow without bound
    try:
        p.Parse(text.encode(), True)
    except (expat.ExpatError, ValueError):
        rows.malformed(key)
    else:
        rows.out += own.out


def _graph(df: DataFrame, key: str, col: str, walk) -> tuple[Graph, DataFrame]:
    """The graph, and (node_id, attr, value) of the attribute values that the walk kept."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    ship(df.sparkSession)
    schema = StructType.fromDDL(_SCHEMA)
    arrow = to_arrow_schema(schema)

    def run(batches):
        for b in batches:
            for i in range(0, b.num_rows, 64):  # small slices: a document has many nodes
                rows = _Rows()
                for k, x in zip(b.column(0).slice(i, 64).to_pylist(), b.column(1).slice(i, 64).to_pylist()):
                    if x is not None:
                        walk(k, x, rows)
                if rows.out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(map(list, zip(*rows.out)), arrow.types)], schema=arrow)

    flat = written(df.select(F.col(f"`{key}`").cast("string").alias("k"), F.col(f"`{col}`").cast("string").alias("x")).mapInArrow(run, schema), "tree-nodes")
    nodes = flat.select("node_id", F.array("kind").alias("kinds"), "path", F.lit(False).alias("is_leaf"), F.lit(None).cast("string").alias("value"), "attrs", "kids", F.when(F.col("parent").isNotNull(), F.struct(F.col("parent").alias("src"), "label", F.col("above").alias("path"))).alias("up"))
    values = flat.select("node_id", F.explode("kept").alias("attr", "value"))
    return Graph(nodes, flat.where("parent is not null").select(F.col("parent").alias("src"), F.col("node_id").alias("dst"), "label")), values


def from_json(df: DataFrame, key: str, col: str) -> Graph:
    """Texts of JSON documents."""

    def walk(k, x, rows):
        try:
            value = json.loads(x)
        except ValueError:
            rows.malformed(k)
        else:
            walk_json(k, value, rows)

    return _graph(df, key, col, walk)[0]


def from_markup(df: DataFrame, key: str, col: str, html: bool = False) -> Graph:
    """Texts of XML documents, or with html of HTML pages."""
    return markup_with_values(df, key, col, (), html)[0]


def markup_with_values(df: DataFrame, key: str, col: str, names: tuple[str, ...], html: bool = False) -> tuple[Graph, DataFrame]:
    """from_markup's graph, and (node_id, attr, value) of the named attributes."""
    step = walk_html if html else walk_xml
    return _graph(df, key, col, lambda k, x, rows: step(k, x, rows, names))


def link_ids(g: Graph, refs: list[tuple[str, str, str, str]], values: DataFrame) -> Graph:
    """Edges in place of references: refs are (element, attribute, target element, id attribute); values (node_id, attr, value) are their texts, several ids apart by blanks."""
    out = g.edges
    kinds = g.nodes.select("node_id", F.element_at("kinds", 1).alias("kind"))
    v = values.join(kinds, "node_id")
    for elem, attr, target, ident in refs:
        a = v.where((F.col("kind") == elem) & (F.col("attr") == attr)).select(F.col("node_id").alias("src"), F.explode(F.split(F.trim("value"), r"\s+")).alias("id"))
        b = v.where((F.col("kind") == target) & (F.col("attr") == ident)).select(F.col("node_id").alias("dst"), F.col("value").alias("id"))
        out = out.unionByName(a.join(b, "id").select("src", "dst", F.lit(attr).alias("label")))
    drop = F.array(*[F.struct(F.lit(e).alias("e"), F.lit("@" + a).alias("a")) for e, a, _, _ in refs])
    nodes = g.nodes.withColumn("attrs", F.filter("attrs", lambda a: ~F.array_contains(drop, F.struct(F.element_at("kinds", 1).alias("e"), a.alias("a")))))
    nodes = nodes.drop("kids", "up")  # the references are edges too
    return Graph(nodes, out, g.links)


def schema_types(g: Graph, declared: dict[tuple[str, str], str]) -> DataFrame:
    """(node_id, type) of the elements whose type a schema declares by the names of parent and element."""
    kinds = g.nodes.select("node_id", F.element_at("kinds", 1).alias("kind"))
    pairs = g.edges.join(kinds.withColumnsRenamed({"node_id": "src", "kind": "above"}), "src").join(kinds.withColumnRenamed("node_id", "dst"), "dst")
    name = F.create_map(*[x for (a, b), t in sorted(declared.items()) for x in (F.lit(f"{a}/{b}"), F.lit(t))])
    return pairs.select(F.col("dst").alias("node_id"), F.try_element_at(name, F.concat_ws("/", "above", "kind")).alias("type")).where("type is not null")

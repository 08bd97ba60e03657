"""RDF triples and property graphs as graphs, and a reader of N-Triples files."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .. import ship
from ..graph import Graph, as_nodes, held, refs

TYPE = "rdf:type"


def from_triples(triples: DataFrame, type_property: str = TYPE) -> Graph:
    """triples (s, p, o, o_kind), perhaps o_type: o_kind 'literal' or 'resource', o_type a literal's datatype or language. Literals of equal text and o_type are one node. Type triples become kinds, not edges."""
    text = F.col("o")
    if "o_type" in triples.columns:
        text = F.concat_ws("\x1f", "o", F.when(F.col("o_type") != "", F.col("o_type")))
    kinds = triples.where(F.col("p") == type_property).groupBy(F.col("s").alias("node_id")).agg(F.array_sort(F.collect_set("o")).alias("kinds"))
    rest = triples.where(F.col("p") != type_property).select(F.concat(F.lit("r:"), "s").alias("src"), F.when(F.col("o_kind") == "literal", F.concat(F.lit("l:"), text)).otherwise(F.concat(F.lit("r:"), "o")).alias("dst"), F.col("p").alias("label"), "o_kind").distinct()
    resources = triples.select(F.col("s").alias("node_id")).unionByName(triples.where((F.col("o_kind") != "literal") & (F.col("p") != type_property)).select(F.col("o").alias("node_id"))).distinct()
    x = resources.join(kinds, "node_id", "left")
    own = as_nodes(x, F.concat(F.lit("r:"), "node_id"), F.coalesce("kinds", F.array().cast("array<string>")))
    literals = triples.where((F.col("p") != type_property) & (F.col("o_kind") == "literal")).select(F.concat(F.lit("l:"), text).alias("dst")).distinct()
    leaves = as_nodes(literals, F.col("dst"), is_leaf=F.lit(True), value=F.substring_index(F.expr("substring(dst, 3)"), "\x1f", 1))
    return Graph(own.unionByName(leaves), rest.select("src", "dst", "label"))


_SUBJECTS = "s string, kinds array<string>, refs array<struct<out:boolean,label:string,other:string>>"


def subjects(triples: DataFrame, type_property: str = TYPE) -> DataFrame:
    """(node_id, kinds, refs) of each subject. A batch's triples are put together by subject before they are shuffled, once, by it; so a subject's name and rows go but once a batch."""
    ship(triples.sparkSession)
    text = F.col("o")
    if "o_type" in triples.columns:
        text = F.concat_ws("\x1f", "o", F.when(F.col("o_type") != "", F.col("o_type")))
    is_type = F.col("p") == type_property
    other = F.when(is_type, F.col("o")).when(F.col("o_kind") == "literal", F.concat(F.lit("l:"), text)).otherwise(F.concat(F.lit("r:"), "o"))

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            s = b.column(0).dictionary_encode()
            code = s.indices.to_numpy()
            order = np.argsort(code, kind="stable")
            at = np.searchsorted(code[order], np.arange(len(s.dictionary) + 1))
            t = b.column(1).to_numpy(zero_copy_only=False)[order]
            off = [pa.array(np.concatenate([[0], np.cumsum(x)])[at].astype(np.int32)) for x in (t, ~t)]
            kind, ref = pa.array(order[t]), pa.array(order[~t])
            cells = pa.StructArray.from_arrays([pa.array(np.ones(len(ref), bool)), b.column(2).take(ref), b.column(3).take(ref)], names=["out", "label", "other"])
            yield pa.RecordBatch.from_arrays([s.dictionary, pa.ListArray.from_arrays(off[0], b.column(3).take(kind)), pa.ListArray.from_arrays(off[1], cells)], names=["s", "kinds", "refs"])

    x = triples.where("s is not null and p is not null and o is not null").select("s", is_type.alias("t"), "p", other.alias("other")).mapInArrow(run, _SUBJECTS)
    x = x.repartition(int(triples.sparkSession.conf.get("spark.sql.shuffle.partitions")), "s")
    x = x.groupBy("s").agg(F.flatten(F.collect_list("kinds")).alias("kinds"), F.sort_array(F.flatten(F.collect_list("refs"))).alias("refs"))
    once = F.filter("refs", lambda r, i: (i == 0) | (r != F.get("refs", i - 1)))
    return x.select(F.concat(F.lit("r:"), "s").alias("node_id"), F.array_sort(F.array_distinct("kinds")).alias("kinds"), once.alias("refs"))


def from_subjects(own: DataFrame) -> Graph:
    """The graph of from_triples, of subjects that were written: those that are only referred to, and literals, follow from what refs lead to."""
    far = held(own).select(F.col("dst").alias("node_id")).distinct()
    loose = far.where("node_id not like 'l:%'").join(own.select("node_id"), "node_id", "left_anti")
    literals = far.where("node_id like 'l:%'")
    nodes = as_nodes(own, F.col("node_id"), F.col("kinds")).unionByName(as_nodes(loose, F.col("node_id")))
    leaves = as_nodes(literals, F.col("node_id"), is_leaf=F.lit(True), value=F.substring_index(F.expr("substring(node_id, 3)"), "\x1f", 1))
    return Graph(nodes.unionByName(leaves), held(own), subjects=own)


def from_property_graph(vertices: DataFrame, edges: DataFrame) -> Graph:
    """vertices (id, labels, props map), edges (id, src, dst, labels, props): an edge is a node with an edge to either end, as it has attributes of its own."""
    keys = lambda c: F.map_keys(F.map_filter(c, lambda k, v: v.isNotNull()))
    v = as_nodes(vertices, F.concat(F.lit("v:"), "id"), F.array_sort("labels"), attrs=keys("props"), refs=refs())
    e = as_nodes(edges, F.concat(F.lit("e:"), "id"), F.array_sort("labels"), attrs=keys("props"), refs=refs((False, "", F.concat(F.lit("v:"), "src")), (True, "", F.concat(F.lit("v:"), "dst"))))
    ends = edges.select(F.concat(F.lit("v:"), "src").alias("src"), F.concat(F.lit("e:"), "id").alias("dst"), F.lit("").alias("label")).unionByName(edges.select(F.concat(F.lit("e:"), "id").alias("src"), F.concat(F.lit("v:"), "dst").alias("dst"), F.lit("").alias("label")))
    return Graph(v.unionByName(e), ends, targets="startswith(node_id, 'v:')")


_LINE = re.compile(r'\s*(<[^>]*>|_:\S+)\s+<([^>]*)>\s+(?:(<[^>]*>|_:\S+)|"((?:[^"\\]|\\.)*)"(?:\^\^<([^>]*)>|(@[\w-]+))?)\s*\.\s*(?:#.*)?\s*')
_ESCAPE = re.compile(r"\\(?:u([0-9A-Fa-f]{4})|U([0-9A-Fa-f]{8})|(.))")
#: Characters that stand for others after a backslash; fixed values of the format.
_CHARS = {"n": "\n", "t": "\t", "r": "\r", "b": "\b", "f": "\f"}


def unescaped(text: str) -> str:
    return _ESCAPE.sub(lambda m: chr(int(m[1] or m[2], 16)) if m[1] or m[2] else _CHARS.get(m[3], m[3]), text)


class NTriples(DataSource):
    """spark.dataSource.register(NTriples); spark.read.format('ntriples').load(folder or file): s, p, o, o_kind, o_type. A partition for each `blockBytes` of a file. A line that is no triple, comment or blank is an error, unless option malformed is 'skip'."""

    @classmethod
    def name(cls):
        return "ntriples"

    def schema(self):
        return "s string, p string, o string, o_kind string, o_type string"

    def reader(self, schema):
        return _NTriplesReader(self.options["path"], int(self.options.get("blockBytes", 64 << 20)), self.options.get("malformed", "error"))


class _NTriplesReader(DataSourceReader):
    def __init__(self, path: str, block: int, malformed: str):
        self.path, self.block, self.malformed = path, block, malformed

    def partitions(self):
        from pyarrow import fs

        store, base = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        info = store.get_file_info(base)
        files = [info] if info.is_file else sorted((x for x in store.get_file_info(fs.FileSelector(base)) if x.is_file), key=lambda x: x.path)
        return [InputPartition((f.path, at, min(at + self.block, f.size))) for f in files for at in range(0, f.size, self.block)]

    def read(self, partition):
        import io

        from pyarrow import fs

        path, at, end = partition.value
        store = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        with store.open_input_file(path) as raw:
            raw.seek(max(at - 1, 0))
            lines = io.BufferedReader(raw, 1 << 20)
            if at:
                at += len(lines.readline()) - 1  # the line that began before belongs to the block before
            for line in lines:
                if at >= end:
                    break
                at += len(line)
                text = line.decode("utf-8")
                if m := _LINE.fullmatch(text):
                    s, p, o, literal, kind, lang = m.groups()
                    if literal is None:
                        yield unescaped(s.strip("<>")), unescaped(p), unescaped(o.strip("<>")), "resource", ""
                    else:
                        yield unescaped(s.strip("<>")), unescaped(p), unescaped(literal), "literal", kind or lang or ""
                elif text.strip() and not text.lstrip().startswith("#") and self.malformed != "skip":
                    raise ValueError(f"{path}: no triple: {text[:200]!r}")

"""The abstraction as a document: JSON, a Mermaid diagram, or HTML."""

from __future__ import annotations

import html
import json

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .elect import Result
from .lift import CollectionGraph
from .relate import Relation, display


def tree(cg: CollectionGraph, root: str, boundary: set[str]) -> dict:
    """An entity's properties, nested; a collection met again is named but not opened."""

    def node(c: str, above: frozenset[str]) -> dict:
        kids = [] if c in above else [node(d, above | {c}) for d in cg.children(c) if d in boundary and not (cg.is_leaf(d) and d == c + "#")]
        return {"name": display(c), "collection": c, "size": cg.size[c]} | ({"properties": kids} if kids else {})

    return node(root, frozenset())


def to_dict(result: Result, relations: list[Relation]) -> dict:
    return {
        "entities": [{"rank": e.rank, "root": e.root, "size": e.size, "coverage": round(e.coverage, 6), "classes": e.classes, "promoted": e.promoted, "tree": tree(result.graph, e.root, e.boundary)} for e in result.entities],
        "relations": [{"src": r.src, "dst": r.dst, "label": r.label} for r in relations],
    }


def to_json(result: Result, relations: list[Relation]) -> str:
    return json.dumps(to_dict(result, relations), ensure_ascii=False, indent=1)


def to_mermaid(result: Result, relations: list[Relation]) -> str:
    name = {e.root: f"E{e.rank}" for e in result.entities}
    lines = ["erDiagram"]
    for e in result.entities:
        lines.append(f'  {name[e.root]}["{e.root} ({e.size})"] {{')
        lines += [f'    property p{i} "{p["name"]}"' for i, p in enumerate(tree(result.graph, e.root, e.boundary).get("properties", []))]
        lines.append("  }")
    return "\n".join(lines + [f'  {name[r.src]} ||--o{{ {name[r.dst]} : "{r.label}"' for r in relations if r.src in name and r.dst in name])


def to_html(result: Result, relations: list[Relation]) -> str:
    def items(t: dict) -> str:
        return f"<li>{html.escape(t['name'])} <small>{t['size']}</small>" + ("<ul>" + "".join(map(items, t["properties"])) + "</ul>" if "properties" in t else "") + "</li>"

    entities = "".join(f"<section><h2>{html.escape(e.root)} ({e.size})</h2><ul>{items(tree(result.graph, e.root, e.boundary))}</ul></section>" for e in result.entities)
    return f"<!DOCTYPE html><meta charset=utf-8><title>Abstraction</title>{entities}<ul>" + "".join(f"<li>{html.escape(r.src)} &rarr; {html.escape(r.dst)}: {html.escape(r.label)}</li>" for r in relations) + "</ul>"


def top_kind(nodes: DataFrame, membership: DataFrame) -> DataFrame:
    """(coll, kind): the kind name that most nodes of a collection have, the first of equals."""
    n = nodes.select("node_id", F.explode("kinds").alias("kind")).join(membership, "node_id").groupBy("coll", "kind").agg(F.count("*").alias("n"))
    return n.groupBy("coll").agg(F.min(F.struct((-F.col("n")).alias("n"), "kind")).alias("m")).select("coll", F.col("m.kind").alias("kind"))
